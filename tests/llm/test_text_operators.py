"""Quality rules, media, BPE, SimHash and mixing against brute force and SQL."""

import hashlib
import io
import struct
import zlib
from collections import Counter
from fractions import Fraction

import duckdb
import numpy as np
import pyarrow as pa
import pytest
import xxhash
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.errors import PythonException

from graphcarve.llm import byte_bpe, media, mixing, quality_rules, simhash
from graphcarve.mining.components import star_roots
from graphcarve.plans.inspect import exchanges, python_nodes, read_columns

from .test_helpers import rows_by_id, text_of


def brute_rules(text):
    ws = (text or "").encode().split()
    grams = [tuple(ws[i : i + 8]) for i in range(len(ws) - 7)]
    often = Counter(grams)
    covered = {i + o for i, g in enumerate(grams) if often[g] > 1 for o in range(8)}
    lines = [x for x in (text or "").split("\n") if x.encode().split()]
    return len(ws), sum(len(w.decode()) for w in ws), sum(c in "#*$%&|<>" for c in text or ""), len(lines) - len(set(lines)), len(covered)


def test_rules_match_sql(spark, small, same):
    same(quality_rules.query(spark, small), small, quality_rules.sql())


def test_rules_on_awkward_rows(awkward, nothing):
    got = quality_rules.judge(awkward)
    for r in got.collect():
        assert (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"]) == brute_rules(text_of(r["doc_id"]))
    assert got.count() == 8 and quality_rules.judge(nothing).count() == 0
    kept = quality_rules.keep(awkward)
    assert kept.columns == awkward.columns and [r["doc_id"] for r in kept.collect()] == [4, 4]


def test_filters_on_the_verdict_stay_above_the_projections(docs):
    """Pushed below, they would work out arrays anew for every element and not end."""
    judged = quality_rules.judge(docs)
    poor = judged.where("NOT kept AND n_repeat_words > 0 AND n_words > 50")
    assert poor.count() == sum(not r["kept"] and r["n_repeat_words"] > 0 and r["n_words"] > 50 for r in judged.collect())


def test_rules_plan_is_one_projection(docs):
    plan = quality_rules.judge(docs)
    assert python_nodes(plan) == 0 and exchanges(plan) == 0
    assert read_columns(plan) == [{"doc_id", "text"}]


def test_media_round_trip(awkward, nothing):
    for r in media.round_trip(awkward).collect():
        raw = (text_of(r["doc_id"]) or "").encode()
        payload = raw + bytes(-len(raw) % 64 if raw else 64)
        assert (r["n_bytes"], r["payload_bytes"]) == (len(raw), len(payload))
        assert r["payload_sha256"] == hashlib.sha256(payload).hexdigest() and r["tail_crc32"] == zlib.crc32(payload[-64:])
    assert media.round_trip(nothing).count() == 0


@settings(max_examples=30, deadline=None)
@given(st.integers(1, 40), st.integers(1, 40), st.integers(0, 2**32 - 1))
def test_images_decode_to_what_was_encoded(rows, cols, seed):
    x = np.random.default_rng(seed).integers(0, 256, (rows, cols), dtype=np.uint8)
    assert (media.decode(media.encode_pgm(x)) == x).all()
    assert (media.decode(media.encode_bmp(x)) == x).all()
    assert (media.decode(b"P2 %d %d 255\n" % (cols, rows) + " ".join(map(str, x.ravel())).encode()) == x).all()


def test_other_formats():
    assert media.decode(b"P1\n# note\n3 1\n1 0 1\n").tolist() == [[0, 255, 0]]
    assert media.decode(b"P4\n3 1\n" + bytes([0b10100000])).tolist() == [[0, 255, 0]]
    assert media.decode(b"P6\n1 1\n255\nabc").tolist() == [[[97, 98, 99]]]
    assert media.decode(b"P5\n1 1\n65535\n\x01\x02").tolist() == [[258]]
    with pytest.raises(ValueError):
        media.decode(b"GIF89a")


@pytest.mark.parametrize(
    "data",
    [
        b"P2\n1 1\n65535\n70000", b"P2\n99999999 99999999\n255\n1", b"P5\n0 0\n255\n", b"P5\n4 4\n255\nabc", b"P5\n1 1\n9\n\xff", b"P2\n1 1\n255\n-1", b"P6", b"P5\n1", b"BM", b"BM" + bytes(60),
        b"P2\n1 1\n99999999999999999999\n1", b"P3\n1 1\n255\n1 x 3", media.encode_bmp(np.zeros((3, 3), np.uint8))[:-5],
    ],
)
def test_damaged_images_are_errors_and_not_crashes(data):
    with pytest.raises(ValueError):
        media.decode(data)


def bmp(cols, rows, depth, packed, palette, body):
    head = struct.pack("<2sIHHIIiiHHIIiiII", b"BM", 54 + len(palette) + len(body), 0, 0, 54 + len(palette), 40, cols, rows, 1, depth, packed, len(body), 0, 0, len(palette) // 4 if depth <= 8 else 0, 0)
    return head + palette + body


def test_bmp_palettes_and_masks():
    colours = bytes([1, 2, 3, 0, 4, 5, 6, 0])
    assert media.decode(bmp(2, -1, 1, 0, colours, bytes([0b01000000, 0, 0, 0]))).tolist() == [[[3, 2, 1], [6, 5, 4]]]
    with pytest.raises(ValueError):
        media.decode(bmp(1, 1, 8, 0, colours, bytes([9, 0, 0, 0])))  # no such entry of the palette
    masks = struct.pack("<III", 0xFF0000, 0xFF00, 0xFF)
    assert media.decode(bmp(1, 1, 32, 3, masks, bytes([10, 20, 30, 0]))).tolist() == [[[30, 20, 10]]]
    swapped = struct.pack("<III", 0xFF, 0xFF00, 0xFF0000)
    assert media.decode(bmp(1, 1, 32, 3, swapped, bytes([10, 20, 30, 0]))).tolist() == [[[10, 20, 30]]]
    assert media.decode(bmp(1, 1, 16, 3, struct.pack("<III", 0xF800, 0x07E0, 0x001F), struct.pack("<HH", 0xF81F, 0))).tolist() == [[[255, 0, 255]]]


def test_tiles_are_scaled_by_the_greatest_sample():
    deep = b"P5\n2 2\n65535\n" + np.full(4, 40_000, ">u2").tobytes()
    flat = b"P2\n2 2\n15\n15 15 15 15"
    for data, want in ((deep, 156), (flat, 255)):
        pixels, top = media.decode_with_top(data)
        assert (np.load(io.BytesIO(media.npy_tile(pixels, (2, 2), top))) == want).all()


def test_media_of_documents_by_brute_force(spark, docs):
    """Every column of the query against what the formats say, from the texts."""
    texts = {r["doc_id"]: r["text"] for r in docs.select("doc_id", "text").collect()}
    sha = lambda x: hashlib.sha256(x).hexdigest()
    for r in media.round_trip(docs).collect():
        raw = (texts[r["doc_id"]] or "").encode()
        payload = raw + bytes(-len(raw) % 64 if raw else 64)
        stored = b"P5\n64 %d\n255\n" % (len(payload) // 64) + payload
        assert (r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) == (len(raw), len(payload), sha(payload), zlib.crc32(payload[-64:]))
        assert (r["media_bytes"], r["media_sha256"]) == (len(stored), sha(stored))
        x = np.frombuffer(payload, np.uint8).reshape(-1, 64).astype(float)
        steps = np.diff(mean_cells(x, 8, 9), axis=1).ravel()
        bits = np.array(list(f"{int(r['feature'], 16):064b}")) == "1"
        clear = np.abs(steps) > 2e-6  # closer cells may round either way
        assert (bits == (steps > 0))[clear].all() and clear.sum() > 40 * (len(raw) > 1000)
        tile = media.npy_tile(x.astype(np.uint8))
        assert r["tile_sha256"] == sha(tile) and np.abs(np.load(io.BytesIO(tile)) - mean_cells(x, 32, 32)).max() < 0.5 + 1e-5


def mean_cells(x, rows, cols):
    """Area means by overlap weights, a matrix product a side."""
    side = lambda n, k: np.array([[max(0.0, min(i + 1, (c + 1) * n / k) - max(i, c * n / k)) for i in range(n)] for c in range(k)])
    return side(x.shape[0], rows) @ x @ side(x.shape[1], cols).T / ((x.shape[0] / rows) * (x.shape[1] / cols))


def test_stored_media_hold_the_tiles(awkward):
    for r in media.store(awkward).collect():
        tile = np.load(io.BytesIO(bytes(r["tile"])))
        assert tile.shape == media.TILE and tile.dtype == np.uint8
        assert media.decode(bytes(r["media"])).size >= 64


def test_area_resize_is_the_mean_of_cells():
    x = np.random.default_rng(3).integers(0, 256, (12, 20)).astype(float)
    want = x.reshape(4, 3, 5, 4).mean(axis=(1, 3))
    assert np.allclose(media.area_resize(x, 4, 5), want)
    assert np.allclose(media.area_resize(x, 7, 3).mean(), x.mean())


def test_tiles(spark, tmp_path):
    good, bad = media.encode_pgm(np.arange(64, dtype=np.uint8).reshape(8, 8)), b"junk"
    images = spark.createDataFrame([(1, bytearray(good)), (2, bytearray(bad)), (3, None)], "id long, content binary")
    media.write_tiles(images, str(tmp_path / "tiles"), "id", "content")
    got = rows_by_id(spark.read.parquet(str(tmp_path / "tiles")), "id")
    assert np.load(io.BytesIO(bytes(got[1]["tile"]))).shape == media.TILE
    assert got[1]["dhash"] == "ff" * 8
    assert got[2]["tile"] is None and got[2]["error"] and got[3]["error"]


@pytest.fixture(scope="module")
def reference():
    from graphcarve import _tokenizer_assets as p
    import tiktoken

    ranks = byte_bpe.load_ranks(byte_bpe.default_vocabulary())
    return ranks, tiktoken.Encoding("own", pat_str=p.PATTERN, mergeable_ranks=ranks, special_tokens={})


def test_bpe_digests(awkward, nothing, reference):
    for r in byte_bpe.digests(awkward).collect():
        text = text_of(r["doc_id"]) or ""
        ids = reference[1].encode_ordinary(text)
        assert r["n_tokens"] == len(ids)
        assert r["ids_sha256"] == hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest()
        assert r["decoded_sha256"] == hashlib.sha256(text.encode()).hexdigest()
    assert byte_bpe.digests(nothing).count() == 0


def test_bpe_encode_and_decode(awkward, reference):
    ids = byte_bpe.encode(awkward)
    for r in ids.collect():
        assert r["ids"] == reference[1].encode_ordinary(text_of(r["doc_id"]) or "")
    for r in byte_bpe.decode(ids).collect():
        assert bytes(r["bytes"]).decode() == (text_of(r["doc_id"]) or "")


@pytest.fixture(scope="module")
def coder(reference):
    return byte_bpe.Coder(reference[0], byte_bpe.default_pattern())


@settings(max_examples=60, deadline=None)
@given(st.text(max_size=80))
def test_bpe_of_any_text(coder, reference, text):
    ids, back = coded(coder, text)
    assert ids == reference[1].encode_ordinary(text)
    assert back == text.encode("utf-8", "surrogatepass")


def coded(coder, text):
    ids, back = [], b""
    for held in coder.slices([text]):
        pieces, places = coder.encode([x for _, x in held])
        ids += [i for at in places for p in at for i in pieces[p].ids]
        back += b"".join(coder.decode(pa.array([p.letters for p in pieces], pa.string()), places))
    return ids, back


@pytest.mark.parametrize("piece", ["abcabcxyzq" * 30, "a" * 301, "aab" * 100, "etaoinshrdlu" * 40, " " * 500, "日本語" * 60])
def test_bpe_of_a_long_piece(reference, monkeypatch, piece):
    monkeypatch.setattr(byte_bpe, "STATE_ROWS", 100)
    ids, back = coded(byte_bpe.Coder(reference[0], byte_bpe.default_pattern()), piece + "!")
    assert ids == reference[1].encode_ordinary(piece + "!") and back.decode() == piece + "!"


def test_bpe_of_a_long_text_in_slices(reference, monkeypatch):
    monkeypatch.setattr(byte_bpe, "GROUP_PIECES", 40)
    text = "One text, cut in slices; it's much longer than a group may be. " * 20
    ids, back = coded(byte_bpe.Coder(reference[0], byte_bpe.default_pattern()), text)
    assert ids == reference[1].encode_ordinary(text) and back.decode() == text


def test_bpe_decodes_ids_and_not_texts(reference):
    """A vocabulary with other letters for an id shows in what is decoded, also of pieces that are one token."""
    coder = byte_bpe.Coder(reference[0], byte_bpe.default_pattern())
    rank = reference[0][b"hello"] if b"hello" in reference[0] else reference[0][b"the"]
    word = next(t for t, r in reference[0].items() if r == rank).decode()
    coder.db.execute(f"UPDATE vocabulary SET letters = '?' WHERE tok = {rank}")
    assert coded(coder, word)[1] == b"?"


def test_bpe_steps_sort_nothing(reference):
    """Rows come in order and are checked instead of sorted; rows out of order are contracted all the same."""
    coder = byte_bpe.Coder(reference[0], byte_bpe.default_pattern())
    words = ["strawberries", "Zürich", "xqzzk", "unbelievable"]
    coder._start(pa.array([w.encode() for w in words], pa.binary()))
    plan = coder.db.sql("EXPLAIN " + byte_bpe.CONTRACT).fetchall()[0][1]
    assert "Streaming Window" in plan and "ORDER BY" not in plan
    want = coder._contracted().sort_by("pos")
    assert coder._report(want).column("shown").to_pylist() == [" ".join(map(str, reference[1].encode_ordinary(w))) for w in words]
    coder.db.register("start", pa.table(coder.db.sql("SELECT * FROM start ORDER BY hash(pos)").to_arrow_table()))
    with pytest.raises(duckdb.Error, match=byte_bpe.OUT_OF_ORDER):
        coder.db.sql(byte_bpe.CONTRACT).to_arrow_table()
    assert coder._contracted().sort_by("pos").equals(want)


def test_bpe_remembers_columns_of_bounded_size(reference, monkeypatch):
    """Pieces are columns, a few bytes each, in two generations that never hold more than their bounds."""
    monkeypatch.setattr(byte_bpe, "YOUNG", 50)
    monkeypatch.setattr(byte_bpe, "OLD", 20)
    coder = byte_bpe.Coder(reference[0], byte_bpe.default_pattern())
    for start in (0, 30, 10, 60, 0, 200):
        text = " ".join(f"wörd{chr(97 + i % 26)}q{chr(97 + i // 26)}x" for i in range(start, start + 45))
        ids, back = coded(coder, text)
        assert ids == reference[1].encode_ordinary(text) and back.decode() == text
        assert isinstance(coder.young, pa.Table) and 0 < len(coder.young) <= 50 and len(coder.old) <= 20
        assert coder.young.nbytes < 100 * len(coder.young)


def test_bpe_on_documents(spark, docs, reference):
    rows = docs.select("doc_id", "text").collect()
    got = rows_by_id(byte_bpe.digests(docs))
    for r in rows:
        ids = reference[1].encode_ordinary(r["text"] or "")
        assert got[r["doc_id"]]["n_tokens"] == len(ids)
        assert got[r["doc_id"]]["ids_sha256"] == hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest()
        assert got[r["doc_id"]]["decoded_sha256"] == hashlib.sha256((r["text"] or "").encode()).hexdigest()


def test_bpe_refuses_unknown_ids(spark):
    with pytest.raises(PythonException, match="no token has the id"):
        byte_bpe.decode(spark.createDataFrame([(1, [3, 9_999_999])], "doc_id long, ids array<int>")).collect()


def brute_fingerprint(text, shingle=3):
    ws = text.encode().lower().split() if text else []
    if not ws:
        return 0
    grams = [b" ".join(ws[i : i + shingle]) for i in range(max(1, len(ws) - shingle + 1))]
    h = [xxhash.xxh64_intdigest(g, 42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


@settings(max_examples=60, deadline=None)
@given(st.lists(st.sampled_from(["a", "B", "çé", "dd", "\t", "\n"]), max_size=12))
def test_fingerprint(parts):
    text = " ".join(parts)
    assert simhash.fingerprint(text) == brute_fingerprint(text)


def test_fingerprint_hash_is_that_of_spark(spark):
    from pyspark.sql import functions as F

    r = spark.createDataFrame([("one two three",)], "t string").select(F.xxhash64("t").alias("h")).first()
    assert r["h"] % 2**64 == xxhash.xxh64_intdigest(b"one two three", 42)


def brute_components(ids, fps, radius=2):
    at = dict(enumerate(range(len(fps))))

    def root(i):
        while at[i] != i:
            i = at[i]
        return i

    for i in range(len(fps)):
        for j in range(i):
            if (fps[i] ^ fps[j]).bit_count() <= radius:
                at[max(root(i), root(j))] = min(root(i), root(j))
    least = {}
    for i in range(len(fps)):
        if ids[i] is not None:
            least[root(i)] = min(least.get(root(i), ids[i]), ids[i])
    return [least.get(root(i)) for i in range(len(fps))]


def test_links_of_random_balls(spark):
    """Chains of near fingerprints: every pair within two bits must end in one component, and no other."""
    rng = np.random.default_rng(5)
    fps = []
    for _ in range(12):
        f = int(rng.integers(0, 2**63))
        for _ in range(12):
            fps.append(f)
            for b in rng.choice(64, int(rng.integers(0, 4)), replace=False):
                f ^= 1 << int(b)
    signed = [x - 2**64 if x >= 2**63 else x for x in fps]
    distinct = spark.createDataFrame([(x,) for x in set(signed)], "fp long")
    roots = {r["node"]: r["root"] for r in star_roots(simhash.links(distinct)).collect()}
    want = brute_components(list(range(len(fps))), fps)
    got = [roots.get(x, x) for x in signed]
    for i in range(len(fps)):
        for j in range(i):
            assert (got[i] == got[j]) == (want[i] == want[j])


def test_simhash_on_documents(spark, small, docs):
    rows = docs.select("doc_id", "text").collect()
    fps = [simhash.fingerprint(r["text"]) for r in rows]
    want = dict(zip((r["doc_id"] for r in rows), zip((f"{f:016x}" for f in fps), brute_components([r["doc_id"] for r in rows], fps), strict=True), strict=True))
    got = {r["doc_id"]: (r["fingerprint"], r["component_id"]) for r in simhash.query(spark, small).collect()}
    assert got == want


def test_simhash_on_awkward_rows(awkward, nothing):
    got = rows_by_id(simhash.classes(awkward))
    assert {got[i]["component_id"] for i in (1, 2, 3)} == {1} and got[1]["fp"] == 0
    assert simhash.classes(nothing).count() == 0
    kept = simhash.dedup(awkward)
    assert kept.columns == awkward.columns
    assert sorted((r["doc_id"] for r in kept.collect()), key=str) == [1, 4, 5, 7, None]


def test_targets():
    assert [Fraction(*t) for t in mixing.targets([10, 10, 10])] == [Fraction(5 * 30, 8), Fraction(2 * 30, 8), Fraction(30, 8)]
    held = [Fraction(*t) for t in mixing.targets([1, 100, 100, 2])]
    assert held[0] == 3 and sum(held) == 203 and all(t <= 3 * s for t, s in zip(held, [1, 100, 100, 2], strict=True))
    assert mixing.targets([]) == [] and [Fraction(*t) for t in mixing.targets([0, 0])] == [0, 0]


def test_mixing_matches_sql(spark, small, same):
    same(mixing.query(spark, small), small, mixing.sql())


def test_mixing_cuts_at_the_budget(docs):
    pdf = mixing.mix(docs).toPandas()
    for _, g in pdf.groupby("source"):
        assert g.taken.sum() == int(g.target.iloc[0])
    assert (pdf.taken <= 3 * pdf["size"]).all()


def test_mixing_on_awkward_rows(awkward, nothing):
    pdf = mixing.mix(awkward).toPandas()
    assert len(pdf) == 8 and pdf["size"].sum() == sum(brute_rules(text_of(i))[0] for i in (1, 2, 3, 4, 4, 5, None, 7))
    out = mixing.emit(awkward)
    assert out.columns == awkward.columns
    assert sum(len(r["text"].encode().split()) for r in out.collect()) == pdf.taken.sum()
    assert mixing.mix(nothing).count() == 0 and mixing.emit(nothing).count() == 0


def test_mixing_ranges(spark, docs, monkeypatch):
    """Many small ranges give the same order as one."""
    a = {(r["doc_id"], r["taken"]) for r in mixing.mix(docs).collect()}
    monkeypatch.setattr(mixing, "RANGE_ROWS", 7)
    assert {(r["doc_id"], r["taken"]) for r in mixing.mix(docs).collect()} == a


def test_mixing_leaves_documents_where_they_lie(spark, docs, monkeypatch):
    """The mix holds what mix() takes, also of rows that repeat id and size, and no table of texts is written for it."""
    from pyspark.sql import functions as F

    again = docs.limit(60).withColumn("doc_id", F.lit(7).cast(docs.schema["doc_id"].dataType))
    same = spark.range(400).select(F.lit(5).cast("long").alias("doc_id"), F.concat(F.lit("one two three "), F.col("id")).alias("text"), F.lit("en").alias("lang"), F.lit("alike").alias("source"), F.lit(9).cast("long").alias("n_chars"))
    both = docs.unionByName(again).unionByName(same.select(*[F.col(c).cast(docs.schema[c].dataType) for c in docs.columns]))
    written = []
    held = mixing.written
    monkeypatch.setattr(mixing, "written", lambda df, name: (written.append(df.columns), held(df, name))[1])
    got = mixing.emit(both)
    assert got.columns == both.columns and not any("text" in c or "_doc" in c for c in written)
    mine = {(r["doc_id"], r["source"]): r["n"] for r in got.groupBy("doc_id", "source").agg(F.sum(F.size(mixing.words("text"))).alias("n")).collect()}
    plan = mixing.mix(both).groupBy("doc_id", "source").agg(F.sum("taken").alias("n")).where("n > 0")
    assert mine == {(r["doc_id"], r["source"]): r["n"] for r in plan.collect()}
