"""Near copies of the pipeline against all pairs."""

import corpus_pipeline
import numpy as np
import pytest

from graphcarve.llm import near_copies, simhash


def grams(text):
    ws = (text or "").encode("utf-8", "surrogatepass").lower().split()
    return {tuple(ws[i : i + 5]) for i in range(max(1, len(ws) - 4))}


def brute_groups(texts):
    """Group number of each text: components of all pairs at 0.8 or more."""
    sets, at = [grams(t) for t in texts], list(range(len(texts)))

    def root(i):
        while at[i] != i:
            i = at[i]
        return i

    for i, a in enumerate(sets):
        for j in range(i):
            both = len(a & sets[j])
            if both >= 0.8 * (len(a) + len(sets[j]) - both):
                x, y = root(i), root(j)
                at[max(x, y)] = min(x, y)
    return [root(i) for i in range(len(texts))]


def test_no_near_copies_pass_the_stage(spark, small, docs):
    rows = docs.select("doc_id", "text").orderBy("doc_id").collect()
    group = brute_groups([r["text"] for r in rows])
    want = sorted({rows[g]["doc_id"] for g in group})
    got = corpus_pipeline.distinct_documents(spark, docs, small)
    assert got.columns == docs.columns
    assert sorted(r["doc_id"] for r in got.collect()) == want


def test_a_large_group_of_near_copies_is_one(spark):
    draw = np.random.default_rng(7)
    base = [f"w{i}" for i in draw.integers(0, 5000, 300)]
    rows = []
    for i in range(400):
        ws = list(base)
        for at in draw.integers(0, 300, 3):
            ws[at] = f"x{draw.integers(0, 10**6)}"
        rows.append((i, " ".join(ws)))
    rows += [(1000 + i, " ".join(f"w{x}" for x in draw.integers(0, 5000, 300))) for i in range(50)]
    got = near_copies.dedup(spark.createDataFrame(rows, "doc_id long, text string"))
    assert sorted(r["doc_id"] for r in got.collect()) == [0, *range(1000, 1050)]


def near_pairs(n):
    """n pairs of texts at 0.82, all made from one text, so that texts of two pairs are at about 0.66 and share many segment values."""
    draw = np.random.default_rng(11)
    base = [f"w{i}" for i in draw.integers(0, 5000, 300)]
    out = []
    for i in range(n):
        at = draw.permutation(59)[:9] * 5 + 2
        for side in (0, 1):
            ws = list(base)
            for j, word in enumerate(at):
                if j < 3:
                    ws[word] = f"both{i}-{j}"
                elif j % 2 == side:
                    ws[word] = f"own{i}-{side}-{j}"
            out.append(" ".join(ws))
    return out


def test_partners_in_crowded_values_are_found(spark):
    texts = near_pairs(200)
    group = brute_groups(texts)
    assert len(set(group)) == 200
    got = near_copies.dedup(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"))
    assert sorted(r["doc_id"] for r in got.collect()) == sorted(set(group))


def test_links_of_blocks_against_all_pairs(spark, monkeypatch):
    """Clusters of several blocks: the same groups as all pairs, and no more links than they take."""
    monkeypatch.setattr(near_copies, "BLOCK_BYTES", 100_000)
    monkeypatch.setattr(near_copies, "COLUMNS", 64)
    texts = near_pairs(50) + [" ".join(f"x{i}" for i in range(40 + j)) for j in range(40)]
    sets = near_copies.shingle_sets(spark.createDataFrame(list(enumerate(texts)), "_row long, _text string"))
    clusters = spark.createDataFrame([(i, 0) for i in range(len(texts))], "node long, root long")
    got = [(r["a"], r["b"]) for r in near_copies.cluster_links(clusters, sets).collect()]
    assert grouped(range(len(texts)), got) == brute_groups(texts)
    for a, b in got:
        assert near_copies.similarity(near_copies.shingles(texts[a]), near_copies.shingles(texts[b])) >= 0.8


def test_values_of_a_run_meet_across_batches(spark, monkeypatch):
    monkeypatch.setattr(near_copies, "RUN", 1)
    keys = [(k, 0, 100 * k + i) for k, n in ((1, 3), (2, 9), (3, 1), (4, 4), (5, 700)) for i in range(n)]
    frame = spark.createDataFrame(keys, "key long, check long, row long")
    got = {(r["a"], r["b"], r["hot"]) for r in near_copies.met(frame.coalesce(1), 4).collect()}
    want = {(100 * k + i, 100 * k + j, False) for k, n in ((1, 3), (4, 4)) for j in range(n) for i in range(j)}
    assert {g for g in got if not g[2]} == want
    for k, n in ((2, 9), (5, 700)):
        members = [100 * k + i for i in range(n)]
        crowd = {m for a, b, hot in got if hot for m in (a, b)}
        assert set(members) <= crowd and len(set(grouped(members, [(a, b) for a, b, hot in got if hot and a in members]))) == 1


def test_awkward_rows(awkward, nothing):
    kept = near_copies.dedup(awkward)
    assert kept.columns == awkward.columns
    assert sorted((r["doc_id"] for r in kept.collect()), key=str) == [1, 4, 5, 7, None]
    assert near_copies.dedup(nothing).count() == 0


def signed(x):
    return x - (1 << 64) if x >> 63 else x


def grouped(nodes, pairs):
    at = {x: x for x in nodes}

    def root(x):
        while at[x] != x:
            x = at[x]
        return x

    for a, b in pairs:
        x, y = sorted((root(a), root(b)))
        at[y] = x
    return [root(x) for x in nodes]


@pytest.mark.parametrize("radius,segments", [(0, 4), (1, 2), (2, 1), (2, 2), (2, 3), (2, 8), (3, 2), (4, 4)])
def test_links_of_all_pairs(spark, radius, segments):
    """Complete without hot keys; with them (a template's half in 150 fingerprints) the same groups, and no link that isn't one."""
    draw = np.random.default_rng(radius * 10 + segments)
    fps = {0, 1, 3, 7, (1 << 64) - 1}
    for _ in range(15):
        f = int(draw.integers(0, 1 << 63)) * 2 + 1
        fps |= {f ^ sum(1 << int(b) for b in draw.choice(64, int(draw.integers(0, 6)), replace=False)) for _ in range(12)}
    fps |= {(0xABCD1234 << 32) + int(draw.integers(0, 1 << 32)) for _ in range(150)}
    fps = sorted(map(signed, fps))
    frame = spark.createDataFrame([(x,) for x in fps], "fp long")
    want = {(a, b) for i, b in enumerate(fps) for a in fps[:i] if ((a ^ b) % (1 << 64)).bit_count() <= radius}
    for hot in (8, 10_000):
        got = {(r["a"], r["b"]) for r in simhash.links(frame, radius, segments, hot=hot).collect()}
        assert got <= want and grouped(fps, got) == grouped(fps, want)
    assert got == want


def test_links_refuse_balls_that_are_too_large(spark):
    frame = spark.createDataFrame([(0,), (7,)], "fp long")
    with pytest.raises(ValueError, match="more segments"):
        simhash.links(frame, radius=9, segments=2)
    with pytest.raises(ValueError, match="segments of 64 bits"):
        simhash.links(frame, segments=0)
