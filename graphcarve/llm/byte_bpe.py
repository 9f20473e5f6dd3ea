"""Byte-level BPE encoding and decoding by DuckDB queries inside each partition.

Texts are cut into pieces. The tokens of each distinct new piece of a group of texts are rows of token and position; a recursive query joins neighbouring rows with the merge table and
contracts each piece's leftmost pair of least rank until no pair is left. A piece that is a token of the vocabulary by itself is that one token, as in the reference library, and needs no
contraction. Decoding starts from the ids of every piece alike: they are joined with the vocabulary and their bytes aggregated in the order of the positions, first by piece and then by document.
The merge table comes from the vocabulary's ranks: each token with each cut into two tokens. The vocabulary is read on the driver and broadcast (its size is
fixed, some 50,000 tokens), so workers need no file.

Pieces are remembered in two bounded generations: a piece seen again in a later group moves to the second. Both are Arrow columns, as are the pieces of a group, so that no piece is a Python
object for longer than it takes to cut its text. The first query's state is half a square of the piece's length, so groups are cut by that cost; a longer piece runs alone by a keyed recursion, whose state is linear and which contracts all pairs of the least rank in one
step where no pair of the new token could come before them. Groups hold a bounded number of pieces: a longer text is coded in slices, its digests carried on from slice to slice.

Defined cases: null and empty texts have no tokens; repeated rows are encoded each on its own; an id that the vocabulary lacks is an error when decoding; an empty table gives an empty
result; other columns are not read.
"""

from __future__ import annotations

import base64
import contextlib
import ctypes
import gc
import hashlib
from itertools import islice
from typing import NamedTuple

import duckdb
import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphcarve.llm.common import batch_of, documents, map_batches, tune

YOUNG, OLD = 250_000, 150_000
#: Characters of the texts that are encoded together, and the most pieces.
GROUP_CHARS, GROUP_PIECES = 1_500_000, 700_000
#: Rows of recursion state of one query; a piece that would need more alone takes the keyed form.
STATE_ROWS = 1_000_000

#: start(piece, pos, tok): pos ascends over all pieces. A step's rows are those of the pieces that the step before changed; a piece without a pair is settled. Rows come in the order of pos, which
#: each step checks instead of sorting them; should they ever not, the query ends with OUT_OF_ORDER and is run with windows that sort.
OUT_OF_ORDER = "rows out of order"
STEPS = """
WITH RECURSIVE s(piece, pos, tok, settled) AS (
  SELECT piece, pos, tok, false FROM start
  UNION ALL
  (WITH r AS (SELECT piece, pos, tok, lag(pos) OVER w AS before, lead(tok) OVER w AS following,
        CASE WHEN lead(pos) OVER w < pos THEN error('{out_of_order}') ELSE lead(piece) OVER w END AS next_piece FROM s WHERE NOT settled WINDOW w AS ({order})),
    least AS (SELECT piece, min(merged::BIGINT * 4294967296 + pos) AS best FROM r JOIN merges ON head = tok AND tail = following WHERE next_piece = piece GROUP BY piece)
  SELECT r.piece, pos, CASE WHEN pos = best % 4294967296 THEN CAST(best // 4294967296 AS INTEGER) ELSE tok END, best IS NULL
  FROM r LEFT JOIN least ON least.piece = r.piece WHERE best IS NULL OR before IS DISTINCT FROM best % 4294967296))
SELECT piece, pos, tok FROM s WHERE settled
"""
CONTRACT, CONTRACT_SORTED = (STEPS.format(out_of_order=OUT_OF_ORDER, order=order) for order in ("", "ORDER BY pos"))
#: One piece, its rows kept by position; -1 marks a row that another has taken in. Of pairs that overlap every second one is contracted, from the left.
CONTRACT_LONG = """
WITH RECURSIVE s(pos, tok) USING KEY (pos) AS (
  SELECT pos, tok FROM start
  UNION
  (WITH r AS (SELECT pos, tok, lead(tok) OVER w AS following, lead(pos) OVER w AS next_pos, row_number() OVER w AS place FROM recurring.s WHERE tok >= 0 WINDOW w AS (ORDER BY pos)),
    found AS (SELECT pos, next_pos, place, merged, alone FROM r JOIN merges ON head = tok AND tail = following),
    least AS (SELECT *, place - row_number() OVER (ORDER BY place) AS run FROM found WHERE merged = (SELECT min(merged) FROM found)),
    turn AS (SELECT *, row_number() OVER (PARTITION BY run ORDER BY place) AS nth, row_number() OVER (ORDER BY place) AS first FROM least)
  SELECT unnest([pos, next_pos]), unnest([merged, -1]) FROM turn WHERE CASE WHEN alone THEN first = 1 ELSE nth % 2 = 1 END))
SELECT 0 AS piece, pos, tok FROM s WHERE tok >= 0
"""
#: Of settled(piece, pos, tok): the number of ids, their decimal form, and the letters that the vocabulary has for them. The rows are sorted first and read in turn by the connection's one
#: thread, since millions of small groups would each be sorted by an ORDER BY inside the aggregates; documents are few and large, so theirs have it.
REPORT = """
SELECT piece, count(*) AS n, string_agg(CAST(tok AS VARCHAR), ' ') AS shown, string_agg(letters, '') AS letters
FROM (SELECT * FROM settled JOIN vocabulary USING (tok) ORDER BY pos) AS t GROUP BY piece ORDER BY piece
"""
DECODE_DOCUMENTS = "SELECT doc, string_agg(letters, '' ORDER BY place) AS letters FROM places JOIN decoded USING (piece) GROUP BY doc"


def default_vocabulary() -> str:
    from graphcarve import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.tiktoken")


def default_pattern() -> str:
    from graphcarve import _tokenizer_assets

    return _tokenizer_assets.PATTERN


def compiled(pattern: str):
    r"""White space as the Unicode property: here \s would also hold four separators that the reference library's \s doesn't."""
    return regex.compile(pattern.replace(r"\S", r"\P{White_Space}").replace(r"\s", r"\p{White_Space}"))


def load_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, f)}


class Piece(NamedTuple):
    n: int
    shown: str  # the ids in decimal
    letters: str  # decoded from the ids

    @property
    def ids(self) -> list[int]:
        return list(map(int, self.shown.split()))


class Pieces(NamedTuple):
    """Encoded pieces as columns."""

    n: pa.Array
    shown: pa.Array
    letters: pa.Array

    def __len__(self) -> int:
        return len(self.n)

    def __getitem__(self, i: int) -> Piece:
        if not 0 <= i < len(self):
            raise IndexError(i)
        return Piece(*(c[int(i)].as_py() for c in self.columns))

    def __iter__(self):
        return map(self.__getitem__, range(len(self)))

    @property
    def columns(self) -> list[pa.Array]:
        return [self.n, self.shown, self.letters]


COLUMNS = pa.schema([("n", pa.int64()), ("shown", pa.string()), ("letters", pa.string())])
REMEMBERED = pa.schema([("text", pa.string()), *COLUMNS])


def regrouped(batches, chars: int = GROUP_CHARS):
    """Batches joined until they hold so many characters: a larger group shares more pieces."""
    held: list[pa.RecordBatch] = []
    size = 0
    for batch in batches:
        held.append(batch)
        size += pc.sum(pc.utf8_length(batch.column(1))).as_py() or 0
        if size >= chars:
            yield pa.Table.from_batches(held).combine_chunks().to_batches()[0]
            held, size = [], 0
    if held and sum(b.num_rows for b in held):
        yield pa.Table.from_batches(held).combine_chunks().to_batches()[0]


class Coder:
    """Ranks, a DuckDB connection with the merge table and the vocabulary, and the pieces met so far."""

    def __init__(self, ranks: dict[bytes, int], pattern: str):
        self.ranks, self.pattern = ranks, compiled(pattern)
        self.single = np.array([ranks[bytes([i])] for i in range(256)], np.int32)
        self.db = duckdb.connect(config={"threads": 1, "memory_limit": "400MB", "temp_directory": ""})
        cuts = [(ranks[t[:i]], ranks[t[i:]], r) for t, r in ranks.items() for i in range(1, len(t)) if t[:i] in ranks and t[i:] in ranks]
        self.table("m", head=pa.array([c[0] for c in cuts], pa.int32()), tail=pa.array([c[1] for c in cuts], pa.int32()), merged=pa.array([c[2] for c in cuts], pa.int32()))
        # bytes as the 256 first code points, since string_agg joins text
        self.table("v", tok=pa.array(list(ranks.values()), pa.int32()), letters=pa.array([t.decode("latin-1") for t in ranks], pa.string()))
        # alone: the new token is part of a pair of lower rank, which has to come before other pairs of this rank
        self.db.execute("""CREATE TABLE vocabulary AS SELECT * FROM v;
            CREATE TABLE merges AS SELECT m.*, merged IN (SELECT head FROM m WHERE merged < head UNION SELECT tail FROM m WHERE merged < tail) AS alone FROM m""")
        self.db.unregister("m")
        self.db.unregister("v")
        self.tokens, self.numbers = pa.array(list(ranks), pa.binary()), pa.array(list(ranks.values()), pa.int32())
        self.young, self.old = REMEMBERED.empty_table(), REMEMBERED.empty_table()

    def rest(self) -> None:
        """Between tasks a worker keeps the connection and the common pieces only; the memory goes back to the machine."""
        self.young = REMEMBERED.empty_table()
        for name in ("start", "decoded", "places"):
            self.db.unregister(name)
        gc.collect()
        pa.default_memory_pool().release_unused()
        with contextlib.suppress(OSError, AttributeError):
            ctypes.CDLL("libc.so.6").malloc_trim(0)

    def table(self, name: str, **columns: pa.Array) -> None:
        self.db.register(name, pa.table(columns))

    def _start(self, pieces: pa.Array) -> None:
        offsets = np.frombuffer(pieces.buffers()[1], np.int32)[pieces.offset : pieces.offset + len(pieces) + 1]
        toks = self.single[np.frombuffer(pieces.buffers()[2], np.uint8)[offsets[0] : offsets[-1]]]
        piece = np.repeat(np.arange(len(pieces), dtype=np.int32), np.diff(offsets))
        self.table("start", piece=pa.array(piece), pos=pa.array(np.arange(len(toks))), tok=pa.array(toks))

    def contract(self, pieces: pa.Array) -> pa.Table:
        """COLUMNS of the pieces (binary, none empty) in the same order, encoded and decoded."""
        size = pc.binary_length(pieces).to_numpy(zero_copy_only=False).astype(np.int64)
        cost = size * (size + 1) // 2
        long = cost > STATE_ROWS
        short = pieces.filter(pa.array(~long))
        sums = np.cumsum(cost[~long])
        out, at = [COLUMNS.empty_table()], 0
        while at < len(short):
            end = int(np.searchsorted(sums, (sums[at - 1] if at else 0) + STATE_ROWS, "right"))
            self._start(short.slice(at, end - at))
            out.append(self._report(self._contracted()))
            at = end
        for i in np.flatnonzero(long).tolist():
            self._start(pieces.slice(i, 1))
            out.append(self._report(self.db.sql(CONTRACT_LONG).to_arrow_table()))
        return back_in_order(out, long)

    def _contracted(self) -> pa.Table:
        try:
            return self.db.sql(CONTRACT).to_arrow_table()
        except duckdb.Error as e:
            if OUT_OF_ORDER not in str(e):
                raise
            return self.db.sql(CONTRACT_SORTED).to_arrow_table()

    def _report(self, settled: pa.Table) -> pa.Table:
        self.db.register("settled", settled)
        got = self.db.sql(REPORT).to_arrow_table()
        self.db.unregister("settled")
        return got.select(COLUMNS.names).cast(COLUMNS)

    def single_tokens(self, ids: pa.Array) -> pa.Table:
        """COLUMNS of pieces of one token each, by their ids."""
        return self._report(pa.table({"piece": pa.array(np.arange(len(ids), dtype=np.int32)), "pos": pa.array(np.arange(len(ids))), "tok": ids}))

    def coded(self, new: pa.Array) -> pa.Table:
        """COLUMNS of distinct pieces that are not remembered."""
        raw = new.cast(pa.binary())
        whole = pc.index_in(raw, self.tokens)
        return back_in_order([self.contract(raw.filter(whole.is_null())), self.single_tokens(self.numbers.take(whole.drop_null()))], whole.is_valid().to_numpy(zero_copy_only=False))

    def lookup(self, distinct: pa.Array) -> Pieces:
        old, young = (pc.index_in(distinct, x.column("text").combine_chunks()) for x in (self.old, self.young))
        unknown = pc.and_(old.is_null(), young.is_null())
        new = distinct.filter(unknown)
        fresh = self.coded(new).add_column(0, REMEMBERED.field("text"), new)
        at = np.where(old.is_valid(), old.fill_null(0), len(self.old) + np.asarray(young.fill_null(0)))
        at[np.asarray(unknown)] = len(self.old) + len(self.young) + np.arange(len(new))
        every = pa.concat_tables([self.old, self.young, fresh]).select(COLUMNS.names).combine_chunks().take(pa.array(at))
        again = np.zeros(len(self.young), bool)
        again[np.asarray(young.drop_null())] = True
        self.old = remembered(self.old, self.young.filter(pa.array(again)), OLD)
        self.young = remembered(self.young.filter(pa.array(~again)), fresh.filter(pc.less_equal(pc.binary_length(fresh.column("text")), 64)), YOUNG)
        return Pieces(*(every.column(c).combine_chunks() for c in COLUMNS.names))

    def slices(self, texts: list[str | None]):
        """Lists of (place of the text, some of its pieces), GROUP_PIECES in all at most; a text's slices follow each other."""
        held: list[tuple[int, pa.Array]] = []
        room = GROUP_PIECES
        for i, t in enumerate(texts):
            if not t:
                continue
            # a text of more characters than a group may have pieces is cut as it is read
            rest = iter([self.pattern.findall(t)]) if len(t) <= GROUP_PIECES else self._cut(t)
            for pieces in rest:
                if len(pieces) > room and held:
                    yield held
                    held, room = [], GROUP_PIECES
                held.append((i, pa.array(pieces, pa.string())))
                room -= len(pieces)
        if held:
            yield held

    def _cut(self, text: str):
        found = (m[0] for m in self.pattern.finditer(text))
        while some := list(islice(found, GROUP_PIECES // 4)):
            yield some

    def encode(self, held: list[pa.Array]) -> tuple[Pieces, list[np.ndarray]]:
        """The distinct pieces, and each array of pieces as places among them."""
        every = pa.concat_arrays(held).dictionary_encode()
        return self.lookup(every.dictionary), np.split(every.indices.to_numpy(), np.cumsum(list(map(len, held)))[:-1])

    def decode(self, letters: pa.Array, docs: list[np.ndarray]) -> list[bytes]:
        """The bytes of each list of places among pieces, by ordered aggregation over the letters of those pieces."""
        m = np.array(list(map(len, docs)), np.int64)
        self.table("decoded", piece=pa.array(np.arange(len(letters), dtype=np.int32)), letters=letters)
        self.table("places", doc=pa.array(np.repeat(np.arange(len(docs), dtype=np.int32), m)), place=pa.array(np.arange(int(m.sum()))), piece=pa.array(np.concatenate([*docs, np.empty(0, np.int32)]), pa.int32()))
        out = [b""] * len(docs)
        for doc, joined in self.db.execute(DECODE_DOCUMENTS).fetchall():
            out[doc] = joined.encode("latin-1")
        return out

    def all_letters(self) -> pa.Array:
        """Of the vocabulary, by id; null for an id that it lacks."""
        out: list[str | None] = [None] * (max(self.ranks.values()) + 1)
        for tok, letters in self.db.execute("SELECT tok, letters FROM vocabulary").fetchall():
            out[tok] = letters
        return pa.array(out, pa.string())


def back_in_order(tables: list[pa.Table], last: np.ndarray) -> pa.Table:
    """The rows of all tables, of which those marked come last, back in the order of the marks."""
    place = np.empty(len(last), np.int64)
    place[np.concatenate((np.flatnonzero(~last), np.flatnonzero(last)))] = np.arange(len(last))
    return pa.concat_tables(tables).combine_chunks().take(pa.array(place))


def remembered(have: pa.Table, more: pa.Table, most: int) -> pa.Table:
    """A generation that would get too large begins anew."""
    return pa.concat_tables([have, more] if len(have) + len(more) <= most else [more.slice(0, most)]).combine_chunks()


_coders: dict[tuple, Coder] = {}


def _coder(key: tuple, ranks: dict[bytes, int], pattern: str) -> Coder:
    """One to a worker process, which later tasks use again."""
    if key not in _coders:
        _coders.clear()
        _coders[key] = Coder(ranks, pattern)
    return _coders[key]


def _shared(spark: SparkSession, vocabulary: str | None, pattern: str | None):
    tune(spark)
    ranks, pattern = load_ranks(vocabulary or default_vocabulary()), pattern or default_pattern()
    key = (hashlib.sha256(repr(sorted(ranks.items(), key=lambda x: x[1])).encode()).hexdigest(), pattern)
    return spark.sparkContext.broadcast((key, ranks, pattern))


def encode(docs: DataFrame, key: str = "doc_id", text: str = "text", vocabulary: str | None = None, pattern: str | None = None) -> DataFrame:
    """(key, ids array<int>)."""
    shared = _shared(docs.sparkSession, vocabulary, pattern)

    def make():
        coder = _coder(*shared.value)

        def step(batch: pa.RecordBatch):
            ids: list[list[int]] = [[] for _ in range(batch.num_rows)]
            for held in coder.slices(batch.column(1).to_pylist()):
                pieces, places = coder.encode([x for _, x in held])
                numbers = pc.split_pattern(pieces.shown, " ").cast(pa.list_(pa.int32()))
                for (i, _), at in zip(held, places, strict=True):
                    ids[i].extend(numbers.take(pa.array(at)).flatten().to_numpy().tolist())
            yield batch_of(_key=batch.column(0), ids=pa.array(ids, pa.list_(pa.int32())))

        return step

    kind = docs.schema[key].dataType.simpleString()
    return map_batches(docs.select(F.col(key).alias("_key"), text), make, f"_key {kind}, ids array<int>").withColumnRenamed("_key", key)


def decode(encoded: DataFrame, key: str = "doc_id", ids: str = "ids", vocabulary: str | None = None, pattern: str | None = None) -> DataFrame:
    """(key, bytes binary) of id arrays; each id is a piece of its own. An id that the vocabulary lacks raises ValueError."""
    shared = _shared(encoded.sparkSession, vocabulary, pattern)

    def make():
        coder = _coder(*shared.value)
        letters = coder.all_letters()
        known = set(coder.ranks.values())

        def step(batch: pa.RecordBatch):
            places = [x or [] for x in batch.column(1).to_pylist()]
            if strange := set().union(*places) - known:
                raise ValueError(f"no token has the id {min(strange, key=str)}")
            yield batch_of(_key=batch.column(0), bytes=pa.array(coder.decode(letters, places), pa.binary()))

        return step

    kind = encoded.schema[key].dataType.simpleString()
    return map_batches(encoded.select(F.col(key).alias("_key"), ids), make, f"_key {kind}, bytes binary").withColumnRenamed("_key", key)


def joined(shown: pa.Array, docs: list[np.ndarray]) -> pa.Array:
    """The decimal ids of each document."""
    ends = np.cumsum([0, *map(len, docs)])
    return pc.binary_join(pa.LargeListArray.from_arrays(pa.array(ends), shown.take(pa.array(np.concatenate(docs)))), " ")


def digests(docs: DataFrame, key: str = "doc_id", text: str = "text", vocabulary: str | None = None, pattern: str | None = None) -> DataFrame:
    """(key, n_tokens, ids_sha256, decoded_sha256): encoded, then decoded from the ids."""
    shared = _shared(docs.sparkSession, vocabulary, pattern)

    def run(batches):
        coder = _coder(*shared.value)
        for batch in regrouped(batches):
            n, shown, back = [0] * batch.num_rows, [hashlib.sha256() for _ in range(batch.num_rows)], [hashlib.sha256() for _ in range(batch.num_rows)]
            for held in coder.slices(batch.column(1).to_pylist()):
                pieces, places = coder.encode([x for _, x in held])
                sizes, decimal = pieces.n.to_numpy(), joined(pieces.shown, places)
                for (i, _), at, line, raw in zip(held, places, decimal, coder.decode(pieces.letters, places), strict=True):
                    shown[i].update(b" " * (n[i] > 0))
                    shown[i].update(line.as_buffer())
                    back[i].update(raw)
                    n[i] += int(sizes[at].sum())
                del held, pieces, places, sizes, decimal
            yield batch_of(
                _key=batch.column(0),
                n_tokens=pa.array(n, pa.int64()),
                ids_sha256=pa.array([x.hexdigest() for x in shown], pa.string()),
                decoded_sha256=pa.array([x.hexdigest() for x in back], pa.string()),
            )
        coder.rest()

    kind = docs.schema[key].dataType.simpleString()
    out = docs.select(F.col(key).alias("_key"), text).mapInArrow(run, f"_key {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string")
    return out.withColumnRenamed("_key", key)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digests(documents(spark, sf_dir))
