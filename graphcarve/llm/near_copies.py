"""Near copies at a Jaccard similarity of 0.8 or more of five-word shingle sets, by long SimHash fingerprints.

At 0.8 two texts differ in about 15 % of their SimHash bits, so a short fingerprint decides nothing. Here a fingerprint is as long as it takes: it is cut into segments of few
bits less than the logarithm of the corpus, so that a few unrelated texts share a segment value, and into as many of them that a pair at exactly 0.8 shares none with a
probability of at most MISS (closer pairs far less). Each segment has its own table. All members of a value are compared with each other by the CHECK bits that follow the segment; what passes is
compared by whole fingerprints, and what is left is verified by whole shingle sets. Pairs whose ends are joined already need no verification, which is why it runs in
rounds: first the best pair of each text, then all pairs that still lie between groups.

Values of more than HOT members aren't paired row by row. Texts that share such values, directly or through others, form a cluster, and the members of a cluster are compared completely and exactly: their
shingle sets meet in blocks as matrices of zeros and ones, ordered by size, so that blocks of sizes too unlike are left out, first each block with itself and then every two blocks as far as their members
aren't in one group by then. Only links that join two groups leave a block.

Defined cases: a null, empty or blank text has one shingle of its own and equals all others such; a text of fewer words than a shingle is one shingle; of repeated rows one stays;
a null id gives way to any other; an empty table gives an empty result; other columns are kept.
"""

from __future__ import annotations

import contextlib
import ctypes
import math

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from graphcarve.llm.common import batch_of, drop_written, tune, written
from graphcarve.llm.simhash import SEED
from graphcarve.mining.components import star_roots

SHINGLE, SIMILARITY, MISS = 5, 0.8, 0.01
#: Bits after a segment that test the members of its values: 9.7 of them differ at 0.8, 32 in unrelated texts. A pair passes these and the whole fingerprint with so many standard deviations more than
#: expected at 0.8.
CHECK, SPARE = 64, 2.9
#: Rounds of best pairs before all others are verified.
BEST_ROUNDS = 1
#: Unrelated texts that share a segment value: two to this power.
CROWD, LEAST_WIDTH = 2, 12
#: Values of more members are left to clusters.
HOT = 24
#: Keys compared at once.
RUN = 1 << 16
#: Bytes of a block of shingle sets; every set counts some more, so a block has at most 512 of them.
BLOCK_BYTES, SET_BYTES = 1 << 20, 1 << 11
#: Columns of a block's matrix at once.
COLUMNS = 4096
#: Row numbers that a join may broadcast, after they were counted.
FEW_ROWS = 2_000_000
#: Shingles whose bits are unpacked at once; their sums fit a byte.
BLOCK = 255


def map_batches(df: DataFrame, make, schema: str) -> DataFrame:
    """As the common one; the worker gives its memory back at the end of a task."""

    def run(batches):
        step = make()
        for batch in batches:
            yield from step(batch)
        del step
        pa.default_memory_pool().release_unused()
        with contextlib.suppress(OSError, AttributeError):
            ctypes.CDLL("libc.so.6").malloc_trim(0)

    return df.mapInArrow(run, schema)


def shingles(text: str | None, shingle: int = SHINGLE) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the word shingles."""
    ws = text.encode("utf-8", "surrogatepass").lower().split() if text else []
    if not ws:
        return np.zeros(1, np.uint64)
    k = min(shingle, len(ws))
    return np.unique(np.array([xxhash.xxh64_intdigest(b" ".join(ws[i : i + k]), SEED) for i in range(len(ws) - k + 1)], np.uint64))


def similarity(a: np.ndarray, b: np.ndarray) -> float:
    both = len(np.intersect1d(a, b, assume_unique=True))
    return both / (len(a) + len(b) - both)


def layout(n: int) -> tuple[int, int]:
    """(bits of a segment, number of segments) for n distinct texts."""
    width = max(LEAST_WIDTH, math.ceil(math.log2(max(n, 2))) - CROWD)
    same = 1 - math.acos(2 * SIMILARITY / (1 + SIMILARITY)) / math.pi
    return width, math.ceil(math.log(MISS) / math.log1p(-(same**width)))


def long_fingerprint(hashes: np.ndarray, bits: int) -> np.ndarray:
    """Majority bits of the shingles, each of which has `bits` of its own by a mix of its hash and the word's number."""
    words = -(-bits // 64)
    step = np.arange(1, words + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    votes = np.zeros(words * 64, np.int64)
    for i in range(0, len(hashes), BLOCK):
        z = hashes[i : i + BLOCK, None] + step
        z = (z ^ (z >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        z = (z ^ (z >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        votes += np.unpackbits((z ^ (z >> np.uint64(31))).view(np.uint8), axis=1).sum(axis=0, dtype=np.uint8)
    return (2 * votes[:bits] > len(hashes)).astype(np.uint8)


def fingerprints(docs: DataFrame, bits: int) -> DataFrame:
    """(row, fp): all bits of every text, packed."""

    def make():
        def step(batch: pa.RecordBatch):
            yield batch_of(row=batch.column(0), fp=pa.array([np.packbits(long_fingerprint(shingles(t), bits)).tobytes() for t in batch.column(1).to_pylist()], pa.binary()))

        return step

    return map_batches(docs.select("_row", "_text"), make, "row long, fp binary")


def segment_keys(prints: DataFrame, width: int, segments: int) -> DataFrame:
    """(key, check, row) for every segment of every text: key is the segment's number and value."""
    bits = width * segments

    def make():
        place = (1 << np.arange(width, dtype=np.int64))[::-1]
        number = np.arange(segments, dtype=np.int64) << 40
        after = (np.arange(1, segments + 1)[:, None] * width + np.arange(CHECK)) % bits

        def step(batch: pa.RecordBatch):
            if batch.num_rows:
                fp = np.unpackbits(np.frombuffer(b"".join(batch.column(1).to_pylist()), np.uint8).reshape(batch.num_rows, -1), axis=1)[:, :bits]
                keys = number + fp.reshape(batch.num_rows, segments, width) @ place
                checks = np.packbits(fp[:, after], axis=2).view(np.int64)
                yield batch_of(key=pa.array(keys.ravel()), check=pa.array(checks.ravel()), row=pa.array(np.repeat(batch.column(0).to_numpy(), segments)))

        return step

    return map_batches(prints.select("row", "fp"), make, "key long, check long, row long")


def most_apart(bits: int) -> float:
    """Differing bits that a pair at SIMILARITY has at most, but for chance."""
    rate = math.acos(2 * SIMILARITY / (1 + SIMILARITY)) / math.pi
    return bits * rate + SPARE * math.sqrt(bits * rate * (1 - rate))


def met_in(key: np.ndarray, check: np.ndarray, row: np.ndarray, most: float, hot: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(a, b) of all close pairs of equal key, and (row, first row) of the values of more than `hot` members. Keys are sorted."""
    starts = np.flatnonzero(np.r_[True, key[1:] != key[:-1]])
    sizes = np.diff(np.r_[starts, len(key)])
    size, first = np.repeat(sizes, sizes), np.repeat(starts, sizes)
    crowded = size > hot
    at = np.flatnonzero(~crowded)
    place = at - first[at]
    found = []
    for d in range(1, hot):
        at, place = at[place >= d], place[place >= d]
        if not len(at):
            break
        close = at[np.bitwise_count(check[at] ^ check[at - d]) <= most]
        found.append((row[close], row[close - d]))
    a, b = (np.concatenate([f[i] for f in found]) if found else np.zeros(0, np.int64) for i in (0, 1))
    return np.minimum(a, b), np.maximum(a, b), row[crowded], row[first[crowded]]


def met(keys: DataFrame, hot: int) -> DataFrame:
    """(a, b, hot): pairs a < b that share a value and agree in its check bits; for values of more than `hot` members, members and the value's first one instead."""
    most = most_apart(CHECK)

    def out(a, b, crowded):
        return batch_of(a=pa.array(a), b=pa.array(b), hot=pa.array(np.full(len(a), crowded)))

    def run(batches):
        held, n, over = [], 0, None  # over: (key, first row) of a hot value that goes on
        def step(last: bool):
            nonlocal held, n, over
            key, check, row = (np.concatenate([h[i] for h in held]) for i in range(3))
            held, n = [], 0
            if over is not None:
                more = int(np.searchsorted(key, over[0], "right"))
                if more:
                    yield out(row[:more], np.full(more, over[1]), True)
                key, check, row = key[more:], check[more:], row[more:]
            if not len(key):
                return
            over = None
            end = len(key) if last else int(np.searchsorted(key, key[-1], "left"))
            if len(key) - end > hot:
                over = (key[-1], row[end])
                yield out(row[end:], np.full(len(key) - end, row[end]), True)
            elif end < len(key):
                held, n = [(key[end:], check[end:], row[end:])], len(key) - end
            if end:
                a, b, members, firsts = met_in(key[:end], check[:end], row[:end], most, hot)
                yield out(a, b, False)
                yield out(members, firsts, True)

        for batch in batches:
            if batch.num_rows:
                held.append(tuple(c.to_numpy() for c in batch.columns))
                n += batch.num_rows
            if n >= RUN:
                yield from step(False)
        if n:
            yield from step(True)

    return keys.repartition("key").sortWithinPartitions("key").mapInArrow(run, "a long, b long, hot boolean")


def candidates(pairs: DataFrame, prints: DataFrame, bits: int) -> DataFrame:
    """(a, b, differ): pairs whose whole fingerprints are close, and the number of bits in which they differ."""
    most = most_apart(bits)

    def make():
        def step(batch: pa.RecordBatch):
            if batch.num_rows:
                x, y = (np.frombuffer(b"".join(batch.column(i).to_pylist()), np.uint8).reshape(batch.num_rows, -1) for i in (2, 3))
                differ = np.bitwise_count(x ^ y).sum(axis=1, dtype=np.int64)
                ok = pa.array(differ <= most)
                yield batch_of(a=batch.column(0).filter(ok), b=batch.column(1).filter(ok), differ=pa.array(differ).filter(ok))

        return step

    fa, fb = (prints.select(F.col("row").alias(c), F.col("fp").alias(f"f{c}")) for c in "ab")
    return map_batches(pairs.select("a", "b").join(fa, "a").join(fb, "b").select("a", "b", "fa", "fb"), make, "a long, b long, differ long")


def shingle_sets(docs: DataFrame) -> DataFrame:
    def make():
        def step(batch: pa.RecordBatch):
            yield batch_of(row=batch.column(0), sh=pa.array([shingles(t).tobytes() for t in batch.column(1).to_pylist()], pa.binary()))

        return step

    return map_batches(docs.select("_row", "_text"), make, "row long, sh binary")


def verified(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """Those pairs of at least SIMILARITY."""

    def make():
        def step(batch: pa.RecordBatch):
            a, b = batch.column(2).to_pylist(), batch.column(3).to_pylist()
            ok = pa.array([similarity(np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)) >= SIMILARITY for x, y in zip(a, b, strict=True)], pa.bool_())
            yield batch_of(a=batch.column(0).filter(ok), b=batch.column(1).filter(ok))

        return step

    sa, sb = (sets.select(F.col("row").alias(c), F.col("sh").alias(f"s{c}")) for c in "ab")
    return map_batches(pairs.select("a", "b").join(sa, "a").join(sb, "b").select("a", "b", "sa", "sb"), make, "a long, b long")


def between(pairs: DataFrame, roots: DataFrame) -> DataFrame:
    """(a, b, ra, rb): pairs whose ends are not yet in one group."""
    for c in "ab":
        root = roots.select(F.col("node").alias(c), F.col("root").alias(f"_r{c}"))
        pairs = pairs.join(root, c, "left").withColumn(f"r{c}", F.coalesce(f"_r{c}", c)).drop(f"_r{c}")
    return pairs.where("ra <> rb")


def best(pairs: DataFrame, text: str) -> DataFrame:
    """Of each text the pair of the fewest differing bits."""
    return pairs.groupBy(text).agg(F.min(F.struct("differ", "a", "b")).alias("p")).select("p.a", "p.b")


def groups(pairs: DataFrame, sets: DataFrame, links: DataFrame | None = None) -> DataFrame:
    """(node, root) of the graph of all verified pairs, and of links known before."""
    roots, open_pairs = None, pairs
    if links is not None:
        roots = written(star_roots(links), "near-roots")
        open_pairs = written(between(pairs, roots).select(*pairs.columns), "near-open")
    for i in range(BEST_ROUNDS + 1):
        chosen = best(open_pairs, "a").unionByName(best(open_pairs, "b")).distinct() if i < BEST_ROUNDS else open_pairs.select("a", "b")
        chosen = written(chosen, "near-chosen")
        found = written(verified(chosen, sets), "near-links")
        if links is None or found.limit(1).count():
            links = found if links is None else links.unionByName(found)
            roots = written(star_roots(links), "near-roots")
        if i < BEST_ROUNDS:
            left = open_pairs.join(chosen, ["a", "b"], "left_anti")  # what was verified isn't again
            open_pairs = written(between(left, roots).select(*pairs.columns), "near-open")
    return roots


def forest(a: np.ndarray, b: np.ndarray) -> list[int]:
    """Positions of the pairs that join two groups, in turn."""
    at: dict[int, int] = {}

    def root(x: int) -> int:
        while (up := at.get(x, x)) != x:
            at[x] = at.get(up, up)
            x = up
        return x

    out = []
    for i, (x, y) in enumerate(zip(a.tolist(), b.tolist(), strict=True)):
        x, y = root(x), root(y)
        if x != y:
            at[max(x, y)] = min(x, y)
            out.append(i)
    return out


def common(x: list[np.ndarray], y: list[np.ndarray]) -> np.ndarray:
    """Numbers of common shingles of every set of x with every set of y."""
    rows_x, rows_y = (np.repeat(np.arange(len(s)), [len(v) for v in s]) for s in (x, y))
    flat_x, flat_y = np.concatenate(x), np.concatenate(y)
    both = np.intersect1d(flat_x, flat_y)
    out = np.zeros((len(x), len(y)), np.float32)
    if not len(both):
        return out
    at_x, at_y = (np.minimum(np.searchsorted(both, f), len(both) - 1) for f in (flat_x, flat_y))
    in_x, in_y = both[at_x] == flat_x, both[at_y] == flat_y
    for low in range(0, len(both), COLUMNS):
        m, n = np.zeros((len(x), COLUMNS), np.float32), np.zeros((len(y), COLUMNS), np.float32)
        for into, at, inside, rows in ((m, at_x, in_x, rows_x), (n, at_y, in_y, rows_y)):
            here = inside & (at >= low) & (at < low + COLUMNS)
            into[rows[here], at[here] - low] = 1
        out += m @ n.T
    return out


def linked(x: dict, y: dict) -> tuple[list[int], list[int]]:
    """(a, b) that join groups of two blocks: all pairs of at least SIMILARITY but those that join nothing more. A block: rows, roots, sets."""
    sx, sy = ([np.frombuffer(v, np.uint64) for v in s["sets"]] for s in (x, y))
    both = common(sx, sy).astype(np.int64)
    nx, ny = (np.array([len(v) for v in s], np.int64) for s in (sx, sy))
    rx, ry, gx, gy = (np.array(v, np.int64) for v in (x["rows"], y["rows"], x["roots"], y["roots"]))
    i, j = np.nonzero((both / (nx[:, None] + ny - both) >= SIMILARITY) & (gx[:, None] != gy))
    if len(i):
        _, once = np.unique(np.stack([gx[i], gy[j]]), axis=1, return_index=True)
        i, j = i[once], j[once]
        keep = forest(gx[i], gy[j])
        i, j = i[keep], j[keep]
    return rx[i].tolist(), ry[j].tolist()


def blocks(members: DataFrame) -> DataFrame:
    """(cluster, block, low, high, only, s): the sets of a cluster in the order of their sizes; `only` is the root of all members of a block, if they have one."""
    along = Window.partitionBy("cluster").orderBy("n", "row").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    placed = members.select("cluster", "row", "root", "n").withColumn("_end", F.sum(F.col("n") * 8 + SET_BYTES).over(along)).withColumn("block", F.expr(f"_end div {BLOCK_BYTES}"))
    full = placed.join(members.select("row", "sh"), "row")
    s = F.collect_list(F.struct("row", "root", "sh")).alias("s")
    one = F.when(F.min("root") == F.max("root"), F.min("root")).alias("only")
    packed = full.groupBy("cluster", "block").agg(F.min("n").alias("low"), F.max("n").alias("high"), one, s)
    return packed.select("cluster", "block", "low", "high", "only", F.struct(F.col("s.row").alias("rows"), F.col("s.root").alias("roots"), F.col("s.sh").alias("sets")).alias("s"))


def meet(pairs: DataFrame) -> DataFrame:
    """(a, b) of blocks x and y in one row."""

    def make():
        def step(batch: pa.RecordBatch):
            for r in range(batch.num_rows):
                x, y = batch.column(0)[r].as_py(), batch.column(1)[r].as_py()
                a, b = linked(x, y)
                yield batch_of(a=pa.array(a, pa.int64()), b=pa.array(b, pa.int64()))

        return step

    return map_batches(pairs.select("x", "y"), make, "a long, b long")


def cluster_links(clusters: DataFrame, sets: DataFrame) -> DataFrame:
    """(a, b) that join all texts of a cluster (node, root) whose sets are linked through pairs of at least SIMILARITY."""
    spark = sets.sparkSession
    members = clusters.select(F.col("node").alias("row"), F.col("root").alias("cluster")).join(sets, "row").withColumn("n", F.expr("length(sh) div 8"))
    with few_rows(spark):
        own = written(blocks(members.withColumn("root", F.col("row"))), "near-blocks")
        links = written(meet(own.select(F.col("s").alias("x"), F.col("s").alias("y"))), "near-block-links")
        drop_written(own)
        roots = written(star_roots(links), "near-block-roots").withColumnRenamed("node", "row")
        grouped = members.join(roots, "row", "left").withColumn("root", F.coalesce("root", "row"))
        own = written(blocks(grouped), "near-blocks")
        at = own.select("cluster", "block", "low", "high", "only")
        x, y = (at.select("cluster", *[F.col(c).alias(f"{c}_{e}") for c in ("block", "low", "high", "only")]) for e in "xy")
        open_ends = (F.col("block_x") < F.col("block_y")) & (F.col("high_x") >= SIMILARITY * F.col("low_y")) & ~F.coalesce(F.col("only_x") == F.col("only_y"), F.lit(False))
        todo = x.join(y, "cluster").where(open_ends).select("cluster", "block_x", "block_y")
        for e in "xy":
            todo = todo.join(own.select("cluster", F.col("block").alias(f"block_{e}"), F.col("s").alias(e)), ["cluster", f"block_{e}"])
        more = written(meet(todo), "near-block-links")
        drop_written(own)
    return links.unionByName(more)


@contextlib.contextmanager
def few_rows(spark: SparkSession):
    """Within it, Arrow batches hold few rows, as a row is a block of sets."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(name)
    spark.conf.set(name, "8")
    try:
        yield
    finally:
        spark.conf.set(name, before)


def picked(df: DataFrame, rows: DataFrame, how: str) -> DataFrame:
    """df semi- or anti-joined by _row with a table of row numbers, which is broadcast if it is short, so that texts stay where they are."""
    return df.join(F.broadcast(rows) if rows.count() <= FEW_ROWS else rows, "_row", how)


def dedup(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """One row of each group of near copies: that of the least id, with its own columns."""
    tune(docs.sparkSession)
    # A row number that is stable because it is written before it is used.
    numbered = written(docs.select(F.monotonically_increasing_id().alias("_row"), F.struct(*[docs[c] for c in docs.columns]).alias("_doc")), "near-rows")
    texts = numbered.select("_row", F.col("_doc")[text].alias("_text"))
    name = F.struct(F.col("_doc")[key].isNull().alias("none"), F.col("_doc")[key].alias("id"), "_row")
    same = numbered.groupBy(F.md5(F.coalesce(F.col("_doc")[text], F.lit("")).cast("binary")).alias("digest")).agg(F.min(name).alias("least"))
    distinct = written(same.select("least", F.col("least._row").alias("_row")), "near-distinct")
    width, segments = layout(distinct.count())
    bits = width * segments
    prints = written(fingerprints(texts, bits).join(distinct.select(F.col("_row").alias("row")), "row", "left_semi"), "near-fingerprints")
    found = written(met(segment_keys(prints, width, segments), HOT).distinct(), "near-met")
    hot, pairs = found.where("hot").select("a", "b"), found.where("NOT hot").select("a", "b")
    crowded = hot.limit(1).count() > 0
    if crowded:  # pairs inside a cluster are among those compared there
        clusters = written(star_roots(hot), "near-clusters")
        pairs = between(pairs, clusters)
    pairs = written(candidates(pairs, prints, bits), "near-candidates")
    ends = pairs.unionByName(hot.withColumn("differ", F.lit(0).cast("long"))) if crowded else pairs
    some = written(ends.select(F.col("a").alias("_row")).unionByName(ends.select(F.col("b").alias("_row"))).distinct(), "near-some")
    sets = written(shingle_sets(picked(texts, some, "left_semi")), "near-shingles")
    links = written(cluster_links(clusters, sets), "near-cluster-links") if crowded else None
    named = distinct.join(groups(pairs, sets, links), F.col("_row") == F.col("node"), "left").select("least", F.coalesce("root", "_row").alias("root"))
    stay = named.groupBy("root").agg(F.min("least").alias("least")).select(F.col("least._row").alias("_row"))
    gone = written(numbered.select("_row").join(stay, "_row", "left_anti"), "near-gone")
    return picked(numbered, gone, "left_anti").select("_doc.*")
