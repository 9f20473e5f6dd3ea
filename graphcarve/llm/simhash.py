"""SimHash near-duplicates by multi-index hashing.

Fingerprints are computed once and reduced to the distinct ones. A fingerprint is cut into segments, each with a table of its own, keyed by the segment's number and value. Two fingerprints within the
radius differ little in at least one segment, so the small Hamming ball around each segment's value is enumerated, its keys fetch the members of that segment's table, and complete
distances are verified. Ball radii follow the pigeonhole principle: with radius = q * segments + rest, q in the first rest + 1 segments and q - 1 in the others (none below zero).

A segment value can be hot: texts from one template share a half of their bits. Keys that more than HOT fingerprints look up are not joined, since their matches grow with the square. All fingerprints that look up
such a key meet instead at the keys of small balls around their whole value, which hold a bounded number of members whatever the corpus is: a pair within the radius has a value that is
radius div 2 from one end and the rest from the other, and all that meet there are linked through the least of the near ones. No link between groups is lost, and no bucket costs a square.

Groups are connected components by star contraction, with each round written to the shared folder.

Defined cases: a null or empty text has fingerprint zero and is linked like any other; a text of fewer words than a shingle is one shingle; texts of any length are hashed whole, in blocks; ties in a
bit's vote give 0; repeated rows are members of the same component; a null id is kept and never names a component unless no other id is there; an empty table gives an empty result; other
columns are not read.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from graphcarve.llm.common import batch_of, documents, map_batches, tune, written
from graphcarve.mining.components import star_roots

SHINGLE, SEED, BITS, SEGMENTS, RADIUS = 3, 42, 64, 2, 2
#: Fingerprints that may look up a key of a segment's table, and keys that a ball may have.
HOT, MOST_KEYS = 64, 3000
#: Shingles whose bits are unpacked at once.
BLOCK = 1 << 16


def fingerprint(text: str | None, shingle: int = SHINGLE, seed: int = SEED) -> int:
    """Unsigned 64-bit majority vote over the hashes of all word shingles, repeats included."""
    ws = text.encode("utf-8", "surrogatepass").lower().split() if text else []
    if not ws:
        return 0
    joined = b" ".join(ws)
    lengths = np.fromiter(map(len, ws), np.int64, len(ws)) + 1
    ends = np.cumsum(lengths) - 1
    k = min(shingle, len(ws))
    starts = (ends - lengths + 1)[: len(ws) - k + 1].tolist()
    digest = xxhash.xxh64_intdigest
    h = np.array([digest(joined[a:b], seed) for a, b in zip(starts, ends[k - 1 :].tolist(), strict=True)], np.uint64)
    votes = np.zeros(BITS, np.int64)
    for i in range(0, len(h), BLOCK):
        part = h[i : i + BLOCK].byteswap().view(np.uint8).reshape(-1, 8)
        votes += np.unpackbits(part, axis=1).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * votes > len(h)).tobytes(), "big")


def fingerprints(docs: DataFrame, key: str = "doc_id", text: str = "text", shingle: int = SHINGLE) -> DataFrame:
    """(key, fp): the fingerprint as a signed long."""
    tune(docs.sparkSession)

    def make():
        def step(batch: pa.RecordBatch):
            fps = np.array([fingerprint(t, shingle) for t in batch.column(1).to_pylist()], np.uint64)
            yield batch_of(_key=batch.column(0), fp=pa.array(fps.view(np.int64), pa.int64()))

        return step

    kind = docs.schema[key].dataType.simpleString()
    return map_batches(docs.select(F.col(key).alias("_key"), text), make, f"_key {kind}, fp long").withColumnRenamed("_key", key)


def ball(width: int, radius: int) -> list[int]:
    """What to change in a value of so many bits: all masks of at most `radius` bits, as signed longs."""
    masks = (sum(1 << i for i in bits) for r in range(radius + 1) for bits in combinations(range(width), r))
    return [m - (1 << 64) if m >> 63 else m for m in masks]


def masks(width: int, radius: int) -> Column:
    """The ball as a constant array: parsed from one literal, which the optimizer folds, since thousands of literals make a plan too deep."""
    return F.transform(F.split(F.lit(" ".join(map(str, ball(width, radius)))), " "), lambda m: m.cast("long"))


def plan(bits: int, segments: int, radius: int) -> list[tuple[int, int, int | None]]:
    """(shift, width, ball radius or None) of each segment."""
    if not 1 <= segments <= bits or radius < 0:
        raise ValueError(f"{segments} segments of {bits} bits, radius {radius}")
    edges = [bits * i // segments for i in range(segments + 1)]
    q, rest = divmod(radius, segments)
    return [(a, b - a, q if i <= rest else q - 1 if q else None) for i, (a, b) in enumerate(zip(edges, edges[1:], strict=False))]


def keys(fp: Column, parts: list[tuple[int, int, int | None]], balls: bool) -> Column:
    """Array of (segment, value): the fingerprint's places in the tables or, with `balls`, those that it looks up."""
    out = []
    for i, (shift, width, radius) in enumerate(parts):
        if radius is None:
            continue
        value = F.shiftrightunsigned(fp, shift).bitwiseAND(F.lit(-1 if width == 64 else (1 << width) - 1).cast("long"))
        out.append(F.transform(masks(width, radius if balls else 0), changed(i, value)))
    return F.concat(*out)


def changed(segment: int, value: Column):
    return lambda mask: F.struct(F.lit(segment).alias("segment"), value.bitwiseXOR(mask).alias("value"))


def links(distinct: DataFrame, radius: int = RADIUS, segments: int = SEGMENTS, bits: int = BITS, hot: int = HOT) -> DataFrame:
    """(a, b), a < b: pairs of distinct fingerprints within the radius. All of them but for hot keys, whose fingerprints are linked through others to the same components."""
    parts = plan(bits, segments, radius)
    if max(len(ball(w, r)) for _, w, r in [*parts, (0, bits, radius - radius // 2)] if r is not None) > MOST_KEYS:
        raise ValueError(f"a ball has more than {MOST_KEYS} keys: use more segments or a smaller radius")
    fps = distinct.select("fp")
    tables = fps.select("fp", F.explode(keys(F.col("fp"), parts, False)).alias("k")).select("k.*", F.col("fp").alias("b"))
    held = tables.select("segment", "value").distinct()
    looked = fps.select("fp", F.explode(keys(F.col("fp"), parts, True)).alias("k")).select("k.*", F.col("fp").alias("a"))
    looked = written(looked.join(held, ["segment", "value"], "left_semi"), "simhash-looked-up")
    crowded = written(looked.groupBy("segment", "value").count().where(F.col("count") > hot).select("segment", "value"), "simhash-hot")
    some_hot = crowded.limit(1).count() > 0
    cold = looked.join(crowded, ["segment", "value"], "left_anti") if some_hot else looked
    met = cold.join(tables, ["segment", "value"]).where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))
    found = met.where(F.bit_count(F.col("a").bitwiseXOR(F.col("b"))) <= radius).distinct()
    if some_hot:
        found = found.unionByName(whole_links(looked.join(crowded, ["segment", "value"], "left_semi").select(F.col("a").alias("fp")).distinct(), radius, bits)).distinct()
    return found


def whole_links(fps: DataFrame, radius: int, bits: int = BITS) -> DataFrame:
    """(a, b), a < b, verified: those that meet at a value within radius div 2 of one and the rest of the radius of the other, each linked to the least near one."""
    near, far = radius // 2, radius - radius // 2
    around = lambda r: fps.select("fp", F.explode(F.transform(masks(bits, r), lambda m: F.col("fp").bitwiseXOR(m))).alias("key"))
    least = around(near).groupBy("key").agg(F.min("fp").alias("m"))
    met = around(far).join(least, "key").where("fp <> m").select(F.least("fp", "m").alias("a"), F.greatest("fp", "m").alias("b"))
    return met.where(F.bit_count(F.col("a").bitwiseXOR(F.col("b"))) <= radius).distinct()


def classes(docs: DataFrame, key: str = "doc_id", text: str = "text", shingle: int = SHINGLE) -> DataFrame:
    """(key, fp, component_id) of every row."""
    fps = written(fingerprints(docs, key, text, shingle), "fingerprints")
    distinct = written(fps.groupBy("fp").agg(F.min(key).alias("least")), "fingerprints-distinct")
    roots = star_roots(links(distinct))
    rooted = distinct.join(roots, distinct.fp == roots.node, "left").select(distinct.fp, "least", F.coalesce("root", distinct.fp).alias("root"))
    named = rooted.groupBy("root").agg(F.min("least").alias("component_id"))
    by_fp = written(rooted.join(named, "root").select("fp", "component_id"), "fingerprint-classes")
    return fps.join(by_fp, "fp").select(key, "fp", "component_id")


def dedup(docs: DataFrame, key: str = "doc_id", text: str = "text", shingle: int = SHINGLE) -> DataFrame:
    """One row of each component: that of the least id, with its own columns. Of rows that repeat that id, one; rows without an id by themselves stay once a component."""
    # A row number that is stable because it is written before it is used.
    numbered = written(docs.select(F.monotonically_increasing_id().alias("_row"), F.struct(*[docs[c] for c in docs.columns]).alias("_doc")), "dedup-rows")
    ids = numbered.select("_row", F.col("_doc")[key].alias("_id"), F.col("_doc")[text].alias("_text"))
    fps = classes(ids.select(F.struct(F.col("_id").isNull().alias("none"), "_id", "_row").alias("_k"), "_text"), "_k", "_text", shingle)
    stay = fps.where(F.col("_k") == F.col("component_id")).select(F.col("_k")["_row"].alias("_row"))
    return numbered.join(stay, "_row", "left_semi").select("_doc.*")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    tune(spark)
    out = classes(documents(spark, sf_dir))
    return out.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
