"""Mixing sources to target weights.

Every document gets a hash-random key and the sources get word budgets (targets). Within a source, documents are sorted by key in ranges of about equal
rows; the words of each range are summed, prefix sums over ranges and then within a range give every document its place in the source's order, and
the source is cut at its exact budget. A budget above the source's size takes whole epochs first; the rest is cut in the last one.

Defined cases: a null text has no words and is taken for none; a null source is a source of its own, last in order; rows that repeat id and text share a key
and lie side by side; a source without words has target 0; an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from graphcarve.llm.common import documents, tune, words, written

#: Weights of the sources in code point order, repeating.
WEIGHTS = (5, 2, 1)
MOST_EPOCHS = 3
RANGE_ROWS = 2_000
#: Sources are a property of the corpus's making, not of its size; their totals, one row each, are weighed on the driver.
MOST_SOURCES = 1_000_000
#: Of these at most, each with one cut, a join is a broadcast.
FEW_SOURCES = 100_000
SEED = "mix-1"


def targets(sizes: list[int], weights: tuple[int, ...] = WEIGHTS, most: int = MOST_EPOCHS) -> list[tuple[int, int]]:
    """Exact targets as (numerator, denominator): all words shared by weight, each source held at `most` times its size, the excess shared again."""
    w = [weights[i % len(weights)] for i in range(len(sizes))]
    full: set[int] = set()
    while True:
        rest = sum(sizes) - sum(most * sizes[i] for i in full)
        share = sum(w[i] for i in range(len(sizes)) if i not in full)
        above = {i for i in range(len(sizes)) if i not in full and w[i] * rest > most * sizes[i] * share}
        if not above:
            return [(most * sizes[i], 1) if i in full or not share else (w[i] * rest, share) for i in range(len(sizes))]
        full |= above


def budgets(spark: SparkSession, sized: DataFrame) -> DataFrame:
    """(source, source_size, target, budget, ranges): one row a source."""
    totals = sized.groupBy("source").agg(F.sum("size").alias("source_size"), F.count("*").alias("rows"))
    rows = totals.limit(MOST_SOURCES + 1).collect()
    if len(rows) > MOST_SOURCES:
        raise ValueError(f"more than {MOST_SOURCES} sources")
    rows.sort(key=lambda r: (r["source"] is None, (r["source"] or "").encode("utf-8", "surrogatepass")))
    goal = targets([r["source_size"] for r in rows])
    out = [(r["source"], r["source_size"], a / b, int(Fraction(a, b)), -(-r["rows"] // RANGE_ROWS)) for r, (a, b) in zip(rows, goal, strict=True)]
    return spark.createDataFrame(out, "source string, source_size long, target double, budget long, ranges long")


def random_key(of: Column) -> Column:
    """60 random bits; the id and the size settle ties, so that reruns agree."""
    return F.conv(F.substring(F.md5(F.concat_ws("/", F.lit(SEED), of.cast("string"))), 1, 15), 16, 10).cast("long")


def taken(sized: DataFrame, plan: DataFrame) -> DataFrame:
    """sized (source, _id, size, ...) with source_size, target and taken."""
    keyed = sized.withColumn("_key", random_key(F.col("_id")))
    plan = plan.withColumnRenamed("source", "_source")
    at = keyed.join(plan, keyed.source.eqNullSafe(plan._source)).drop("_source")
    # key * ranges div 2^60, without overflow: the upper 30 bits of the key decide
    at = at.withColumn("_range", F.shiftright(F.shiftright("_key", 30) * F.col("ranges"), 30))
    sums = at.groupBy("source", "_range").agg(F.sum("size").alias("_words"))
    before = Window.partitionBy("source").orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)
    starts = sums.select(F.col("source").alias("_source"), F.col("_range").alias("_r"), F.coalesce(F.sum("_words").over(before), F.lit(0)).alias("_start"))
    inside = Window.partitionBy("source", "_range").orderBy("_key", "_id", "size").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    at = at.withColumn("_end", F.sum("size").over(inside))
    at = at.join(starts, at.source.eqNullSafe(starts._source) & (at._range == starts._r))
    epochs = F.when(F.col("source_size") > 0, F.expr("budget div source_size")).otherwise(0)
    left = F.when(F.col("source_size") > 0, F.col("budget") % F.col("source_size")).otherwise(0)
    last = F.greatest(F.lit(0), F.least(F.col("size"), left - (F.col("_start") + F.col("_end") - F.col("size"))))
    return at.withColumn("taken", (epochs * F.col("size") + last).cast("long"))


def sized(docs: DataFrame, key: str, text: str, source: str) -> DataFrame:
    return docs.select(F.col(key).alias("_id"), F.col(source).cast("string").alias("source"), F.size(words(text)).cast("long").alias("size"))


def mix(docs: DataFrame, key: str = "doc_id", text: str = "text", source: str = "source") -> DataFrame:
    """(key, size, source, source_size, target, taken), one row per row."""
    narrow = written(sized(docs, key, text, source), "mixing-sizes")
    out = taken(narrow, budgets(docs.sparkSession, narrow))
    return out.select(F.col("_id").alias(key), "size", "source", "source_size", "target", "taken")


def cuts(sized: DataFrame, plan: DataFrame) -> DataFrame:
    """(_source, cut, left, epochs): where a source's last epoch ends. Rows before cut (_key, _id, size) are in it, rows behind aren't, and those that equal it share `left` words."""
    epochs = F.expr("CASE WHEN source_size > 0 THEN budget div source_size ELSE 0 END")
    at = taken(sized, plan).where("size > 0").withColumn("epochs", epochs)
    # equal rows count together, or one of them that is taken whole would lie behind the cut
    alike = at.groupBy("source", "_key", "_id", "size").agg(F.first("epochs").alias("epochs"), F.count("*").alias("n"), F.sum(F.expr("taken - epochs * size")).alias("left"))
    first = F.min(F.struct(F.struct("_key", "_id", "size").alias("cut"), "left", "epochs")).alias("at")
    return alike.where(F.col("left") < F.col("n") * F.col("size")).groupBy(F.col("source").alias("_source")).agg(first).select("_source", "at.cut", "at.left", "at.epochs")


def emit(docs: DataFrame, key: str = "doc_id", text: str = "text", source: str = "source") -> DataFrame:
    """The mix itself: a row for each epoch in which a document is taken, with its own columns. The one document at a source's cut is shortened to the words that
    are left of the budget; a document without words is taken in no epoch. Only sizes are sorted: documents meet their source's cut where they lie."""
    own = docs.columns
    narrow = written(sized(docs, key, text, source), "mixing-sizes")
    ends = written(cuts(narrow, budgets(docs.sparkSession, narrow)), "mixing-cuts")
    ends = F.broadcast(ends) if ends.count() <= FEW_SOURCES else ends
    doc = docs.select(F.struct(*[docs[c] for c in own]).alias("_doc"))
    at = doc.join(ends, F.col("_doc")[source].cast("string").eqNullSafe(F.col("_source"))).withColumn("_key", random_key(F.col("_doc")[key]))
    n_words = F.size(words(F.col("_doc")[text])).cast("long")
    here = F.struct("_key", F.col("_doc")[key].alias("_id"), n_words.alias("size"))
    side = lambda below, same, above: F.when(F.col("_key") < F.col("cut._key"), below).when(F.col("_key") > F.col("cut._key"), above).otherwise(
        F.when(here < F.col("cut"), below).when(here > F.col("cut"), above).otherwise(same)
    )
    times = at.where(F.col("_doc")[text].rlike(r"[^\x20\x09-\x0D]")).withColumn("_times", side(F.col("epochs") + 1, F.lit(-1).cast("long"), F.col("epochs")))
    whole = times.where("_times > 0").select("_doc", F.explode(F.sequence(F.lit(1).cast("long"), "_times"))).select("_doc.*")
    place = F.row_number().over(Window.partitionBy("_source").orderBy(F.md5(F.col("_doc")[text].cast("binary")))) - 1
    size = F.col("cut.size")
    last = F.greatest(F.lit(0), F.least(size, F.col("left") - place * size))
    shared = times.where("_times = -1").withColumn("_taken", F.col("epochs") * size + last).where("_taken > 0")
    rows = shared.withColumn("_copy", F.explode(F.sequence(F.lit(0).cast("long"), F.expr("(_taken - 1) div cut.size"))))
    n = F.least(size, F.col("_taken") - F.col("_copy") * size).cast("int")
    cut = F.when(n == size, F.col("_doc")[text]).otherwise(F.array_join(F.slice(words(F.col("_doc")[text]), 1, n), " "))
    return whole.unionByName(rows.select(*[cut.alias(c) if c == text else F.col("_doc")[c].alias(c) for c in own]))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    tune(spark)
    return mix(documents(spark, sf_dir)).select("doc_id", "size", "source_size", "target", "taken")


def sql() -> str:
    """DuckDB: sources as a recursive list of those held at three times their size, then the same order of documents."""
    return rf"""
WITH RECURSIVE d AS (SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) AS size FROM documents),
s AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM d GROUP BY source),
w AS (SELECT source, source_size, [{", ".join(map(str, WEIGHTS))}][1 + (row_number() OVER (ORDER BY source NULLS LAST) - 1) % {len(WEIGHTS)}] AS weight FROM s),
step(n, source, source_size, weight, held, changed) AS (
  SELECT 0, source, source_size, weight, false, true FROM w
  UNION ALL
  SELECT n + 1, source, source_size, weight, held OR above, bool_or(above) OVER () FROM (
    SELECT *, NOT held AND weight * (sum(source_size) OVER () - sum(CASE WHEN held THEN {MOST_EPOCHS} * source_size ELSE 0 END) OVER ())
      > {MOST_EPOCHS} * source_size * sum(CASE WHEN held THEN 0 ELSE weight END) OVER () AS above FROM step WHERE changed)),
f AS (SELECT * FROM step WHERE NOT changed),
r AS (SELECT *, CAST(sum(source_size) OVER () - sum(CASE WHEN held THEN {MOST_EPOCHS} * source_size ELSE 0 END) OVER () AS BIGINT) AS rest,
        CAST(sum(CASE WHEN held THEN 0 ELSE weight END) OVER () AS BIGINT) AS share FROM f),
t AS (SELECT source, source_size, CASE WHEN held OR share = 0 THEN CAST({MOST_EPOCHS} * source_size AS DOUBLE) ELSE CAST(weight * rest AS DOUBLE) / share END AS target,
        CASE WHEN held OR share = 0 THEN {MOST_EPOCHS} * source_size ELSE weight * rest // share END AS budget FROM r),
k AS (SELECT d.*, t.source_size, target, budget,
        CAST(sum(size) OVER (PARTITION BY d.source ORDER BY CAST('0x' || left(md5('{SEED}' || '/' || CAST(doc_id AS VARCHAR)), 15) AS BIGINT), doc_id, size
          ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS BIGINT) - size AS before
      FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source)
SELECT doc_id, size, source_size, target, CASE WHEN source_size = 0 THEN 0 ELSE
  (budget // source_size) * size + greatest(0, least(size, budget % source_size - before)) END AS taken FROM k"""
