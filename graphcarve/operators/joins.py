"""Join forms by name. Each says when it is the right one; Catalyst still decides whatever a hint doesn't force."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from graphcarve.graph.model import Graph


def merge_join(left: DataFrame, right: DataFrame, on) -> DataFrame:
    """Both sides large and hashed alike: labels to edges."""
    return left.join(right.hint("merge"), on)


def hash_join(left: DataFrame, right: DataFrame, on) -> DataFrame:
    """One side's partitions fit memory: level maps to edges."""
    return left.join(right.hint("shuffle_hash"), on)


def small_join(left: DataFrame, right: DataFrame, on, most_rows: int = 1_000_000, how: str = "inner") -> DataFrame:
    """Broadcasts the right side only if it has been counted to be small; otherwise Catalyst chooses."""
    small = right.limit(most_rows + 1).count() <= most_rows
    return left.join(F.broadcast(right) if small else right, on, how)


def with_empty_parts(sizes: DataFrame, k: int) -> DataFrame:
    """(part, size) with a row for each of the k parts."""
    return sizes.sparkSession.range(k).select(F.col("id").cast("int").alias("part")).join(sizes, "part", "left").fillna(0, ["size"])


def asof_join(left: DataFrame, right: DataFrame, on: str, time: str, columns: list[str]) -> DataFrame:
    """left with the latest right row of the same key at or before its time. One sort of both sides together; no row is compared with all of the other side."""
    tagged = left.select("*", F.lit(None).cast("int").alias("_r"), *[F.lit(None).cast(right.schema[c].dataType).alias(f"_{c}") for c in columns])
    given = right.select(*[F.col(c) if c in (on, time) else F.lit(None).cast(left.schema[c].dataType).alias(c) for c in left.columns], F.lit(1).alias("_r"), *[F.col(c).alias(f"_{c}") for c in columns])
    # at equal times right rows come first
    w = Window.partitionBy(on).orderBy(F.col(time), F.col("_r").desc_nulls_last()).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    both = tagged.unionByName(given)
    last = F.last(F.when(F.col("_r").isNotNull(), F.struct(*[F.col(f"_{c}").alias(c) for c in columns])), ignorenulls=True).over(w)
    return both.withColumn("_last", last).where("_r IS NULL").select(*left.columns, *[F.col("_last")[c].alias(f"last_{c}") for c in columns])


def interval_join(left: DataFrame, right: DataFrame, on: str, time: str, low: int, high: int) -> DataFrame:
    """Pairs of the same key whose times differ by low to high seconds (right - left). Times are cut into bins as wide as the interval, so a hot key is spread over its bins."""
    width = max(1, high - low)
    a, b = left.select(*[F.col(c).alias(f"l_{c}") for c in left.columns]), right.select(*[F.col(c).alias(f"r_{c}") for c in right.columns])
    at = lambda c: F.unix_timestamp(F.col(c).cast("timestamp"))
    a = a.withColumn("_bin", F.explode(F.sequence(F.floor((at(f"l_{time}") + low) / width), F.floor((at(f"l_{time}") + high) / width))))
    b = b.withColumn("_bin", F.floor(at(f"r_{time}") / width))
    micros = lambda c: F.unix_micros(F.col(c).cast("timestamp"))
    gap = micros(f"r_{time}") - micros(f"l_{time}")
    return a.join(b, (F.col(f"l_{on}") == F.col(f"r_{on}")) & (a["_bin"] == b["_bin"]) & gap.between(low * 1_000_000, high * 1_000_000)).drop("_bin")


def compare(a: DataFrame, b: DataFrame) -> DataFrame:
    """(id, part_a, part_b) of all ids of either assignment."""
    return a.select("id", F.col("part").alias("part_a")).join(b.select("id", F.col("part").alias("part_b")), "id", "full")


def heaviest_neighbours(graph: Graph, n: int = 1) -> DataFrame:
    """(id, dst, w): each vertex's heaviest neighbours, ties to the smaller id, by a lateral subquery."""
    v, e = graph.vertices.select("id").alias("v"), graph.edges.alias("e")
    near = e.where(F.col("e.src") == F.col("v.id").outer()).select("e.dst", "e.w").orderBy(F.desc("w"), "dst").limit(n)
    return v.lateralJoin(near).select("id", "dst", "w")


def heaviest_by_window(graph: Graph, n: int = 1) -> DataFrame:
    """The same by a window, which Spark cuts to n rows a group before its exchange."""
    w = Window.partitionBy("src").orderBy(F.desc("w"), "dst")
    return graph.edges.withColumn("place", F.row_number().over(w)).where(F.col("place") <= n).select(F.col("src").alias("id"), "dst", "w")
