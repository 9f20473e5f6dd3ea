"""Windows, aggregates and set operations on assignments and event tables."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from graphcarve.graph.model import Graph


def windowed(df: DataFrame, part_by: list[str], order_by: list, frame: tuple[int, int] | None, exprs: dict[str, Column], by_range: bool = False) -> DataFrame:
    """Columns over a window: one exchange and sort by key, spilled if needed."""
    w = Window.partitionBy(*part_by).orderBy(*order_by) if order_by else Window.partitionBy(*part_by)
    if frame is not None:
        w = w.rangeBetween(*frame) if by_range else w.rowsBetween(*frame)
    return df.withColumns({name: e.over(w) for name, e in exprs.items()})


def running_psnc(trace: DataFrame) -> DataFrame:
    """trace (start, step, id, cut, size) with each step's size-normalised cut and the least so far."""
    ratio = F.col("cut") / F.col("size")
    out = trace.withColumn("psnc", ratio)
    return windowed(out, ["start"], ["step"], (Window.unboundedPreceding, Window.currentRow), {"least": F.min("psnc")})


def recent_events(events: DataFrame, seconds: int = 3600) -> DataFrame:
    """Each event with the number of its user's events in the time before it, itself included."""
    at = events.withColumn("_at", F.unix_timestamp("ts"))
    return windowed(at, ["user_id"], ["_at"], (-seconds, 0), {"recent": F.count(F.lit(1))}, by_range=True).drop("_at")


def degree_ranks(counts: DataFrame) -> DataFrame:
    """(id, n, bucket) with quarter by number of neighbours, from quantiles instead of a window over everything."""
    cuts = counts.agg(F.percentile("n", [0.25, 0.5, 0.75]).alias("q"))
    return counts.crossJoin(F.broadcast(cuts)).select("id", "n", (F.lit(1) + sum((F.col("n") > F.col("q")[i]).cast("int") for i in range(3))).alias("bucket"))


def part_profile(assignment: DataFrame, attributes: DataFrame, key: str, column: str, values: list[str]) -> DataFrame:
    """(part, one count for each value): what the parts are made of. Values are given, so no job is needed to find them."""
    joined = assignment.join(attributes.select(F.col(key).alias("id"), F.col(column)), "id")
    return joined.groupBy("part").pivot(column, values).agg(F.count(F.lit(1))).fillna(0)


def type_by_part(events: DataFrame, assignment: DataFrame) -> DataFrame:
    """(event_type, part, n, level) for all combinations and totals."""
    e = events.select((2 * F.col("user_id")).alias("id"), "event_type").join(assignment, "id")
    return e.cube("event_type", "part").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().cast("long").alias("level"))


def level_sizes(membership: DataFrame) -> DataFrame:
    """(level, parent, n) by level and by group, as grouping sets."""
    membership.createOrReplaceTempView("graphcarve_membership")
    return membership.sparkSession.sql("SELECT level, parent, count(*) AS n FROM graphcarve_membership GROUP BY GROUPING SETS ((level), (level, parent))")


def label_count(labels: DataFrame, approximate: bool = False) -> DataFrame:
    return labels.agg((F.approx_count_distinct("label") if approximate else F.countDistinct("label")).alias("labels"))


def hubs(graph: Graph, n: int = 10) -> DataFrame:
    """(id, n): the vertices with most neighbours; top n of each task, then of those."""
    return graph.edges.groupBy(F.col("src").alias("id")).agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "id").limit(n)


def stable_atoms(a: DataFrame, b: DataFrame) -> DataFrame:
    """(id, parent) that two runs agree on."""
    return a.select("id", "parent").intersect(b.select("id", "parent"))


def changed_atoms(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.select("id", "parent").exceptAll(b.select("id", "parent"))
