"""Parts of the top graph handed down to the original vertices."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphcarve.coarsen.hierarchy import Hierarchy
from graphcarve.graph.model import Graph
from graphcarve.session import cut_lineage


def project(hierarchy: Hierarchy, carved: DataFrame) -> DataFrame:
    """(id, part). One join a level; upper levels are small and Spark broadcasts them by their measured size."""
    at = carved.select("id", F.col("step").cast("int").alias("part"))
    for level in reversed(hierarchy.levels[:-1]):
        at = level.up.join(at.withColumnRenamed("id", "parent"), "parent").select("id", "part")
    return at


def rebalance(graph: Graph, assignment: DataFrame, k: int, alpha: float, rounds: int = 10) -> DataFrame:
    """Moves vertices of least loss out of parts above (1 + alpha) of the share into their best-linked parts with room; every round moves no more than the room that was there."""
    from pyspark.sql import Window

    total = graph.vertices.agg(F.sum("size")).first()[0] or 0
    share = total / k
    cap = max((1 + alpha) * share, float(-(-total // k)))
    at = assignment
    for i in range(rounds):
        sized = at.join(graph.vertices.select("id", "size"), "id")
        totals = {r["part"]: r["total"] for r in sized.groupBy("part").agg(F.sum("size").alias("total")).collect()}  # k rows
        over = {p: t - cap for p, t in totals.items() if t > cap}
        room = {p: cap - totals.get(p, 0) for p in range(k) if totals.get(p, 0) < cap}
        if not over or not room:
            break
        spark = graph.spark
        excess = spark.createDataFrame([(p, float(x)) for p, x in over.items()], "part int, excess double")
        space = spark.createDataFrame([(p, float(x)) for p, x in room.items()], "to int, space double")
        links = graph.edges.join(at.select(F.col("id").alias("dst"), F.col("part").alias("to")), "dst").groupBy(F.col("src").alias("id"), "to").agg(F.sum("w").alias("k"))
        leaving = sized.join(F.broadcast(excess), "part")
        options = leaving.join(F.broadcast(space.hint("broadcast")), F.col("size") <= F.col("space"))
        own = links.select("id", F.col("to").alias("part"), F.col("k").alias("own"))
        scored = options.join(links, ["id", "to"], "left").join(own, ["id", "part"], "left").withColumn("loss", F.coalesce("own", F.lit(0)) - F.coalesce("k", F.lit(0)))
        one = scored.withColumn("place", F.row_number().over(Window.partitionBy("id").orderBy("loss", "to"))).where("place = 1")
        order = lambda part: Window.partitionBy(part).orderBy(F.col("loss") / F.col("size"), "id").rowsBetween(Window.unboundedPreceding, Window.currentRow)
        out = one.withColumn("gone", F.sum("size").over(order("part"))).where(F.col("gone") - F.col("size") < F.col("excess"))
        moved = out.withColumn("come", F.sum("size").over(order("to"))).where(F.col("come") <= F.col("space")).select("id", "to")
        after = cut_lineage(at.join(moved, "id", "left").select("id", F.coalesce("to", "part").alias("part")), f"rebalanced-{i}")
        if not after.join(at.withColumnRenamed("part", "was"), "id").where("part <> was").limit(1).count():
            break
        at = after
    return at
