"""Sizes of parts, and whether they are a partition at all."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphcarve.graph.model import Graph


def balance(graph: Graph, assignment: DataFrame, k: int) -> DataFrame:
    """One row: parts (not empty), least, most, total, and imbalance = most * k / total - 1."""
    sizes = assignment.join(graph.vertices.select("id", "size"), "id").groupBy("part").agg(F.sum("size").alias("size"))
    all_parts = graph.spark.range(k).select(F.col("id").cast("int").alias("part"))
    full = all_parts.join(sizes, "part", "left").select(F.coalesce("size", F.lit(0)).cast("long").alias("size"))
    a = full.agg(F.sum(F.when(F.col("size") > 0, 1).otherwise(0)).cast("long").alias("parts"), F.min("size").alias("least"), F.max("size").alias("most"), F.sum("size").alias("total"))
    return a.select("*", F.when(F.col("total") > 0, (F.col("most") * k) / F.col("total") - 1).otherwise(0.0).alias("imbalance"))


def imbalance(graph: Graph, assignment: DataFrame, k: int) -> float:
    return balance(graph, assignment, k).first()["imbalance"]


def check_partition(graph: Graph, assignment: DataFrame, k: int) -> DataFrame:
    """One row of counts that are 0 for a partition: vertices without a part, ids with several, parts out of range, ids that are no vertices."""
    v = graph.vertices.select("id")
    tests = {
        "uncovered": v.join(assignment, "id", "left_anti"),
        "repeated": assignment.groupBy("id").count().where("count > 1"),
        "out_of_range": assignment.where((F.col("part") < 0) | (F.col("part") >= k) | F.col("part").isNull()),
        "unknown": assignment.join(v, "id", "left_anti"),
    }
    out = None
    for name, bad in tests.items():
        one = bad.agg(F.count("*").alias(name))
        out = one if out is None else out.crossJoin(one)  # one row with one row
    return out


def part_report(graph: Graph, assignment: DataFrame, k: int) -> DataFrame:
    """(part, vertices, size, cut, psnc, imbalance) of all k parts."""
    from graphcarve.measures.cut import part_cut

    parts = part_cut(graph, assignment, k)
    total = parts.agg(F.sum("size").alias("total"))
    return parts.crossJoin(F.broadcast(total)).select(
        "part", "vertices", "size", "cut", F.when(F.col("size") > 0, F.col("cut") / F.col("size")).otherwise(0.0).alias("psnc"), (F.col("size") * k / F.col("total") - 1).alias("imbalance")
    )
