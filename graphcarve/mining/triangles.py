"""Triangles by meeting neighbour lists of edges oriented from fewer to more neighbours, which bounds the lists of hubs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphcarve.graph.model import Graph
from graphcarve.session import cut_lineage


def closed(graph: Graph) -> DataFrame:
    """(a, b, cs): for every oriented edge the vertices that both ends point to. The graph is derived once; wedges aren't rows, and no list is longer than the root of twice the number of edges."""
    edges = cut_lineage(graph.edges.where("src < dst").select("src", "dst"), "triangle-edges")
    n = cut_lineage(edges.select("src").unionByName(edges.select(F.col("dst").alias("src"))).groupBy("src").agg(F.count("*").alias("n")), "triangle-degrees")
    e = edges.join(n, "src").join(n.select(F.col("src").alias("dst"), F.col("n").alias("m")), "dst")
    up = F.struct("n", "src") < F.struct(F.col("m").alias("n"), F.col("dst").alias("src"))
    low, high = F.when(up, F.col("src")).otherwise(F.col("dst")), F.when(up, F.col("dst")).otherwise(F.col("src"))
    lists = cut_lineage(e.select(low.alias("a"), high.alias("b")).groupBy("a").agg(F.sort_array(F.collect_list("b")).alias("far")), "triangle-lists")
    ab = lists.select("a", F.explode("far").alias("b"), "far")
    return ab.join(lists.toDF("b", "further"), "b").select("a", "b", F.array_intersect("far", "further").alias("cs"))


def triangles(graph: Graph) -> DataFrame:
    """(a, b, c) with a before b before c in (degree, id) order; each triangle once."""
    return closed(graph).select("a", "b", F.explode("cs").alias("c"))


def triangle_count(graph: Graph) -> DataFrame:
    return closed(graph).agg(F.coalesce(F.sum(F.size("cs").cast("long")), F.lit(0).cast("long")).alias("triangles"))
