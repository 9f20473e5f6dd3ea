"""Neighbourhoods, hops and connected components."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphcarve.graph.model import Graph
from graphcarve.session import cut_lineage, release


def neighbourhood(graph: Graph, ids: DataFrame) -> DataFrame:
    """(id): vertices outside a set that are adjacent to it."""
    inside = ids.select("id").distinct()
    near = graph.edges.join(inside.withColumnRenamed("id", "src"), "src", "left_semi").select(F.col("dst").alias("id")).distinct()
    return near.join(inside, "id", "left_anti")


def bfs(graph: Graph, start: DataFrame, hops: int) -> DataFrame:
    """(id, hop) of vertices within so many hops."""
    seen = start.select("id").distinct().withColumn("hop", F.lit(0))
    for h in range(1, hops + 1):
        front = seen.where(F.col("hop") == h - 1).select(F.col("id").alias("src"))
        near = graph.edges.join(front, "src", "left_semi").select(F.col("dst").alias("id")).distinct().join(seen, "id", "left_anti")
        seen = cut_lineage(seen.unionByName(near.withColumn("hop", F.lit(h))), f"hops-{h}")
    return seen


def star_roots(links: DataFrame, rounds: int = 60) -> DataFrame:
    """(node, root) of all nodes of the links (a, b): root is the least node reachable. Star contraction: links move to the least neighbour, first for larger and then for smaller ends, so
    a path of n nodes takes log n rounds; more than `rounds` of them raise an error."""
    links = cut_lineage(links.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a <> b"), "links")
    for _ in range(rounds):
        both = links.unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = both.join(least, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        large = cut_lineage(large, "links-large")
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(low, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b")
        after = cut_lineage(small.unionByName(low.select("a", F.col("m").alias("b"))).distinct(), "links-small")
        same = not after.exceptAll(links).limit(1).count() and not links.exceptAll(after).limit(1).count()
        release(links)
        release(large)
        links = after
        if same:
            break
    else:
        raise RuntimeError(f"components did not settle in {rounds} rounds")
    return links.select(F.col("a").alias("node"), F.col("b").alias("root")).unionByName(links.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct())


def components(graph: Graph, rounds: int = 60) -> DataFrame:
    """(id, component): the least id reachable."""
    roots = star_roots(graph.edges.where("src > dst").select(F.col("src").alias("a"), F.col("dst").alias("b")), rounds)
    return graph.vertices.select("id").join(roots.withColumnRenamed("node", "id"), "id", "left").select("id", F.coalesce("root", "id").alias("component"))
