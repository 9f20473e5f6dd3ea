"""Clique percolation with triangles."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphcarve.graph.model import Graph, graph_from, ranked
from graphcarve.mining.components import components
from graphcarve.mining.triangles import triangles
from graphcarve.session import cut_lineage


def clique_percolation(graph: Graph, k: int = 3) -> DataFrame:
    """(id, community): communities are triangles chained by shared edges; a vertex may be in several. Triangles meet through a vertex for each shared edge, not pairwise, so an edge in
    many triangles adds only as many links."""
    if k != 3:
        raise ValueError("triangles only (k = 3)")
    t = triangles(graph).select(F.sort_array(F.array("a", "b", "c")).alias("t"))
    t = cut_lineage(t.select(F.xxhash64("t").bitwiseAND(F.lit((1 << 61) - 1)).alias("tri"), "t"), "triangles")
    sides = t.select("tri", F.explode(F.array(F.struct(F.get("t", 0), F.get("t", 1)), F.struct(F.get("t", 0), F.get("t", 2)), F.struct(F.get("t", 1), F.get("t", 2)))).alias("side"))
    keyed = sides.select("tri", (F.xxhash64("side").bitwiseAND(F.lit((1 << 61) - 1)) + (1 << 61)).alias("key"))
    at = components(graph_from(keyed, "tri", "key"))
    members = t.join(at.withColumnRenamed("id", "tri"), "tri").select(F.explode("t").alias("id"), "component").distinct()
    names = ranked(members.select(F.col("component").alias("id")))
    return members.join(names.select(F.col("id").alias("component"), F.col("rank").alias("community")), "component").select("id", "community")
