"""Groups of equal label become the vertices of the next level."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphcarve.graph.model import Graph
from graphcarve.mining.components import star_roots
from graphcarve.session import cut_lineage


def parents(labels: DataFrame) -> DataFrame:
    """(id, parent): a group is named by its least member, so names don't depend on the run."""
    names = labels.groupBy("label").agg(F.min("id").alias("parent"))
    return labels.join(names, "label").select("id", "parent")


def contract(graph: Graph, labels: DataFrame) -> tuple[Graph, DataFrame]:
    """The graph of super vertices and the map (id, parent). Sizes and edge weights add up; weight inside a group leaves the edges and is kept with the vertex."""
    up = parents(labels.select("id", "label"))
    ends = graph.edges.join(up.select(F.col("id").alias("src"), F.col("parent").alias("ps")), "src").join(up.select(F.col("id").alias("dst"), F.col("parent").alias("pd")), "dst")
    merged = ends.groupBy("ps", "pd").agg(F.sum("w").alias("w"))
    edges = merged.where("ps <> pd").select(F.col("ps").alias("src"), F.col("pd").alias("dst"), "w")
    inside = merged.where("ps = pd").select(F.col("ps").alias("id"), F.expr("w div 2").alias("inner"))
    sums = graph.vertices.join(up, "id").groupBy(F.col("parent").alias("id")).agg(F.sum("size").alias("size"), F.sum("internal_w").alias("internal_w"))
    vertices = sums.join(inside, "id", "left").select("id", "size", (F.col("internal_w") + F.coalesce("inner", F.lit(0))).alias("internal_w"))
    return Graph(vertices, edges), up


def capped(graph: Graph, labels: DataFrame, most: float) -> DataFrame:
    """Groups of more than `most` original vertices fall back to their members' labels of the round before, and to single vertices if that isn't enough.
    A fallen-back group never joins another group that happens to carry the same label."""
    sized = labels.join(graph.vertices.select("id", "size"), "id")
    heavy = sized.groupBy("label").agg(F.sum("size").alias("total")).where(F.col("total") > most).select("label", F.lit(True).alias("heavy"))
    split = sized.join(heavy, "label", "left").withColumn("sub", F.when(F.col("heavy"), F.col("was")))
    still = split.where("heavy").groupBy("label", "sub").agg(F.sum("size").alias("total")).where(F.col("total") > most).select(F.col("label"), F.col("sub"), F.lit(True).alias("still"))
    split = split.join(still, ["label", "sub"], "left").withColumn("alone", F.when(F.col("still"), F.col("id")))
    names = split.groupBy("label", "sub", "alone").agg(F.min("id").alias("name"))
    same = [split[c].eqNullSafe(names[c]) for c in ("label", "sub", "alone")]
    return split.join(names, same[0] & same[1] & same[2]).select(split.id, names.name.alias("label"))


def split_disconnected(graph: Graph, labels: DataFrame) -> DataFrame:
    """Label groups cut into their connected components, by star contraction over the inner edges."""
    at = labels.select("id", "label")
    ends = graph.edges.where("src > dst").join(at.select(F.col("id").alias("src"), F.col("label").alias("ls")), "src").join(at.select(F.col("id").alias("dst"), F.col("label").alias("ld")), "dst")
    roots = star_roots(ends.where("ls = ld").select(F.col("src").alias("a"), F.col("dst").alias("b")))
    return cut_lineage(at.join(roots.withColumnRenamed("node", "id"), "id", "left").select("id", F.coalesce("root", "id").alias("label")), "inner-components")


def dense_subgraphs(graph: Graph, labels: DataFrame) -> DataFrame:
    """(label, vertices, inside, outside, dense): a dense subgraph has more edge weight inside than to the rest."""
    at = labels.select("id", "label")
    ends = graph.edges.join(at.select(F.col("id").alias("src"), F.col("label").alias("ls")), "src").join(at.select(F.col("id").alias("dst"), F.col("label").alias("ld")), "dst")
    sums = ends.groupBy(F.col("ls").alias("label")).agg(F.sum(F.when(F.col("ls") == F.col("ld"), F.col("w")).otherwise(0)).alias("twice"), F.sum(F.when(F.col("ls") != F.col("ld"), F.col("w")).otherwise(0)).alias("outside"))
    sizes = at.groupBy("label").agg(F.count("*").alias("vertices"))
    out = sizes.join(sums, "label", "left").select("label", "vertices", F.expr("coalesce(twice, 0) div 2").alias("inside"), F.coalesce("outside", F.lit(0)).alias("outside"))
    return out.withColumn("dense", F.col("inside") > F.col("outside"))
