"""Matchings by joins, for levels of any size."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from graphcarve.coarsen.arrays import SIBLINGS
from graphcarve.graph.model import Graph
from graphcarve.session import cut_lineage


def heavy_matching(graph: Graph, rounds: int = 4, most: float | None = None) -> DataFrame:
    """(id, label): pairs that propose to each other over their heaviest free edge (ties to the smaller id), in rounds; others stay single."""
    matched = graph.vertices.select("id", F.lit(None).cast("long").alias("label"))
    edges = graph.edges
    if most is not None:
        sizes = graph.vertices.select("id", "size")
        a, b = (sizes.select(F.col("id").alias(c), F.col("size").alias(s)) for c, s in (("src", "sa"), ("dst", "sb")))
        edges = edges.join(a, "src").join(b, "dst").where(F.col("sa") + F.col("sb") <= most).select("src", "dst", "w")
    for i in range(rounds):
        free = matched.where("label IS NULL").select("id")
        open_edges = edges.join(free.withColumnRenamed("id", "src"), "src", "left_semi").join(free.withColumnRenamed("id", "dst"), "dst", "left_semi")
        wish = open_edges.groupBy("src").agg(F.max_by("dst", F.struct("w", (-F.col("dst")).alias("least"))).alias("to"))
        back = wish.select(F.col("src").alias("to"), F.col("to").alias("src"))
        pairs = wish.join(back, ["src", "to"]).select(F.col("src").alias("id"), F.least("src", "to").alias("pair"))
        matched = cut_lineage(matched.join(pairs, "id", "left").select("id", F.coalesce("label", "pair").alias("label")), f"matched-{i}")
        if not pairs.limit(1).count():
            break
    return matched.select("id", F.coalesce("label", "id").alias("label"))


def siblings(graph: Graph, labels: DataFrame, most: float) -> DataFrame:
    """(id, label): the labels of a matching; of its single vertices, those with the same heaviest neighbour (ties to the smaller id) become groups of SIBLINGS, in the order of their ids. Around a
    hub a matching takes one edge only; with groups the level shrinks however few vertices the others hang on. A group is no larger than `most`."""
    pairs = labels.groupBy("label").agg(F.count("*").alias("n")).where("n > 1").select("label")
    single = labels.join(pairs, "label", "left_anti").select("id")
    light = graph.vertices.where(F.col("size") * SIBLINGS <= most).select("id").join(single, "id", "left_semi")
    hub = graph.edges.groupBy(F.col("src").alias("id")).agg(F.max_by("dst", F.struct("w", (-F.col("dst")).alias("least"))).alias("hub")).join(light, "id", "left_semi")
    ranked = hub.withColumn("four", F.floor((F.row_number().over(Window.partitionBy("hub").orderBy("id")) - 1) / SIBLINGS))
    names = ranked.withColumn("name", F.min("id").over(Window.partitionBy("hub", "four"))).select("id", "name")
    return labels.join(names, "id", "left").select("id", F.coalesce("name", "label").alias("label"))
