"""What a partition cuts."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphcarve.graph.model import Graph


def between_weight(graph: Graph, a: DataFrame, b: DataFrame) -> int:
    """Weight from A to B over ordered pairs; the sets may overlap."""
    ends = graph.edges.join(a.select(F.col("id").alias("src")).distinct(), "src", "left_semi").join(b.select(F.col("id").alias("dst")).distinct(), "dst", "left_semi")
    return ends.agg(F.coalesce(F.sum("w"), F.lit(0))).first()[0]


def with_parts(graph: Graph, assignment: DataFrame) -> DataFrame:
    """(src, dst, w, ps, pd)."""
    a, b = (assignment.select(F.col("id").alias(c), F.col("part").alias(p)) for c, p in (("src", "ps"), ("dst", "pd")))
    return graph.edges.join(a, "src").join(b, "dst").select("src", "dst", "w", "ps", "pd")


def part_cut(graph: Graph, assignment: DataFrame, k: int) -> DataFrame:
    """(part, vertices, size, cut) of all k parts, empty ones too."""
    cuts = with_parts(graph, assignment).where("ps <> pd").groupBy(F.col("ps").alias("part")).agg(F.sum("w").alias("cut"))
    sizes = assignment.join(graph.vertices.select("id", "size"), "id").groupBy("part").agg(F.count("*").alias("vertices"), F.sum("size").alias("size"))
    all_parts = graph.spark.range(k).select(F.col("id").cast("int").alias("part"))
    out = all_parts.join(sizes, "part", "left").join(cuts, "part", "left")
    return out.select("part", *[F.coalesce(c, F.lit(0)).cast("long").alias(c) for c in ("vertices", "size", "cut")])


def cut(graph: Graph, assignment: DataFrame) -> DataFrame:
    """One row: cut_sum counts each cut edge's weight from both sides, cut_edges once; edges and weight are the graph's; fraction is of unweighted edges."""
    e = with_parts(graph, assignment)
    crosses = F.when(F.col("ps") != F.col("pd"), 1).otherwise(0)
    sums = e.agg(
        F.coalesce(F.sum(crosses * F.col("w")), F.lit(0)).alias("cut_sum"), F.coalesce(F.sum(crosses), F.lit(0)).alias("directed"),
        F.coalesce(F.sum("w"), F.lit(0)).alias("both"), F.count("*").alias("rows"),
    )
    return sums.select(
        F.col("cut_sum").cast("long").alias("cut_sum"), F.expr("directed div 2").alias("cut_edges"), F.expr("rows div 2").alias("edges"), F.expr("cut_sum div 2").alias("cut_weight"), F.expr("both div 2").alias("weight"),
        F.when(F.col("rows") > 0, F.col("directed") / F.col("rows")).otherwise(0.0).alias("fraction"),
    )


def cut_fraction(graph: Graph, assignment: DataFrame) -> float:
    return cut(graph, assignment).first()["fraction"]


def snc(graph: Graph, assignment: DataFrame, k: int) -> float:
    """Size-normalised cut: the sum over parts of cut / size, added in part order; empty parts add nothing."""
    rows = part_cut(graph, assignment, k).orderBy("part").collect()  # k rows
    return float(sum(r["cut"] / r["size"] for r in rows if r["size"]))


def psnc(graph: Graph, ids: DataFrame) -> tuple[int, int]:
    """Cut and size of one set."""
    inside = ids.select("id").distinct()
    out = graph.edges.join(inside.withColumnRenamed("id", "src"), "src", "left_semi").join(inside.withColumnRenamed("id", "dst"), "dst", "left_anti")
    c = out.agg(F.coalesce(F.sum("w"), F.lit(0))).first()[0]
    s = graph.vertices.join(inside, "id", "left_semi").agg(F.coalesce(F.sum("size"), F.lit(0))).first()[0]
    return c, s


def psnc_delta(graph: Graph, ids: DataFrame, vertex: int) -> int:
    """-1, 0 or 1: whether the size-normalised cut of a set falls, stays or rises when a vertex joins, by whole numbers."""
    c, s = psnc(graph, ids)
    d, k = (graph.edges.where(F.col("src") == vertex).join(ids.select(F.col("id").alias("dst")).distinct(), "dst", how).agg(F.coalesce(F.sum("w"), F.lit(0))).first()[0] for how in ("left_anti", "left_semi"))
    size = graph.vertices.where(F.col("id") == vertex).first()["size"]
    gain = d - k
    return (gain * s > c * size) - (gain * s < c * size)


def cross_messages(graph: Graph, assignment: DataFrame) -> DataFrame:
    """One row: messages (directed edges) that cross parts in a round, and what is left of them after adding up those of a part for one receiver."""
    e = with_parts(graph, assignment).where("ps <> pd").groupBy("ps", "dst").agg(F.count("*").alias("n"))
    return e.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("messages"), F.count("*").alias("combined"))


def summary(graph: Graph, assignment: DataFrame, k: int) -> tuple[float, float, float, int, int]:
    """(fraction of edges cut, size-normalised cut, imbalance, messages, combined), as the functions of one measure give them, by one pass over the edges."""
    e = with_parts(graph, assignment)
    out = F.col("ps") != F.col("pd")
    cells = e.groupBy("ps", F.when(out, F.col("dst")).alias("to")).agg(F.count("*").alias("n"), F.sum("w").alias("w"))
    crosses = F.col("to").isNotNull()
    of = lambda c: F.coalesce(F.sum(F.when(crosses, c)), F.lit(0))
    cuts = {r["ps"]: r for r in cells.groupBy("ps").agg(F.sum("n").alias("edges"), of(F.col("n")).alias("messages"), of(F.lit(1)).alias("combined"), of(F.col("w")).alias("cut")).collect()}  # k rows
    sizes = {r["part"]: r["size"] for r in assignment.join(graph.vertices.select("id", "size"), "id").groupBy("part").agg(F.sum("size").alias("size")).collect()}  # k rows
    edges, messages, combined = (sum(r[c] for r in cuts.values()) for c in ("edges", "messages", "combined"))
    total = sum(sizes.get(p, 0) for p in range(k))
    snc = sum((cuts[p]["cut"] if p in cuts else 0) / sizes[p] for p in range(k) if sizes.get(p))
    imbalance = max(sizes.get(p, 0) for p in range(k)) * k / total - 1 if total else 0.0
    return messages / edges if edges else 0.0, float(snc), imbalance, messages, combined


def cut_matrix(graph: Graph, assignment: DataFrame) -> DataFrame:
    """(ps, pd, weight, level): part by part with totals; level 0 single cells, 1 rows, 3 all."""
    return with_parts(graph, assignment).rollup("ps", "pd").agg(F.sum("w").alias("weight"), F.grouping_id().cast("long").alias("level"))
