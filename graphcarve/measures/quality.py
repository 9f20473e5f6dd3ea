"""Graph characteristics, and agreement with known groups."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphcarve.graph.model import Graph
from graphcarve.mining.triangles import triangles


def counts_of(graph: Graph) -> DataFrame:
    """(id, n): number of neighbours, 0 included."""
    d = graph.edges.groupBy(F.col("src").alias("id")).agg(F.count("*").alias("n"))
    return graph.vertices.select("id").join(d, "id", "left").select("id", F.coalesce("n", F.lit(0)).alias("n"))


def local_clustering(graph: Graph) -> DataFrame:
    """(id, n, closed, clustering): closed counts triangles; fewer than two neighbours give 0."""
    t = triangles(graph).select(F.explode(F.array("a", "b", "c")).alias("id")).groupBy("id").agg(F.count("*").alias("closed"))
    both = counts_of(graph).join(t, "id", "left").select("id", "n", F.coalesce("closed", F.lit(0)).alias("closed"))
    return both.withColumn("clustering", F.when(F.col("n") >= 2, 2 * F.col("closed") / (F.col("n") * (F.col("n") - 1))).otherwise(0.0))


def avg_clustering(graph: Graph) -> float:
    return local_clustering(graph).agg(F.avg("clustering")).first()[0] or 0.0


def graph_stats(graph: Graph) -> DataFrame:
    """One row: vertices, edges, weight, isolated vertices, greatest number of neighbours."""
    d = counts_of(graph).agg(F.count("*").alias("vertices"), F.coalesce(F.sum("n"), F.lit(0)).alias("ends"), F.sum(F.when(F.col("n") == 0, 1).otherwise(0)).alias("isolated"), F.max("n").alias("most"))
    w = graph.edges.agg(F.coalesce(F.sum("w"), F.lit(0)).alias("both"))
    return d.crossJoin(w).select("vertices", F.expr("ends div 2").alias("edges"), F.expr("both div 2").alias("weight"), F.coalesce("isolated", F.lit(0)).cast("long").alias("isolated"), F.coalesce("most", F.lit(0)).alias("max_degree"))


def degree_distribution(graph: Graph) -> DataFrame:
    return counts_of(graph).groupBy(F.col("n").alias("degree")).agg(F.count("*").alias("vertices"))


def degree_profile(graph: Graph) -> DataFrame:
    """One row of quantiles and moments of the degrees."""
    n = F.col("n")
    return counts_of(graph).agg(F.percentile_approx("n", [0.25, 0.5, 0.75, 0.99], 10_000).alias("quantiles"), F.avg(n).alias("mean"), F.stddev_pop(n).alias("spread"), F.skewness(n).alias("skew"), F.max(n).alias("most"))


def agreement(assignment: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: purity and normalised mutual information of parts against (id, group)."""
    cells = assignment.join(truth, "id").groupBy("part", "group").agg(F.count("*").alias("n")).persist()
    total = cells.agg(F.sum("n").alias("total"))
    purity = cells.groupBy("part").agg(F.max("n").alias("m")).agg(F.sum("m").alias("best"))

    def entropy(by: str, name: str) -> DataFrame:
        p = cells.groupBy(by).agg(F.sum("n").alias("n")).crossJoin(F.broadcast(total)).select((F.col("n") / F.col("total")).alias("p"))
        return p.agg((-F.sum(F.col("p") * F.log("p"))).alias(name))

    rows, cols = (cells.groupBy(c).agg(F.sum("n").alias(f"n_{c}")) for c in ("part", "group"))
    joint = cells.join(rows, "part").join(cols, "group").crossJoin(F.broadcast(total))
    mutual = joint.agg(F.sum(F.col("n") / F.col("total") * F.log(F.col("n") * F.col("total") / (F.col("n_part") * F.col("n_group")))).alias("mutual"))
    one = total.crossJoin(purity).crossJoin(entropy("part", "hp")).crossJoin(entropy("group", "hg")).crossJoin(mutual)  # rows of one
    middle = F.sqrt(F.col("hp") * F.col("hg"))
    return one.select((F.col("best") / F.col("total")).alias("purity"), F.when(middle > 0, F.col("mutual") / middle).otherwise(0.0).alias("nmi"))
