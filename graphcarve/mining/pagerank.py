"""PageRank on plain edges and on edges laid out by part.

Ranks are whole numbers that add up to about MASS, so results don't depend on the order of sums nor on the layout.
"""

from __future__ import annotations

from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphcarve.graph.model import Graph
from graphcarve.session import cut_lineage

MASS = 10**15


def out_degrees(graph: Graph, weighted: bool) -> DataFrame:
    return graph.edges.groupBy("src").agg((F.sum("w") if weighted else F.count("*")).alias("out"))


def pagerank(graph: Graph, iters: int = 10, damping_percent: int = 85, assignment: DataFrame | None = None, k: int | None = None, exact: bool = True, weighted: bool = False, cut_every: int = 5) -> DataFrame:
    """(id, rank). Undirected edges act in both directions; the rank of vertices without edges is shared equally.

    With an assignment, edges are laid out by their sender's part and ranks by their vertex's part, so an iteration joins and adds up inside the parts and exchanges one sum for each receiver and part that
    sends to it; edges stay where they are.
    """
    spark = graph.spark
    vertices = graph.vertices.select("id")
    edges = graph.edges.join(out_degrees(graph, weighted), "src").select("src", "dst", "out", F.col("w") if weighted else F.lit(1).cast("long").alias("w"))
    if assignment is None:
        vertices, edges = vertices.withColumn("part", F.lit(0)), edges.withColumn("dp", F.lit(0)).repartition("src")
    else:
        parts = assignment.select("id", "part")
        vertices = vertices.join(parts, "id").repartition(k or 8, "part")
        edges = edges.join(parts.toDF("src", "part"), "src").join(parts.toDF("dst", "dp"), "dst").repartition(k or 8, "part")
    vertices, edges = vertices.persist(), edges.persist()
    n = vertices.count()
    if not n:
        return vertices.select("id", F.lit(0).cast("long").alias("rank"))
    dangling = cut_lineage(vertices.join(edges.select(F.col("src").alias("id")).distinct(), "id", "left_anti").select("id"), "dangling")
    some_dangling = dangling.limit(1).count() > 0
    div = (lambda a, b: F.expr(f"({a}) div ({b})")) if exact else (lambda a, b: F.expr(f"({a}) / ({b})"))
    base = (100 - damping_percent) * MASS // 100 // n if exact else (100 - damping_percent) / 100 / n
    ranks, held = vertices.withColumn("rank", F.lit(MASS // n if exact else 1.0 / n)), None
    with subset_of_keys(spark):  # data laid out by part serve joins and sums by part and id
        for i in range(iters):
            lost = ranks.join(dangling, "id", "left_semi").agg(F.coalesce(F.sum("rank"), F.lit(0))).first()[0] if some_dangling else 0
            share = damping_percent * lost // 100 // n if exact else damping_percent / 100 * lost / n
            by = ["part", "src"] if assignment is not None else ["src"]
            sent = edges.join(ranks.select("part", F.col("id").alias("src"), "rank") if assignment is not None else ranks.select(F.col("id").alias("src"), "rank"), by)
            sent = sent.withColumn("x", div("rank * w", "out") if weighted else div("rank", "out"))
            if assignment is None:
                got = sent.groupBy(F.col("dst").alias("id")).agg(F.sum("x").alias("x"))
                met = vertices.join(got, "id", "left")
            else:
                sent = sent.groupBy("part", "dp", "dst").agg(F.sum("x").alias("x")).select("dp", "dst", "x")
                got = sent.repartition(k or 8, "dp").groupBy(F.col("dp").alias("part"), F.col("dst").alias("id")).agg(F.sum("x").alias("x"))
                met = vertices.join(got, ["part", "id"], "left")
            new = F.lit(base) + F.lit(share) + (F.expr(f"coalesce(x, 0) * {damping_percent} div 100") if exact else F.coalesce("x", F.lit(0.0)) * damping_percent / 100)
            ranks = met.select("id", "part", new.alias("rank"))
            if (i + 1) % cut_every == 0 or i + 1 == iters:
                ranks = cut_lineage(ranks, f"ranks-{i}")
                if assignment is not None and i + 1 < iters:
                    ranks = ranks.repartition(k or 8, "part")
            elif some_dangling:  # two readers: the lost rank and the next iteration
                ranks = ranks.persist()
                ranks.count()
            else:
                continue
            if held is not None:
                held.unpersist()
            held = ranks if ranks.is_cached else None
    for frame in (vertices, edges):
        frame.unpersist()
    return ranks.select("id", "rank")


@contextmanager
def subset_of_keys(spark: SparkSession):
    """Within it, plans may join sides that are laid out alike by some of the join keys, and none of them is broadcast: the ranks of each iteration would gather on the driver. Runtime settings,
    put back afterwards."""
    names = {"spark.sql.requireAllClusterKeysForCoPartition": "false", "spark.sql.autoBroadcastJoinThreshold": "-1", "spark.sql.adaptive.autoBroadcastJoinThreshold": "-1"}
    before = {name: spark.conf.get(name, None) for name in names}
    for name, value in names.items():
        spark.conf.set(name, value)
    try:
        yield
    finally:
        for name, value in before.items():
            spark.conf.unset(name) if value is None else spark.conf.set(name, value)


def rank_sql(edges: str, vertices: str, iters: int = 10, damping_percent: int = 85) -> str:
    """DuckDB: the same whole-number steps as a chain of CTEs. edges(src, dst) and vertices(id) are queries."""
    steps = [f"r0 AS MATERIALIZED (SELECT id, CAST({MASS} AS BIGINT) // (SELECT count(*) FROM v) AS rank FROM v)"]
    for i in range(1, iters + 1):
        p = f"r{i - 1}"
        steps.append(f"""r{i} AS MATERIALIZED (SELECT v.id, CAST({(100 - damping_percent) * MASS // 100} // (SELECT count(*) FROM v)
          + (SELECT {damping_percent} * CAST(coalesce(sum({p}.rank), 0) AS BIGINT) // 100 // (SELECT count(*) FROM v) FROM {p} WHERE id NOT IN (SELECT src FROM o))
          + coalesce(g.x, 0) * {damping_percent} // 100 AS BIGINT) AS rank
          FROM v LEFT JOIN (SELECT e.dst, CAST(sum({p}.rank // o.n) AS BIGINT) AS x FROM e JOIN o ON o.src = e.src JOIN {p} ON {p}.id = e.src GROUP BY e.dst) g ON g.dst = v.id)""")
    return f"WITH e AS MATERIALIZED ({edges}), v AS MATERIALIZED ({vertices}), o AS MATERIALIZED (SELECT src, count(*) AS n FROM e GROUP BY src), {', '.join(steps)} SELECT id, rank FROM r{iters}"
