"""Growth as relations: all starts at once, one row for each start and vertex that it holds or touches. For tops too large for one machine's arrays, and as
a check of the kernel."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from graphcarve.coarsen.affinity import degrees
from graphcarve.graph.model import Graph
from graphcarve.session import cut_lineage


def grow_frame(graph: Graph, target: float, alpha: float, steps: int, score: str = "per_size", starts: DataFrame | None = None, cap: float | None = None) -> DataFrame:
    """(start, step, id, cut, size): the trace of every start, at most `steps` additions after the start itself."""
    cap = max((1 + alpha) * target, float(-(-target // 1))) if cap is None else cap
    info = cut_lineage(degrees(graph).join(graph.vertices.select("id", "size"), "id"), "grow-vertices")
    edges = cut_lineage(graph.edges, "grow-edges")
    first = (starts if starts is not None else graph.vertices).select("id")
    grown = first.join(info, "id").select(F.col("id").alias("start"), F.lit(0).alias("step"), "id", F.col("deg").alias("cut"), "size")
    for step in range(1, steps + 1):
        latest = grown.groupBy("start").agg(F.max_by("cut", "step").alias("c"), F.max_by("size", "step").alias("s"), F.max("step").alias("last"))
        latest = latest.where((F.col("s") < target) & (F.col("last") == step - 1))
        links = (
            grown.select("start", F.col("id").alias("src")).join(edges, "src").groupBy("start", F.col("dst").alias("id")).agg(F.sum("w").alias("k"))
            .join(grown.select("start", "id"), ["start", "id"], "left_anti")
        )
        near = links.join(latest, "start").join(info, "id")
        g = F.col("deg") - 2 * F.col("k")
        fit = near.where(F.col("s") + F.col("size") <= cap).withColumn("g", g)
        order = {"gain": F.col("g").cast("double"), "per_size": F.col("g") / F.col("size"), "exact": (F.col("c") + F.col("g")) / (F.col("s") + F.col("size"))}[score]
        first_of = F.row_number().over(Window.partitionBy("start").orderBy(order, "id"))
        added = fit.withColumn("place", first_of).where("place = 1").select("start", F.lit(step).alias("step"), "id", (F.col("c") + F.col("g")).alias("cut"), (F.col("s") + F.col("size")).alias("size"))
        grown = cut_lineage(grown.unionByName(added), f"grown-{step}")  # a step reads the state three times
    return grown


def best_start(trace: DataFrame) -> DataFrame:
    """(start, cut, size): the least size-normalised cut among the starts' last sets, compared as exact fractions; one row."""
    last = trace.groupBy("start").agg(F.max_by("cut", "step").alias("cut"), F.max_by("size", "step").alias("size"))
    ratio = F.col("cut").cast("decimal(18,0)") / F.col("size").cast("decimal(18,0)")
    return last.orderBy(ratio, "start").limit(1)


def sql_trace(edges: str, vertices: str, target: float, cap: float, steps: int) -> str:
    """DuckDB: the same growth as a recursive query that carries each start's members as a list. edges(src, dst, w) and vertices(id, size) are queries."""
    return f"""
WITH RECURSIVE e AS MATERIALIZED ({edges}), v AS MATERIALIZED ({vertices}),
d AS MATERIALIZED (SELECT v.id, v.size, CAST(coalesce(sum(e.w), 0) AS BIGINT) AS deg FROM v LEFT JOIN e ON e.src = v.id GROUP BY v.id, v.size),
t(start, step, id, cut, size, members) AS (
  SELECT id, 0, id, deg, size, [id] FROM d
  UNION ALL
  SELECT start, step, id, cut, size, list_append(members, id) FROM (
    SELECT t.start, t.step + 1 AS step, d.id, t.cut + d.deg - 2 * k.k AS cut, t.size + d.size AS size, t.members,
      row_number() OVER (PARTITION BY t.start ORDER BY CAST(d.deg - 2 * k.k AS DOUBLE) / d.size, d.id) AS place
    FROM t JOIN (SELECT t.start, e.dst, CAST(sum(e.w) AS BIGINT) AS k FROM t JOIN e ON list_contains(t.members, e.src) WHERE NOT list_contains(t.members, e.dst) GROUP BY ALL) k ON k.start = t.start
    JOIN d ON d.id = k.dst WHERE t.size < {target} AND t.size + d.size <= {cap} AND t.step < {steps}) WHERE place = 1)
"""
