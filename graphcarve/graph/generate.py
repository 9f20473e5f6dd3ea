"""Synthetic graphs by integer hashes: every edge is computed from its own number, so the generators need no communication."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from graphcarve.functions.hashing import mix
from graphcarve.graph.model import Graph, graph_from

MILLION = 1_000_000
#: Chased slots fall at least by half on average, so this depth is never met in practice.
CHASE = 64


def ring_edges(ids: DataFrame | int, near: int = 10, p: float = 0.1, mode: str = "rewire", seed: int = 1, spark: SparkSession | None = None) -> tuple[DataFrame, int]:
    """(u, v) of a ring lattice on ids 0..n-1 (or as many as `ids` has), each vertex tied to `near` neighbours.
    rewire: an edge gets a random end with probability p. shortcut: the lattice stays and a random edge is added instead."""
    n = ids if isinstance(ids, int) else ids.count()
    spark = spark or ids.sparkSession
    number = F.col("u") * (near // 2) + F.col("j")
    e = spark.range(n).select(F.col("id").alias("u"), F.explode(F.sequence(F.lit(1), F.lit(near // 2))).alias("j"))
    e = e.select("u", ((F.col("u") + F.col("j")) % n).alias("v"), (mix(number, seed) % MILLION < int(p * MILLION)).alias("drawn"), (mix(number + 7 * MILLION, seed) % n).alias("other"))
    if mode == "rewire":
        return e.select("u", F.when(F.col("drawn"), F.col("other")).otherwise(F.col("v")).alias("v")), n
    if mode == "shortcut":
        return e.select("u", "v").unionByName(e.where("drawn").select("u", F.col("other").alias("v"))), n
    raise ValueError(f"mode {mode}")


def ring_graph(ids: DataFrame | int, near: int = 10, p: float = 0.1, mode: str = "rewire", seed: int = 1, spark: SparkSession | None = None) -> Graph:
    edges, n = ring_edges(ids, near, p, mode, seed, spark)
    return graph_from(edges.distinct(), vertices=edges.sparkSession.range(n))


def _target(slot: Column, m: int, seed: int) -> Column:
    """The vertex at an end of an earlier edge. Slot 2e is the source of edge e, slot 2e + 1 its target, which repeats an earlier slot drawn by hash."""
    def step(s: Column, _: Column) -> Column:
        e = F.floor(s / 2)
        open_end = (s % 2 == 1) & (e >= m)
        return F.when(open_end, mix(s, seed) % (2 * m * F.greatest(F.floor(e / m), F.lit(1)))).otherwise(s)

    s = F.aggregate(F.sequence(F.lit(1), F.lit(CHASE)), slot.cast("long"), step)
    return F.when(s % 2 == 0, m + F.floor(F.floor(s / 2) / m)).otherwise(F.floor(s / 2)).cast("long")


def attachment_graph(spark: SparkSession, n: int, m: int, seed: int = 1, triad_p: float = 0.0) -> Graph:
    """Preferential attachment: each vertex from the m-th on is tied to m ends of earlier edges, so the number of edges is about m * (n - m). With triad_p, an edge after the first
    closes a triangle: it goes to a vertex that the edge before it reaches through one more edge."""
    i, j = m + F.floor(F.col("id") / m), F.col("id") % m
    e = spark.range(m * (n - m)).select("id", i.cast("long").alias("u"), j.alias("j"))
    first = e.withColumn("v", _target(2 * F.col("id") + 1, m, seed))
    if triad_p > 0:
        before = _target(2 * F.col("id") - 1, m, seed)
        step = _target(2 * ((before - m) * m + mix("id", seed + 3) % m) + 1, m, seed)
        closes = (F.col("j") > 0) & (F.col("u") > m) & (mix("id", seed + 5) % MILLION < int(triad_p * MILLION)) & (before >= m)
        first = first.withColumn("v", F.when(closes, step).otherwise(F.col("v")))
    return graph_from(first.select("u", "v").distinct(), vertices=spark.range(n))
