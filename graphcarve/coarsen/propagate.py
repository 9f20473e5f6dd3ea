"""Weighted label propagation.

A round joins the labels (small) to the level's fixed factors (large, hashed by source and never moved), adds the scores of equal (receiver, label) pairs in
the map side, exchanges what is left by receiver and takes the best label. Only labels and scores travel, no adjacency lists.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Observation
from pyspark.sql import functions as F

from graphcarve.coarsen.affinity import factors, scale_for
from graphcarve.functions.hashing import coin, mix
from graphcarve.graph.model import Graph
from graphcarve.session import cut_lineage, release
from graphcarve.specs import CoarsenSpec


@dataclass(frozen=True)
class RoundStats:
    level: int
    round: int
    messages: int
    combined: int
    changed: int
    unsettled: int  # vertices whose best label isn't their own, whether or not it was their turn to move
    vertices: int

    @property
    def stable(self) -> float:
        return 1 - self.unsettled / max(1, self.vertices)


def initial_labels(graph: Graph) -> DataFrame:
    return graph.vertices.select("id", F.col("id").alias("label"))


def messages(fixed: DataFrame, labels: DataFrame) -> DataFrame:
    """(dst, label, score): what arrives, equal labels added up."""
    sent = fixed.join(labels.withColumnRenamed("id", "src"), "src")
    return sent.groupBy("dst", "label").agg(F.sum("score").alias("score"))


def preference(tie: str, seed: int = 0) -> Column:
    """Greatest wins. keep: the current label if tied, else the least; min: the least; hash: the least by hash."""
    smaller = -F.col("label")
    if tie == "keep":
        return F.struct("score", "mine", smaller.alias("least"))
    if tie == "hash":
        return F.struct("score", (-mix("label", seed)).alias("hashed"), smaller.alias("least"))
    return F.struct("score", smaller.alias("least"))


def propagate_round(labels: DataFrame, fixed: DataFrame, number: int, tie: str = "keep", update: str = "alternating") -> DataFrame:
    """(id, label, was, wish). A vertex without messages keeps its label; under alternating halves about half the vertices may move in a round.

    Every vertex also sends its own label to itself, marked and without weight: so the current label takes part in ties and isolated vertices stay, without
    joining the labels to the result again.
    """
    sent = fixed.join(labels.withColumnRenamed("id", "src"), "src").where("score > 0").select("dst", "label", "score", F.lit(0).alias("mine"))
    none = F.lit(0).cast(fixed.schema["score"].dataType)
    own = labels.select(F.col("id").alias("dst"), "label", none.alias("score"), F.lit(1).alias("mine"))
    arrived = sent.unionByName(own).groupBy("dst", "label").agg(F.sum("score").alias("score"), F.max("mine").alias("mine"))
    best = arrived.groupBy(F.col("dst").alias("id")).agg(F.max_by("label", preference(tie, number)).alias("wish"), F.max(F.when(F.col("mine") == 1, F.col("label"))).alias("was"))
    moves = F.lit(True) if update == "sync" else coin("id", number)
    return best.select("id", F.when(moves, F.col("wish")).otherwise(F.col("was")).alias("label"), "was", "wish")


def propagate(graph: Graph, spec: CoarsenSpec = CoarsenSpec(), level: int = 0, count_messages: bool = False) -> tuple[DataFrame, list[RoundStats]]:
    """Labels (id, label, was) when most have settled or the round limit is met; `was` is the label a round earlier."""
    scale, kind = scale_for(graph, spec.affinity)
    fixed = factors(graph, spec.affinity, spec.damping, scale, kind).repartition("src").persist()
    n = graph.vertices.count()
    sent = graph.edges.count() if count_messages else 0
    labels, stats, tables = initial_labels(graph), [], []
    try:
        for t in range(1, spec.max_rounds + 1):
            combined = messages(fixed, labels).count() if count_messages else 0
            seen = Observation()
            after = propagate_round(labels.select("id", "label"), fixed, t, spec.tie, spec.update)
            after = after.observe(seen, F.count(F.when(F.col("label") != F.col("was"), 1)).alias("changed"), F.count(F.when(F.col("wish") != F.col("was"), 1)).alias("unsettled"))
            after = cut_lineage(after, f"labels-{level}-{t}")  # the one job of a round; its counts come with it
            tables.append(after)
            labels, moved = after, seen.get
            stats.append(RoundStats(level, t, sent, combined, moved["changed"], moved["unsettled"], n))
            if stats[-1].stable >= spec.stable_fraction:
                break
            for old in tables[:-2]:
                release(old)
            del tables[:-2]
    finally:
        fixed.unpersist()
    return (labels.select("id", "label", "was") if stats else labels.withColumn("was", F.col("label"))), stats


def membership(graph: Graph, labels: DataFrame, mode: str = "sender", damping: bool = True, scale: int | None = None) -> DataFrame:
    """(id, label, score, degree): each vertex's degree of membership in the community of every label it receives."""
    from pyspark.sql import Window

    arrived = messages(factors(graph, mode, damping, scale), labels.select("id", "label"))
    total = F.sum("score").over(Window.partitionBy("dst"))
    return arrived.select(F.col("dst").alias("id"), "label", "score", F.when(total > 0, F.col("score") / total).otherwise(0.0).alias("degree"))


def membership_map(members: DataFrame) -> DataFrame:
    """(id, degrees map<label, degree>)."""
    return members.groupBy("id").agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct("label", "degree")))).alias("degrees"))


def round_stats_frame(spark, stats: list[RoundStats]) -> DataFrame:
    rows = [(s.level, s.round, s.messages, s.combined, s.changed, s.unsettled, s.vertices, s.stable) for s in stats]
    return spark.createDataFrame(rows, "level int, round int, messages long, combined long, changed long, unsettled long, vertices long, stable double")
