"""What a vertex sends along an edge: a fixed-point share that is constant within a level, so it is computed once and not once a round."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphcarve.graph.model import Graph

MODES = ("sender", "receiver", "common", "unit")


def degrees(graph: Graph) -> DataFrame:
    """(id, deg): weighted degree, 0 for isolated vertices."""
    d = graph.edges.groupBy(F.col("src").alias("id")).agg(F.sum("w").alias("deg"))
    return graph.vertices.select("id").join(d, "id", "left").select("id", F.coalesce("deg", F.lit(0)).alias("deg"))


def denominators(graph: Graph, mode: str) -> DataFrame:
    """(src, dst, w, below): the divisor of each edge's weight in the affinity of src to dst.

    sender: the sender's degree. receiver: the receiver's. common: the sender's weight inside the receiver's neighbourhood, the literal reading; it needs
    a triangle join and is 0 for a bridge. unit: labels are counted, weights ignored.
    """
    e = graph.edges
    if mode == "unit":
        return e.select("src", "dst", F.lit(1).cast("long").alias("w"), F.lit(1).cast("long").alias("below"))
    if mode in ("sender", "receiver"):
        end = "src" if mode == "sender" else "dst"
        return e.join(e.groupBy(end).agg(F.sum("w").alias("below")), end).select("src", "dst", "w", "below")
    if mode == "common":
        a, b, c = (e.select(F.col("src").alias(s), F.col("dst").alias(t), F.col("w").alias(w)) for s, t, w in (("src", "dst", "w"), ("src", "i", "wi"), ("dst", "i", "_")))
        inside = a.join(b, "src").join(c.drop("_"), ["dst", "i"]).groupBy("src", "dst").agg(F.sum("wi").alias("below"))
        return e.join(inside, ["src", "dst"], "left").select("src", "dst", "w", F.coalesce("below", F.lit(0)).alias("below"))
    raise ValueError(f"mode {mode} is none of {MODES}")


def affinity(graph: Graph, mode: str = "sender") -> DataFrame:
    """(src, dst, affinity): as a real number, 0 where the divisor is."""
    return denominators(graph, mode).select("src", "dst", F.when(F.col("below") > 0, F.col("w") / F.col("below")).otherwise(0.0).alias("affinity"))


def scale_for(graph: Graph, mode: str = "sender") -> tuple[int, str]:
    """A power of ten at least a million times the largest divisor, and the type that holds a sum of shares."""
    d = degrees(graph).join(graph.vertices.select("id", "size"), "id")
    top = d.agg(F.max(F.col("deg") * F.col("size")).alias("most"), F.max("deg").alias("deg"), F.max("size").alias("size")).first()
    most = (top["size"] if mode == "unit" else top["most"]) or 1
    scale = 10 ** len(str(10**6 * most - 1))
    return scale, "long" if scale * max(top["deg"] or 1, 1) < 2**63 and scale < 10**18 else "decimal(38,0)"


def factors(graph: Graph, mode: str = "sender", damping: bool = True, scale: int | None = None, kind: str = "long") -> DataFrame:
    """(src, dst, score): floor(w * scale / (divisor * size of the sender)). Integer sums don't depend on order, so ties are the same on every engine."""
    if scale is None:
        scale, kind = scale_for(graph, mode)
    with_size = denominators(graph, mode).join(graph.vertices.select(F.col("id").alias("src"), "size"), "src") if damping else denominators(graph, mode).withColumn("size", F.lit(1).cast("long"))
    if kind == "long":
        # w <= divisor * scale keeps the product below 2^63 except for heavy edges, where the type is decimal
        score = F.expr(f"CASE WHEN below > 0 THEN CAST(w AS DECIMAL(20,0)) * {scale} div (below * size) ELSE 0 END").cast("long")
    else:
        top = f"CAST(w AS DECIMAL(19,0)) * CAST('{scale}' AS DECIMAL({len(str(scale))},0))"
        bottom = "(CAST(below AS DECIMAL(19,0)) * CAST(size AS DECIMAL(19,0)))"
        score = F.expr(f"CASE WHEN below > 0 THEN floor({top} / {bottom}) ELSE 0 END").cast("decimal(38,0)")
    return with_size.select("src", "dst", score.alias("score"))
