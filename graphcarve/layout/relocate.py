"""Placing edges by part, so that downstream jobs read or join only what lies together."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphcarve.graph.model import Graph


def relocate(graph: Graph, assignment: DataFrame, k: int) -> DataFrame:
    """(src, dst, w, part, dst_part): one partition a part, in part order, sorted by source."""
    a, b = (assignment.select(F.col("id").alias(c), F.col("part").alias(p)) for c, p in (("src", "part"), ("dst", "dst_part")))
    return graph.edges.join(a, "src").join(b, "dst").select("src", "dst", "w", "part", "dst_part").repartitionById(k, "part").sortWithinPartitions("src", "dst")


def per_part(graph: Graph, assignment: DataFrame, function, schema: str) -> DataFrame:
    """Divide and conquer: function(pandas edges of one part) for each part, on edges with both ends in it. A part has to fit a worker; choose k for that."""
    a, b = (assignment.select(F.col("id").alias(c), F.col("part").alias(p)) for c, p in (("src", "part"), ("dst", "dst_part")))
    inner = graph.edges.join(a, "src").join(b, "dst").where("part = dst_part").select("part", "src", "dst", "w")
    return inner.groupBy("part").applyInPandas(function, schema)
