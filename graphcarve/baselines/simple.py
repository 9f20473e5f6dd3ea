"""Placements that look at no edge, and single-level ones."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphcarve.coarsen import arrays
from graphcarve.coarsen.propagate import propagate
from graphcarve.functions.hashing import spread
from graphcarve.graph.model import Graph, ranked
from graphcarve.specs import CoarsenSpec


def hash_partition(vertices: DataFrame, k: int, seed: int = 0) -> DataFrame:
    """(id, part) by a reproducible hash; cuts about 1 - 1/k of the edges."""
    return vertices.select("id", (spread("id", seed) % k).cast("int").alias("part"))


def random_partition(vertices: DataFrame, k: int, seed: int = 0) -> DataFrame:
    return vertices.select("id", F.floor(F.rand(seed) * k).cast("int").alias("part"))


def range_partition(vertices: DataFrame, k: int) -> DataFrame:
    """Contiguous blocks of ids whose sizes differ by one at most: the first n mod k blocks have one more."""
    names = ranked(vertices)
    n = names.count()
    base, more = divmod(n, k)
    edge = more * (base + 1)
    part = F.when(F.col("rank") < edge, F.floor(F.col("rank") / (base + 1))).otherwise(more + F.floor((F.col("rank") - edge) / max(base, 1)))
    return names.select("id", part.cast("int").alias("part"))


def label_propagation(graph: Graph, max_rounds: int = 20) -> DataFrame:
    """(id, label): the unweighted single-level method that the weighted one extends."""
    spec = CoarsenSpec(affinity="unit", damping=False, max_rounds=max_rounds)
    if arrays.fits(graph, graph.vertices.count()):
        held = arrays.read(graph)
        if (found := arrays.propagated(held, spec)) is not None:
            return graph.spark.createDataFrame(pa.table({"id": held.ids, "label": held.ids[found[0]]}), "id long, label long")
    labels, _ = propagate(graph, spec)
    return labels.select("id", "label")


def label_partition(graph: Graph, k: int, max_rounds: int = 20) -> DataFrame:
    """Its communities dealt to k parts by hash of the label: unbalanced, as plain propagation is."""
    return label_propagation(graph, max_rounds).select("id", (spread("label") % k).cast("int").alias("part"))


def min_cut_singleton(graph: Graph) -> DataFrame:
    """One row (id, cut): the vertex of least weighted degree, which a minimum cut without balance tends to split off."""
    d = graph.edges.groupBy(F.col("src").alias("id")).agg(F.sum("w").alias("cut"))
    return d.orderBy("cut", "id").limit(1)
