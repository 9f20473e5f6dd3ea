"""Modularity, and its greedy agglomeration for small graphs."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphcarve.carve.topgraph import to_csr
from graphcarve.graph.model import Graph


def modularity_terms(graph: Graph, assignment: DataFrame) -> DataFrame:
    """(part, inside, degree): directed weight inside each part and total degree, as whole numbers."""
    a, b = (assignment.select(F.col("id").alias(c), F.col("part").alias(p)) for c, p in (("src", "ps"), ("dst", "pd")))
    e = graph.edges.join(a, "src").join(b, "dst")
    return e.groupBy(F.col("ps").alias("part")).agg(F.sum(F.when(F.col("ps") == F.col("pd"), F.col("w")).otherwise(0)).alias("inside"), F.sum("w").alias("degree"))


def modularity(graph: Graph, assignment: DataFrame) -> float:
    rows = modularity_terms(graph, assignment)
    both = rows.agg(F.sum("degree")).first()[0]
    if not both:
        return 0.0
    return float(rows.agg(F.sum(F.col("inside") / both - (F.col("degree") / both) * (F.col("degree") / both))).first()[0])


def greedy_modularity(graph: Graph, least_gain: float = 1e-12) -> DataFrame:
    """(id, part) by merging the pair of groups that raises modularity most, until none does. A dense table of at most 2,000 vertices."""
    top = to_csr(graph, most_vertices=2000)
    n = len(top)
    table = np.zeros((n, n))
    np.add.at(table, (np.repeat(np.arange(n), np.diff(top.start)), top.index), top.weights.astype(float))
    both = table.sum() or 1.0
    table /= both
    degree, group, live = table.sum(axis=1), np.arange(n), np.ones(n, bool)
    while live.sum() > 1:
        gain = 2 * (table - np.outer(degree, degree))
        gain[table <= 0] = -np.inf
        gain[np.diag_indices(n)] = -np.inf
        i, j = np.unravel_index(int(np.argmax(gain)), gain.shape)
        if gain[i, j] <= least_gain:
            break
        table[i] += table[j]
        table[:, i] += table[:, j]
        table[j], table[:, j] = 0, 0
        degree[i] += degree[j]
        degree[j], live[j] = 0, False
        group[group == j] = i
    names = {g: k for k, g in enumerate(sorted(set(group.tolist())))}
    return graph.spark.createDataFrame([(int(v), names[int(g)]) for v, g in zip(top.ids, group, strict=True)], "id long, part int")
