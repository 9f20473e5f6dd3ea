"""One-pass greedy placement in arrival order. It is serial by nature: one task sees every vertex, which is what makes it a baseline."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphcarve.graph.model import Graph


def place(neighbours, placed: dict[int, int], sizes: list[int], cap: float) -> int:
    """The part with most placed neighbours, discounted by how full it is; ties to the smaller and then the first part."""
    ties = [0] * len(sizes)
    for v in neighbours:
        if (p := placed.get(v)) is not None:
            ties[p] += 1
    open_parts = [p for p in range(len(sizes)) if sizes[p] < cap] or range(len(sizes))
    return min(open_parts, key=lambda p: (-ties[p] * (1 - sizes[p] / cap), sizes[p], p))


def stream_greedy(graph: Graph, k: int, cap: float | None = None) -> DataFrame:
    """(id, part), vertices arriving in id order."""
    total = graph.vertices.count()
    cap = cap or max(1.0, -(-total // k))

    def one_pass(table: pa.Table) -> pa.Table:
        placed: dict[int, int] = {}
        sizes = [0] * k
        ids, near = table.column("id").to_numpy(), table.column("near").cast(pa.large_list(pa.int64())).combine_chunks()
        begins, flat = near.offsets.to_numpy(), near.values.to_numpy()
        for i in np.argsort(ids).tolist():
            p = place(flat[begins[i] : begins[i + 1]].tolist(), placed, sizes, cap)
            placed[int(ids[i])] = p
            sizes[p] += 1
        return pa.table({"id": pa.array(list(placed), pa.int64()), "part": pa.array(list(placed.values()), pa.int32())})

    near = graph.edges.groupBy(F.col("src").alias("id")).agg(F.collect_list("dst").alias("near"))
    rows = graph.vertices.select("id").join(near, "id", "left").select(F.lit(0).alias("all"), "id", F.coalesce("near", F.array().cast("array<long>")).alias("near"))
    return rows.groupBy("all").applyInArrow(one_pass, "id long, part int")
