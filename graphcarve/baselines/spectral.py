"""Spectral bisection, recursive, with or without refinement."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphcarve.baselines.refine import refine, refine_relational
from graphcarve.carve.pack import bundled
from graphcarve.carve.project import project
from graphcarve.carve.topgraph import MOST_VERTICES, TopGraph, from_arrays, to_csr
from graphcarve.coarsen.hierarchy import build_hierarchy
from graphcarve.graph.model import Graph
from graphcarve.session import cut_lineage, release
from graphcarve.specs import CoarsenSpec

DENSE = 2000


def laplacian_vector(top: TopGraph, steps: int = 400) -> np.ndarray:
    """The eigenvector of the second least eigenvalue of D - W: dense for small graphs, else by power iteration on 2 d_max I - L with the constant vector projected out. The sign makes the
    entry of the least id not positive."""
    n, d = len(top), top.degrees.astype(float)
    src = np.repeat(np.arange(n), np.diff(top.start))
    if n <= DENSE:
        lap = np.diag(d)
        np.add.at(lap, (src, top.index), -top.weights.astype(float))
        x = np.linalg.eigh(lap)[1][:, min(1, n - 1)]
    else:
        x = np.random.default_rng(1).standard_normal(n)
        shift = 2 * d.max()
        for _ in range(steps):
            x -= x.mean()
            x = (shift - d) * x + np.bincount(src, weights=top.weights * x[top.index], minlength=n)
            x /= np.linalg.norm(x) or 1.0
    x = np.round(x, 9)
    return -x if x[0] > 0 else x


def bisect(top: TopGraph) -> np.ndarray:
    """True for the half beyond the size-weighted median of the vector."""
    order = np.lexsort((np.arange(len(top)), laplacian_vector(top)))
    half = np.cumsum(top.sizes[order]) > top.sizes.sum() / 2
    side = np.zeros(len(top), bool)
    side[order] = half
    return side


def subgraph(top: TopGraph, keep: np.ndarray) -> TopGraph:
    at = np.flatnonzero(keep)
    src = np.repeat(np.arange(len(top)), np.diff(top.start))
    e = keep[src] & keep[top.index]
    return from_arrays(top.ids[at], top.sizes[at], top.ids[src[e]], top.ids[top.index[e]], top.weights[e])


def bisect_recursive(top: TopGraph, k: int, bisector=bisect) -> np.ndarray:
    """Parts by repeated halving; only powers of two can be reached that way."""
    if k < 1 or k & (k - 1):
        raise ValueError("recursive bisection reaches powers of two only")
    part = np.zeros(len(top), np.int64)
    if k == 1 or len(top) < 2:
        return part
    side = bisector(top)
    for bit, keep in ((0, ~side), (1, side)):
        if keep.any():
            part[keep] = bit * (k // 2) + bisect_recursive(subgraph(top, keep), k // 2, bisector)
    return part


def spectral_partition(graph: Graph, k: int, alpha: float = 0.01, refined: bool = True, most: int = MOST_VERTICES) -> DataFrame:
    """(id, part). Graphs of more than `most` vertices are coarsened until they fit one machine, bisected there and projected back; the refinement then runs on the top and, by joins, on all vertices."""
    if graph.vertices.limit(most + 1).count() <= most:
        top = to_csr(graph)
        part = bisect_recursive(top, k)
        if refined:
            part = refine(top, part, k, alpha)
        return graph.spark.createDataFrame([(int(i), int(p)) for i, p in zip(top.ids, part, strict=True)], "id long, part int")
    hierarchy = bundled(build_hierarchy(graph, k, CoarsenSpec(top_vertices=most)), k, most)
    top = to_csr(hierarchy.top)  # raises if a connected top stays above the bound
    part = bisect_recursive(top, k)
    if refined:
        part = refine(top, part, k, alpha)
    carved = graph.spark.createDataFrame([(int(p), int(i)) for i, p in zip(top.ids, part, strict=True)], "step int, id long")
    at = project(hierarchy, carved)
    return refine_relational(hierarchy.levels[0].graph, at, k, alpha) if refined else cut_lineage(at, "spectral")


def spectral_frame(graph: Graph, steps: int = 50) -> DataFrame:
    """(id, x): the same power iteration as joins and aggregates, for graphs that one machine can't hold. The mean and the norm, two numbers, are all that the driver sees."""
    from graphcarve.coarsen.affinity import degrees
    from graphcarve.functions.hashing import PRIME, mix

    d = cut_lineage(degrees(graph), "spectral-degrees")
    edges = cut_lineage(graph.edges.repartition("src"), "spectral-edges")
    shift = 2.0 * (d.agg(F.max("deg")).first()[0] or 1)
    x = cut_lineage(d.select("id", (mix("id", 1) / PRIME - 0.5).alias("x")), "spectral-0")
    for i in range(steps):
        r = x.agg(F.avg("x").alias("mean"), F.var_pop("x").alias("var"), F.count("*").alias("n")).first()
        mean, norm = r["mean"] or 0.0, ((r["var"] or 0.0) * r["n"]) ** 0.5 or 1.0
        flat = x.select("id", ((F.col("x") - mean) / norm).alias("x"))
        near = edges.join(flat.select(F.col("id").alias("dst"), "x"), "dst").groupBy(F.col("src").alias("id")).agg(F.sum(F.col("w") * F.col("x")).alias("sum"))
        after = flat.join(d, "id").join(near, "id", "left").select("id", (((shift - F.col("deg")) * F.col("x") + F.coalesce("sum", F.lit(0.0))) / shift).alias("x"))
        after = cut_lineage(after, f"spectral-{i}")
        release(x)
        x = after
    return x
