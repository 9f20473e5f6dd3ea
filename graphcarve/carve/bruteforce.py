"""Exact optima of tiny graphs, by the bits of all subsets."""

from __future__ import annotations

from fractions import Fraction

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphcarve.carve.topgraph import TopGraph


def subsets(spark: SparkSession, top: TopGraph) -> DataFrame:
    """(mask, cut, size) of every non-empty subset of at most 12 vertices."""
    n = len(top)
    if n > 12:
        raise ValueError("brute force is for 12 vertices at most")
    bit = lambda i: F.expr(f"(mask >> {i}) & 1")
    cut = sum((F.lit(int(w)) * bit(i) * (1 - bit(int(j))) for i in range(n) for j, w in zip(*top.neighbours(i), strict=True)), F.lit(0))
    size = sum((F.lit(int(s)) * bit(i) for i, s in enumerate(top.sizes)), F.lit(0))
    return spark.range(1, 1 << n).select(F.col("id").alias("mask")).select("mask", cut.cast("long").alias("cut"), size.cast("long").alias("size"))


def optimal_part(spark: SparkSession, top: TopGraph, target: float, alpha: float) -> tuple[list[int], Fraction]:
    """The set of size in [target, cap] with least size-normalised cut."""
    from graphcarve.carve.grow import size_cap

    fit = subsets(spark, top).where((F.col("size") >= target) & (F.col("size") <= size_cap(target, alpha)))
    r = fit.orderBy(F.col("cut").cast("decimal(18,0)") / F.col("size").cast("decimal(18,0)"), "mask").first()
    if r is None:
        raise ValueError("no subset has that size")
    return [i for i in range(len(top)) if r["mask"] >> i & 1], Fraction(r["cut"], r["size"])


def min_cut(spark: SparkSession, top: TopGraph) -> tuple[int, int]:
    """(mask, cut) of the global minimum cut: what a partition without balance would choose."""
    r = subsets(spark, top).where(F.col("mask") < (1 << len(top)) - 1).orderBy("cut", "size", "mask").first()
    return r["mask"], r["cut"]


def random_top(n: int, seed: int, density: float = 0.5) -> TopGraph:
    """A small random weighted graph for tests."""
    from graphcarve.carve.topgraph import from_arrays

    rng = np.random.default_rng(seed)
    pairs = [(i, j) for i in range(n) for j in range(i) if rng.random() < density]
    w = rng.integers(1, 7, len(pairs))
    src, dst = [p[0] for p in pairs] + [p[1] for p in pairs], [p[1] for p in pairs] + [p[0] for p in pairs]
    return from_arrays(np.arange(n), rng.integers(1, 4, n), np.array(src, int), np.array(dst, int), np.concatenate([w, w]))
