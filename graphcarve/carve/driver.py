"""Stepwise k-way carving: each step grows a part from every remaining vertex, keeps that of least size-normalised cut and removes it."""

from __future__ import annotations

from collections.abc import Iterable
from fractions import Fraction

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession

from graphcarve.carve.grow import GrowResult, alive_degrees, grow, shortened, size_cap
from graphcarve.carve.topgraph import TopGraph
from graphcarve.functions.hashing import mix_int
from graphcarve.specs import CarveSpec

#: A step with less work than this (starts times directed edges) isn't worth a Spark job.
LOCAL_WORK = 20_000_000


def grow_many(spark: SparkSession, top, alive: np.ndarray, degrees: np.ndarray, starts: list[int], target: float, alpha: float, cap: float, spec: CarveSpec) -> Iterable[GrowResult]:
    """The starts dealt to tasks; `top` is a broadcast of the checked top graph. Each task returns only its best part."""
    state = spark.sparkContext.broadcast((alive, degrees))

    def kernel(batches):
        alive, degrees = state.value
        best = None
        for pdf in batches:
            for s in pdf["id"]:
                r = grow(top.value, target, int(s), alpha, spec, alive, degrees, cap)
                if best is None or (r.psnc, r.start) < (best.psnc, best.start):
                    best = r
        if best is not None:
            yield pd.DataFrame({"start": [best.start], "members": [best.members], "cut": [best.cut], "size": [best.size], "too_heavy": [best.too_heavy]})

    df = spark.createDataFrame([(s,) for s in starts], "id long").repartition(min(len(starts), max(1, spark.sparkContext.defaultParallelism)))
    rows = df.mapInPandas(kernel, "start long, members array<long>, cut long, size long, too_heavy boolean").collect()  # one row a task
    state.unpersist()
    return [GrowResult(r["start"], list(r["members"]), r["cut"], r["size"], [], None, r["too_heavy"]) for r in rows]


def carve(top: TopGraph, k: int, alpha: float = 0.01, spec: CarveSpec = CarveSpec(), spark: SparkSession | None = None, local: bool | None = None) -> list[list[int]]:
    """k lists of places in the top graph. Without a session, or for little work, this machine does it all."""
    if k < 1:
        raise ValueError("k must be at least 1")
    n, total = len(top), int(top.sizes.sum())
    if k > max(1, n):
        raise ValueError(f"{k} parts of {n} vertices")
    share = total / k
    alive, whole = np.ones(n, bool), top.degrees
    parts: list[list[int]] = []
    known: dict[int, GrowResult] = {}
    shared = None
    cap = size_cap(share, alpha)
    steps = k if spec.last == "carve" else k - 1
    for i in range(steps):
        if not alive.any():
            break
        left = int(top.sizes[alive].sum())
        target = left / (k - i) if spec.retarget else share
        degrees = alive_degrees(top, alive) if spec.degree_scope == "remaining" else whole
        starts = np.flatnonzero(alive).tolist()
        if spec.start_limit is not None:
            starts = sorted(starts, key=lambda v: mix_int(int(top.ids[v]), 7))[: spec.start_limit]
        here = local if local is not None else spark is None or len(starts) * max(1, len(top.index)) <= LOCAL_WORK
        if here:
            results = []
            for s in starts:
                r = shortened(known[s], target, alpha, spec) if s in known else None
                if r is None:
                    r = grow(top, target, s, alpha, spec, alive, degrees, cap)
                    known[s] = r
                results.append(r)
        else:
            shared = shared or spark.sparkContext.broadcast(top)
            results = grow_many(spark, shared, alive, degrees, starts, target, alpha, cap, spec)
        best = min(results, key=lambda r: (r.psnc, r.start))
        parts.append(best.members)
        alive[best.members] = False
        known = survivors(top, known, best.members) if spec.reuse and here else {}
    rest = np.flatnonzero(alive).tolist()
    if spec.last == "carve" and parts and rest:
        parts[-1] = parts[-1] + rest  # every vertex has a part
    else:
        parts.append(rest)
    return parts + [[] for _ in range(k - len(parts))]


def survivors(top: TopGraph, known: dict[int, GrowResult], carved: list[int]) -> dict[int, GrowResult]:
    """Results that looked at nothing that the removal of a part has changed: neither its members nor their neighbours."""
    gone = set(carved)
    changed = gone.union(*(top.neighbours(v)[0].tolist() for v in carved)) if carved else gone
    return {s: r for s, r in known.items() if s not in gone and r.touched is not None and r.touched.isdisjoint(changed)}


def carved_frame(spark: SparkSession, top: TopGraph, parts: list[list[int]]) -> DataFrame:
    """(step, id)."""
    rows = [(i, int(top.ids[v])) for i, members in enumerate(parts) for v in members]
    return spark.createDataFrame(rows, "step int, id long")


def least_partial(results: Iterable[GrowResult]) -> Fraction:
    return min(r.psnc for r in results)
