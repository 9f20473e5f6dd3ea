"""Levels that fit one machine, as arrays: propagation, cap, contraction and matching with the results of the joins, without a job for each round.

Labels are vertices, so they are kept as places among the ascending ids and the least label is the least place. Rows are worked on in blocks by a few threads, so what a round
needs beyond the graph itself doesn't grow with the graph, unless one vertex has most of the edges.
"""

from __future__ import annotations

import os
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from graphcarve.functions.hashing import PRIME, STRIDE, A, B
from graphcarve.graph.model import Graph
from graphcarve.specs import CoarsenSpec

#: Directed edges and vertices of a level that is worked on as arrays; larger levels are joined.
MOST_LEVEL_EDGES, MOST_LEVEL_VERTICES = 16_000_000, 2_000_000
BLOCK = 1 << 17
LIMB = 10**9
#: Vertices that a neighbour of theirs ties together in one level.
SIBLINGS = 4


@dataclass
class Arrays:
    """Compressed rows: vertex i has the edges start[i]:start[i+1] to the places near[...] of weight w[...]; ids ascend."""

    ids: np.ndarray
    sizes: np.ndarray
    inner: np.ndarray
    start: np.ndarray
    near: np.ndarray
    w: np.ndarray
    _rows: np.ndarray | None = field(default=None, repr=False)

    def __len__(self) -> int:
        return len(self.ids)

    @property
    def rows(self) -> np.ndarray:
        """The vertex of each edge."""
        if self._rows is None:
            self._rows = np.repeat(np.arange(len(self), dtype=np.int32), np.diff(self.start))
        return self._rows

    @property
    def degrees(self) -> np.ndarray:
        sums = np.concatenate(([0], np.cumsum(self.w)))
        return sums[self.start[1:]] - sums[self.start[:-1]]


def fits(graph: Graph, vertices: int, most_edges: int | None = None) -> bool:
    most = MOST_LEVEL_EDGES if most_edges is None else most_edges
    return vertices <= MOST_LEVEL_VERTICES and graph.edges.count() <= most


def read(graph: Graph) -> Arrays:
    v = graph.vertices.select("id", "size", "internal_w").toArrow()
    ids, sizes, inner = (v.column(c).to_numpy() for c in ("id", "size", "internal_w"))
    order = np.argsort(ids)
    ids, sizes, inner = ids[order], sizes[order], inner[order]
    e = graph.edges.where("src < dst").select("src", "dst", "w").toArrow()  # they lie in both directions, so one is read
    a, b = (places(ids, e.column(c).to_numpy()).astype(np.int64) for c in ("src", "dst"))
    w = e.column("w").to_numpy()
    del v, e  # the edges are the driver's largest
    m = max(len(ids), 1)
    key = np.concatenate((a * m + b, b * m + a))
    del a, b
    return assembled(ids, sizes, inner, key, np.concatenate((w, w)))


def assembled(ids: np.ndarray, sizes: np.ndarray, inner: np.ndarray, key: np.ndarray, w: np.ndarray) -> Arrays:
    """`key` is row * vertices + neighbour, once for each directed edge."""
    n = len(ids)
    by = np.argsort(key)
    w, key = w[by], key[by]
    del by
    start = np.searchsorted(key, np.arange(n + 1, dtype=np.int64) * max(n, 1))
    key %= max(n, 1)
    return Arrays(ids, sizes, inner, start, key.astype(np.int32), w)


def places(ids: np.ndarray, values: np.ndarray) -> np.ndarray:
    if len(ids) and (span := int(ids[-1]) - int(ids[0]) + 1) <= 16 * len(ids):
        at = np.zeros(span, np.int32)
        at[ids - ids[0]] = np.arange(len(ids), dtype=np.int32)
        return at[values - ids[0]]
    return np.searchsorted(ids, values).astype(np.int32)


def mixed(value: np.ndarray, seed: int = 0) -> np.ndarray:
    """functions.hashing.mix of whole arrays."""
    x = np.mod(value, PRIME)
    return (((x * x) % PRIME) * A + x * B + seed) % PRIME


def coins(ids: np.ndarray, seed: int) -> np.ndarray:
    return (mixed(ids + seed * STRIDE) // 1024) % 2 == 0


def scores(g: Arrays, spec: CoarsenSpec) -> list[np.ndarray] | None:
    """What each edge brings its row's vertex, as `affinity.factors` gives it: one array, or two of the figures above and below LIMB where 63 bits don't hold the sums. None if that isn't enough
    either, or if it takes a join of triangles."""
    if spec.affinity not in ("sender", "receiver", "unit"):
        return None
    deg = g.degrees
    top_deg, top_size = int(deg.max(initial=0)), int(g.sizes.max(initial=0))
    most = (top_size if spec.affinity == "unit" else max((int(d) * int(s) for d, s in zip(deg, g.sizes, strict=True)), default=0)) or 1
    digits = len(str(10**6 * most - 1))
    if top_deg * top_size >= 2**63:
        return None
    w = np.ones(1, np.int64) if spec.affinity == "unit" else g.w
    below = g.sizes[g.near] if spec.damping else np.ones(len(g.near), np.int64)
    if spec.affinity != "unit":
        below = below * (deg[g.near] if spec.affinity == "sender" else deg[g.rows])
    if 10**digits * max(top_deg, 1) < 2**63 and digits < 18:
        return [w * 10**digits // below]
    step = min(9, len(str((2**63 - 1) // max(int(below.max(initial=1)), 1))) - 1)
    if step < 1 or 10**digits // LIMB * max(int(np.diff(g.start).max(initial=0)), 1) >= 2**62:
        return None
    high, low, rest = np.zeros(len(g.near), np.int64), np.zeros(len(g.near), np.int64), w
    while digits:  # long division, some digits at a time
        n = min(step, digits)
        digit, rest = np.divmod(rest * 10**n, below)
        low = low * 10**n + digit
        high = high * 10**n + low // LIMB
        low %= LIMB
        digits -= n
    low += below - rest <= below // 2_000_000  # the quotient of decimals is rounded to six places before its floor is taken
    return [high + low // LIMB, low % LIMB]


def blocks(start: np.ndarray, size: int = BLOCK) -> list[tuple[int, int]]:
    """Ranges of rows with about so many edges."""
    n = len(start) - 1
    cuts = np.unique(np.concatenate(([0], np.searchsorted(start, np.arange(size, int(start[-1]), size)), [n])))
    return list(zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True))


def wishes(g: Arrays, score: list[np.ndarray], label: np.ndarray, low: int, high: int, tie: str, number: int) -> np.ndarray:
    """The best label of the rows low to high."""
    own = label[low:high]
    a, b = g.start[low], g.start[high]
    s, arriving = [x[a:b] for x in score], label[g.near[a:b]].astype(np.int64)
    key = (g.rows[a:b].astype(np.int64) - low) * len(g) + arriving
    some = np.logical_or.reduce([x > 0 for x in s])
    if not some.all():
        key, s = key[some], [x[some] for x in s]
    if not len(key):
        return own
    order = np.argsort(key)
    key = key[order]
    first = np.flatnonzero(np.concatenate(([True], key[1:] != key[:-1])))
    totals = [np.add.reduceat(x[order], first) for x in s]
    if len(totals) > 1:
        totals = [totals[0] + totals[1] // LIMB, totals[1] % LIMB]
    row, what = np.divmod(key[first], len(g))
    begins = np.flatnonzero(np.concatenate(([True], row[1:] != row[:-1])))
    lead = np.ones(len(row), bool)
    for total in totals:
        total = np.where(lead, total, -1)
        lead &= total == np.repeat(np.maximum.reduceat(total, begins), np.diff(np.append(begins, len(row))))
    row, what = row[lead], what[lead]  # ascending labels within a row
    if tie == "hash":
        by = np.lexsort((what, mixed(g.ids[what], number), row))
        row, what = row[by], what[by]
    begins = np.concatenate(([True], row[1:] != row[:-1]))
    out = own.copy()
    out[row[begins]] = what[begins]
    if tie == "keep":
        mine = row[what == own[row]]
        out[mine] = own[mine]
    return out


def propagated(g: Arrays, spec: CoarsenSpec, level: int = 0) -> tuple[np.ndarray, np.ndarray, list] | None:
    """(labels, labels a round earlier, statistics of the rounds), as `propagate` gives them; None if `scores` gives none."""
    from graphcarve.coarsen.propagate import RoundStats

    score = scores(g, spec)
    if score is None:
        return None
    label = was = np.arange(len(g), dtype=np.int32)
    parts, stats = blocks(g.start), []
    with ThreadPoolExecutor(min(8, os.cpu_count() or 1)) as pool:
        for t in range(1, spec.max_rounds + 1):
            wish = np.concatenate([*pool.map(lambda p, label=label, t=t: wishes(g, score, label, *p, spec.tie, t), parts), label[:0]])
            was, label = label, wish if spec.update == "sync" else np.where(coins(g.ids, t), wish, label)
            stats.append(RoundStats(level, t, 0, 0, int((label != was).sum()), int((wish != was).sum()), len(g)))
            if stats[-1].stable >= spec.stable_fraction:
                break
    return label, was, stats


def grouped(*keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(number of each element's group of equal keys, first element of each group)."""
    order = np.lexsort((np.arange(len(keys[0])), *keys))
    new = np.zeros(len(order), bool)
    new[:1] = True
    for k in keys:
        new[1:] |= k[order][1:] != k[order][:-1]
    number = np.empty(len(order), np.int64)
    number[order] = np.cumsum(new) - 1
    return number, order[new]


def capped(g: Arrays, label: np.ndarray, was: np.ndarray, most: float) -> np.ndarray:
    """`contract.capped`: heavy groups fall back to the labels of the round before, then to single vertices."""
    heavy = summed(label, g.sizes, len(g))[label] > most
    sub = np.where(heavy, was, -1)
    group, _ = grouped(sub, label)
    still = heavy & (summed(group, g.sizes, len(g))[group] > most)
    group, first = grouped(np.where(still, np.arange(len(g)), -1), sub, label)
    return first[group].astype(np.int32)


def summed(at: np.ndarray, values: np.ndarray, n: int) -> np.ndarray:
    """Sums by place, in whole numbers."""
    out = np.zeros(n, np.int64)
    np.add.at(out, at, values)
    return out


def contracted(g: Arrays, label: np.ndarray) -> tuple[Arrays, np.ndarray]:
    """`contract.contract`: the graph of the groups, named by their least ids, and the place of each vertex's group in it."""
    group, first = grouped(label)
    by = np.argsort(first)  # groups in the order of their names
    place = np.empty(len(by), np.int32)
    place[by] = np.arange(len(by), dtype=np.int32)
    up, names = place[group], first[by]
    m = len(names)
    lower, upper = up[g.rows], up[g.near]
    inside, half = lower == upper, lower < upper  # edges lie in both directions, so one is enough
    inner = summed(up, g.inner, m) + summed(lower[inside], g.w[inside], m) // 2
    key = lower[half].astype(np.int64)
    key *= max(m, 1)
    key += upper[half]
    w = g.w[half]
    del lower, upper, inside, half
    order = np.argsort(key)
    key, w = key[order], w[order]
    del order
    if len(key):
        begins = np.flatnonzero(np.concatenate(([True], key[1:] != key[:-1])))
        key, w = key[begins], np.add.reduceat(w, begins)
    a, b = np.divmod(key, max(m, 1))
    key = np.concatenate((key, b * max(m, 1) + a))
    return assembled(g.ids[names], summed(up, g.sizes, m), inner, key, np.concatenate((w, w))), up


def heaviest(row: np.ndarray, near: np.ndarray, w: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(row, neighbour) of the heaviest edge of each row, of equal ones that to the least neighbour. Edges come by (row, neighbour)."""
    if not len(row):
        return row, near
    begins = np.flatnonzero(np.concatenate(([True], row[1:] != row[:-1])))
    lead = np.flatnonzero(w == np.repeat(np.maximum.reduceat(w, begins), np.diff(np.append(begins, len(row)))))
    lead = lead[np.concatenate(([True], row[lead[1:]] != row[lead[:-1]]))]
    return row[lead], near[lead]


def matched(g: Arrays, most: float | None = None, rounds: int = 4) -> tuple[np.ndarray, np.ndarray]:
    """(labels, whether single): the pairs of `matching.heavy_matching`."""
    row, near, w = g.rows, g.near, g.w
    if most is not None:
        fit = g.sizes[row] + g.sizes[near] <= most
        row, near, w = row[fit], near[fit], w[fit]
    free, label = np.ones(len(g), bool), np.arange(len(g), dtype=np.int32)
    for i in range(rounds):
        if i:
            left = free[row] & free[near]
            row, near, w = row[left], near[left], w[left]
        to = np.full(len(g), -1, np.int64)
        first, wish = heaviest(row, near, w)
        to[first] = wish
        at = np.flatnonzero(to >= 0)
        at = at[to[to[at]] == at]
        if not len(at):
            break
        label[at] = np.minimum(at, to[at])
        free[at] = False
    return label, free


def siblings(g: Arrays, label: np.ndarray, free: np.ndarray, most: float) -> np.ndarray:
    """`matching.siblings`: single vertices with the same heaviest neighbour, in the order of their ids, SIBLINGS to a group."""
    row, near = heaviest(g.rows, g.near, g.w)
    some = free[row] & (g.sizes[row] * SIBLINGS <= most)
    row, near = row[some], near[some]
    order = np.lexsort((row, near))
    row, near = row[order], near[order]
    if not len(row):
        return label
    begins = np.flatnonzero(np.concatenate(([True], near[1:] != near[:-1])))
    rank = np.arange(len(row)) - np.repeat(begins, np.diff(np.append(begins, len(row))))
    out = label.copy()
    out[row] = row[np.arange(len(row)) - rank % SIBLINGS]
    return out


def frames(spark: SparkSession, g: Arrays) -> Graph:
    v = pa.table({"id": g.ids, "size": g.sizes, "internal_w": g.inner})
    e = pa.table({"src": g.ids[g.rows], "dst": g.ids[g.near], "w": g.w})
    return Graph(spark.createDataFrame(v, "id long, size long, internal_w long"), spark.createDataFrame(e, "src long, dst long, w long"))


def up_frame(spark: SparkSession, g: Arrays, upper: Arrays, up: np.ndarray) -> DataFrame:
    return spark.createDataFrame(pa.table({"id": g.ids, "parent": upper.ids[up]}), "id long, parent long")
