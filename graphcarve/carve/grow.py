"""Growing one part greedily from a start vertex.

State: the members, their cut c against the vertices still there, their size s, and for each frontier vertex v its link weight k_v into the part. Adding v changes the cut by
g = d_v - 2 k_v. The size-normalised cut of the part falls exactly if g / |v| < c / s; it isn't monotone, so a whole trace is kept.
"""

from __future__ import annotations

import heapq
from dataclasses import dataclass
from fractions import Fraction

import numpy as np

from graphcarve.carve.topgraph import TopGraph
from graphcarve.specs import CarveSpec


@dataclass
class GrowResult:
    start: int  # place in the top graph
    members: list[int]
    cut: int
    size: int
    trace: list[tuple[int, int, int]]  # (place, cut, size) after each addition
    touched: set[int] | None  # what the choices looked at; None: everything
    too_heavy: bool = False

    @property
    def psnc(self) -> Fraction:
        return Fraction(self.cut, self.size)


def size_cap(target: float, alpha: float) -> float:
    """At least the whole number that reaches the share, else alpha * share below 1 would admit no set."""
    return max((1 + alpha) * target, float(np.ceil(target)))


def grow(top: TopGraph, target: float, start: int, alpha: float, spec: CarveSpec = CarveSpec(), alive: np.ndarray | None = None, degrees: np.ndarray | None = None, cap: float | None = None) -> GrowResult:
    """`alive` marks the vertices still there and `degrees` their weighted degrees (among those, or in the whole graph)."""
    alive = np.ones(len(top), bool) if alive is None else alive
    degrees = alive_degrees(top, alive) if degrees is None else degrees
    cap = size_cap(target, alpha) if cap is None else cap
    goal = target if spec.stop == "target" else (1 - alpha) * target
    sizes = top.sizes
    inside: set[int] = set()
    links: dict[int, int] = {}
    touched: set[int] | None = {start}
    heap: list[tuple[float, int, int]] = []
    trace: list[tuple[int, int, int]] = []
    cut = size = 0

    def push(v: int) -> None:
        g = int(degrees[v]) - 2 * links.get(v, 0)
        heapq.heappush(heap, (g if spec.score == "gain" else g / int(sizes[v]), v, links.get(v, 0)))

    def add(v: int) -> None:
        nonlocal cut, size
        cut += int(degrees[v]) - 2 * links.pop(v, 0)
        size += int(sizes[v])
        inside.add(v)
        trace.append((v, cut, size))
        near, weights = top.neighbours(v)
        for x, w in zip(near.tolist(), weights.tolist(), strict=True):
            if alive[x] and x not in inside:
                links[x] = links.get(x, 0) + w
                if touched is not None:
                    touched.add(x)
                if spec.score != "exact":
                    push(x)

    def next_vertex() -> int | None:
        if spec.score == "exact":  # its score depends on the whole part, so the frontier is scanned
            fit = [v for v in links if size + sizes[v] <= cap]
            return min(fit, key=lambda v: ((cut + int(degrees[v]) - 2 * links[v]) / (size + int(sizes[v])), v), default=None)
        while heap:
            _, v, k = heap[0]
            if v in inside or links.get(v, 0) != k or size + sizes[v] > cap:  # old, or never admissible again since the part only grows
                heapq.heappop(heap)
                continue
            return heapq.heappop(heap)[1]
        return None

    add(start)
    too_heavy = size > cap
    while size < goal and not too_heavy:
        v = next_vertex()
        if v is None:
            if spec.disconnected != "jump":
                break
            rest = [i for i in np.flatnonzero(alive).tolist() if i not in inside and i not in links and size + sizes[i] <= cap]
            if not rest:
                break
            touched = None
            v = min(rest, key=lambda i: (int(degrees[i]) if spec.score == "gain" else (cut + int(degrees[i])) / (size + int(sizes[i])) if spec.score == "exact" else int(degrees[i]) / int(sizes[i]), i))
        add(v)
    return finish(start, trace, target, alpha, spec, touched, too_heavy)


def finish(start: int, trace: list[tuple[int, int, int]], target: float, alpha: float, spec: CarveSpec, touched, too_heavy: bool = False) -> GrowResult:
    """The part as the last prefix of its trace, or the prefix of least size-normalised cut among those of about the share."""
    end = len(trace)
    if spec.prefix == "best":
        fit = [i for i, (_, _, s) in enumerate(trace, 1) if (1 - alpha) * target <= s <= (1 + alpha) * target]
        end = min(fit, key=lambda i: (Fraction(trace[i - 1][1], trace[i - 1][2]), i), default=end)
    return GrowResult(start, [v for v, _, _ in trace[:end]], trace[end - 1][1], trace[end - 1][2], trace, touched, too_heavy)


def shortened(result: GrowResult, target: float, alpha: float, spec: CarveSpec) -> GrowResult | None:
    """The same growth stopped at a smaller target under the same cap, or None if it had not gone far enough."""
    goal = target if spec.stop == "target" else (1 - alpha) * target
    for i, (_, _, s) in enumerate(result.trace, 1):
        if s >= goal:
            return finish(result.start, result.trace[:i], target, alpha, spec, result.touched, result.too_heavy)
    return None


def alive_degrees(top: TopGraph, alive: np.ndarray) -> np.ndarray:
    src = np.repeat(np.arange(len(top)), np.diff(top.start))
    both = alive[src] & alive[top.index]
    return np.bincount(src[both], weights=top.weights[both], minlength=len(top)).astype(np.int64)
