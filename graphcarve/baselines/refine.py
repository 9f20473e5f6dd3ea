"""Pair-swap refinement: rounds of many swaps at once, and moves and swaps in turn within cells of vertices; as arrays or by joins, with the same parts."""

from __future__ import annotations

import heapq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from graphcarve.carve.topgraph import MOST_EDGES, TopGraph
from graphcarve.coarsen import arrays
from graphcarve.functions.hashing import STRIDE, spread
from graphcarve.graph.model import Graph, ranked
from graphcarve.measures.cut import with_parts
from graphcarve.session import cut_lineage, release

#: Best candidates of each side that are paired up in a step.
LOOK = 12
#: Parts of which one machine holds every vertex's ties.
MOST_PARTS = 16
#: Candidates of each side that are kept sorted.
HELD = 256
#: Swaps without a new best after which a pass ends.
PATIENCE = 40
#: Vertices that are refined together, at any size of the graph.
CELL = 50_000


def gains(graph: Graph, assignment: DataFrame) -> DataFrame:
    """(id, gain): outer minus inner edge weight of every vertex."""
    e = with_parts(graph, assignment)
    sums = e.groupBy(F.col("src").alias("id")).agg(F.sum(F.when(F.col("ps") != F.col("pd"), F.col("w")).otherwise(-F.col("w"))).alias("gain"))
    return graph.vertices.select("id").join(sums, "id", "left").select("id", F.coalesce("gain", F.lit(0)).alias("gain"))


def tied(top: TopGraph, part: np.ndarray, k: int, outer: np.ndarray | None = None) -> np.ndarray:
    """Weight of the edges of every vertex to every part, in whole numbers; `outer` are those that leave the given vertices."""
    ties = np.zeros((len(top), k), np.int64) if outer is None else outer.copy()
    np.add.at(ties, (top.rows, part[top.index]), top.weights)
    return ties


def moved(top: TopGraph, ties: np.ndarray, v: int, a: int, b: int) -> None:
    """`ties` after vertex v went from part a to part b."""
    near, w = top.neighbours(v)
    ties[near, a] -= w
    ties[near, b] += w


def refine_pair(top: TopGraph, part: np.ndarray, a: int, b: int, ties: np.ndarray, least: float = 0, most: float = 0) -> tuple[int, int]:
    """One pass between two parts: swaps are made tentatively and locked, then the best prefix is kept. Returns the cut weight saved and the size that went from a to b, which stays between `least` and `most`."""
    d = np.where(part == a, ties[:, b] - ties[:, a], ties[:, a] - ties[:, b])
    work = part.copy()
    free = (part == a) | (part == b)
    swaps, total, drift, best = [], 0, 0, (0, 0, 0)

    held: dict[int, tuple] = {}
    inside = np.zeros(len(top), bool)

    def leading(p: int) -> list[int]:
        """The LOOK best, of equal ones those of the least places. Only the best HELD are sorted, and what came near them since, until fewer than LOOK of these are still known to be ahead of the others."""
        while True:
            if p not in held:
                at = np.flatnonzero(free & (work == p))
                whole = len(at) <= HELD
                if not whole:
                    at = at[d[at] >= np.partition(d[at], len(at) - HELD)[len(at) - HELD]]
                    at = at[np.lexsort((at, -d[at]))[:HELD]]
                inside[at] = True
                held[p] = at, None if whole else (-int(d[at[-1]]), int(at[-1]))
            at, last = held[p]
            at = at[free[at]]
            held[p] = at, last
            at = at[np.lexsort((at, -d[at]))[:LOOK]]
            if last is None or len(at) == LOOK and (-int(d[at[-1]]), int(at[-1])) <= last:
                return at
            inside[held.pop(p)[0]] = False

    while len(swaps) <= best[1] + PATIENCE:
        found = None
        xs, ys = leading(a), leading(b)
        ys = list(zip(ys.tolist(), d[ys].tolist(), top.sizes[ys].tolist(), strict=True))
        for x, dx, size in zip(xs.tolist(), d[xs].tolist(), top.sizes[xs].tolist(), strict=True):
            link = None
            for y, dy, other in ys:
                if found is not None and dx + dy < found[0]:
                    break  # and so are all after it
                if least <= drift + size - other <= most:
                    if link is None:
                        link = dict(zip(*(z.tolist() for z in top.neighbours(x)), strict=True))
                    option = (dx + dy - 2 * link.get(y, 0), -x, -y)
                    if found is None or option > found:
                        found = option
        if found is None:
            break
        gain, x, y = found[0], -found[1], -found[2]
        drift += int(top.sizes[x]) - int(top.sizes[y])
        work[x], work[y] = b, a
        free[x] = free[y] = False
        total += gain
        swaps.append((x, y))
        if total > best[0]:
            best = (total, len(swaps), drift)
        for v, was in ((x, a), (y, b)):
            near, w = top.neighbours(v)
            open_end = free[near]
            near, w = near[open_end], w[open_end]
            d[near] += np.where(work[near] == was, 2 * w, -2 * w)
            for p in (a, b):
                at, last = held[p]
                if last is not None:
                    new = near[(work[near] == p) & ~inside[near]]
                    new = new[(-d[new] < last[0]) | ((-d[new] == last[0]) & (new <= last[1]))]
                    if len(new):
                        inside[new] = True
                        held[p] = np.concatenate((at, new)), last
    for x, y in swaps[: best[1]]:
        part[x], part[y] = b, a
        moved(top, ties, x, a, b)
        moved(top, ties, y, b, a)
    return best[0], best[2]


def refine_moves(top: TopGraph, part: np.ndarray, k: int, cap: float, ties: np.ndarray | None = None, sizes: np.ndarray | None = None) -> int:
    """Greedy moves of single vertices, in turn, to the part they are tied to most, within the cap. Returns the cut weight saved. Only a vertex tied more to another part than to its own can move, so only those
    are looked at. `ties` and the `sizes` of the parts, if given, are kept up to date."""
    ties = tied(top, part, k) if ties is None else ties
    sizes = np.bincount(part, weights=top.sizes, minlength=k) if sizes is None else sizes
    saved = 0
    due = ties.max(axis=1, initial=0) > ties[np.arange(len(top)), part]
    turn = np.flatnonzero(due).tolist()  # ascending, so a heap
    while turn:
        v = heapq.heappop(turn)
        near, w = top.neighbours(v)
        own = int(part[v])
        open_ties = np.where(sizes + top.sizes[v] > cap, -1, ties[v])
        best = int(np.argmax(open_ties))
        if best != own and open_ties[best] > ties[v, own] and sizes[own] > top.sizes[v]:
            saved += int(ties[v, best] - ties[v, own])
            sizes[own] -= top.sizes[v]
            sizes[best] += top.sizes[v]
            part[v] = best
            ties[near, own] -= w
            ties[near, best] += w
            later = near[(near > v) & ~due[near]]
            for x in later[ties[later].max(axis=1, initial=0) > ties[later, part[later]]].tolist():
                due[x] = True
                heapq.heappush(turn, x)
    return saved


def refine_cell(top: TopGraph, part: np.ndarray, k: int, cap: float, sizes: np.ndarray, outer: np.ndarray | None = None) -> int:
    """A pass of moves and of swaps between every two parts, in place. Returns the cut weight saved. No part grows beyond the cap, nor by more than the cap leaves above an equal share."""
    ties = tied(top, part, k, outer)
    slack = max(0, int(cap - sizes.sum() / k))
    saved = refine_moves(top, part, k, cap, ties, sizes)
    for a in range(k):
        for b in range(a):
            least, most = (min(slack, max(0, int(cap - sizes[p]))) for p in (a, b))
            gain, drift = refine_pair(top, part, a, b, ties, -least, most)
            sizes[a] -= drift
            sizes[b] += drift
            saved += gain
    return saved


def largest(sizes: np.ndarray, k: int, alpha: float) -> float:
    total = int(sizes.sum())
    return max((1 + alpha) * total / k, float(-(-total // k)))


def cell_of(ids: np.ndarray, sizes: np.ndarray, rows: np.ndarray, near: np.ndarray, w: np.ndarray, to: np.ndarray, k: int) -> tuple[TopGraph, np.ndarray]:
    """The edges between the given vertices, and the weight of their other edges by part. Edges come by (row, neighbour); a neighbour that isn't among the vertices has a place outside theirs and lies in part `to`."""
    inside = (near >= 0) & (near < len(ids))
    outer = np.zeros((len(ids), k), np.int64)
    np.add.at(outer, (rows[~inside], to[~inside]), w[~inside])
    rows, near, w = rows[inside], near[inside], w[inside]
    return TopGraph(ids, sizes, np.searchsorted(rows, np.arange(len(ids) + 1)), near.astype(np.int64), w), outer


def refine(top: TopGraph, part: np.ndarray, k: int, alpha: float, passes: int = 4, cell: int = CELL) -> np.ndarray:
    """The parts after passes over all vertices, in cells of up to `cell` in the order of their ids: each is refined against the rest of the graph as it then is, so the cut never rises."""
    part = part.copy()
    sizes = np.bincount(part, weights=top.sizes, minlength=k).astype(np.int64)
    cap = largest(sizes, k, alpha)
    for _ in range(passes):
        saved = 0
        for low in range(0, len(top), cell):
            high = min(low + cell, len(top))
            near, w = top.index[top.start[low] : top.start[high]], top.weights[top.start[low] : top.start[high]]
            rows = np.repeat(np.arange(high - low), np.diff(top.start[low : high + 1]))
            held, outer = cell_of(top.ids[low:high], top.sizes[low:high], rows, near - low, w, part[near], k)
            saved += refine_cell(held, part[low:high], k, cap, sizes, outer)  # a view
        if not saved:
            break
    return part


def refine_joined(graph: Graph, assignment: DataFrame, k: int, alpha: float, passes: int = 4, cell: int = CELL) -> DataFrame:
    """(id, part): `refine` of a graph that doesn't fit one machine, with the same parts. A pass writes the edges once, by cell; cells are read in turn, and what earlier ones moved is kept beside."""
    at = cut_lineage(assignment.select("id", F.col("part").cast("int").alias("part")), "cells-at")
    names = cut_lineage(ranked(graph.vertices).join(graph.vertices.select("id", "size"), "id").select("id", "size", F.expr(f"rank div {cell}").alias("cell")), "cells")
    sizes = np.zeros(k, np.int64)
    for r in at.join(names, "id").groupBy("part").agg(F.sum("size").alias("size")).collect():  # k rows
        sizes[r["part"]] = r["size"]
    cap = largest(sizes, k, alpha)
    cells = (names.agg(F.max("cell")).first()[0] + 1) if sizes.sum() else 0
    for _ in range(passes):
        saved, ids, parts = 0, np.zeros(0, np.int64), np.zeros(0, np.int32)
        v = cut_lineage(names.join(at, "id").repartition("cell").sortWithinPartitions("cell", "id"), "cells-v")
        e = graph.edges.join(names.select(F.col("id").alias("src"), "cell"), "src").join(at.select(F.col("id").alias("dst"), F.col("part").alias("to")), "dst")
        e = cut_lineage(e.repartition("cell").sortWithinPartitions("cell", "src", "dst"), "cells-e")
        for c in range(cells):
            held = v.where(F.col("cell") == c).select("id", "size", "part").toArrow().sort_by("id")
            ties = e.where(F.col("cell") == c).select("src", "dst", "w", "to").limit(MOST_EDGES + 1).toArrow()
            if ties.num_rows > MOST_EDGES:
                raise ValueError(f"a cell has more than {MOST_EDGES} directed edges: use smaller cells")
            own, size, part = (held.column(x).to_numpy() for x in ("id", "size", "part"))
            src, dst, w, to = (ties.column(x).to_numpy() for x in ("src", "dst", "w", "to"))
            by = np.lexsort((dst, src))
            src, dst, w, to = src[by], dst[by], w[by], to[by].copy()
            if len(ids):  # moved by cells before this one
                near = np.minimum(np.searchsorted(ids, dst), len(ids) - 1)
                to = np.where(ids[near] == dst, parts[near], to)
            near = np.searchsorted(own, dst)
            near[own[np.minimum(near, len(own) - 1)] != dst] = -1
            after = part.copy()
            held, outer = cell_of(own, size, np.searchsorted(own, src), near, w, to, k)
            saved += refine_cell(held, after, k, cap, sizes, outer)
            gone = after != part
            ids, parts = np.concatenate((ids, own[gone])), np.concatenate((parts, after[gone]))
            by = np.argsort(ids)
            ids, parts = ids[by], parts[by]
        for df in (v, e):
            release(df)
        if len(ids):
            rows = graph.spark.createDataFrame(pa.table({"id": ids, "now": parts.astype(np.int32)}), "id long, now int")
            at = cut_lineage(at.join(rows, "id", "left").select("id", F.coalesce("now", "part").alias("part")), "cells-at")
        if not saved:
            break
    return at


def refine_level(graph: Graph, assignment: DataFrame, k: int, alpha: float, passes: int = 4, cell: int = CELL) -> DataFrame:
    """(id, part): `refine` of a graph of any size, as arrays where it fits."""
    if not arrays.fits(graph, graph.vertices.count()):
        return refine_joined(graph, assignment, k, alpha, passes, cell)
    g = arrays.read(graph)
    return as_frame(graph, g, refine(top_of(g), placed(g, assignment), k, alpha, passes, cell))


def placed(g: arrays.Arrays, assignment: DataFrame) -> np.ndarray:
    rows = assignment.select("id", F.col("part").cast("int")).toArrow()  # as many as the checked graph has vertices
    part = np.zeros(len(g), np.int32)
    part[arrays.places(g.ids, rows.column("id").to_numpy())] = rows.column("part").to_numpy()
    return part


def as_frame(graph: Graph, g: arrays.Arrays, part: np.ndarray) -> DataFrame:
    return graph.spark.createDataFrame(pa.table({"id": g.ids, "part": part.astype(np.int32)}), "id long, part int")


def top_of(g: arrays.Arrays) -> TopGraph:
    return TopGraph(g.ids, g.sizes, g.start, g.near, g.w)


def swap_round(graph: Graph, at: DataFrame, number: int, room: float) -> DataFrame:
    """(id, to, gain): moves that lower the cut by the sum of their gains. A vertex wishes for the part it is tied to most, and moves only if none of its neighbours wishes more; between two parts as much goes one way
    as the other, and `room` more."""
    sized = at.join(graph.vertices.select("id", "size"), "id")
    ties = graph.edges.join(at.select(F.col("id").alias("dst"), F.col("part").alias("to")), "dst").groupBy(F.col("src").alias("id"), "to").agg(F.sum("w").alias("k"))
    both = sized.join(ties, "id")
    own = F.coalesce(F.max(F.when(F.col("to") == F.col("part"), F.col("k"))), F.lit(0))
    away = F.max(F.when(F.col("to") != F.col("part"), F.struct("k", (-F.col("to")).alias("to"))))
    wishes = both.groupBy("id", "part", "size").agg(own.alias("own"), away.alias("best")).select("id", "part", "size", (-F.col("best.to")).alias("to"), (F.col("best.k") - F.col("own")).alias("gain")).where("gain > 0")
    wishes = cut_lineage(wishes.withColumn("rank", F.struct("gain", spread("id", number).alias("drawn"), "id")), "wishes")
    near = graph.edges.join(wishes.select(F.col("id").alias("src")), "src", "left_semi").join(wishes.select(F.col("id").alias("dst"), F.col("rank").alias("other")), "dst").groupBy(F.col("src").alias("id")).agg(F.max("other").alias("other"))
    free = cut_lineage(wishes.join(near, "id", "left").where("other IS NULL OR rank > other").select("id", "part", "size", "to", "gain"), "free-wishes")
    flows = {(r["part"], r["to"]): r["size"] for r in free.groupBy("part", "to").agg(F.sum("size").alias("size")).collect()}  # a row for two parts
    most = graph.spark.createDataFrame([(a, b, float(min(n, flows.get((b, a), 0) + room))) for (a, b), n in flows.items()], "part int, to int, most double")
    order = Window.partitionBy("part", "to").orderBy(F.desc("gain"), "id").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return free.withColumn("sum", F.sum("size").over(order)).join(F.broadcast(most), ["part", "to"]).where("sum <= most").select("id", "to", "gain")


def swaps(g: arrays.Arrays, part: np.ndarray, k: int, number: int, room: float) -> tuple[np.ndarray, np.ndarray]:
    """(places, parts to move to): the moves of `swap_round`."""
    ties = np.zeros((len(g), k), np.int64)
    np.add.at(ties, (g.rows, part[g.near]), g.w)
    at = np.arange(len(g))
    own = ties[at, part]
    ties[at, part] = -1
    to = np.argmax(ties, axis=1)  # the least part of equal ones
    gain = np.where(ties[at, to] > 0, ties[at, to] - own, 0)
    del ties
    wish = np.flatnonzero(gain > 0)
    drawn = arrays.mixed(g.ids[wish] + number * STRIDE) // 1024
    rank = np.zeros(len(g), np.int64)
    rank[wish[np.lexsort((g.ids[wish], drawn, gain[wish]))]] = np.arange(1, len(wish) + 1)
    other = np.zeros(len(g), np.int64)
    meet = (rank[g.rows] > 0) & (rank[g.near] > rank[g.rows])
    other[g.rows[meet]] = 1
    free = wish[other[wish] == 0]
    free = free[np.lexsort((g.ids[free], -gain[free]))]
    flow = part[free].astype(np.int64) * k + to[free]
    flows = {int(f): int(g.sizes[free[flow == f]].sum()) for f in np.unique(flow)}  # a row for two parts
    moved = [np.zeros(0, np.int64)]
    for f, n in flows.items():
        those = free[flow == f]
        moved.append(those[np.cumsum(g.sizes[those]) <= float(min(n, flows.get(f % k * k + f // k, 0) + room))])
    moved = np.concatenate(moved)
    return moved, to[moved]


def refine_arrays(g: arrays.Arrays, part: np.ndarray, k: int, alpha: float = 0.01, rounds: int = 8) -> np.ndarray:
    """`refine_relational` of a graph that fits one machine, with the same parts."""
    sizes = lambda p: arrays.summed(p, g.sizes, k)
    now = sizes(part)
    total = int(now.sum())
    cap = max((1 + alpha) * total / k, float(-(-total // k)))
    for i in range(1, rounds + 1):
        moved, to = swaps(g, part, k, i, max(0.0, cap - int(now.max())) / max(1, k - 1))
        if not len(moved):
            break
        after = part.copy()
        after[moved] = to
        then = sizes(after)
        if then.max() > max(cap, now.max()):
            break
        part, now = after, then
    return part


def refine_relational(graph: Graph, assignment: DataFrame, k: int, alpha: float = 0.01, rounds: int = 8, most_edges: int | None = None) -> DataFrame:
    """(id, part) by rounds of swaps as joins and sums, or as arrays of up to `most_edges` directed edges. A round that would take a part above both (1 + alpha) of the share and the largest part so far isn't kept, so neither the
    cut nor that bound ever rises."""
    if k <= MOST_PARTS and arrays.fits(graph, graph.vertices.count(), most_edges):
        g = arrays.read(graph)
        return as_frame(graph, g, refine_arrays(g, placed(g, assignment), k, alpha, rounds))
    sizes = lambda at: [r["size"] for r in at.join(graph.vertices.select("id", "size"), "id").groupBy("part").agg(F.sum("size").alias("size")).collect()]  # noqa: E731  k rows
    graph = Graph(cut_lineage(graph.vertices, "refined-v"), cut_lineage(graph.edges, "refined-e"))  # every round reads them several times
    at = cut_lineage(assignment.select("id", F.col("part").cast("int").alias("part")), "refined")
    now = sizes(at)
    total = sum(now)
    cap = max((1 + alpha) * total / k, float(-(-total // k)))
    for i in range(1, rounds + 1):
        moves = cut_lineage(swap_round(graph, at, i, max(0.0, cap - max(now)) / max(1, k - 1)), "swaps")
        if not moves.limit(1).count():
            break
        after = cut_lineage(at.join(moves.select("id", "to"), "id", "left").select("id", F.coalesce("to", "part").alias("part")), "refined")
        then = sizes(after)
        if max(then) > max(cap, max(now)):
            break
        at, now = after, then
    return at


def kl_refine(graph: Graph, assignment: DataFrame, k: int, alpha: float = 0.01, passes: int = 4, most: int = CELL) -> DataFrame:
    """(id, part) refined, the cut never rises: rounds of swaps of many vertices at once, then passes of moves and of tentative swaps in cells of up to `most` vertices; a pass of swaps looks at the LOOK best of
    each side and ends after PATIENCE without a gain. The same steps at any size, as arrays or by joins."""
    if k > MOST_PARTS or not arrays.fits(graph, graph.vertices.count()):
        return refine_joined(graph, refine_relational(graph, assignment, k, alpha), k, alpha, passes, most)
    g = arrays.read(graph)
    part = refine_arrays(g, placed(g, assignment), k, alpha)
    g._rows = None
    return as_frame(graph, g, refine(top_of(g), part, k, alpha, passes, most))
