"""The top graph as arrays. Its size is checked: it is what coarsening has made small, never the input graph."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

from graphcarve.graph.model import Graph

MOST_VERTICES, MOST_EDGES = 50_000, 50_000_000


@dataclass(frozen=True)
class TopGraph:
    """Compressed rows: neighbours of vertex i are index[start[i]:start[i+1]]; ids ascend, so the least place is the least id."""

    ids: np.ndarray
    sizes: np.ndarray
    start: np.ndarray
    index: np.ndarray
    weights: np.ndarray

    def __len__(self) -> int:
        return len(self.ids)

    def neighbours(self, i: int) -> tuple[np.ndarray, np.ndarray]:
        a, b = self.start[i], self.start[i + 1]
        return self.index[a:b], self.weights[a:b]

    @property
    def rows(self) -> np.ndarray:
        """The vertex of each edge."""
        return np.repeat(np.arange(len(self)), np.diff(self.start))

    @property
    def degrees(self) -> np.ndarray:
        return np.bincount(self.rows, weights=self.weights, minlength=len(self)).astype(np.int64)


def to_csr(graph: Graph, most_vertices: int = MOST_VERTICES, most_edges: int = MOST_EDGES) -> TopGraph:
    v = graph.vertices.select("id", "size").limit(most_vertices + 1).toArrow()
    if v.num_rows > most_vertices:
        raise ValueError(f"the top graph has more than {most_vertices} vertices: coarsen further, or use grow_frame")
    e = graph.edges.limit(most_edges + 1).toArrow()
    if e.num_rows > most_edges:
        raise ValueError(f"the top graph has more than {most_edges} directed edges: coarsen further, or use grow_frame")
    return from_arrays(*(v.column(c).to_numpy() for c in ("id", "size")), *(e.column(c).to_numpy() for c in ("src", "dst", "w")))


def from_arrays(ids, sizes, src, dst, w) -> TopGraph:
    order = np.argsort(ids, kind="stable")
    ids, sizes = np.asarray(ids, np.int64)[order], np.asarray(sizes, np.int64)[order]
    a, b = np.searchsorted(ids, src), np.searchsorted(ids, dst)
    by = np.lexsort((b, a))
    start = np.concatenate(([0], np.cumsum(np.bincount(a, minlength=len(ids))))).astype(np.int64)
    return TopGraph(ids, sizes, start, b[by].astype(np.int64), np.asarray(w, np.int64)[by])
