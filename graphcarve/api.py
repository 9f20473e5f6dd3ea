"""The whole method: coarsen, carve, project."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame

from graphcarve.carve.driver import carve, carved_frame
from graphcarve.carve.pack import carve_and_fill
from graphcarve.carve.project import project, rebalance
from graphcarve.carve.topgraph import to_csr
from graphcarve.coarsen.hierarchy import Hierarchy, build_hierarchy
from graphcarve.graph.model import Graph
from graphcarve.session import cut_lineage
from graphcarve.specs import CarveSpec, CoarsenSpec


@dataclass
class Partitioning:
    assignment: DataFrame  # (id, part)
    k: int
    alpha: float
    hierarchy: Hierarchy | None = None
    parts: list[list[int]] = field(default_factory=list)


def partition(graph: Graph, k: int, alpha: float = 0.01, coarsen: CoarsenSpec = CoarsenSpec(), carving: CarveSpec = CarveSpec(), local: bool | None = None, repair: bool = False) -> Partitioning:
    """k parts of about equal size and small size-normalised cut. k is arbitrary, and so is the number of components. With `repair`, vertices leave parts above (1 + alpha) of the share."""
    hierarchy = build_hierarchy(graph, k, coarsen)
    if hierarchy.levels[-1].vertices > coarsen.threshold(k):  # coarsening stalled: there may be more components than a top can hold
        carved, parts = carve_and_fill(hierarchy.top, k, alpha, carving, coarsen.threshold(k), local)
    else:
        top = to_csr(hierarchy.top)
        parts = carve(top, k, alpha, carving, graph.spark, local)
        carved = carved_frame(graph.spark, top, parts)
    assignment = project(hierarchy, carved)
    if repair:
        assignment = rebalance(hierarchy.levels[0].graph, assignment, k, alpha)
    return Partitioning(cut_lineage(assignment, "assignment"), k, alpha, hierarchy, parts)
