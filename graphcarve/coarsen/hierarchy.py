"""Levels: propagate, contract, and again, until the top graph is small enough."""

from __future__ import annotations

from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphcarve.coarsen import arrays
from graphcarve.coarsen.contract import capped, contract, split_disconnected
from graphcarve.coarsen.matching import heavy_matching, siblings
from graphcarve.coarsen.propagate import RoundStats, propagate
from graphcarve.graph.model import Graph
from graphcarve.session import cut_lineage
from graphcarve.specs import CoarsenSpec


@dataclass
class Level:
    number: int
    graph: Graph
    vertices: int
    up: DataFrame | None = None  # (id, parent) to the next level
    rounds: list[RoundStats] = field(default_factory=list)


@dataclass
class Hierarchy:
    levels: list[Level]

    @property
    def top(self) -> Graph:
        return self.levels[-1].graph

    def rounds(self) -> list[RoundStats]:
        return [r for level in self.levels for r in level.rounds]

    def membership(self) -> DataFrame:
        """(level, id, parent) of all maps."""
        maps = [level.up.select(F.lit(level.number).alias("level"), "id", "parent") for level in self.levels if level.up is not None]
        out = maps[0]
        for m in maps[1:]:
            out = out.unionByName(m)
        return out


def build_hierarchy(graph: Graph, k: int, spec: CoarsenSpec = CoarsenSpec()) -> Hierarchy:
    """Stops at the vertex threshold, at the level limit, or before a level that would be too small to carve k parts from. A level that communities shrink too little is matched instead, if the
    choices say so, and stops the coarsening if that doesn't help either, as with many components. Levels that fit one machine are worked on as arrays, with the same result."""
    current = Graph(cut_lineage(graph.vertices, "vertices-0"), cut_lineage(graph.edges.repartition("src"), "edges-0"))
    total = current.vertices.agg(F.sum("size")).first()[0] or 0
    least = spec.min_top if spec.min_top is not None else 4 * k
    cap = None if spec.atom_cap is None else max(1.0, spec.atom_cap * total / k)
    levels = [Level(0, current, current.vertices.count())]
    held: arrays.Arrays | None = None
    joined = False
    while levels[-1].vertices > spec.threshold(k) and len(levels) <= spec.max_levels:
        here = levels[-1]
        most = (1 - spec.min_shrink) * here.vertices
        if held is None and not spec.split_disconnected and not joined and arrays.fits(here.graph, here.vertices):
            held = arrays.read(here.graph)
        above, up = (None, None) if held is None else _level_of_arrays(held, here, spec, cap, most)
        if above is not None:
            if len(above) < least or len(above) > most:
                break
            held = above
            here.up = cut_lineage(graph.spark.createDataFrame(up, "id long, parent long"), f"up-{here.number}")
            # the next level's graph by joins, in case it is asked for: the arrays are all that the coarsening itself needs
            levels.append(Level(here.number + 1, contract(here.graph, here.up.withColumnRenamed("parent", "label"))[0], len(held)))
            continue
        if held is not None:  # scores too long for arrays, here and on all levels above
            joined = True
            if here.number:
                here.graph = _written(graph.spark, held, here.number)
            held = None
        upper, up, n = _level_of_joins(here, spec, cap, most)
        if n < least or n > most:
            break
        here.up = up
        levels.append(Level(here.number + 1, Graph(upper.vertices, cut_lineage(upper.edges.repartition("src"), f"edges-{here.number + 1}")), n))
    if held is not None and len(levels) > 1:
        levels[-1].graph = _written(graph.spark, held, levels[-1].number)
    return Hierarchy(levels)


def _written(spark: SparkSession, g: arrays.Arrays, number: int) -> Graph:
    frames = arrays.frames(spark, g)
    return Graph(cut_lineage(frames.vertices, f"vertices-{number}"), cut_lineage(frames.edges, f"edges-{number}"))


def _level_of_joins(here: Level, spec: CoarsenSpec, cap: float | None, most: float) -> tuple[Graph, DataFrame, int]:
    """The upper graph, of which the vertices are written, the map to it, written, and its number of vertices."""
    labels, here.rounds = propagate(here.graph, spec, here.number)
    if cap is not None:
        labels = capped(here.graph, labels, cap)
    if spec.split_disconnected:
        labels = split_disconnected(here.graph, labels)
    for again in (False, True):
        upper, up = contract(here.graph, labels)
        up = cut_lineage(up, f"up-{here.number}")
        vertices = cut_lineage(upper.vertices, f"vertices-{here.number + 1}")
        n = vertices.count()
        if n <= most or again or not spec.match_stalled or cap is None:
            break
        labels = siblings(here.graph, heavy_matching(here.graph, most=cap), cap)
    return Graph(vertices, upper.edges), up, n


def _level_of_arrays(g: arrays.Arrays, here: Level, spec: CoarsenSpec, cap: float | None, most: float) -> tuple[arrays.Arrays | None, pa.Table | None]:
    """The upper graph and the map to it, or nothing if `arrays.scores` gives none."""
    found = arrays.propagated(g, spec, here.number)
    if found is None:
        return None, None
    labels, was, here.rounds = found
    if cap is not None:
        labels = arrays.capped(g, labels, was, cap)
    upper, up = arrays.contracted(g, labels)
    del labels, was, found
    if len(upper) > most and spec.match_stalled and cap is not None:
        upper, up = arrays.contracted(g, arrays.siblings(g, *arrays.matched(g, cap), cap))
    return upper, pa.table({"id": g.ids, "parent": upper.ids[up]})


def level_stats(hierarchy: Hierarchy) -> DataFrame:
    """(level, vertices, shrink, rounds, stable): one row a level."""
    spark = hierarchy.top.spark
    rows, before = [], None
    for level in hierarchy.levels:
        last = level.rounds[-1].stable if level.rounds else None
        rows.append((level.number, level.vertices, None if before is None else 1 - level.vertices / before, len(level.rounds), last))
        before = level.vertices
    return spark.createDataFrame(rows, "level int, vertices long, shrink double, rounds int, stable double")
