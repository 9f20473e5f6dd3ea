"""Classic multilevel k-way partitioning: heavy-edge matching, an initial partition, refinement on the way back."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphcarve.baselines.refine import refine, refine_level, top_of
from graphcarve.carve.driver import carve
from graphcarve.carve.pack import bundles
from graphcarve.carve.topgraph import MOST_VERTICES, TopGraph, to_csr
from graphcarve.coarsen import arrays
from graphcarve.coarsen.contract import contract
from graphcarve.coarsen.matching import heavy_matching, siblings
from graphcarve.graph.model import Graph
from graphcarve.session import cut_lineage
from graphcarve.specs import CarveSpec


def _carved(top: TopGraph, k: int, alpha: float) -> np.ndarray:
    part = np.zeros(len(top), np.int64)
    for i, members in enumerate(carve(top, k, alpha, CarveSpec(start_limit=8), local=True)):
        part[members] = i
    return refine(top, part, k, alpha)


def _of_arrays(spark: SparkSession, held: arrays.Arrays, k: int, alpha: float, stop: int, max_levels: int, most: int, heaviest: float) -> DataFrame:
    """The same without a job for a level: of each level only the map to the next is kept, and the graph if it will be refined."""
    ids, ups, tops = held.ids, [], []
    while len(held) > stop and len(ups) < max_levels:
        label, free = arrays.matched(held, heaviest)
        if len(np.unique(label)) > 0.95 * len(held):
            label = arrays.siblings(held, label, free, heaviest)
        above, up = arrays.contracted(held, label)
        if len(above) > 0.95 * len(held):
            break
        tops.append(top_of(held))
        ups.append(up)
        held = above
    if len(held) > most:
        named = bundles(_written(arrays.frames(spark, held)), k).toArrow()
        label = np.empty(len(held), np.int32)
        label[arrays.places(held.ids, named.column("id").to_numpy())] = arrays.places(held.ids, named.column("label").to_numpy())
        above, up = arrays.contracted(held, label)
        tops.append(top_of(held))
        ups.append(up)
        held = above
    if len(held) > min(most, MOST_VERTICES):
        raise ValueError(f"the top graph has more than {min(most, MOST_VERTICES)} vertices: coarsen further, or use grow_frame")
    part = _carved(top_of(held), k, alpha)
    while ups:
        part = refine(tops.pop(), part[ups.pop()], k, alpha)
    return spark.createDataFrame(pa.table({"id": ids, "part": part.astype(np.int32)}), "id long, part int")


def _written(graph: Graph) -> Graph:
    return Graph(cut_lineage(graph.vertices, "ml-v"), cut_lineage(graph.edges, "ml-e"))


def multilevel_partition(graph: Graph, k: int, alpha: float = 0.01, stop_at: int | None = None, max_levels: int = 20, most: int = MOST_VERTICES) -> DataFrame:
    """(id, part). Components that are still too many for one machine are tied together to bundles. All levels are refined, those that fit one machine as arrays and others by joins, with the same parts."""
    stop = stop_at or max(200, 20 * k)
    total = graph.vertices.agg(F.sum("size")).first()[0] or 0
    levels, ups = [_written(graph)], []
    n = levels[0].vertices.count()
    heaviest = max(1.0, total / k / 2)
    while n > stop and len(ups) < max_levels and not arrays.fits(levels[-1], n):
        labels = heavy_matching(levels[-1], most=heaviest)
        m = labels.select("label").distinct().count()
        if m > 0.95 * n:  # as around hubs, where a matching takes one edge of each
            labels = siblings(levels[-1], labels, heaviest)
            m = labels.select("label").distinct().count()
            if m > 0.95 * n:
                break
        upper, up = contract(levels[-1], labels)
        levels.append(_written(upper))
        ups.append(cut_lineage(up, "ml-up"))
        n = m
    if arrays.fits(levels[-1], n):
        at = _of_arrays(graph.spark, arrays.read(levels[-1]), k, alpha, stop, max_levels - len(ups), most, heaviest)
    else:
        if n > most:  # many components: matching finds no more pairs
            upper, up = contract(levels[-1], bundles(levels[-1], k))
            levels.append(_written(upper))
            ups.append(cut_lineage(up, "ml-up"))
        top = to_csr(levels[-1], min(most, MOST_VERTICES))
        part = _carved(top, k, alpha)
        at = graph.spark.createDataFrame([(int(i), int(p)) for i, p in zip(top.ids, part, strict=True)], "id long, part int")
    for level, up in zip(reversed(levels[:-1]), reversed(ups), strict=True):
        at = cut_lineage(up.join(at.withColumnRenamed("id", "parent"), "parent").select("id", "part"), "ml-part")
        at = refine_level(level, at, k, alpha)
    return at
