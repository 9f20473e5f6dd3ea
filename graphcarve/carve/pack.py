"""Tops with many small components. Only large components are carved; the small ones, isolated vertices among them, fill the parts up to their share without cutting an edge."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from graphcarve.carve.driver import carve, carved_frame
from graphcarve.carve.topgraph import MOST_VERTICES, to_csr
from graphcarve.coarsen.contract import contract
from graphcarve.coarsen.hierarchy import Hierarchy, Level
from graphcarve.graph.model import Graph, induced
from graphcarve.mining.components import components
from graphcarve.session import cut_lineage
from graphcarve.specs import CarveSpec


def prefix_sums(df: DataFrame, key: str, value: str) -> DataFrame:
    """df with `before`: the sum of the value over all rows of smaller keys (unique). Rows are range-sorted; only one sum a range is added up in one task."""
    ranged = cut_lineage(df.repartitionByRange(key).withColumn("_range", F.spark_partition_id()), "ranged")
    before = lambda w: w.rowsBetween(Window.unboundedPreceding, -1)
    sums = ranged.groupBy("_range").agg(F.sum(value).alias("_sum"))
    starts = sums.select("_range", F.coalesce(F.sum("_sum").over(before(Window.orderBy("_range"))), F.lit(0)).alias("_start"))
    inside = F.coalesce(F.sum(value).over(before(Window.partitionBy("_range").orderBy(key))), F.lit(0))
    return ranged.join(F.broadcast(starts), "_range").withColumn("before", F.col("_start") + inside).drop("_range", "_start")


def carve_and_fill(top: Graph, k: int, alpha: float, spec: CarveSpec, most: int = MOST_VERTICES, local: bool | None = None) -> tuple[DataFrame, list[list[int]]]:
    """(step, id) of the top's vertices, and the parts carved from its large components.

    A component is small if it is at most half of alpha times the share, or up to the share if that left more than `most` vertices to carve (parts may then exceed their share by half a component). Large components are carved into as few parts as their
    size fills; small ones are laid end to end, in the order of their ids, over the room that is left.
    """
    at = cut_lineage(components(top).join(top.vertices.select("id", "size"), "id"), "top-components")
    total = at.agg(F.sum("size")).first()[0] or 0
    share = total / k
    sizes = cut_lineage(at.groupBy("component").agg(F.sum("size").alias("size"), F.count("*").alias("vertices")), "component-sizes")
    limit = max(1.0, alpha * share / 2)
    if (sizes.where(F.col("size") > limit).agg(F.sum("vertices")).first()[0] or 0) > min(most, MOST_VERTICES):
        limit = share
    small = prefix_sums(sizes.where(F.col("size") <= limit), "component", "size")
    large = at.join(sizes.where(F.col("size") > limit).select("component"), "component", "left_semi").select("id")
    held = sizes.where(F.col("size") > limit).agg(F.sum("size")).first()[0] or 0
    carved: DataFrame | None = None
    parts: list[list[int]] = []
    taken = [0] * k
    if held:
        csr = to_csr(induced(top, large))
        parts = carve(csr, min(k, max(1, math.ceil(held / share - 1e-9)), len(csr)), alpha, spec, top.spark, local)
        carved = carved_frame(top.spark, csr, parts)
        for i, members in enumerate(parts):
            taken[i] = int(csr.sizes[members].sum()) if members else 0
    rooms, at_place = [], 0.0
    for i, t in enumerate(taken):  # k rows; a room is no longer than a share, so it meets two cells at most
        room = max(0.0, share - t)
        for cell in range(int(at_place // share), int((at_place + room) // share) + 1):
            rooms.append((i, cell, at_place, at_place + room))
        at_place += room
    rooms_frame = top.spark.createDataFrame(rooms, "step int, cell long, low double, high double")
    middle = F.col("before") + F.col("size") / 2
    placed = small.withColumn("middle", F.least(middle, F.lit(max(0.0, at_place - 0.25)))).withColumn("cell", F.floor(F.col("middle") / share))
    filled = placed.join(rooms_frame, "cell").where("middle >= low AND middle < high").select("component", "step")
    rows = at.join(filled, "component").select("step", "id")
    return (rows if carved is None else rows.unionByName(carved)), parts


#: Bundles of whole components in a share, at least.
BUNDLES = 64


def bundles(graph: Graph, k: int) -> DataFrame:
    """(id, label): components of up to a BUNDLES-th of the share are tied together, in the order of their ids, to bundles of about that size; all other vertices stay single. No edge is cut by that."""
    at = cut_lineage(components(graph).join(graph.vertices.select("id", "size"), "id"), "bundle-components")
    most = max(1.0, (at.agg(F.sum("size")).first()[0] or 0) / k / BUNDLES)
    sizes = at.groupBy("component").agg(F.sum("size").alias("size"))
    small = prefix_sums(sizes.where(F.col("size") <= most), "component", "size").select("component", F.floor(F.col("before") / most).alias("bundle"))
    names = small.groupBy("bundle").agg(F.min("component").alias("label"))
    return at.join(small.join(names, "bundle"), "component", "left").select("id", F.coalesce("label", "id").alias("label"))


def bundled(hierarchy: Hierarchy, k: int, most: int = MOST_VERTICES) -> Hierarchy:
    """A hierarchy whose top stayed above `most` vertices, as with many components, gets one more level of bundles."""
    here = hierarchy.levels[-1]
    if here.vertices <= most:
        return hierarchy
    upper, up = contract(here.graph, bundles(here.graph, k))
    here.up = cut_lineage(up, f"up-{here.number}")
    vertices = cut_lineage(upper.vertices, f"vertices-{here.number + 1}")
    edges = cut_lineage(upper.edges.repartition("src"), f"edges-{here.number + 1}")
    return Hierarchy([*hierarchy.levels, Level(here.number + 1, Graph(vertices, edges), vertices.count())])
