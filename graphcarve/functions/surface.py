"""Functions for SQL users."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import arrow_udf, pandas_udf, udtf

from graphcarve.carve.grow import grow
from graphcarve.carve.topgraph import TopGraph, to_csr
from graphcarve.graph.model import Graph
from graphcarve.specs import CarveSpec

# Type objects, since a type given as text needs a session when the module is imported.
WEIGHTED_TYPE = T.StructType([T.StructField(c, T.LongType()) for c in ("u", "v", "w")])
TRACE_TYPE = T.StructType([T.StructField("step", T.IntegerType()), *[T.StructField(c, T.LongType()) for c in ("id", "cut", "size")], T.StructField("psnc", T.DoubleType())])


@pandas_udf(T.DoubleType())
def snc_of(cuts: pd.Series, sizes: pd.Series) -> float:
    """Aggregate: the sum of cut / size over the parts of a group."""
    full = sizes > 0
    return float((cuts[full] / sizes[full]).sum())


@arrow_udf(T.DoubleType())
def cosine(a, b):
    """Of two float arrays; a check of the SQL expression."""
    import numpy as np
    import pyarrow as pa

    def one(x, y):
        if x is None or y is None:
            return None
        x, y = np.asarray(x, float), np.asarray(y, float)
        below = np.linalg.norm(x) * np.linalg.norm(y)
        return float(x @ y / below) if below else 0.0

    return pa.array([one(x, y) for x, y in zip(a.to_pylist(), b.to_pylist(), strict=True)], pa.float64())


def trace_function(top: TopGraph, spec: CarveSpec = CarveSpec()):
    """A table function (start, target, alpha) -> (step, id, cut, size, psnc) over a checked top graph."""

    @udtf(returnType=TRACE_TYPE)
    class GrowTrace:
        def eval(self, start: int, target: float, alpha: float):
            place = int(top.ids.searchsorted(start))
            for i, (v, c, s) in enumerate(grow(top, float(target), place, float(alpha), spec).trace):
                yield i, int(top.ids[v]), c, s, c / s

    return GrowTrace


@udtf(returnType=WEIGHTED_TYPE)
class AdjacencyLines:
    """Edges of an adjacency file given as text."""

    def eval(self, text: str):
        lines = [x.split() for x in (text or "").splitlines() if x and not x.startswith("%")]
        if not lines:
            return
        step = 2 if len(lines[0]) > 2 and lines[0][2].endswith("1") else 1
        for u, x in enumerate(lines[1:], 1):
            for i in range(0, len(x), step):
                yield u, int(x[i]), int(x[i + 1]) if step == 2 else 1


def register(spark: SparkSession, graph: Graph, assignment: DataFrame | None = None, trace: bool = False) -> None:
    """Views vertices, edges, assignment, and functions snc_of, cosine, adjacency_lines, and grow_trace if asked for."""
    graph.vertices.createOrReplaceTempView("vertices")
    graph.edges.createOrReplaceTempView("edges")
    if assignment is not None:
        assignment.createOrReplaceTempView("assignment")
    spark.udf.register("snc_of", snc_of)
    spark.udf.register("cosine", cosine)
    spark.udtf.register("adjacency_lines", AdjacencyLines)
    if trace:
        spark.udtf.register("grow_trace", trace_function(to_csr(graph)))


def cosine_sql(a: str, b: str) -> F.Column:
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda s, p: s + p)
    return dot(a, b) / F.sqrt(dot(a, a) * dot(b, b))
