"""Undirected weighted graphs as two DataFrames."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from graphcarve.session import measured_broadcasts

VERTICES = T.StructType([T.StructField(c, T.LongType()) for c in ("id", "size", "internal_w")])
EDGES = T.StructType([T.StructField(c, T.LongType()) for c in ("src", "dst", "w")])


@dataclass(frozen=True)
class Graph:
    """vertices(id, size, internal_w): size counts original vertices, internal_w the edge weight swallowed by contraction.
    edges(src, dst, w): both directions, no loops, one row for an ordered pair."""

    vertices: DataFrame
    edges: DataFrame

    @property
    def spark(self) -> SparkSession:
        return self.edges.sparkSession

    def persist(self) -> Graph:
        """Edges stay where they are for all rounds of a level: hashed by source once. MEMORY_AND_DISK, recomputed from lineage if lost."""
        return Graph(self.vertices.persist(), self.edges.repartition("src").persist())

    def unpersist(self) -> None:
        self.vertices.unpersist()
        self.edges.unpersist()


def canonical_pairs(df: DataFrame, u: str = "u", v: str = "v", w: str | None = None) -> DataFrame:
    """(u, v, w) with u < v: loops, nulls and weights not above 0 dropped, repeated pairs summed."""
    weight = F.col(w).cast("long") if w else F.lit(1).cast("long")
    pairs = df.select(F.least(u, v).cast("long").alias("u"), F.greatest(u, v).cast("long").alias("v"), weight.alias("w"), (F.col(u).isNotNull() & F.col(v).isNotNull()).alias("whole"))
    return pairs.where("whole AND u <> v AND w > 0").groupBy("u", "v").agg(F.sum("w").alias("w"))


def symmetrize(pairs: DataFrame) -> DataFrame:
    """Both directions by one generator over the rows; no second pass over the pairs."""
    both = F.array(F.struct(F.col("u").alias("src"), F.col("v").alias("dst")), F.struct(F.col("v").alias("src"), F.col("u").alias("dst")))
    return pairs.select(F.explode(both).alias("e"), "w").select("e.src", "e.dst", "w")


def graph_from(df: DataFrame, u: str = "u", v: str = "v", w: str | None = None, vertices: DataFrame | None = None) -> Graph:
    """A graph from any two key columns; `vertices` (id) adds isolated ones."""
    measured_broadcasts(df.sparkSession)
    edges = symmetrize(canonical_pairs(df, u, v, w))
    ids = edges.select(F.col("src").alias("id"))
    if vertices is not None:
        ids = ids.unionByName(vertices.select(F.col("id").cast("long").alias("id")))
    return Graph(unit_vertices(ids), edges)


def unit_vertices(ids: DataFrame) -> DataFrame:
    return ids.where("id IS NOT NULL").distinct().select("id", F.lit(1).cast("long").alias("size"), F.lit(0).cast("long").alias("internal_w"))


def graph_of_sql(spark: SparkSession, statement: str) -> Graph:
    """A graph from a statement that returns u, v and perhaps w."""
    df = spark.sql(statement)
    return graph_from(df, "u", "v", "w" if "w" in df.columns else None)


def from_lists(spark: SparkSession, edges: list[tuple], sizes: dict[int, int] | None = None) -> Graph:
    """Small graphs for tests: (u, v[, w]) and vertex sizes."""
    pairs = spark.createDataFrame([(int(e[0]), int(e[1]), int(e[2]) if len(e) > 2 else 1) for e in edges], "u long, v long, w long")
    g = graph_from(pairs, w="w", vertices=spark.createDataFrame([(int(i),) for i in sizes or {}], "id long"))
    if not sizes:
        return g
    given = spark.createDataFrame([(int(i), int(s)) for i, s in sizes.items()], "id long, given long")
    return Graph(g.vertices.join(given, "id", "left").select("id", F.coalesce("given", "size").alias("size"), "internal_w"), g.edges)


def undirected(graph: Graph) -> DataFrame:
    """(u, v, w) with each edge once."""
    return graph.edges.where("src < dst").select(F.col("src").alias("u"), F.col("dst").alias("v"), "w")


def adjacency(graph: Graph) -> DataFrame:
    """(id, neighbours array<struct<dst, w>>), for those who want lists; no method here exchanges them."""
    lists = graph.edges.groupBy("src").agg(F.sort_array(F.collect_list(F.struct("dst", "w"))).alias("neighbours"))
    empty = F.array().cast("array<struct<dst: bigint, w: bigint>>")
    return graph.vertices.select("id").join(lists.withColumnRenamed("src", "id"), "id", "left").withColumn("neighbours", F.coalesce("neighbours", empty))


def validate(graph: Graph) -> list[str]:
    """What is wrong with a graph: names and types, loops, weights, repeated or one-way pairs, edges without vertices, repeated ids."""
    faults = [f"{name}: {have.simpleString()}" for name, have, want in (("vertices", graph.vertices.schema, VERTICES), ("edges", graph.edges.schema, EDGES)) if [(f.name, f.dataType) for f in have] != [(f.name, f.dataType) for f in want]]
    if faults:
        return faults
    e = graph.edges
    tests = {
        "loops": e.where("src = dst"),
        "weights not above 0": e.where("w IS NULL OR w <= 0"),
        "repeated pairs": e.groupBy("src", "dst").count().where("count > 1"),
        "one-way pairs": e.join(e.select(F.col("dst").alias("src"), F.col("src").alias("dst"), F.col("w").alias("w")), ["src", "dst", "w"], "left_anti"),
        "edges without vertices": e.join(graph.vertices.select(F.col("id").alias("src")), "src", "left_anti"),
        "repeated ids": graph.vertices.groupBy("id").count().where("count > 1"),
        "sizes below 1": graph.vertices.where("size IS NULL OR size < 1"),
    }
    return [what for what, bad in tests.items() if bad.limit(1).count()]


def encode_sides(df: DataFrame, left: str, right: str) -> DataFrame:
    """(u, v) with the two sides of a bipartite table kept apart: 2 * left and 2 * right + 1."""
    return df.select((2 * F.col(left).cast("long")).alias("u"), (2 * F.col(right).cast("long") + 1).alias("v"))


def ranked(ids: DataFrame, width: int = 1 << 20) -> DataFrame:
    """(id, rank): dense ranks from 0 in id order without a single-partition window: rows are ranked within blocks of the id range and block counts are summed."""
    from pyspark.sql import Window

    blocks = ids.select("id").distinct().withColumn("block", F.floor(F.col("id") / width))
    counts = blocks.groupBy("block").agg(F.count("*").alias("n"))
    before = F.coalesce(F.sum("n").over(Window.orderBy("block").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    offsets = counts.select("block", before.alias("offset"))  # one row for `width` ids
    inner = F.row_number().over(Window.partitionBy("block").orderBy("id"))
    return blocks.withColumn("inner", inner).join(offsets, "block").select("id", (F.col("offset") + F.col("inner") - 1).cast("long").alias("rank"))


def renumber(graph: Graph) -> tuple[Graph, DataFrame]:
    """The graph on ids 0..n-1, and the map (id, rank)."""
    names = ranked(graph.vertices)
    src, dst = (names.select(F.col("id").alias(c), F.col("rank").alias(f"{c}_rank")) for c in ("src", "dst"))
    edges = graph.edges.join(src, "src").join(dst, "dst").select(F.col("src_rank").alias("src"), F.col("dst_rank").alias("dst"), "w")
    return Graph(graph.vertices.join(names, "id").select(F.col("rank").alias("id"), "size", "internal_w"), edges), names


def filter_edges(graph: Graph, condition: str) -> Graph:
    """Edges for which a condition on src, dst, w holds in both directions; all vertices stay."""
    kept = undirected(graph).select(F.col("u").alias("src"), F.col("v").alias("dst"), "w").where(condition)
    return Graph(graph.vertices, symmetrize(kept.select(F.col("src").alias("u"), F.col("dst").alias("v"), "w")))


def filter_degree(graph: Graph, low: int = 0, high: int | None = None) -> Graph:
    """The subgraph of vertices whose number of neighbours lies in [low, high]."""
    degrees = graph.vertices.select("id").join(graph.edges.groupBy(F.col("src").alias("id")).count(), "id", "left").fillna(0)
    fit = degrees.where(F.col("count") >= low) if high is None else degrees.where(F.col("count").between(low, high))
    return induced(graph, fit.select("id"))


def induced(graph: Graph, ids: DataFrame) -> Graph:
    """The subgraph on the given ids."""
    ids = ids.select("id").distinct()
    edges = graph.edges.join(ids.withColumnRenamed("id", "src"), "src", "left_semi").join(ids.withColumnRenamed("id", "dst"), "dst", "left_semi")
    return Graph(graph.vertices.join(ids, "id", "left_semi"), edges.select("src", "dst", "w"))


def remove(graph: Graph, ids: DataFrame) -> Graph:
    """The subgraph without the given ids, as after carving a part."""
    ids = ids.select("id").distinct()
    edges = graph.edges.join(ids.withColumnRenamed("id", "src"), "src", "left_anti").join(ids.withColumnRenamed("id", "dst"), "dst", "left_anti")
    return Graph(graph.vertices.join(ids, "id", "left_anti"), edges.select("src", "dst", "w"))
