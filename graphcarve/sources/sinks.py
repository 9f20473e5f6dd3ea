"""Writing results where downstream jobs can prune or join them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from graphcarve.graph.model import Graph
from graphcarve.layout.relocate import relocate


def save_partitioning(assignment: DataFrame, path: str) -> None:
    """(id, part) in folders by part, sorted by id, so that a job for one part reads only its folder."""
    assignment.repartition("part").sortWithinPartitions("part", "id").write.mode("overwrite").partitionBy("part").parquet(path)


def load_partitioning(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path).selectExpr("id", "CAST(part AS INT) AS part")


def save_layout(graph: Graph, assignment: DataFrame, k: int, path: str) -> None:
    """Edges in folders by their sender's part."""
    relocate(graph, assignment, k).write.mode("overwrite").partitionBy("part").parquet(path)


def save_edges_bucketed(graph: Graph, name: str, buckets: int) -> None:
    """A table whose joins and sums by source need no exchange."""
    graph.edges.write.mode("overwrite").bucketBy(buckets, "src").sortBy("src", "dst").saveAsTable(name)


def start_sink(stream: DataFrame, mode: str, checkpoint: str, name: str):
    """A streaming query into an in-memory table, for small results; it ends when all that is there has been read."""
    return stream.writeStream.outputMode(mode).format("memory").queryName(name).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
