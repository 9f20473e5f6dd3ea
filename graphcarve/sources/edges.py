"""Edge sources: text lists, adjacency files, CSV, JSON and ORC, with explicit schemas."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

PAIR = "u long, v long"
WEIGHTED = "u long, v long, w long"


def read_edge_list(spark: SparkSession, path: str, sep: str = "\t", weighted: bool = False) -> DataFrame:
    """(u, v[, w]) from lines of ids; # starts a comment, as in the public network collections. One splittable scan."""
    return spark.read.csv(path, schema=WEIGHTED if weighted else PAIR, sep=sep, comment="#", ignoreLeadingWhiteSpace=True, ignoreTrailingWhiteSpace=True).where("u IS NOT NULL AND v IS NOT NULL")


def read_edges(spark: SparkSession, path: str, fmt: str, schema: str = PAIR) -> DataFrame:
    return spark.read.format(fmt).schema(schema).load(path)


def read_adjacency(spark: SparkSession, path: str) -> DataFrame:
    """(u, v, w) of an adjacency file: a first line `n m [code]`, then line i lists the neighbours of vertex i, each followed by a weight if the code's last digit is 1.
    Lines are numbered by file offset order with per-partition counts, so a large file is read by many tasks."""
    lines = spark.read.text(path).select("value", F.monotonically_increasing_id().alias("at"))
    lines = lines.where(~F.col("value").startswith("%"))
    head = lines.orderBy("at").limit(1).first()
    if head is None:
        return spark.createDataFrame([], WEIGHTED)
    code = (head["value"].split() + ["0"])[2:3] or ["0"]
    weighted = code[0].endswith("1")
    rest = lines.where(F.col("at") != head["at"]).withColumn("task", F.shiftright("at", 33))
    from pyspark.sql import Window

    counts = rest.groupBy("task").agg(F.count("*").alias("n"))  # one row a task
    before = F.coalesce(F.sum("n").over(Window.orderBy("task").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    starts = counts.select("task", before.alias("before"))
    inner = F.row_number().over(Window.partitionBy("task").orderBy("at"))
    numbered = rest.withColumn("inner", inner).join(F.broadcast(starts), "task").select((F.col("before") + F.col("inner")).cast("long").alias("u"), F.split(F.trim("value"), r"\s+").alias("x"))
    if not weighted:
        return numbered.select("u", F.explode("x").alias("v")).where("v <> ''").select("u", F.col("v").cast("long").alias("v"), F.lit(1).cast("long").alias("w"))
    pairs = F.transform(F.sequence(F.lit(0), F.expr("size(x) div 2") - 1), lambda i: F.struct(F.get("x", 2 * i).cast("long").alias("v"), F.get("x", 2 * i + 1).cast("long").alias("w")))
    return numbered.where("size(x) >= 2").select("u", F.explode(pairs).alias("p")).select("u", "p.v", "p.w")


class AdjacencySource(DataSource):
    """The same format as a batch source: spark.read.format("adjacency").load(path), for files that a task can open, a partition for each file."""

    @classmethod
    def name(cls) -> str:
        return "adjacency"

    def schema(self) -> str:
        return WEIGHTED

    def reader(self, schema) -> DataSourceReader:
        return AdjacencyReader(self.options)


class AdjacencyReader(DataSourceReader):
    def __init__(self, options):
        self.path = options["path"]

    def partitions(self):
        import glob

        return [InputPartition(p) for p in sorted(glob.glob(self.path))]

    def read(self, partition):
        with open(partition.value) as f:
            code, u = None, 0
            for line in f:
                if line.startswith("%"):
                    continue
                x = line.split()
                if code is None:
                    code = (x + ["0"])[2:3][0] if len(x) > 2 else "0"
                    continue
                u += 1
                step = 2 if code.endswith("1") else 1
                for i in range(0, len(x), step):
                    yield u, int(x[i]), int(x[i + 1]) if step == 2 else 1
