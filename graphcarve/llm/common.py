"""What the corpus operators share: words, hashes of ids, shared-folder tables, Arrow helpers."""

from __future__ import annotations

import os
from collections.abc import Callable, Iterable, Iterator
from pathlib import Path

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from graphcarve.session import cut_lineage as written
from graphcarve.session import new_path
from graphcarve.session import release as drop_written

__all__ = ["batch_of", "documents", "drop_written", "id_crc", "map_batches", "new_path", "tune", "words", "written"]

#: A word is a run of characters other than ASCII white space; Java, RE2 and bytes.split() agree on it.
SPACE = r"[\x20\x09-\x0D]+"
WORD = r"[^\x20\x09-\x0D]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Rows in an Arrow batch sent to Python, so that a batch of long texts fits a worker.
BATCH_ROWS = 256


def documents(spark: SparkSession, sf_dir: str, name: str = "documents") -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def tune(spark: SparkSession) -> SparkSession:
    """Runtime settings only: short Arrow batches, and the repository on the workers' path in local mode."""
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(BATCH_ROWS))
    root = str(Path(__file__).resolve().parents[2])
    path = spark.sparkContext.environment.get("PYTHONPATH", "")
    if root not in path.split(os.pathsep):
        spark.sparkContext.environment["PYTHONPATH"] = os.pathsep.join(filter(None, [path, root]))
    return spark


def words(text: Column | str) -> Column:
    """Array of the words of a text; empty for null."""
    text = F.col(text) if isinstance(text, str) else text
    return F.filter(F.split(F.coalesce(text, F.lit("")), SPACE), lambda w: w != "")


def ascii_words(text: str | None) -> list[bytes]:
    """UTF-8 words of a text. bytes.split() cuts at exactly the six white-space bytes meant here."""
    return text.encode("utf-8", "surrogatepass").split() if text else []


def id_crc(column: str = "doc_id") -> Column:
    return F.crc32(F.col(column).cast("string"))


def map_batches(df: DataFrame, make: Callable[[], Callable[[pa.RecordBatch], Iterable[pa.RecordBatch]]], schema: str) -> DataFrame:
    """mapInArrow with per-task state: make() runs once a task and returns what turns a batch into batches."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        step = make()
        for batch in batches:
            yield from step(batch)

    return df.mapInArrow(run, schema)


def batch_of(**columns: object) -> pa.RecordBatch:
    arrays = [c if isinstance(c, pa.Array) else pa.array(c) for c in columns.values()]
    return pa.RecordBatch.from_arrays(arrays, names=list(columns))
