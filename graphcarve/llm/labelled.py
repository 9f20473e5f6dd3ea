"""A bounded sample of labelled texts for the classifiers."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphcarve.llm.common import id_crc

#: Documented bound of what a classifier learns from: labelled ids of each class.
ROWS_PER_CLASS = 4000
#: Tasks that the sample is dealt to.
TASKS = 32


def held_out(modulus: int, remainder: int, key: str = "doc_id"):
    """True for rows that are never learnt from; false for a null id."""
    return F.coalesce(id_crc(key) % modulus == remainder, F.lit(False))


def sample(docs: DataFrame, labels: DataFrame, label: str, modulus: int, remainder: int, rows: int = ROWS_PER_CLASS) -> DataFrame:
    """(text, y) of at most `rows` labelled documents of each class, by a hash of the id, none of them held out.

    Ids are drawn from the narrow labels table first; that bounded list is broadcast, so only texts of the sample are shuffled, to deal them to TASKS tasks. Rows without an id, a text or a 0/1 label are not learnt
    from. Of rows that repeat an id one is, the least by a hash of its text. Whole texts are learnt from, however long.
    """
    usable = labels.select(F.col("doc_id").alias("_id"), F.col(label).cast("int").alias("y")).where(
        F.col("_id").isNotNull() & F.col("y").isin(0, 1) & ~held_out(modulus, remainder, "_id")
    )
    drawn = [usable.where(F.col("y") == y).distinct().orderBy(F.xxhash64("_id"), "_id").limit(rows) for y in (0, 1)]
    ids = drawn[0].unionByName(drawn[1])
    texts = docs.select(F.col("doc_id").alias("_id"), "text").where(F.col("text").isNotNull()).join(F.broadcast(ids), "_id").repartition(TASKS, "_id")
    return texts.groupBy("_id", "y").agg(F.min(F.struct(F.xxhash64("text"), "text")).alias("t")).select("t.text", "y")


def class_sizes(labels: DataFrame, label: str, modulus: int, remainder: int) -> dict[int, int]:
    """Rows of each class that may be learnt from, over the whole labels table."""
    got = labels.where(F.col(label).isin(0, 1) & ~held_out(modulus, remainder)).groupBy(F.col(label).cast("int").alias("y")).count().collect()
    return {0: 0, 1: 0} | {r["y"]: r["count"] for r in got}
