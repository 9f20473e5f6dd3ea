"""Sessions and lineage cuts."""

from __future__ import annotations

import atexit
import os
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_paths: list[tuple[SparkSession, str]] = []


def local_session(cores: str = "*", shuffle_partitions: int = 8, name: str = "graphcarve") -> SparkSession:
    """A session for tests and the bench; on a cluster the submitted session is used as it is."""
    return (
        SparkSession.builder.master(f"local[{cores}]")
        .appName(name)
        .config("spark.sql.shuffle.partitions", str(shuffle_partitions))
        .config("spark.driver.memory", os.environ.get("GRAPHCARVE_DRIVER_MEMORY", "8g"))
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )


def measured_broadcasts(spark: SparkSession) -> None:
    """From now on a join side is broadcast only if its exchange has been measured to be small, and never by its estimate: that knows nothing of the rows that explode() adds, so a graph of
    nine million edges counts as the few MB of its key columns. The limit stays the session's. A runtime setting."""
    planned, measured = "spark.sql.autoBroadcastJoinThreshold", "spark.sql.adaptive.autoBroadcastJoinThreshold"
    limit = spark.conf.get(planned)
    if limit == "-1":
        return
    if spark.conf.get(measured, None) is None:
        spark.conf.set(measured, limit)
    spark.conf.set(planned, "-1")


def shared_folder(spark: SparkSession) -> str:
    """spark.checkpoint.dir, which all machines see. A folder of our own only where that is unset and all runs in this one process: on a cluster each executor would write to its own disk."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if not folder:
        if not spark.sparkContext.master.split("[")[0] == "local":
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        folder = f"file://{tempfile.gettempdir()}/graphcarve-shared-{os.getuid()}"
    return folder.rstrip("/")


def new_path(spark: SparkSession, name: str) -> str:
    """A fresh path in the shared folder, removed when the driver ends."""
    if not _paths:
        atexit.register(_remove_all)
    path = f"{shared_folder(spark)}/graphcarve/{name}-{uuid.uuid4().hex}"
    _paths.append((spark, path))
    return path


def cut_lineage(df: DataFrame, name: str) -> DataFrame:
    """The rows as Parquet in the shared folder: a long loop restarts from here, and lost executors cost nothing."""
    spark = df.sparkSession
    path = new_path(spark, name)
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.graphcarve_path = path
    return out


def release(df: DataFrame) -> None:
    """Deletes a table made by cut_lineage that no plan needs any more."""
    if path := getattr(df, "graphcarve_path", None):
        _delete(df.sparkSession, path)


def _delete(spark: SparkSession, path: str) -> None:
    target = spark._jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark._jsc.hadoopConfiguration()).delete(target, True)


def _remove_all() -> None:
    for spark, path in _paths:
        try:
            _delete(spark, path)
        except Exception:  # the session has gone: its folder is the cluster's to clean
            return
