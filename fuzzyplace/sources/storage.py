"""Intermediate tables in the folder that driver and executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """The session's ``spark.checkpoint.dir``; a temporary folder only where it is unset and all runs on one machine (tests)."""
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not folder:
        master = spark.sparkContext.master
        if not master.startswith("local") or master.startswith("local-cluster"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        folder = tempfile.mkdtemp(prefix="checkpoints-")
        spark.sparkContext.setCheckpointDir(folder)
    return folder


def stored(df: DataFrame, kind: str = "table", by: str | None = None) -> DataFrame:
    """Write a frame as Parquet in the shared folder and read it back, which cuts its lineage.

    ``by`` names a column of few values to split the table into folders by, so that scans can leave folders out.
    """
    path = f"{shared_folder(df.sparkSession).rstrip('/')}/{kind}-{uuid.uuid4().hex}"
    (df.write.partitionBy(by) if by else df.write).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path).select(df.columns)


def spread(df: DataFrame, *keys: str) -> DataFrame:
    """Rows dealt by keys to as many tasks as the session shuffles to: few bytes would be put in one task, whatever their rows cost."""
    return df.repartition(int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")), *keys)


def file_bytes(df: DataFrame) -> int:
    """Bytes of the files below a stored frame; only their listing is read."""
    folders = sorted({name.rpartition("/")[0] for name in df.inputFiles()})
    files = df.sparkSession.read.format("binaryFile").option("pathGlobFilter", "*.parquet").load(folders)
    return files.selectExpr("coalesce(sum(length), 0) as total").first()["total"]


def small(df: DataFrame, most: int = 100_000) -> DataFrame:
    """A frame marked for broadcast if it has no more rows than that; unmarked beyond."""
    return df.hint("broadcast") if df.limit(most + 1).count() <= most else df
