"""Helpers shared by the corpus operators: table access, the shared folder, Arrow row maps."""

from __future__ import annotations

import ctypes
import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

#: Bytes of an Arrow batch on its way to a Python worker, and the session setting that holds them.
BATCH_BYTES = 4_000_000
_BATCH_BYTES = "spark.sql.execution.arrow.maxBytesPerBatch"
#: Paths of the intermediate tables written so far; empty where they were deleted.
_MADE: list[str] = []


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    """One of the given Parquet tables, through Spark's own reader."""
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share, from ``spark.checkpoint.dir``.

    Only where the setting is absent and all runs on one machine (tests) a temporary folder is made.
    """
    sc = spark.sparkContext
    folder = spark.conf.get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if not folder:
        if not sc.master.startswith("local") or sc.master.startswith("local-cluster"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        folder = tempfile.mkdtemp(prefix="checkpoints-")
    if not sc.getCheckpointDir():
        sc.setCheckpointDir(folder)
    return folder


def shared_path(spark: SparkSession, kind: str) -> str:
    """A fresh path below the shared folder."""
    return f"{shared_folder(spark).rstrip('/')}/{kind}-{uuid.uuid4().hex}"


def stored(df: DataFrame, kind: str) -> DataFrame:
    """Write a frame as a Parquet table in the shared folder and read it back.

    Unlike a checkpoint it is columnar and compressed; a lost executor only costs a re-read.
    """
    spark = df.sparkSession
    path = shared_path(spark, kind)
    _MADE.append(path)
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def made() -> int:
    """How many intermediate tables this process has written: a mark for ``release``."""
    return len(_MADE)


def release(spark: SparkSession, since: int, until: int | None = None) -> None:
    """Delete the intermediate tables written between two marks; nothing may read them any more."""
    until = len(_MADE) if until is None else until
    for path in _MADE[since:until]:
        if path:
            discard(spark, path)
    _MADE[since:until] = [""] * (until - since)


def discard(spark: SparkSession, path: str) -> None:
    """Delete a folder of the shared store."""
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def bounded_batches(spark: SparkSession) -> None:
    """Bound the Arrow batches that Python workers get by bytes, where the session leaves that open.

    Batches hold 10,000 rows otherwise, however long their texts are.
    """
    if spark.conf.get(_BATCH_BYTES, None) is None:
        spark.conf.set(_BATCH_BYTES, str(BATCH_BYTES))


def freed() -> None:
    """Give memory that a worker no longer uses back to the machine: idle workers live on."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # another C library
        pass


def map_batches(df: DataFrame, fn: Callable[[dict[str, list]], dict[str, list]], schema: str) -> DataFrame:
    """Apply ``fn`` (columns in, columns out) to every Arrow batch of a frame."""
    arrow = arrow_schema(schema)
    bounded_batches(df.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for start in range(0, batch.num_rows, 512):
                part = batch.slice(start, 512)
                out = fn({name: part.column(i).to_pylist() for i, name in enumerate(part.schema.names)})
                yield pa.RecordBatch.from_arrays([pa.array(out[f.name], f.type) for f in arrow], schema=arrow)
        freed()

    return df.mapInArrow(run, schema)


def type_of(df: DataFrame, column: str) -> str:
    """A column's type, for schemas that carry it on."""
    return df.select(column).schema[0].dataType.simpleString()


def arrow_schema(schema: str) -> pa.Schema:
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import _parse_datatype_string

    return to_arrow_schema(_parse_datatype_string(schema))
