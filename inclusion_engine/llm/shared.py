"""What the operators share: written tables in the folder that all executors see, and settings."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..sources import tables
from ..sources.tables import forget, shared_folder

__all__ = ["forget", "partitions", "shared_folder", "small_batches", "table", "written"]

#: Bytes of an Arrow batch on its way to a Python function, see small_batches.
BATCH_BYTES = 2 << 20
_BATCH_SETTING = "spark.sql.execution.arrow.maxBytesPerBatch"


def written(df: DataFrame, name: str = "table") -> DataFrame:
    """Write a frame as Parquet to the shared folder and read it back: its lineage is cut, and no executor's loss undoes it."""
    out = tables.written(df, name)
    # the JVM's part of freeing shuffle files of plans that are over
    df.sparkSession._jvm.System.gc()
    return out


def small_batches(spark: SparkSession) -> None:
    """From now on the session sends Python functions batches of BATCH_BYTES and at most a row more, unless it has a bound of its own.

    Both the JVM and the worker hold a batch whole, in buffers up to twice its size
    that the JVM's allocator keeps; plans read the setting when they run.
    """
    if spark.conf.get(_BATCH_SETTING, None) is None:
        spark.conf.set(_BATCH_SETTING, str(BATCH_BYTES))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return tables.load_table(spark, sf_dir, name)


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))
