"""Tables written to the cluster's shared folder, to cut lineage in a way that outlives executors."""

from __future__ import annotations

import contextlib
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_SETTING = "spark.checkpoint.dir"
_open: list[list[str]] = []


def shared_folder(spark: SparkSession) -> str:
    """The folder that ``spark.checkpoint.dir`` names; one of our own where it is unset (local runs only: a cluster must name one)."""
    folder = spark.conf.get(_SETTING, None) or spark.sparkContext.getConf().get(_SETTING, None)
    if not folder:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError(f"set {_SETTING} to a folder that driver and executors share")
        folder = "file://" + tempfile.mkdtemp(prefix="layout-shared-")
        spark.conf.set(_SETTING, folder)
    return folder.rstrip("/")


def materialize(df: DataFrame, name: str, partition_by: str | None = None, stays: bool = False) -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and read it back. ``stays`` keeps it beyond an open ``temporary``."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"
    writer = df.write.mode("overwrite")
    (writer.partitionBy(partition_by) if partition_by else writer).parquet(path)
    if _open and not stays:
        _open[-1].append(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._written = path
    return out


def _delete(spark: SparkSession, path: str) -> None:
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def release(df: DataFrame | None) -> None:
    """Remove a table that ``materialize`` wrote and that nothing will read again; any other frame is left alone."""
    path = getattr(df, "_written", None)
    if path:
        _delete(df.sparkSession, path)


@contextlib.contextmanager
def temporary(spark: SparkSession):
    """Removes, at its end, all tables written within that do not stay."""
    _open.append([])
    try:
        yield
    finally:
        for path in _open.pop():
            _delete(spark, path)
