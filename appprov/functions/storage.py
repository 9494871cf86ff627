"""Lineage cuts in the folder that all machines share."""

from __future__ import annotations

import atexit
import contextlib
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir; a folder of our own only where the session names none and there are no other machines."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named
    if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
        raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
    if not hasattr(spark, "_appprov_dir"):
        spark._appprov_dir = tempfile.mkdtemp(prefix="appprov-")
    return spark._appprov_dir


_tables: list[tuple[SparkSession, str]] = []


@atexit.register
def sweep() -> None:
    """Delete the tables written so far; done at the driver's end, or when no result is needed any more."""
    while _tables:
        spark, path = _tables.pop()
        with contextlib.suppress(Exception):  # the session may be gone already
            at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).delete(at, True)


def cut(df: DataFrame, label: str, folder_by: str | None = None) -> DataFrame:
    """Write df as a table in the shared folder, if asked in a folder for each value of a column, and read it back: later plans start from files."""
    path = f"{shared_dir(df.sparkSession)}/{label}-{uuid.uuid4().hex}"
    (df.write.partitionBy(folder_by) if folder_by else df.write).parquet(path)
    _tables.append((df.sparkSession, path))
    return df.sparkSession.read.schema(df.schema).parquet(path)
