"""Tables in the folder that all executors share; they cut lineage and outlive an executor."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_kept: set[str] = set()


def shared_dir(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir. Where it is unset, a temporary one is set in local mode; on a cluster that is an error."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        found = f"file://{tempfile.mkdtemp(prefix='pathlake-')}"
        spark.sparkContext.setCheckpointDir(found)
    return found


def base_dir(spark: SparkSession) -> str:
    """The application's own folder in the shared one, removed when the application ends."""
    base = f"{shared_dir(spark)}/pathlake-{spark.sparkContext.applicationId}"
    if base not in _kept:
        _kept.add(base)
        path = spark._jvm.org.apache.hadoop.fs.Path(base)
        store = path.getFileSystem(spark._jsc.hadoopConfiguration())
        store.mkdirs(path)
        store.deleteOnExit(path)
    return base


def fresh_path(spark: SparkSession, label: str) -> str:
    return f"{base_dir(spark)}/{label}-{uuid.uuid4().hex}"


def stored(df: DataFrame, label: str) -> DataFrame:
    """Writes a table and reads it again."""
    path = fresh_path(df.sparkSession, label)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
