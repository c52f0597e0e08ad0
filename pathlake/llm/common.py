"""Small helpers that the training-data operators share."""

from __future__ import annotations

import ctypes
import gc

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from pathlake.store import fresh_path, stored

__all__ = ["ascii_lower", "fresh_path", "materialise", "read", "release_memory"]

UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
LOWER = UPPER.lower()


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


materialise = stored  # cuts lineage with a Parquet table in the shared folder, which outlives any executor


def ascii_lower(c: Column) -> Column:
    """Lower-cases A-Z only. Pure ASCII takes the vectorised lower(); other text needs translate()."""
    return F.when(F.octet_length(c) == F.char_length(c), F.lower(c)).otherwise(F.translate(c, UPPER, LOWER))


def release_memory() -> None:
    """Gives memory that a Python worker no longer uses back to the system: workers outlive their tasks."""
    import pyarrow as pa

    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # not every C library has it
        pass
