"""Tables that cut a lineage: written to the folder that all executors share and read again."""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

#: Spark removes a query's shuffle files at its end, not when the driver happens to collect its garbage.
FREED = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"

_fallback: str | None = None


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir, or a temporary folder where that is unset in a local run."""
    global _fallback
    found = spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
    if _fallback is None:
        keep = tempfile.TemporaryDirectory(prefix="setsel-")
        atexit.register(keep.cleanup)
        _fallback = f"file://{keep.name}"
    return _fallback


def settled(df: DataFrame, name: str) -> DataFrame:
    """`df` as a table: later queries plan a scan with pushed filters instead of its lineage, and lost executors cost a
    read, not a recomputation. The shuffle files of the write go with its end."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    before = spark.conf.get(FREED, None)
    spark.conf.set(FREED, "true")
    try:
        df.write.parquet(path)
    finally:
        spark.conf.set(FREED, before) if before is not None else spark.conf.unset(FREED)
    return spark.read.schema(df.schema).parquet(path)
