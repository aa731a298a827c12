"""Small helpers that the operators of this subpackage share."""

from __future__ import annotations

import atexit
import contextlib
import ctypes
import tempfile
import uuid
from collections.abc import Callable, Iterator
from contextvars import ContextVar

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

#: A table is broadcast only if it has been counted and has at most so many rows.
BROADCAST_ROWS = 200_000
#: ASCII white space, as a Java regular expression class body (fixed value).
SPACE = r"\x20\x09-\x0D"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

#: Spark removes a query's shuffle files at its end, not when the driver happens to collect its garbage.
FREED = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"

_fallback: str | None = None
_passing: ContextVar[list[str] | None] = ContextVar("passing", default=None)


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors share: spark.checkpoint.dir, or a temporary one where that is unset in a local run."""
    global _fallback
    found = spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
    if _fallback is None:
        keep = tempfile.TemporaryDirectory(prefix="llm-shared-")
        atexit.register(keep.cleanup)
        _fallback = f"file://{keep.name}"
    return _fallback


def written(df: DataFrame, name: str, lasts: bool = False) -> DataFrame:
    """Cuts the lineage: writes `df` to a fresh table in the shared folder and reads it again. The shuffle files of the
    write go with its end, as the table holds what they led to. lasts: the table outlives passing()."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    if not lasts and (made := _passing.get()) is not None:
        made.append(path)
    before = spark.conf.get(FREED, None)
    spark.conf.set(FREED, "true")
    try:
        df.write.parquet(path)
    finally:
        spark.conf.set(FREED, before) if before is not None else spark.conf.unset(FREED)
    return spark.read.schema(df.schema).parquet(path)


@contextlib.contextmanager
def passing(spark: SparkSession) -> Iterator[None]:
    """The tables that written() makes inside are deleted at the end, but for those that last."""
    made: list[str] = []
    token = _passing.set(made)
    try:
        yield
    finally:
        _passing.reset(token)
        for path in made:
            at = spark._jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def lean(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """The same function for mapInArrow, whose worker gives free memory back to the system at the end of a task: workers
    live on between stages, and what they once needed would count beside what the next stage needs."""

    def leaner(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from run(batches)
        finally:
            pa.default_memory_pool().release_unused()
            if (trim := getattr(ctypes.CDLL(None), "malloc_trim", None)) is not None:
                trim(0)

    return leaner


def small(df: DataFrame, rows: int | None, limit: int = BROADCAST_ROWS) -> DataFrame:
    """Marks `df` for a broadcast if its counted rows are within the limit, else leaves the join to Catalyst."""
    return F.broadcast(df) if rows is not None and rows <= limit else df


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def n_words(text: Column) -> Column:
    """Runs of characters that are not ASCII white space; 0 for null."""
    return F.coalesce(F.regexp_count(text, F.lit(f"[^{SPACE}]+")), F.lit(0)).cast("long")


def n_bytes(text: Column) -> Column:
    return F.coalesce(F.octet_length(text), F.lit(0)).cast("long")


def h60(*parts: Column) -> Column:
    """60 bits of SHA-1 over the parts, joined by '|', nulls as empty strings."""
    joined = F.concat_ws("|", *[F.coalesce(p.cast("string"), F.lit("")) for p in parts])
    return F.conv(F.substring(F.sha1(joined), 1, 15), 16, 10).cast("long")


def running(df: DataFrame, group: str, h: str, ties: list[str], weight: str, counts: DataFrame, n_groups: int, light: DataFrame | None = None) -> DataFrame:
    """Adds `before`: the sum of `weight` over the rows of the same group that precede in order of (h, ties).

    Two levels, so that no task holds a whole group: a group of n rows is cut by the leading bits of `h` into about
    sqrt(n) buckets; sums by bucket give each bucket's start and a window inside the bucket gives the rest.
    counts: (group, `n`), one row a group, of n_groups rows. light: the same rows with group, h and weight only, which
    are cheaper to sum than `df`.
    """
    bits = F.greatest(F.lit(0), F.ceil(F.log2(F.greatest(F.col("n"), F.lit(1)).cast("double")) / 2)).cast("int")

    def bucketed(rows: DataFrame) -> DataFrame:
        cut = rows.join(small(counts.select(group, bits.alias("_bits")), n_groups), group)
        return cut.withColumn("_bucket", F.expr(f"shiftrightunsigned({h}, 60 - _bits)")).drop("_bits")

    cut = bucketed(df)
    starts = (
        (cut if light is None else bucketed(light)).groupBy(group, "_bucket").agg(F.sum(weight).alias("_w"))
        .withColumn("_start", F.sum("_w").over(Window.partitionBy(group).orderBy("_bucket").rowsBetween(Window.unboundedPreceding, 0)) - F.col("_w"))
        .drop("_w")
    )
    inside = Window.partitionBy(group, "_bucket").orderBy(h, *ties).rowsBetween(Window.unboundedPreceding, 0)
    out = cut.withColumn("_in", F.sum(weight).over(inside) - F.col(weight)).join(starts, [group, "_bucket"])
    return out.withColumn("before", F.col("_start") + F.col("_in")).drop("_bucket", "_start", "_in")
