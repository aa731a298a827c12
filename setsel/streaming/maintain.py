"""Maintenance of a sample under inserts and deletes, in batch and as a stream.

Weights are those of one epoch (a frozen dictionary). The sample needs no state: whether an entry belongs to it follows
from the hash of its id alone, so a change costs one hash.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery, StreamingQueryListener
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from setsel.functions.hashing import band, cutoff, h60
from setsel.operators import samples

KEY = ["sid", "token"]


def apply_inserts(sample: DataFrame, delta: DataFrame, rate: float) -> DataFrame:
    """Adds the new postings that the cut-off keeps."""
    return sample.unionByName(samples.coordinated(delta, rate).select(*sample.columns))


def apply_deletes(sample: DataFrame, keys: DataFrame) -> DataFrame:
    """Takes out entries (sid, token), or whole sets where keys has only sid."""
    return sample.join(keys, [c for c in KEY if c in keys.columns], "left_anti")


def last_changes(log: DataFrame) -> DataFrame:
    """The last change of each (sid, token) of a log (op I or D, sid, token, tf, ts, and any order column `seq`)."""
    order = [F.col("ts").desc(), *([F.col("seq").desc()] if "seq" in log.columns else []), F.col("op")]
    return log.withColumn("_r", F.row_number().over(Window.partitionBy(*KEY).orderBy(*order))).where("_r = 1").drop("_r")


def apply_log(sample: DataFrame, log: DataFrame, dictionary: DataFrame, rate: float, salt: int | str = 0) -> DataFrame:
    """Replays a log of changes of entries: the last change of each entry wins; an update is a delete and an insert.

    New entries get the epoch's token weight over the length that comes with the change (`len`).
    """
    from setsel.functions.fixed import nearest

    last = last_changes(log.withColumn("h", h60(F.col("sid"), salt)).where(F.col("h") <= F.lit(cutoff(rate))))
    new = last.where("op = 'I'").join(dictionary.select("token", "idf9"), "token")
    rows = new.select("token", "sid", "tf", nearest(F.col("tf") * F.col("idf9") / F.col("len")).alias("w9"), "len", "size", "set_max_tf", "h", band(F.col("h")).alias("hband"))
    return apply_deletes(sample, last.select(*KEY)).unionByName(rows.select(*sample.columns))


def touched_bands(log: DataFrame, salt: int | str = 0) -> DataFrame:
    """(hband): the partitions of a stored sample that a log changes."""
    return log.select(band(h60(F.col("sid"), salt)).alias("hband")).distinct()


def overwrite_bands(sample: DataFrame, path: str) -> None:
    """Writes a new version of only the partitions (hash bands) that `sample` holds."""
    sample.write.partitionBy("hband").mode("overwrite").option("partitionOverwriteMode", "dynamic").parquet(path)


# --- streams -----------------------------------------------------------------------------------------------------


def events_stream(spark: SparkSession, path: str, schema: str, late: str = "10 minutes", files: int | None = None) -> DataFrame:
    """A file stream of events with an event-time watermark; re-delivered events are dropped within it. files: of a batch.

    ts is read as timestamp_ntz, which a watermark can't be put on, and cast under the session's zone.
    """
    reader = spark.readStream.schema(schema)
    raw = (reader.option("maxFilesPerTrigger", files) if files else reader).parquet(path)
    timed = raw.withColumn("ts", F.col("ts").cast("timestamp"))
    return timed.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def late_rows(run: StreamingQuery) -> int:
    """Rows that a query's stateful operators have dropped as later than the watermark, by its recent progress."""
    return sum(int(op["numRowsDroppedByWatermark"]) for p in run.recentProgress for op in p["stateOperators"])


class LateRows(StreamingQueryListener):
    """Counts late rows of all queries of a session by run, for queries that outlive their recent progress:
    spark.streams.addListener(LateRows())."""

    def __init__(self) -> None:
        self.dropped: dict[str, int] = {}

    def onQueryStarted(self, event) -> None:
        self.dropped[str(event.runId)] = 0

    def onQueryProgress(self, event) -> None:
        own = str(event.progress.runId)
        self.dropped[own] = self.dropped.get(own, 0) + sum(op.numRowsDroppedByWatermark for op in event.progress.stateOperators)

    def onQueryIdle(self, event) -> None:
        pass

    def onQueryTerminated(self, event) -> None:
        pass


def event_tokens(events: DataFrame) -> DataFrame:
    """(sid, token, ts): a user's set of event types with their property."""
    return events.select(F.col("user_id").alias("sid"), F.concat_ws(":", "event_type", F.get_json_object("props", "$.k")).alias("token"), "ts")


def sampled(tokens: DataFrame, rate: float, salt: int | str = 0) -> DataFrame:
    """The stream of entries that a sample keeps: a filter without state."""
    return tokens.withColumn("h", h60(F.col("sid"), salt)).where(F.col("h") <= F.lit(cutoff(rate)))


def windowed(tokens: DataFrame, rate: float, size: str = "1 hour", slide: str | None = None, gap: str | None = None) -> DataFrame:
    """(window, entries, sets, d_hat): per tumbling, sliding (slide) or session (gap, by set) window, entries in the
    sample and the distinct sets that they stand for."""
    w = F.session_window("ts", gap) if gap else F.window("ts", size, slide)
    kept = sampled(tokens, rate)
    keys = [w.alias("window"), *([F.col("sid")] if gap else [])]
    per = kept.groupBy(*keys).agg(F.count("*").alias("entries"), F.approx_count_distinct("sid").alias("sets"))
    return per.withColumn("d_hat", F.col("sets") / F.lit(rate))


def set_changes(tokens: DataFrame, late: str = "10 minutes") -> DataFrame:
    """(op, sid, token, tf): an insert when a set's count of a token leaves 0, an update when it grows, from signed
    entries (sid, token, ts, n); a delete when it returns to 0. State: one count for each set and token."""
    out = "op string, sid long, token string, tf int"

    def run(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        before = state.get[0] if state.exists else 0
        after = before + sum(int(f["n"].sum()) for f in frames)
        if after > 0:
            state.update((after,))
        elif state.exists:
            state.remove()
        if before <= 0 < after:
            op = "I"
        elif before > 0 >= after:
            op = "D"
        elif before != after and after > 0:
            op = "U"
        else:
            return
        yield pd.DataFrame({"op": [op], "sid": [int(key[0])], "token": [key[1]], "tf": [max(0, after)]})

    return tokens.groupBy("sid", "token").applyInPandasWithState(run, out, "tf int", "append", GroupStateTimeout.NoTimeout)


def upsert(target: str, rate: float, salt: int | str = 0):
    """A foreachBatch sink that keeps (sid, token) rows of a sample in Parquet folders, one for each batch: a batch that
    is delivered again overwrites its own folder, and readers take the last change of each entry."""

    def write(batch: DataFrame, batch_id: int) -> None:
        rows = sampled(batch, rate, salt).withColumn("batch", F.lit(batch_id))
        rows.write.mode("overwrite").parquet(f"{target}/batch={batch_id}")

    return write


def read_upserts(spark: SparkSession, target: str) -> DataFrame:
    """The present entries of a sample that upsert() keeps."""
    log = spark.read.option("basePath", target).parquet(f"{target}/batch=*")
    w = Window.partitionBy(*KEY).orderBy(F.col("batch").desc(), F.col("ts").desc(), "op")
    return log.withColumn("_r", F.row_number().over(w)).where("_r = 1 and op = 'I'").drop("_r")
