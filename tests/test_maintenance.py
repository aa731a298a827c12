from __future__ import annotations

import datetime

from pyspark.sql import functions as F

from setsel.functions.hashing import cutoff, h60
from setsel.operators import index, samples
from setsel.sources import tables
from setsel.streaming import maintain

SETS = {i: [f"t{i % 7}", f"t{i % 11}", f"u{i}"] for i in range(200)}


def same(a, b):
    cols = ["token", "sid", "w9", "h"]
    return a.select(cols).exceptAll(b.select(cols)).count() == 0 and b.select(cols).exceptAll(a.select(cols)).count() == 0


def test_inserts_and_deletes_equal_a_rebuild(spark):
    ix = index.build(tables.in_memory(spark, SETS), store=True)
    old, new = ix.postings.where("sid < 120"), ix.postings.where("sid >= 120")
    s = maintain.apply_inserts(samples.coordinated(old, 0.4), new, 0.4)
    assert same(s, samples.coordinated(ix.postings, 0.4))
    gone = samples.coordinated(ix.postings, 0.4).select("sid").distinct()  # every sampled set
    assert maintain.apply_deletes(s, gone).count() == 0
    some = ix.postings.where("token = 't1'").select("sid", "token")
    assert same(maintain.apply_deletes(s, some), samples.coordinated(ix.postings.where("token <> 't1'"), 0.4))


def test_a_log_of_delete_and_reinsert(spark):
    ix = index.build(tables.in_memory(spark, SETS), store=True)
    s = samples.coordinated(ix.postings, 0.5)
    at = datetime.datetime(2024, 1, 1)
    rows = ix.postings.where("sid < 50").select(F.lit("D").alias("op"), "sid", "token", "tf", F.lit(at).alias("ts"), "len", "size", "set_max_tf")
    again = rows.where("sid < 20").withColumn("op", F.lit("I")).withColumn("ts", F.col("ts") + F.expr("interval 1 hour"))
    got = maintain.apply_log(s, rows.unionByName(again), ix.dictionary, 0.5)
    assert same(got, samples.coordinated(ix.postings.where("sid < 20 or sid >= 50"), 0.5))
    assert maintain.touched_bands(rows).count() > 0


def test_band_overwrite_leaves_the_others(spark, tmp_path):
    ix = index.build(tables.in_memory(spark, SETS), store=True)
    path = str(tmp_path / "s")
    tables.save_by_band(samples.coordinated(ix.postings, 0.3), path)
    stored = tables.load(spark, path)
    n = stored.count()
    first = stored.orderBy("h").first()["hband"]
    maintain.overwrite_bands(ix.postings.where(F.col("hband") == first).limit(1), path)
    left = tables.load(spark, path)
    assert left.where(F.col("hband") == first).count() == 1
    assert left.where(F.col("hband") != first).count() == n - ix.postings.where(F.col("hband") == first).count()


def test_the_stream_equals_the_batch(spark, tiny, tmp_path):
    events = maintain.events_stream(spark, f"{tiny}/events.parquet*", tables.SCHEMAS["events"])
    stream = maintain.sampled(maintain.event_tokens(events), 0.5)
    run = stream.writeStream.format("parquet").option("path", str(tmp_path / "o")).option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    run.awaitTermination()
    batch = tables.read(spark, tiny, "events").where(h60(F.col("user_id")) <= F.lit(cutoff(0.5))).count()
    assert spark.read.parquet(str(tmp_path / "o")).count() == batch


def test_windows_and_set_changes_run(spark, tiny, tmp_path):
    events = maintain.events_stream(spark, f"{tiny}/events.parquet*", tables.SCHEMAS["events"])
    win = maintain.windowed(maintain.event_tokens(events), 1.0, "1 hour")
    win.writeStream.format("memory").queryName("win").outputMode("complete").trigger(availableNow=True).start().awaitTermination()
    assert spark.table("win").agg(F.sum("entries")).first()[0] == tables.read(spark, tiny, "events").count()
    signed = maintain.event_tokens(events).withColumn("n", F.lit(1))
    maintain.set_changes(signed).writeStream.format("memory").queryName("chg").outputMode("append").trigger(availableNow=True).start().awaitTermination()
    sets = tables.user_events(spark, tiny)
    assert spark.table("chg").where("op = 'I'").count() == sets.count()


def test_redelivered_batches_are_idempotent(spark, tmp_path):
    rows = spark.createDataFrame([("I", 1, "a", datetime.datetime(2024, 1, 1)), ("I", 2, "b", datetime.datetime(2024, 1, 1))], "op string, sid long, token string, ts timestamp")
    write = maintain.upsert(str(tmp_path), 1.0)
    write(rows, 0)
    write(rows, 0)
    write(rows.where("sid = 1").withColumn("op", F.lit("D")), 1)
    assert [r["sid"] for r in maintain.read_upserts(spark, str(tmp_path)).collect()] == [2]


def test_late_rows_are_dropped_and_counted(spark, tmp_path):
    def put(k, rows):
        at = lambda m: datetime.datetime(2024, 1, 1, 10) + datetime.timedelta(minutes=m)
        df = spark.createDataFrame([(i, at(m), 1, "x", 0.0, "{}") for i, m in rows], tables.SCHEMAS["events"])
        df.coalesce(1).write.parquet(str(tmp_path / "in" / f"{k}"))

    put(0, [(1, 0), (2, 300)])
    put(1, [(3, 301)])
    put(2, [(4, 1), (5, 2), (6, 302)])  # two of them far behind; a batch's watermark holds from the next batch on
    heard = maintain.LateRows()
    spark.streams.addListener(heard)
    events = maintain.events_stream(spark, str(tmp_path / "in" / "*"), tables.SCHEMAS["events"], files=1)
    win = maintain.windowed(maintain.event_tokens(events), 1.0, "1 hour")
    run = win.writeStream.format("memory").queryName("late").outputMode("append").trigger(availableNow=True).start()
    run.awaitTermination()
    spark.streams.removeListener(heard)
    assert maintain.late_rows(run) == 2
    assert spark.table("late").agg(F.sum("entries")).first()[0] == 1  # the first hour has passed; the last is still open
