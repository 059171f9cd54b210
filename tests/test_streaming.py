"""Streams give what the batch gives; state survives between batches."""

import pytest
from pyspark.sql import functions as F

from gramlens.operators.identifiers import WindowSum
from gramlens.streaming.stream import deduplicated, identify_stream, language_counts, online_counts, string_stream, strings_with_time, user_history, write_batches


@pytest.fixture(scope="module")
def setting(spark, tmp_path_factory):
    folder = str(tmp_path_factory.mktemp("stream"))
    rows = [(f"2024-01-01 00:{m:02d}:00", m % 3, t) for m, t in enumerate(["the dog and the cat", "le chien et le chat", "the house", "la maison est", "the dog and", "le chat"] * 5)]
    df = spark.createDataFrame(rows, "ts string, user_id long, text string").withColumn("ts", F.col("ts").cast("timestamp"))
    df.repartition(3).write.mode("overwrite").parquet(folder)
    texts = spark.createDataFrame([("en", "the dog and the cat and the house"), ("fr", "le chien et le chat et la maison est")], "model_id string, text string")
    return folder, df, WindowSum(size=None).train(texts)


def drain(df, mode, name, spark):
    q = df.writeStream.outputMode(mode).format("memory").queryName(name).start()
    q.processAllAvailable()
    q.stop()
    return spark.table(name)


def test_identify_and_windows(spark, setting):
    folder, df, model = setting
    stream = identify_stream(string_stream(spark, folder), WindowSum(size=None), model)
    batch = identify_stream(df, WindowSum(size=None), model)
    got = drain(stream, "append", "said", spark)
    assert sorted(got.collect()) == sorted(batch.collect()) and got.filter("language is null").count() == 0
    for kind, args in (("tumbling", ("10 minutes",)), ("sliding", ("10 minutes", "5 minutes"))):
        counts = drain(language_counts(stream, *args), "complete", kind, spark)
        assert sorted(counts.collect()) == sorted(language_counts(batch, *args).collect())
    sessions = drain(language_counts(stream, "", session_gap="3 minutes", watermark=None), "complete", "sessions", spark)
    assert sorted(sessions.collect()) == sorted(language_counts(batch, "", session_gap="3 minutes").collect())


def test_state(spark, setting):
    folder, df, model = setting
    stream = identify_stream(string_stream(spark, folder), WindowSum(size=None), model)
    last = drain(user_history(stream), "update", "history", spark).groupBy("user_id").agg(F.max("n_strings").alias("n")).collect()
    assert {r.user_id: r.n for r in last} == {0: 10, 1: 10, 2: 10}
    counts = drain(online_counts(stream), "complete", "online", spark)
    want = online_counts(identify_stream(df, WindowSum(size=None), model))
    assert sorted(counts.collect()) == sorted(want.collect())
    once = drain(deduplicated(string_stream(spark, folder), ["text"], "1 day"), "append", "once", spark)
    assert once.count() == df.select("text").distinct().count()


def test_late_rows_are_dropped(spark, tmp_path):
    """A row behind the watermark changes no window that the stream has closed; the batch twin still counts it."""
    model = WindowSum(size=None).train(spark.createDataFrame([("en", "the dog and the cat and the house")], "model_id string, text string"))
    folder = str(tmp_path / "in")
    write = lambda rows: spark.createDataFrame([(t, 1, "the dog") for t in rows], "ts string, user_id long, text string").withColumn("ts", F.col("ts").cast("timestamp")).coalesce(1).write.mode("append").parquet(folder)
    write(["2024-01-01 00:01:00", "2024-01-01 00:02:00"])
    counts = language_counts(identify_stream(string_stream(spark, folder), WindowSum(size=None), model), "10 minutes", watermark="10 minutes")
    q = counts.writeStream.outputMode("append").format("memory").queryName("late").option("checkpointLocation", str(tmp_path / "c")).start()
    for rows in (["2024-01-01 02:00:00"], ["2024-01-01 00:03:00", "2024-01-01 02:01:00"], ["2024-01-01 05:00:00"], ["2024-01-01 05:01:00"]):
        q.processAllAvailable()
        write(rows)
    q.processAllAvailable()
    q.stop()
    got = {str(r.start)[11:16]: r.n for r in spark.table("late").collect()}
    assert got == {"00:00": 2, "02:00": 2}
    batch = language_counts(identify_stream(spark.read.parquet(folder), WindowSum(size=None), model), "10 minutes")
    assert {str(r.start)[11:16]: r.n for r in batch.collect()} == {"00:00": 3, "02:00": 2, "05:00": 2}


def test_idle_users_leave_the_state(spark, tmp_path):
    folder = str(tmp_path / "in")
    write = lambda rows: spark.createDataFrame([(t, u, "x", "en") for t, u in rows], "ts string, user_id long, text string, language string").withColumn("ts", F.col("ts").cast("timestamp")).coalesce(1).write.mode("append").parquet(folder)
    write([("2024-01-01 00:01:00", 1), ("2024-01-01 00:02:00", 1)])
    stream = spark.readStream.schema("ts timestamp, user_id long, text string, language string").parquet(folder)
    q = user_history(stream, "1 hour").writeStream.outputMode("update").format("memory").queryName("idle").option("checkpointLocation", str(tmp_path / "c")).start()
    for rows in ([("2024-01-01 06:00:00", 2)], [("2024-01-01 06:01:00", 2)], [("2024-01-01 06:02:00", 1)]):
        q.processAllAvailable()
        write(rows)
    q.processAllAvailable()
    q.stop()
    seen = [r.n_strings for r in spark.table("idle").filter("user_id = 1").collect()]
    assert sorted(seen) == [1, 2]  # the user comes back as a new one


def test_batches_are_written_once(spark, setting, tmp_path):
    folder, df, model = setting
    q = write_batches(identify_stream(string_stream(spark, folder), WindowSum(size=None), model), str(tmp_path / "out"), str(tmp_path / "c"))
    q.processAllAvailable()
    q.stop()
    assert spark.read.parquet(str(tmp_path / "out")).count() == df.count()


def test_every_event_gets_a_text(spark):
    events = spark.range(50).select(F.col("id").alias("event_id"), F.lit("2024-01-01").cast("timestamp").alias("ts"), F.lit(1).alias("user_id"))
    turns = spark.createDataFrame([(c * 10, t, f"{c}-{t}" if (c, t) != (1, 0) else None) for c in range(4) for t in range(2)] + [(99, 0, None)], "conv_id long, turn long, text string")
    rows = {r.event_id: r.text for r in strings_with_time(events, turns).collect()}
    assert rows == {i: ("0-0", "1-1", "2-0", "3-0")[i % 4] for i in range(50)}
    assert strings_with_time(events, turns.limit(0)).count() == 0
