"""Identification on streams: the batch scorer on micro-batches, windowed language counts, online counts, deduplication.

State holds window counts, gram counts of the models, one row per user or the keys of a watermark, never strings.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from gramlens.functions.grams import byte_grams
from gramlens.functions.mappings import IDENTITY, Mapping
from gramlens.functions.udfs import identify_udf
from gramlens.sources.corpus import running


def event_time(df: DataFrame, ts: str = "ts") -> DataFrame:
    """The time column as a timestamp with zone, which watermarks need; read it with the session's zone at UTC."""
    return df.withColumn(ts, F.col(ts).cast("timestamp"))


def identify_stream(stream: DataFrame, ident, model: DataFrame, mapping: Mapping = IDENTITY, text: str = "text") -> DataFrame:
    """The stream with a language column. Stateless; the model is trained in batch and broadcast."""
    return stream.withColumn("language", identify_udf(ident, model, mapping)(F.col(text)))


def language_counts(stream: DataFrame, window: str, slide: str | None = None, session_gap: str | None = None, watermark: str | None = "10 minutes", ts: str = "ts") -> DataFrame:
    """Strings per language and tumbling, sliding or session window; works alike on a stream and on a table."""
    rows = event_time(stream, ts)
    if rows.isStreaming and watermark:
        rows = rows.withWatermark(ts, watermark)
    w = F.session_window(ts, session_gap) if session_gap else F.window(ts, window, slide) if slide else F.window(ts, window)
    out = rows.groupBy(w.alias("w"), "language").agg(F.count("*").alias("n"))
    return out.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "language", "n")


def online_counts(stream: DataFrame, n: int = 5) -> DataFrame:
    """Running gram counts per model for training on a labelled stream (update or complete mode)."""
    return byte_grams(stream.select(F.col("language").alias("model_id"), "text"), n, n).groupBy("model_id", "gram").agg(F.count("*").alias("cnt"))


def deduplicated(stream: DataFrame, keys: list[str], watermark: str = "10 minutes", ts: str = "ts") -> DataFrame:
    return event_time(stream, ts).withWatermark(ts, watermark).dropDuplicatesWithinWatermark(keys)


HISTORY = "user_id bigint, language string, n_strings bigint, n_switches bigint"


def user_history(stream: DataFrame, idle: str = "30 days") -> DataFrame:
    """Per user, after each micro-batch: last language, strings so far and changes of language.

    A user's state goes once the watermark has passed the user's last string by `idle`, so state is bounded by the users
    active within that time; who comes back later starts anew.
    """
    rest = int(pd.Timedelta(idle).total_seconds() * 1000)

    def update(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        last, n, switches = state.get if state.exists else (None, 0, 0)
        rows = pd.concat(list(frames)).sort_values(["ts", "language"])
        for language in rows["language"]:
            switches += last is not None and language != last
            last, n = language, n + 1
        state.update((last, n, int(switches)))
        state.setTimeoutTimestamp(max(int(rows["ts"].max().timestamp() * 1000), state.getCurrentWatermarkMs()) + rest)
        yield pd.DataFrame({"user_id": [key[0]], "language": [last], "n_strings": [n], "n_switches": [int(switches)]})
    rows = event_time(stream).filter("language is not null").select("user_id", "ts", "language").withWatermark("ts", "10 minutes")
    return rows.groupBy("user_id").applyInPandasWithState(update, HISTORY, "language string, n bigint, switches bigint", "update", GroupStateTimeout.EventTimeTimeout)


def string_stream(spark: SparkSession, path: str) -> DataFrame:
    """A stream of Parquet files with ts, user_id and text."""
    return spark.readStream.schema("ts timestamp, user_id bigint, text string").parquet(path)


def strings_with_time(events: DataFrame, conversations: DataFrame) -> DataFrame:
    """Every event with the text of a conversation: the stand-in for a stream of short strings.

    Conversations that have a text are numbered by id, and an event takes that with the number event_id modulo their
    count; so all events get one, however few conversations there are.
    """
    turns = conversations.filter("text is not null").groupBy("conv_id").agg(F.min(F.struct("turn", "text")).alias("t")).select("conv_id", F.col("t.text").alias("text"))
    n = turns.count()
    if n == 0:
        return events.select("event_id", "ts", "user_id", F.lit(None).cast("string").alias("text")).limit(0)
    rows = turns.select(F.col("conv_id").alias("doc_id"), F.lit(0).alias("line_no"), "text")
    numbered = running(rows, [], F.lit(1), "__k").select((F.col("__k") - 1).alias("__n"), "text")
    return events.withColumn("__n", F.pmod("event_id", F.lit(n))).join(numbered, "__n").select("event_id", "ts", "user_id", "text")


def write_batches(stream: DataFrame, path: str, checkpoint: str):
    """Write each micro-batch to Parquet under its number, so that a repeated batch overwrites itself (exactly once)."""
    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={number}")
    return stream.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).start()
