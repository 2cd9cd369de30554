"""Structured Streaming: releases of files, and the query log."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators import extract as ex

EVENTS = "event_id BIGINT, ts TIMESTAMP_NTZ, user_id BIGINT, event_type STRING, value DOUBLE, props STRING"
FILES = "book STRING, doc_id BIGINT, path STRING, content STRING"


def read_stream(spark: SparkSession, path: str, schema: str, *, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def with_lateness(df: DataFrame, delay: str = "1 hour", ts: str = "ts") -> DataFrame:
    """Event time in the session's zone with a watermark."""
    return df.withColumn(ts, F.col(ts).cast("timestamp")).withWatermark(ts, delay)


def stream_windows(df: DataFrame, size: str = "1 day", slide: str | None = None) -> DataFrame:
    """(start, event_type, n, total): tumbling windows, or sliding ones with ``slide``."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return df.groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total")).select(F.col("w.start").alias("start"), "event_type", "n", "total")


def stream_sessions(df: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """(user_id, start, end, n) of each user's sessions."""
    return df.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def stream_extract(files: DataFrame, options: ex.ExtractOptions = ex.ExtractOptions()) -> DataFrame:
    """Stateless: files as they arrive, to examples; the same expressions as in batch."""
    return ex.extract_examples(files, options, unique=False)


def stream_dedup(examples: DataFrame, keys: tuple[str, ...] = ("book", "utt_id")) -> DataFrame:
    """The first arrival of each ID within the watermark."""
    return examples.dropDuplicatesWithinWatermark(list(keys))


def stream_link(examples: DataFrame, names: DataFrame) -> DataFrame:
    """Stream-static join with a table of resolved names (name, code)."""
    return examples.join(F.broadcast(names), examples["lang_name_raw"] == names["name"], "left")


def stream_join(left: DataFrame, right: DataFrame, within: str = "1 hour") -> DataFrame:
    """Clicks (right) of the same user up to ``within`` after views (left); both watermarked."""
    a, b = left.select(F.col("user_id").alias("u"), F.col("ts").alias("view_ts"), F.col("event_id").alias("view_id")), right.select("user_id", F.col("ts").alias("click_ts"), F.col("event_id").alias("click_id"))
    return a.join(b, F.expr(f"u = user_id AND click_ts >= view_ts AND click_ts <= view_ts + INTERVAL {within}")).select("view_id", "click_id", "user_id")


def running_ratio(ledger: DataFrame) -> DataFrame:
    """(book, commands, retained, ratio) updated per batch from counts kept in state: two numbers a book."""

    def update(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n, kept = state.get if state.exists else (0, 0)
        for f in frames:
            n, kept = n + len(f), kept + int((f["verdict"] == "retained").sum())
        state.update((n, kept))
        yield pd.DataFrame({"book": [key[0]], "commands": [n], "retained": [kept], "ratio": [kept / n if n else None]})

    return ledger.select("book", "verdict").groupBy("book").applyInPandasWithState(update, "book string, commands long, retained long, ratio double", "commands long, retained long", "update", GroupStateTimeout.NoTimeout)


def upsert_sink(path: str, keys: tuple[str, ...] = ("book", "utt_id")):
    """A foreachBatch function: each batch has a folder of its own, so a batch that is run again replaces itself.

    Of a key's rows in a batch the smallest is written, by an aggregate that is summed before the shuffle.
    """

    def write(batch: DataFrame, batch_id: int) -> None:
        first = batch.groupBy(*keys).agg(F.min(F.struct(*[c for c in batch.columns if c not in keys])).alias("row"))
        first.select(*keys, "row.*").write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    return write


def read_upserts(spark: SparkSession, path: str, schema: str, keys: tuple[str, ...] = ("book", "utt_id")) -> DataFrame:
    """One row for each key: that of its latest batch."""
    rows = spark.read.schema(f"{schema}, batch BIGINT").parquet(path)
    others = [c for c in rows.columns if c not in (*keys, "batch")]
    return rows.groupBy(*keys).agg(F.max_by(F.struct(*others), "batch").alias("row")).select(*keys, "row.*")


def run_available(df: DataFrame, name: str, checkpoint: str, mode: str = "append") -> DataFrame:
    """All that is there now, as files beside the checkpoint, and these files read.

    Each batch has a folder that a repeated run replaces. With ``complete`` only the last
    batch's is read; ``update`` gives every update.
    """
    out, spark, done = f"{checkpoint}-out", df.sparkSession, []

    def write(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={batch_id}")
        done.append(batch_id)

    df.writeStream.foreachBatch(write).queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
    folders = sorted(set(done))[-1:] if mode == "complete" else sorted(set(done))
    if not folders:
        return spark.createDataFrame([], df.schema)
    return spark.read.schema(df.schema).parquet(*[f"{out}/batch={i}" for i in folders])
