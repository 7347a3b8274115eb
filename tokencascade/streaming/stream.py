"""The tokenizer over streams."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.tokenizer import tokenize
from ..sources.shared import new_path

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def token_stream(stream: DataFrame, text_col: str = "props", keys: tuple[str, ...] = ("event_id", "ts"), **options) -> DataFrame:
    """Token rows of a stream of texts: stateless, any sink."""
    return tokenize(stream, text_col, keys, **options)


def class_counts(tokens: DataFrame, length: str = "1 day", slide: str | None = None, late: str = "10 minutes") -> DataFrame:
    """(window_start, token_class, n) by event time; rows later than the watermark are dropped."""
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    return tokens.withWatermark("ts", late).groupBy(w.alias("w"), "token_class").agg(F.count("*").alias("n")).select(F.col("w.start").alias("window_start"), "token_class", "n")


def session_counts(tokens: DataFrame, gap: str = "30 minutes", late: str = "10 minutes", key: str = "user_id") -> DataFrame:
    """(key, start, n) of sessions of tokens."""
    s = F.session_window("ts", gap)
    return tokens.withWatermark("ts", late).groupBy(s.alias("s"), key).agg(F.count("*").alias("n")).select(key, F.col("s.start").alias("start"), "n")


def once_only(stream: DataFrame, key: str = "event_id", late: str = "10 minutes") -> DataFrame:
    """The stream without repeated keys within the watermark."""
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark([key])


def running_vocabulary(tokens: DataFrame, keep_ms: int | None = 86_400_000) -> DataFrame:
    """(token, n) so far, updated with each micro-batch: one counter a token in state, dropped ``keep_ms`` after its last
    use, or never where that is None (a stream that is to end by itself must not wait for timeouts)."""

    def count(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        n = (state.get[0] if state.exists else 0) + sum(map(len, batches))
        state.update((n,))
        if keep_ms is not None:
            state.setTimeoutDuration(keep_ms)
        yield pd.DataFrame({"token": [key[0]], "n": [n]})

    return tokens.groupBy("token").applyInPandasWithState(count, "token string, n long", "n long", "update", "NoTimeout" if keep_ms is None else "ProcessingTimeTimeout")


def events(spark, sf_dir: str) -> DataFrame:
    """The events table, a file or a folder of them, as a stream of files. A stream's path must be a folder or a pattern, so
    the name is written as a pattern that fits it alone."""
    return spark.readStream.schema(EVENTS).parquet(f"{sf_dir}/event[s].parquet")


def drained(stream: DataFrame, mode: str = "append") -> DataFrame:
    """All that a stream gives until its source is used up, written batch by batch in the shared folder and read back; in
    mode 'complete' the last batch, which is the whole result."""
    spark = stream.sparkSession
    path = new_path(spark, "stream")

    def sink(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/rows" if mode == "complete" else f"{path}/rows/batch={number}")

    stream.writeStream.outputMode(mode).foreachBatch(sink).option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{path}/rows")
