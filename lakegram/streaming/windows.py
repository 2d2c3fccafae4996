"""Windowed, deduplicated and stateful views of an event stream; each works on batch frames where that has a meaning."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def stream_table(spark: SparkSession, folder: str, like: DataFrame, per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(like.schema).option("maxFilesPerTrigger", per_trigger).parquet(folder)


def windowed_counts(events: DataFrame, width: str = "1 day", slide: str | None = None, late: str | None = None, ts: str = "ts", by: tuple[str, ...] = ("event_type",)) -> DataFrame:
    """Tumbling or sliding counts and sums; ``late`` sets a watermark on streams."""
    t = F.col(ts).cast("timestamp")
    e = events.withColumn(ts, t)
    e = e.withWatermark(ts, late) if late else e
    w = F.window(F.col(ts), width, slide) if slide else F.window(F.col(ts), width)
    return e.groupBy(w.alias("w"), *by).agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total")).select(F.col("w.start").alias("start"), *by, "n", "total")


def sessions(events: DataFrame, gap: str = "30 minutes", ts: str = "ts", by: str = "user_id", late: str | None = None) -> DataFrame:
    e = events.withColumn(ts, F.col(ts).cast("timestamp"))
    e = e.withWatermark(ts, late) if late else e
    return e.groupBy(F.session_window(F.col(ts), gap).alias("w"), by).agg(F.count(F.lit(1)).alias("n")).select(by, F.col("w.start").alias("start"), F.col("w.end").alias("stop"), "n")


def dedup_stream(events: DataFrame, key: str = "event_id", ts: str = "ts", late: str = "1 day") -> DataFrame:
    e = events.withColumn(ts, F.col(ts).cast("timestamp"))
    return e.withWatermark(ts, late).dropDuplicatesWithinWatermark([key]) if events.isStreaming else e.dropDuplicates([key])


def stateful_moments(events: DataFrame, by: str = "user_id", value: str = "value") -> DataFrame:
    """Running count, sum and sum of squares per key; updates in each micro-batch, the state being three numbers."""
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def step(key, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n, s, q = state.get if state.exists else (0, 0.0, 0.0)
        for b in batches:
            x = b[value].dropna()
            n, s, q = n + len(x), s + float(x.sum()), q + float((x * x).sum())
        state.update((n, s, q))
        yield pd.DataFrame({by: [key[0]], "n": [n], "s1": [s], "s2": [q]})

    kind = events.schema[by].dataType.simpleString()
    return events.groupBy(by).applyInPandasWithState(step, f"{by} {kind}, n long, s1 double, s2 double", "n long, s1 double, s2 double", "update", GroupStateTimeout.NoTimeout)


def score_stream(events: DataFrame, static: DataFrame, on: str, other: str) -> DataFrame:
    """A stream beside a static table; Spark broadcasts the table only while it is below its own size limit."""
    return events.join(static, F.col(on) == F.col(other), "left")
