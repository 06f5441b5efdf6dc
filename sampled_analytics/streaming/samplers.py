"""Samplers and windowed estimates on streams.

Uniform by key and universe samplers hold no state, so the batch operators serve streams as they are.  The distinct sampler's guarantee is per window: each
value passes its first f rows of a window, later ones by chance; its state is one counter per value and window, dropped when the watermark
has passed the window.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator, Sequence

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.hashing import key_hash


def read_stream(spark: SparkSession, path: str, schema: T.StructType, kind: str = "parquet", files_per_batch: int = 1) -> DataFrame:
    """Files of a folder as micro-batches."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).format(kind).load(path)


def windowed_estimate(sample: DataFrame, ts: str, delay: str, size: str, keys: Sequence[str], weight: str, *values: str, slide: str | None = None) -> DataFrame:
    """Estimated counts and sums per window and key from weighted rows; rows later than the delay are left out."""
    w = F.window(ts, size, slide) if slide else F.window(ts, size)
    made = [F.sum(weight).alias("n"), *(F.sum(F.col(v) * F.col(weight)).alias(f"sum_{v}") for v in values)]
    return sample.withWatermark(ts, delay).groupBy(w.alias("w"), *keys).agg(*made).select(F.col("w.start").alias("window_start"), F.col("w.end").alias("window_end"), "*").drop("w")


def session_estimate(sample: DataFrame, ts: str, delay: str, gap: str, keys: Sequence[str], weight: str) -> DataFrame:
    w = F.session_window(ts, gap)
    return sample.withWatermark(ts, delay).groupBy(w.alias("w"), *keys).agg(F.sum(weight).alias("n")).select(F.col("w.start").alias("window_start"), F.col("w.end").alias("window_end"), *keys, "n")


def dedup(stream: DataFrame, ts: str, delay: str, cols: Sequence[str]) -> DataFrame:
    """First row of each value within the delay."""
    return stream.withWatermark(ts, delay).dropDuplicatesWithinWatermark(list(cols))


def enrich(stream: DataFrame, table: DataFrame, on: Sequence[str], how: str = "left") -> DataFrame:
    """Join of a stream with a static table."""
    return stream.join(table, list(on), how)


def distinct_stream(stream: DataFrame, on: Sequence[str], p: float, f: int, ts: str, size: str, delay: str, seed: int = 0, weight: str = "weight", salts: int = 1) -> DataFrame:
    """At least f rows of each value of ``on`` in each tumbling window, others with chance p.

    ``salts`` splits the rows of a value over several states, each with f free rows of its own, so a hot value is not one task's.  Rows later than the
    watermark are dropped.  Coins are keyed by the row's place in its state, so a batch that is run again decides alike.
    """
    if not 0 < p <= 1:
        raise ValueError("the rate must be above 0, or no weight makes up for the rows left out")
    columns = list(stream.columns)
    marked = stream.withWatermark(ts, delay).withColumn("_w", F.window(ts, size)).withColumn("_end", F.col("_w.end").cast("timestamp")).drop("_w")
    marked = marked.withColumn("_key", key_hash(stream, list(on), seed)).withColumn("_salt", (F.rand(seed) * salts).cast("int"))
    schema = T.StructType([*stream.schema.fields, T.StructField(weight, T.DoubleType())])

    def step(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        seen = state.get[0] if state.exists else 0
        for frame in frames:
            place = np.arange(seen, seen + len(frame))
            coins = np.random.default_rng([seed & 0xFFFFFFFF, int(key[0]) & 0xFFFFFFFF, int(key[2]), seen]).random(len(frame))
            free = place < f
            keep = free | (coins < p)
            seen += len(frame)
            out = frame.loc[keep, columns].copy()
            out[weight] = np.where(free[keep], 1.0, 1.0 / p)
            yield out
        state.update((seen,))
        end = int(pd.Timestamp(key[1]).timestamp() * 1000)
        if end > state.getCurrentWatermarkMs():
            state.setTimeoutTimestamp(end)

    return marked.groupBy("_key", "_end", "_salt").applyInPandasWithState(step, schema, "seen long", "append", "EventTimeTimeout")


def write_batches(df: DataFrame, each: Callable[[DataFrame, int], None], checkpoint: str, mode: str = "append"):
    """Hand each micro-batch to ``each`` with its number; available input only, then stop."""
    return df.writeStream.foreachBatch(each).option("checkpointLocation", checkpoint).outputMode(mode).trigger(availableNow=True).start()


def late_rows(query) -> int:
    """Rows that a finished query left out because they came after the watermark."""
    return sum(op["numRowsDroppedByWatermark"] for progress in query.recentProgress for op in progress["stateOperators"])
