"""Joins along time that Spark has no operator for, as compositions of equi-joins and windows."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .ranks import range_of


def interval_join(left: DataFrame, right: DataFrame, on: Sequence[str], left_ts: str, right_ts: str, before: int, after: int) -> DataFrame:
    """Pairs with equal ``on`` whose right time lies in [left - before, left + after] seconds.

    Time is cut into buckets as wide as the window.  A left row looks into the two or three buckets that its window touches, a right row lies
    in one, and an equality join on key and bucket finds the pairs: the work follows the rows that are close in time, and a key with a long history is
    spread over its buckets.  ``on`` columns are taken from the left; other names must differ.
    """
    width = max(1, before + after)
    seconds = lambda c: F.unix_micros(F.col(c).cast("timestamp")) / 1_000_000
    bucket = lambda x: F.floor(x / width)
    a = left.withColumn("_t", seconds(left_ts)).withColumn("_b", F.explode(F.sequence(bucket(F.col("_t") - before), bucket(F.col("_t") + after))))
    b = right.withColumn("_u", seconds(right_ts)).withColumn("_c", bucket(F.col("_u")))
    renamed = b.select(*(F.col(c).alias(f"_r_{c}") if c in on else F.col(c) for c in b.columns))
    cond = [F.col("_b") == F.col("_c"), *(F.col(c) == F.col(f"_r_{c}") for c in on), F.col("_u") >= F.col("_t") - before, F.col("_u") <= F.col("_t") + after]
    return a.join(renamed, cond).drop("_t", "_u", "_b", "_c", *(f"_r_{c}" for c in on))


def asof_join(left: DataFrame, right: DataFrame, on: Sequence[str], left_ts: str, right_ts: str, values: Sequence[str]) -> DataFrame:
    """Each left row with ``values`` of the latest right row of its key at or before its time; null where there is none.

    Both sides go through one window per key and range of time, ordered by time, so a row is compared with its neighbours alone and a key with a long history
    is many groups.  What the earlier ranges of a key leave behind is one row for each range, carried on by a second window.  At equal times right rows come first,
    the last of them by its values.  Null keys match nothing.
    """
    marked = left.select(*left.columns, F.col(left_ts).alias("_t"), F.lit(1).alias("_side"), *(F.lit(None).cast(right.schema[v].dataType).alias(f"_v_{v}") for v in values), F.lit(False).alias("_has"))
    empty = [F.col(c) if c in on else F.lit(None).cast(left.schema[c].dataType).alias(c) for c in left.columns]
    keyed = right.where(" AND ".join(f"`{c}` IS NOT NULL" for c in on)) if on else right
    other = keyed.select(*empty, F.col(right_ts).alias("_t"), F.lit(0).alias("_side"), *(F.col(v).alias(f"_v_{v}") for v in values), F.lit(True).alias("_has"))
    rows = marked.unionByName(other)
    rows = rows.withColumn("_range", range_of(rows, "_t"))
    found = F.when(F.col("_has"), F.struct(*(F.col(f"_v_{v}").alias(v) for v in values)))
    left_behind = F.max(F.when(F.col("_has"), F.struct("_t", *(F.col(f"_v_{v}").alias(v) for v in values)))).alias("_last")
    earlier = Window.partitionBy(*on).orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)
    carried = rows.groupBy(*on, "_range").agg(left_behind).select(*(F.col(c).alias(f"_on_{c}") for c in on), F.col("_range").alias("_r"), F.last("_last", ignorenulls=True).over(earlier).alias("_before"))
    run = Window.partitionBy(*on, "_range").orderBy("_t", "_side", *(f"_v_{v}" for v in values)).rowsBetween(Window.unboundedPreceding, 0)
    inside = rows.withColumn("_held", F.last(found, ignorenulls=True).over(run)).where("_side = 1")
    same = [F.col("_range") == F.col("_r"), *(F.col(c).eqNullSafe(F.col(f"_on_{c}")) for c in on)]
    # A right row of the same range is later than any of an earlier one.
    return inside.join(carried, same, "left").select(*left.columns, *(F.when(F.col("_held").isNotNull(), F.col(f"_held.{v}")).otherwise(F.col(f"_before.{v}")).alias(v) for v in values))


def by_window(df: DataFrame, ts: str, keys: Sequence[str], *aggs, size: str | None = None, slide: str | None = None, gap: str | None = None) -> DataFrame:
    """Aggregates per tumbling, sliding (``slide``) or session (``gap``) window and key, with the window's start and end."""
    w = F.session_window(ts, gap) if gap else F.window(ts, size, slide) if slide else F.window(ts, size)
    return df.groupBy(w.alias("_w"), *keys).agg(*aggs).select(F.col("_w.start").alias("window_start"), F.col("_w.end").alias("window_end"), "*").drop("_w")
