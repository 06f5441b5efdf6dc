"""Running totals in the order of a column, without one task that sees every row."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Ranges of the order column; each is one group of a window.
RANGES = 256


def range_of(df: DataFrame, column: str, ranges: int = RANGES) -> Column:
    """Which of ``ranges`` ranges a value lies in, by approximate quantiles of the column.

    The number is a function of the value alone, so it is the same in every pass over the data; the driver holds the cut points only.
    """
    q = [i / ranges for i in range(1, ranges)]
    cuts = df.agg(F.percentile_approx(column, q, 100 * ranges).alias("q")).first()["q"] or []
    cuts = sorted(set(cuts))
    if not cuts:
        return F.lit(0)
    kind = df.schema[column].dataType.simpleString()
    # How many cut points lie below the value: its place among them once it is sorted in.
    return (F.array_position(F.sort_array(F.array_append(F.lit(cuts).cast(f"array<{kind}>"), F.col(column))), F.col(column)) - 1).cast("int")


def running_sum(df: DataFrame, groups: Sequence[str], column: str, value: str, total: str = "total", running: str = "running") -> DataFrame:
    """Adds, per group, the sum of ``value`` over all rows and over those at or before a row in the order of ``column``.

    Rows meet in one window per group and range of values; sums of earlier ranges, of which a group has ``RANGES`` at most, are added on.
    """
    ranged = df.withColumn("_range", range_of(df, column))
    per = ranged.groupBy(*groups, "_range").agg(F.sum(value).alias("_sum"))
    before = Window.partitionBy(*groups).orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)
    ahead = per.select(*(F.col(g).alias(f"_g_{g}") for g in groups), F.col("_range").alias("_r"), F.coalesce(F.sum("_sum").over(before), F.lit(0)).alias("_before"), F.sum("_sum").over(Window.partitionBy(*groups)).alias(total))
    same = [F.col("_range") == F.col("_r"), *(F.col(g).eqNullSafe(F.col(f"_g_{g}")) for g in groups)]
    inside = Window.partitionBy(*groups, "_range").orderBy(column)
    out = ranged.withColumn("_inside", F.sum(value).over(inside)).join(ahead, same)
    return out.withColumn(running, F.col("_inside") + F.col("_before")).drop("_range", "_r", "_before", "_inside", *(f"_g_{g}" for g in groups))
