"""Characteristics of a workload, from the records of its runs."""

from __future__ import annotations

import re
from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .operators.ranks import running_sum


def script_size(text: str) -> tuple[int, int, int]:
    """Selections, lines and characters of a script; text in quotes and comments holds no selection."""
    bare = re.sub(r"'(?:[^']|'')*'|--[^\n]*|/\*.*?\*/", " ", text, flags=re.S)
    return len(re.findall(r"\bselect\b", bare, re.I)), text.count("\n") + 1, len(text)


def by_type(runs: DataFrame) -> DataFrame:
    """Share of each kind of sampler, and of samplers that ask for a weight."""
    total = runs.agg(F.count("*").alias("_all"))
    return runs.groupBy("kind").agg(F.count("*").alias("samplers"), F.avg(F.col("weight").cast("double")).alias("weight_share")).crossJoin(F.broadcast(total)).select("kind", "samplers", (F.col("samplers") / F.col("_all")).alias("share"), "weight_share")


def per_query(jobs: DataFrame, column: str = "n_logical") -> DataFrame:
    """Share of jobs with 1, 2, 3 or more samplers; 4 stands for more."""
    own = jobs.where(F.col(column) > 0).groupBy(F.least(column, F.lit(4)).cast("int").alias("samplers")).agg(F.count("*").alias("jobs"))
    return own.withColumn("share", F.col("jobs") / F.sum("jobs").over(Window.partitionBy()))


def daily(jobs: DataFrame) -> DataFrame:
    """Jobs with a sampler per day."""
    return jobs.groupBy("day").agg(F.count_distinct("job_id").alias("jobs"))


def trend(days: DataFrame, value: str = "jobs") -> DataFrame:
    """Change per day by least squares."""
    return days.agg(F.regr_slope(F.col(value), F.datediff("day", F.lit("1970-01-01").cast("date"))).alias("slope"))


def recurrence(jobs: DataFrame) -> DataFrame:
    """For each number of runs, the share of runs that belong to jobs with at most so many."""
    counts = jobs.groupBy("job_id").agg(F.count("*").alias("runs")).groupBy("runs").agg(F.sum("runs").alias("own"))
    w = Window.orderBy("runs")  # one row per distinct number of runs
    return counts.select("runs", "own", (F.sum("own").over(w) / F.sum("own").over(Window.partitionBy())).alias("share"))


def cdf(df: DataFrame, column: str) -> DataFrame:
    """Share of rows at or below each value."""
    counts = df.where(F.col(column).isNotNull()).groupBy(column).agg(F.count("*").alias("n"))
    return running_sum(counts, [], column, "n").select(F.col(column), (F.col("running") / F.col("total")).alias("share"))


def quantiles(df: DataFrame, column: str, q: Sequence[float] = (0.1, 0.25, 0.5, 0.75, 0.9, 0.95, 0.99)) -> DataFrame:
    return df.agg(F.percentile_approx(column, list(q), 10000).alias("values")).select(F.explode(F.arrays_zip(F.lit(list(q)).alias("q"), F.col("values"))).alias("z")).select(F.col("z.q").alias("q"), F.col("z.values").alias("value"))


def column_sets(runs: DataFrame) -> DataFrame:
    """Numbers of universe and strata columns, and schema widths before and after."""
    return runs.groupBy("kind", F.size("on").alias("columns")).agg(F.count("*").alias("samplers"), F.avg("in_width").alias("in_width"), F.avg("out_width").alias("out_width"))


def job_size(jobs: DataFrame) -> DataFrame:
    """Share of jobs at or below each size, for compute hours, bytes read and bytes written."""
    sizes = F.explode(F.array(*(F.struct(F.lit(n).alias("measure"), c.cast("double").alias("size")) for n, c in (("compute_hours", F.col("compute_s") / 3600), ("bytes_read", F.col("bytes_read")), ("bytes_written", F.col("bytes_written")))))).alias("z")
    counts = jobs.select(sizes).select("z.measure", "z.size").groupBy("measure", "size").agg(F.count("*").alias("n"))
    return running_sum(counts, ["measure"], "size", "n").select("measure", "size", (F.col("running") / F.col("total")).alias("share"))
