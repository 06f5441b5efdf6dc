"""How far a sampled answer is from the exact one, and what sampling saves."""

from __future__ import annotations

from collections.abc import Callable, Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def compare_answers(truth: DataFrame, answer: DataFrame, keys: Sequence[str], aggs: Sequence[str]) -> DataFrame:
    """One row of error measures between two tables of groups.

    missed_groups: share of true groups without an answer; extra_groups: number of answered groups that are not true.  Over groups in both, and then
    over aggregates: avg_avg_rel_err and avg_max_rel_err, the mean of the mean and of the largest relative error; avg_abs_over_true, the mean of the mean
    absolute error over the mean absolute truth, which small truths do not blow up.  A true value of 0 has no relative error: it is left out where the
    answer is 0 too and counted in zero_truth where not.  Keys are compared with null as a value; both tables stay distributed.
    """
    t = truth.select(*(F.col(k).alias(f"_t_{k}") for k in keys), *(F.col(a).cast("double").alias(f"_t{i}") for i, a in enumerate(aggs)), F.lit(True).alias("_in_t"))
    e = answer.select(*(F.col(k).alias(f"_e_{k}") for k in keys), *(F.col(a).cast("double").alias(f"_e{i}") for i, a in enumerate(aggs)), F.lit(True).alias("_in_e"))
    same = [F.col(f"_t_{k}").eqNullSafe(F.col(f"_e_{k}")) for k in keys]
    both = t.join(e, same, "full") if keys else t.crossJoin(e)
    in_both = F.col("_in_t") & F.col("_in_e")
    made = [F.count(F.when(F.col("_in_t"), 1)).alias("true_groups"), F.count(F.when(F.col("_in_t") & F.col("_in_e").isNull(), 1)).alias("_missed"), F.count(F.when(F.col("_in_t").isNull(), 1)).alias("extra_groups")]
    for i in range(len(aggs)):
        true, got = F.col(f"_t{i}"), F.col(f"_e{i}")
        off = F.abs(got - true)
        relative = F.when(in_both & (true != 0), off / F.abs(true))
        made += [F.avg(relative).alias(f"_avg{i}"), F.max(relative).alias(f"_max{i}"), F.avg(F.when(in_both, off)).alias(f"_off{i}"), F.avg(F.when(in_both, F.abs(true))).alias(f"_size{i}"), F.count(F.when(in_both & (true == 0) & (got != 0), 1)).alias(f"_zero{i}")]
    s = both.agg(*made)
    mean = lambda name: sum((F.col(f"{name}{i}") for i in range(1, len(aggs))), F.col(f"{name}0")) / len(aggs)
    over = sum((F.try_divide(F.col(f"_off{i}"), F.col(f"_size{i}")) for i in range(1, len(aggs))), F.try_divide(F.col("_off0"), F.col("_size0"))) / len(aggs)
    return s.select(
        "true_groups", F.try_divide(F.col("_missed").cast("double"), F.col("true_groups")).alias("missed_groups"), "extra_groups", mean("_avg").alias("avg_avg_rel_err"), mean("_max").alias("avg_max_rel_err"),
        over.alias("avg_abs_over_true"), sum((F.col(f"_zero{i}") for i in range(1, len(aggs))), F.col("_zero0")).alias("zero_truth"),
    )


def bias_study(truth: float, estimate: Callable[[int], DataFrame], seeds: Sequence[int]) -> DataFrame:
    """Mean relative error over samples of different seeds with its standard error: an unbiased estimator's mean lies within a few of those.

    ``estimate(seed)`` is a DataFrame of one number; all seeds run as one query.
    """
    parts = [estimate(s).toDF("estimate").select(F.col("estimate").cast("double")) for s in seeds]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionAll(p)
    error = F.col("estimate") / F.lit(float(truth)) - 1
    return out.agg(F.count("*").alias("seeds"), F.avg(error).alias("mean_error"), (F.stddev_samp(error) / F.sqrt(F.count("*"))).alias("standard_error"))


def change(before: float, after: float) -> float:
    """Relative change."""
    return (after - before) / before


def annual_saving(hours_per_day: float, rate: float, days: int = 365) -> float:
    """What a daily job no longer spends in a year, at a price per compute hour."""
    return days * hours_per_day * rate


def expected_error(p: float, rows: float, cv: float) -> float:
    """Relative standard error of a group's sum from a uniform sample, for ``rows`` rows with that coefficient of variation."""
    return ((1 - p) * (1 + cv * cv) / (p * rows)) ** 0.5
