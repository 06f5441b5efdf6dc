"""Samples as ends in themselves: training sets, splits, small copies for people and tools."""

from __future__ import annotations

from collections.abc import Callable, Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.hashing import keeps, key_hash, threshold


def split_train_test(df: DataFrame, p: float, by: Sequence[str], seed: int = 0, family: str = "xx64") -> tuple[DataFrame, DataFrame]:
    """Rows of a share p of the values of ``by``, and all the others: no value is in both and none is lost."""
    chosen = keeps(df, by, p, seed, family)
    return df.where(chosen), df.where(~chosen)


def split_distinct(df: DataFrame, on: Sequence[str], p: float, f: int, by: Sequence[str], seed: int = 0, family: str = "xx64") -> tuple[DataFrame, DataFrame]:
    """Training rows by a distinct sampler, at least f of every value of ``on``, and all the others; ``by`` identifies rows.

    Rows are ranked by a hash, so both parts come out of the same decision however the input is laid out.
    """
    place = F.row_number().over(Window.partitionBy(*on).orderBy(key_hash(df, by, seed, family), *by))
    name = "train"
    while name in df.columns:
        name = f"_{name}"
    marked = df.withColumn(name, place).withColumn(name, (F.col(name) <= f) | keeps(df, by, p, seed + 1, family))
    return marked.where(F.col(name)).drop(name), marked.where(~F.col(name)).drop(name)


def split_many(df: DataFrame, shares: Sequence[float], by: Sequence[str], seed: int = 0, family: str = "xx64") -> list[DataFrame]:
    """Disjoint parts of the given shares of the values of ``by``."""
    if abs(sum(shares) - 1) > 1e-9:
        raise ValueError("shares must add up to 1")
    h, edges, at = key_hash(df, by, seed, family), [0], 0.0
    for s in shares:
        at += s
        edges.append(threshold(min(at, 1.0)))
    edges[-1] = threshold(1.0)
    return [df.where((h >= a) & (h < b)) for a, b in zip(edges[:-1], edges[1:], strict=True)]


def slice_sample(df: DataFrame, slices: Sequence[tuple[str, float]], by: Sequence[str], seed: int = 0, otherwise: float = 0.0, family: str = "xx64", weight: str | None = None) -> DataFrame:
    """One pass over rows that belong to the first slice (a SQL condition) they fit, each slice at its own rate, the rest at ``otherwise``.

    A row whose condition is null does not fit.  The hash of ``by`` is computed once and compared with the row's own rate.
    """
    rate = F.lit(float(otherwise))
    for condition, p in reversed(list(slices)):
        rate = F.when(F.expr(condition), F.lit(float(p))).otherwise(rate)
    out = df.withColumn("_rate", rate).where(key_hash(df, by, seed, family) < F.col("_rate") * F.lit(float(threshold(1.0))))
    if weight:
        out = out.withColumn(weight, 1.0 / F.col("_rate"))
    return out.drop("_rate")


def overlapping_slices(df: DataFrame, slices: Sequence[tuple[str, str, Callable[[DataFrame], DataFrame]]]) -> DataFrame:
    """Every slice (name, condition, sampler) sampled by itself and all put together; a row in two slices may come twice, marked by ``slice``."""
    parts = [sampler(df.where(condition)).withColumn("slice", F.lit(name)) for name, condition, sampler in slices]
    out = parts[0]
    for part in parts[1:]:
        out = out.unionByName(part)
    return out


def write_output_sample(df: DataFrame, path: str, rows_per_file: int = 1_000_000) -> None:
    """A small copy as Parquet in files of bounded length, without bringing rows together first."""
    df.write.option("maxRecordsPerFile", rows_per_file).mode("overwrite").parquet(path)
