"""The three sampling operators on DataFrames: uniform, universe, distinct.

All of them run in one pass without a shuffle unless a mode says otherwise.  Uniform and universe stay inside the JVM's
generated code.  A weight column, where asked for, holds the inverse of the row's chance to be kept.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.hashing import keeps, key_hash, stratum_hash

MODES = ("sketch", "partitioned", "salted", "exact", "dictionary")


def _checked(df: DataFrame, p: float, cols: Sequence[str], weight: str | None) -> None:
    if not 0 <= p <= 1:
        raise ValueError(f"rate {p} is not between 0 and 1")
    if missing := [c for c in cols if c not in df.columns]:
        raise ValueError(f"no such columns: {missing}")
    if weight and weight in df.columns:
        raise ValueError(f"{weight} is already a column")


def _weighted(df: DataFrame, p: float, weight: str | None) -> DataFrame:
    return df.withColumn(weight, F.lit(1.0 / p if p else float("nan"))) if weight else df


def _free(name: str, df: DataFrame) -> str:
    """A column name that the frame does not have."""
    taken = {c.lower() for c in df.columns}
    while name in taken:
        name = f"_{name}"
    return name


def uniform(df: DataFrame, p: float, seed: int = 0, weight: str | None = None, by: Sequence[str] | None = None, family: str = "xx64") -> DataFrame:
    """Each row with chance p.

    Without ``by`` a generator per task decides, which repeats for the same input partitions only.  With ``by`` a hash of those identifying
    columns decides, which repeats under any layout; rows that agree in all of them are kept or left together.
    """
    _checked(df, p, by or (), weight)
    out = df.where(keeps(df, by, p, seed, family)) if by else df.sample(withReplacement=False, fraction=p, seed=seed)
    return _weighted(out, p, weight)


def universe(df: DataFrame, on: Sequence[str], p: float, seed: int = 0, weight: str | None = None, family: str = "xx64") -> DataFrame:
    """All rows of a share p of the values of ``on``; the same seed keeps the same values in any table."""
    if not on:
        raise ValueError("universe needs at least one column")
    _checked(df, p, on, weight)
    return _weighted(df.where(keeps(df, on, p, seed, family)), p, weight)


def distinct(
    df: DataFrame, on: Sequence[str], p: float, f: int, seed: int = 0, weight: str | None = "weight", mode: str = "sketch",
    error: float = 1e-4, salts: int = 8, by: Sequence[str] | None = None, family: str = "xx64",
) -> DataFrame:
    """At least f rows of every value of ``on``, the others with chance p; weight 1 or 1/p.

    Modes: ``sketch`` counts per task with a lossy counter, no shuffle, f rows per task and value at least; ``partitioned`` deals rows by ``on`` first, so that f
    holds once for the whole table; ``salted`` deals them by ``on`` and one of ``salts`` numbers, so that no value meets in one task and at most salts * f rows
    of it pass free; ``dictionary`` counts per task exactly; ``exact`` ranks the rows of each value by a hash of ``by`` (all columns, if none) and is
    the reference for tests.  What is counted are rows seen, not rows passed, so a row's chance depends on its place alone and weights are unbiased.
    """
    if not on:
        raise ValueError("distinct needs at least one column")
    if mode not in MODES:
        raise ValueError(f"unknown mode {mode}")
    if f < 0 or int(f) != f:
        raise ValueError("f must be a whole number of at least 0")
    _checked(df, p, on, weight)
    if p == 0 and weight:
        raise ValueError("at rate 0 no weight makes up for the rows left out")
    if f == 0:
        return uniform(df, p, seed, weight, by, family)
    if p == 1:
        return df.withColumn(weight, F.lit(1.0)) if weight else df
    if mode == "exact":
        return _exact(df, on, p, f, seed, weight, by, family)
    tasks = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    if mode == "partitioned":
        df = df.repartition(tasks, *on)
    elif mode == "salted":
        salt = _free("salt", df)
        df = df.withColumn(salt, F.floor(F.rand(seed) * salts)).repartition(tasks, *on, salt).drop(salt)
    return _counted(df, on, p, f, seed, weight, error, mode == "dictionary")


def _exact(df, on, p, f, seed, weight, by, family) -> DataFrame:
    by = list(by or [c for c in df.columns])
    ties = [F.col(c) for c in df.columns if not isinstance(df.schema[c].dataType, T.MapType)]
    place, coin = _free("place", df), _free("coin", df)
    rank = F.row_number().over(Window.partitionBy(*on).orderBy(key_hash(df, by, seed, family), *ties))
    free = F.col(place) <= f
    marked = df.withColumn(coin, keeps(df, by, p, seed + 1, family)).withColumn(place, rank).where(free | F.col(coin))
    if weight:
        marked = marked.withColumn(weight, F.when(free, 1.0).otherwise(1.0 / p if p else 1.0))
    return marked.drop(place, coin)


def _counted(df, on, p, f, seed, weight, error, exact) -> DataFrame:
    """One pass with a counter per task.

    Python sees one 64-bit hash per row and gives the row's rank back; rows themselves, the coin, the filter and the weight stay in the JVM.
    """
    from .sketch import ExactCounter, LossyCounter

    @F.arrow_udf("long")
    def ranks(keys: Iterator[pa.Array]) -> Iterator[pa.Array]:
        counter = ExactCounter(error) if exact else LossyCounter(error)  # lives as long as the task
        for batch in keys:
            yield pa.array(counter.ranks(batch.to_numpy(zero_copy_only=False)))

    rank, coin = _free("rank", df), _free("coin", df)
    marked = df.withColumn(rank, ranks.asNondeterministic()(stratum_hash(df, on, seed))).withColumn(coin, F.rand(seed) < p)
    kept = marked.where((F.col(rank) <= f) | F.col(coin))
    if weight:
        kept = kept.withColumn(weight, F.when(F.col(rank) <= f, 1.0).otherwise(1.0 / p if p else 1.0))
    return kept.drop(rank, coin)
