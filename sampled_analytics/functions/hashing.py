"""Keyed sampling decisions: hashes of column values that fall into a fixed share of their range.

Two families.  ``xx64`` is Spark's 64-bit hash inside generated code, for production.  ``md5`` gives the same decision in
other SQL engines, for checks against them.  Both use 52 bits, which a double holds exactly and which leave room for
rates far below one in a million.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

BITS = 52
RANGE = 1 << BITS
#: Stands for null in hashed text, where null parts would be skipped.
NULL_MARK = "∅"
_WHOLE = (T.ByteType, T.ShortType, T.IntegerType, T.LongType)


def canonical(df: DataFrame, name: str) -> Column:
    """A column in the form in which equal values of related types hash alike.

    Whole numbers of any width become 64 bit, and a negative zero becomes zero.  Maps and variants cannot be keys.
    """
    kind, c = df.schema[name].dataType, F.col(name)
    if isinstance(kind, _WHOLE):
        return c.cast("long")
    if isinstance(kind, (T.FloatType, T.DoubleType)):
        return F.when(F.isnan(c), F.lit(float("nan"))).when(c == 0, F.lit(0.0)).otherwise(c.cast("double"))
    if isinstance(kind, (T.MapType, T.VariantType)):
        raise TypeError(f"{name}: {kind.simpleString()} cannot be a sampling key")
    return c


def stratum_hash(df: DataFrame, cols: Sequence[str], seed: int = 0) -> Column:
    """64-bit hash of the values of ``cols``: what a counter of strata knows them by."""
    return F.xxhash64(F.lit(seed).cast("long"), _nulls(cols), *(canonical(df, c) for c in cols))


def _nulls(cols: Sequence[str]) -> Column:
    """Where the nulls are; the hash itself skips them."""
    nulls = F.lit(0)
    for c in cols:
        nulls = nulls * 2 + F.when(F.col(c).isNull(), 1).otherwise(0)
    return nulls


def key_hash(df: DataFrame, cols: Sequence[str], seed: int = 0, family: str = "xx64") -> Column:
    """Hash in [0, 2**52) of the values of ``cols`` in that order; null is a value of its own in each place."""
    if not cols:
        raise ValueError("a sampling key needs at least one column")
    if family == "md5":
        parts = [F.coalesce(canonical(df, c).cast("string"), F.lit(NULL_MARK)) for c in cols]
        return F.conv(F.substring(F.md5(F.concat_ws("|", F.lit(str(seed)), *parts)), 1, 13), 16, 10).cast("long")
    if family != "xx64":
        raise ValueError(f"unknown hash family {family}")
    return F.pmod(stratum_hash(df, cols, seed), F.lit(RANGE))


def threshold(p: float) -> int:
    """Hashes below this are kept at rate p."""
    return round(p * RANGE)


def keeps(df: DataFrame, cols: Sequence[str], p: float, seed: int = 0, family: str = "xx64") -> Column:
    """True for the values of ``cols`` that a rate of p keeps."""
    return key_hash(df, cols, seed, family) < F.lit(threshold(p))


def duckdb_keeps(cols: Sequence[str], p: float, seed: int = 0) -> str:
    """The ``md5`` decision as DuckDB SQL."""
    parts = ", ".join(f"coalesce(cast({c} as varchar), '{NULL_MARK}')" for c in cols)
    return f"(('0x' || substr(md5(concat_ws('|', '{seed}', {parts})), 1, 13))::BIGINT < {threshold(p)})"


def duckdb_hash(cols: Sequence[str], seed: int = 0) -> str:
    parts = ", ".join(f"coalesce(cast({c} as varchar), '{NULL_MARK}')" for c in cols)
    return f"(('0x' || substr(md5(concat_ws('|', '{seed}', {parts})), 1, 13))::BIGINT)"
