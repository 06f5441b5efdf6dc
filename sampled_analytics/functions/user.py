"""User code around samplers: scalar, vectorised, grouped and table functions, weighted aggregates."""

from __future__ import annotations

from collections.abc import Callable, Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema


def register_scalar(spark: SparkSession, name: str, fn: Callable, kind: str, deterministic: bool = True):
    """A vectorised function on Arrow arrays under a name for SQL; samplers pass it only if it is deterministic."""
    made = F.arrow_udf(fn, kind)
    return spark.udf.register(name, made if deterministic else made.asNondeterministic())


def register_sql(spark: SparkSession) -> None:
    """``ht_term(x, w)``, to be summed, and ``keep_value(seed, p, v)`` as SQL functions that Catalyst inlines; nothing leaves the JVM."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION ht_term(x DOUBLE, w DOUBLE) RETURNS DOUBLE RETURN x * w")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION keep_value(seed BIGINT, p DOUBLE, v BIGINT) RETURNS BOOLEAN RETURN pmod(xxhash64(seed, IF(v IS NULL, 1, 0), v), 4503599627370496) < round(p * 4503599627370496)")


#: Groups whose states a task holds before it passes them on.
STATES = 50_000


def weighted_aggregate(df: DataFrame, groups: Sequence[str], value: str, weight: str, start: Callable, update: Callable, merge: Callable, finish: Callable) -> DataFrame:
    """A user-defined weighted aggregate in two levels: states inside each task, then a merge of each group's states in a stream.

    ``start() -> list of float``; ``update(state, values, weights)`` and ``merge(state, state)`` return states of equal length, ``finish(state)`` a float.
    Only states are shuffled, about one per task and group, and of a group's states one is held at a time.
    """
    keys = [df.schema[g] for g in groups]
    partial = T.StructType([*keys, T.StructField("_state", T.ArrayType(T.DoubleType()))])
    out = T.StructType([*keys, T.StructField("result", T.DoubleType())])
    named = len(groups)

    def rows_of(batch: pa.RecordBatch) -> Iterator[tuple]:
        return zip(*(batch.column(i).to_pylist() for i in range(named)), strict=True) if named else iter([()] * batch.num_rows)

    def same(key: tuple) -> tuple:
        return tuple("nan" if isinstance(k, float) and k != k else k for k in key)

    def made(rows: list[tuple], schema: T.StructType) -> pa.RecordBatch:
        arrow = to_arrow_schema(schema)
        return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], f.type) for i, f in enumerate(arrow)], schema=arrow)

    def local(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[tuple, tuple[tuple, list[float]]] = {}
        for batch in batches:
            places: dict[tuple, tuple[tuple, list[int]]] = {}
            for at, key in enumerate(rows_of(batch)):
                places.setdefault(same(key), (key, []))[1].append(at)
            x, w = batch.column(named).to_numpy(zero_copy_only=False), batch.column(named + 1).to_numpy(zero_copy_only=False)
            for plain, (key, at) in places.items():
                state = held[plain][1] if plain in held else start()
                held[plain] = (key, [float(v) for v in update(state, x[at], w[at])])
            if len(held) > STATES:
                yield made([(*key, state) for key, state in held.values()], partial)
                held = {}
        if held:
            yield made([(*key, state) for key, state in held.values()], partial)

    def close(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, total = None, None
        for batch in batches:
            done = []
            for key, state in zip(rows_of(batch), batch.column(named).to_pylist(), strict=True):
                if now is not None and same(key) == same(now):
                    total = merge(total, state)
                    continue
                if now is not None:
                    done.append((*now, float(finish(total))))
                now, total = key, merge(start(), state)
            yield made(done, out)
        if now is not None:
            yield made([(*now, float(finish(total)))], out)

    states = df.select(*groups, value, weight).mapInArrow(local, partial)
    dealt = states.repartition(*groups).sortWithinPartitions(*groups) if groups else states.coalesce(1)
    return dealt.mapInArrow(close, out)


def geometric_mean(df: DataFrame, groups: Sequence[str], value: str, weight: str) -> DataFrame:
    """An example of a weighted aggregate that no built-in has."""
    return weighted_aggregate(
        df, groups, value, weight, lambda: [0.0, 0.0], lambda s, x, w: [s[0] + float((np.log(x) * w).sum()), s[1] + float(w.sum())], lambda a, b: [a[0] + b[0], a[1] + b[1]], lambda s: float(np.exp(s[0] / s[1])) if s[1] else float("nan")
    )


def split_words(spark: SparkSession, name: str = "split_words"):
    """A table function: one row per word of a text; no rule passes it, since one row becomes many."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="place int, word string")
    class Words:
        def eval(self, text: str):
            for i, word in enumerate((text or "").split()):
                yield i, word

    return spark.udtf.register(name, Words)
