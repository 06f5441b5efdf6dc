"""Base tables: where they are, their columns and declared keys; readers and writers."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..plans import ir

#: Declared keys.  lineitem has none in the given data.
KEYS: dict[str, tuple[tuple[str, ...], ...]] = {
    "region": (("r_regionkey",),), "nation": (("n_nationkey",),), "customer": (("c_custkey",),), "supplier": (("s_suppkey",),), "part": (("p_partkey",),),
    "orders": (("o_orderkey",),), "lineitem": (), "events": (("event_id",),), "documents": (("doc_id",),), "labels": (("doc_id",),), "embeddings": (("vec_id",),),
    "pages": (("page_id",),), "benchmark": (("item_id",),), "conversations": (("conv_id", "turn"),),
}


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


class Catalog:
    """Tables of a folder, and named DataFrames beside them."""

    def __init__(self, spark: SparkSession, sf_dir: str, keys: dict[str, Sequence[Sequence[str]]] | None = None):
        self.spark, self.sf_dir = spark, sf_dir
        self.keys = dict(KEYS) | (keys or {})
        self._frames: dict[str, DataFrame] = {}

    def add(self, name: str, df: DataFrame, keys: Sequence[Sequence[str]] = ()) -> ir.Scan:
        self._frames[name] = df
        self.keys[name] = tuple(tuple(k) for k in keys)
        return self.scan(name)

    def load(self, name: str) -> DataFrame:
        if name not in self._frames:
            self._frames[name] = load(self.spark, self.sf_dir, name)
        return self._frames[name]

    def scan(self, name: str) -> ir.Scan:
        return ir.Scan(name, tuple(self.load(name).columns), tuple(frozenset(k) for k in self.keys.get(name, ())))


def read(spark: SparkSession, path: str, kind: str, schema: T.StructType | str | None = None, **options) -> DataFrame:
    """Parquet, ORC, CSV, JSON or text; text formats take a schema, so that no pass over the data guesses one."""
    if kind not in ("parquet", "orc", "csv", "json", "text"):
        raise ValueError(f"unknown format {kind}")
    if kind in ("csv", "json") and schema is None:
        raise ValueError(f"{kind} needs a schema")
    reader = spark.read.format(kind).options(**options)
    return (reader.schema(schema) if schema is not None else reader).load(path)


def write(df: DataFrame, path: str, kind: str = "parquet", by: Sequence[str] = (), mode: str = "errorifexists", **options) -> None:
    """Write as files, in one folder per value of ``by``; rows of a value are brought together first, in several tasks if they are many."""
    if by:
        df = df.hint("rebalance", *by)
    writer = df.write.format(kind).mode(mode).options(**options)
    (writer.partitionBy(*by) if by else writer).save(path)


def drain(df: DataFrame) -> None:
    """Run everything and keep nothing: for timing."""
    df.write.format("noop").mode("overwrite").save()


def write_days(df: DataFrame, path: str, ts: str = "ts") -> None:
    """Files in a folder per day, so that recurring windows read their days alone."""
    write(df.withColumn("day", F.to_date(ts)), path, by=["day"], mode="overwrite")


def read_days(spark: SparkSession, path: str, first: str, last: str) -> DataFrame:
    """Rows of the days first to last; other folders are not opened."""
    return spark.read.parquet(path).where(F.col("day").between(F.lit(first).cast("date"), F.lit(last).cast("date")))
