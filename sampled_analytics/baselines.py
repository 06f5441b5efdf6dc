"""What sampling inside the query is compared with."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions.hashing import key_hash
from .operators import samplers
from .sources.tables import write


@dataclass(frozen=True)
class StoredSample:
    on: frozenset[str]
    path: str
    p: float
    f: int
    bytes: int
    version: str


class PrecomputedSamples:
    """Stratified samples made ahead of queries, one stored copy per column set.

    A query can use one whose columns hold all that it groups by or filters on; others miss.  Each copy takes storage and goes stale
    when the table's version changes.
    """

    def __init__(self, root: str):
        self.root, self.stored, self.misses, self.hits = root, [], 0, 0

    def build(self, df: DataFrame, column_sets: Sequence[Sequence[str]], p: float, f: int, version: str = "1", seed: int = 0) -> None:
        spark = df.sparkSession
        for on in column_sets:
            path = f"{self.root}/by-{'-'.join(sorted(on))}"
            write(samplers.distinct(df, list(on), p, f, seed, "weight", "partitioned"), path, mode="overwrite")
            target = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
            size = target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getContentSummary(target).getLength()
            self.stored = [s for s in self.stored if s.on != frozenset(on)] + [StoredSample(frozenset(on), path, p, f, size, version)]

    def match(self, needed: Sequence[str], version: str = "1") -> StoredSample | None:
        fits = [s for s in self.stored if s.on >= set(needed) and s.version == version]
        self.hits, self.misses = self.hits + bool(fits), self.misses + (not fits)
        return min(fits, key=lambda s: (len(s.on), s.bytes), default=None)

    def read(self, spark: SparkSession, sample: StoredSample) -> DataFrame:
        return spark.read.parquet(sample.path)

    def storage(self) -> int:
        return sum(s.bytes for s in self.stored)


def online_aggregate(df: DataFrame, groups: Sequence[str], value: str, by: Sequence[str], steps: int = 10, level_z: float = 1.96, family: str = "xx64") -> DataFrame:
    """Estimates of a sum per group after each tenth of the rows in random order, with shrinking intervals.

    The order is a hash of ``by``: a row's step is fixed, partial sums are taken per step and group in one pass, and the running totals are
    formed from those few rows.  Needs the whole input in random order, which is what sampling inside the query avoids.
    """
    from pyspark.sql import Window

    step = (F.floor(key_hash(df, by, 17, family) * steps / float(1 << 52)) + 1).cast("int")
    v = F.col(value).cast("double")
    part = df.groupBy(*groups, step.alias("step")).agg(F.sum(v).alias("_s"), F.sum(v * v).alias("_q"))
    run = Window.partitionBy(*groups).orderBy("step").rowsBetween(Window.unboundedPreceding, 0)
    scale = F.lit(float(steps)) / F.col("step")
    seen = part.withColumn("_s", F.sum("_s").over(run)).withColumn("_q", F.sum("_q").over(run))
    half = level_z * F.sqrt(F.col("_q") * scale * (scale - 1))
    return seen.select(*groups, "step", (F.col("_s") * scale).alias("estimate"), half.alias("half_width"))


def online_join(left: DataFrame, right: DataFrame, pairs: Sequence[tuple[str, str]], value: str, left_by: Sequence[str], right_by: Sequence[str], steps: int = 10, family: str = "xx64") -> DataFrame:
    """Estimates of a sum over a join after each share of both inputs in random order: (step, estimate), the last one exact.

    Step s has met the rows of the first s shares of either input, and so s^2 of the steps^2 pairs of shares.  A pair of rows is met at the later of its two
    steps: one join and one aggregation give the partial sums, and the running totals go over as many rows as there are steps.
    """
    from pyspark.sql import Window

    def stepped(df: DataFrame, by: Sequence[str], name: str) -> DataFrame:
        return df.withColumn(name, (F.floor(key_hash(df, by, 17, family) * steps / float(1 << 52)) + 1).cast("int"))

    a, b = stepped(left, left_by, "_left_step"), stepped(right, right_by, "_right_step")
    met = a.join(b, [a[x] == b[y] for x, y in pairs]).groupBy(F.greatest("_left_step", "_right_step").alias("step")).agg(F.sum(F.col(value).cast("double")).alias("s"))
    run = Window.orderBy("step").rowsBetween(Window.unboundedPreceding, 0)
    scale = F.lit(float(steps)) / F.col("step")
    return met.select("step", (F.sum("s").over(run) * scale * scale).alias("estimate"))


def missed_by(df: DataFrame, groups: Sequence[str], sampled: DataFrame) -> DataFrame:
    """Groups of the table, those the sample has, and the share that it misses."""
    a, b = df.select(*groups).distinct(), sampled.select(*groups).distinct()
    return a.agg(F.count("*").alias("groups")).crossJoin(F.broadcast(b.agg(F.count("*").alias("found")))).select("groups", "found", (1 - F.col("found") / F.col("groups")).alias("missed"))
