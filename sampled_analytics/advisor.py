"""Advice on samplers for recurring queries, from their plan and what earlier runs showed."""

from __future__ import annotations

import dataclasses
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .plans import ir

#: The rate to begin with: the largest that still saves a lot.
DEFAULT_RATE = 0.1


@dataclass(frozen=True)
class Advice:
    kind: str
    on: tuple[str, ...]
    p: float
    f: int
    reason: str


def strata_statistics(df: DataFrame, on: list[str]) -> tuple[int, int]:
    """Rows and strata of an earlier run's input: one aggregation, kept as two numbers."""
    row = df.agg(F.count("*").alias("n"), F.approx_count_distinct(F.struct(*on)).alias("groups")).first() if on else df.agg(F.count("*").alias("n"), F.lit(1).alias("groups")).first()
    return int(row["n"]), int(row["groups"])


def advise(rel: ir.Aggregate, rows: int, groups: int, f: int = 100, p: float = DEFAULT_RATE, selective: tuple[str, ...] = ()) -> Advice | None:
    """A sampler for the input of an aggregate, or none where it would pass nearly everything.

    Strata are the group columns and those of selective predicates; if the aggregate counts distinct values, or two large inputs are joined, the
    universe sampler on those columns is the one that keeps answers right; without groups a uniform one is enough.
    """
    counted = tuple(n for a in rel.aggs if a.fn == "count_distinct" and a.arg for n in ir.names_in(a.arg, rel.child.columns))
    if counted:
        return Advice("universe", counted, p, 0, "distinct values are counted in whole values")
    strata = tuple(dict.fromkeys((*rel.groups, *selective)))
    if not strata:
        return Advice("uniform", (), p, 0, "one group")
    if groups * f >= rows / 2:
        joins = [n for n in rel.child.walk() if isinstance(n, ir.Join) and n.pairs]
        on = tuple(x for x, _ in joins[0].pairs) if joins else ()
        if on and set(on) <= set(rel.child.columns):
            return Advice("universe", on, p, 0, "too many strata; whole values of the join columns")
        return None
    return Advice("distinct", strata, p, f, f"{groups} strata of {rows // max(groups, 1)} rows on average")


def inject(rel: ir.Aggregate, rows: int, groups: int, f: int = 100, p: float = DEFAULT_RATE, weight: str = "sample_weight") -> ir.Aggregate:
    """The aggregate over its input sampled as advised, for numbers of an earlier run; unchanged where no sampler is advised."""
    advice = advise(rel, rows, groups, f, p)
    if advice is None:
        return rel
    made = {
        "uniform": lambda: rel.child.uniform(advice.p, weight=weight), "universe": lambda: rel.child.universe(advice.on, advice.p, weight=weight),
        "distinct": lambda: rel.child.distinct(advice.on, advice.p, advice.f, weight=weight),
    }
    return dataclasses.replace(rel, child=made[advice.kind]())


def recurring_advice(rel: ir.Aggregate, job_id: str, runs: DataFrame, groups: int, **options) -> ir.Aggregate:
    """``inject`` with the rows that the job's earlier runs recorded into their samplers (``sampler_runs``)."""
    seen = runs.where((F.col("job_id") == job_id) & F.col("n_in").isNotNull()).agg(F.max("n_in").alias("n")).first()["n"]
    return rel if seen is None else inject(rel, int(seen), groups, **options)


def parallel_warning(rows_per_stratum: float, f: int, tasks: int) -> bool:
    """Whether an unpartitioned distinct sampler would pass nearly everything, each task letting f rows of each stratum through."""
    return rows_per_stratum <= f * tasks


def equal_effect(df: DataFrame, on: list[str], p: float, f: int) -> DataFrame:
    """The uniform rate at which every stratum has as many rows to expect as a distinct sampler gives it, beside the share that this one passes.

    groups, distinct_share, uniform_rate.  The small strata set the rate, so on skewed tables it is near one while the distinct sampler passes little.
    """
    kept = F.least("n", F.lit(f)) + F.lit(p) * F.greatest(F.col("n") - f, F.lit(0))
    strata = df.groupBy(*on).agg(F.count("*").alias("n")).withColumn("kept", kept)
    return strata.agg(F.count("*").alias("groups"), (F.sum("kept") / F.sum("n")).alias("distinct_share"), F.max(F.col("kept") / F.col("n")).alias("uniform_rate"))
