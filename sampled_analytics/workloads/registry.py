"""All registered queries of the engine, and the SQL that checks those which SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..engine import Engine
from ..sources.tables import Catalog
from . import cases, planned, relops, sources, studies, tpch
from .sqltext import plain_sql, run_sql

Query = Callable[[SparkSession, str], DataFrame]


def engine(spark: SparkSession, sf_dir: str, **options) -> Engine:
    return Engine(spark, Catalog(spark, sf_dir), **options)


def _text(sql: str) -> Query:
    return lambda spark, sf_dir: run_sql(spark, sf_dir, sql)


def rounded(df: DataFrame, digits: int = 4) -> DataFrame:
    """Sums of doubles to a fixed number of places, beyond what the order of addition can change."""
    return df.select(*(F.round(c, digits).alias(c) if kind == "double" else F.col(c) for c, kind in df.dtypes))


def _sampled(number: int, keyed: bool = True, push: bool = True) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        e = engine(spark, sf_dir, extensions=planned.MORE.get(number, ()))
        return rounded(e.run(tpch.SAMPLED[number](e, keyed), push=push))

    return run


def queries() -> dict[str, Query]:
    found: dict[str, Query] = {name: _text(sql) for name, sql in tpch.EXACT.items()}
    for n in tpch.SAMPLED:
        found[f"tpch_q{n:02d}_sampled"] = _sampled(n)
        found[f"tpch_q{n:02d}_production"] = _sampled(n, keyed=False)
    found["tpch_q05_uniform"] = _sampled(5, keyed=False)
    found["tpch_q05_unpushed"] = _sampled(5, push=False)
    return found | relops.QUERIES | {n: _text(sql) for n, sql in relops.TEXTS.items()} | cases.QUERIES | sources.QUERIES | planned.QUERIES | studies.QUERIES


def oracles() -> dict[str, str]:
    found = {name: plain_sql(sql) for name, sql in tpch.EXACT.items()}
    found |= {f"tpch_q{n:02d}_sampled": plain_sql(sql) for n, sql in tpch.SAMPLED_SQL.items()}
    found["tpch_q05_unpushed"] = found["tpch_q05_sampled"]
    return found | relops.ORACLES | {n: plain_sql(sql) for n, sql in relops.TEXTS.items()} | cases.ORACLES | sources.ORACLES | planned.ORACLES | studies.ORACLES
