"""Queries given as SQL text with {table} places, for Spark and for the engine that checks it."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession

from ..sources.tables import load


def tables_in(text: str) -> list[str]:
    return sorted(set(re.findall(r"\{(\w+)\}", text)))


def run_sql(spark: SparkSession, sf_dir: str, text: str) -> DataFrame:
    return spark.sql(text, **{t: load(spark, sf_dir, t) for t in tables_in(text)})


def plain_sql(text: str) -> str:
    return re.sub(r"\{(\w+)\}", r"\1", text)
