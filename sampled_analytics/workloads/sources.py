"""Sources, sinks, user functions and streams as queries."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import user
from ..functions.hashing import duckdb_keeps
from ..operators import samplers
from ..sources.tables import load, read, read_days, write, write_days
from ..streaming import samplers as streams

Query = Callable[[SparkSession, str], DataFrame]


def scratch(spark: SparkSession, name: str) -> str:
    """A new folder under the cluster's shared one; a local one only where all tasks run in this process, as in tests."""
    shared = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not shared and spark.sparkContext.master.split("[")[0] != "local":
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    return f"{shared or tempfile.mkdtemp(prefix='scratch-')}/{name}-{uuid.uuid4().hex}"


def _format(kind: str) -> Query:
    def run(spark: SparkSession, d: str) -> DataFrame:
        table, path = load(spark, d, "events").select("event_id", "user_id", "event_type", "value", "props"), scratch(spark, kind)
        write(table, path, kind)
        return read(spark, path, kind, table.schema)

    return run


def _text(spark: SparkSession, d: str) -> DataFrame:
    """Lines of text, one per event, taken apart again."""
    path = scratch(spark, "text")
    write(load(spark, d, "events").select(F.concat_ws("|", "event_id", "user_id", "event_type").alias("value")), path, "text")
    part = F.split("value", r"\|")
    return read(spark, path, "text").select(part[0].cast("long").alias("event_id"), part[1].cast("long").alias("user_id"), part[2].alias("event_type"))


def _by_folder(spark: SparkSession, d: str) -> DataFrame:
    """A table written in one folder per value, and of these one read: the others are never opened."""
    path = scratch(spark, "folders")
    write(load(spark, d, "events").select("event_id", "event_type"), path, by=["event_type"])
    return read(spark, path, "parquet").where("event_type = 'error'")


def _days(spark: SparkSession, d: str) -> DataFrame:
    path = scratch(spark, "days")
    write_days(load(spark, d, "events"), path)
    return read_days(spark, path, "2024-01-05", "2024-01-07").groupBy("day").agg(F.count("*").alias("n"))


def _built_in(spark: SparkSession, d: str) -> DataFrame:
    """Spark's own sampling forms beside the uniform sampler: rows kept of each."""
    lines = load(spark, d, "lineitem")
    kinds = {"tablesample": spark.sql("SELECT * FROM {lines} TABLESAMPLE (10 PERCENT) REPEATABLE (1)", lines=lines), "sample_by": lines.sampleBy("l_returnflag", {"A": 0.1, "N": 0.1, "R": 0.1}, 1), "random_split": lines.randomSplit([0.1, 0.9], 1)[0], "uniform": samplers.uniform(lines, 0.1, 1)}
    parts = [df.agg(F.count("*").alias("rows")).withColumn("kind", F.lit(k)) for k, df in kinds.items()]
    return parts[0].unionByName(parts[1]).unionByName(parts[2]).unionByName(parts[3])


def _geometric(spark: SparkSession, d: str) -> DataFrame:
    kept = samplers.uniform(load(spark, d, "part"), 0.4, 51, "w", ["p_partkey"], "md5")
    return user.geometric_mean(kept, ["p_type"], "p_retailprice", "w").select("p_type", F.round("result", 4).alias("mean"))


def _words(spark: SparkSession, d: str) -> DataFrame:
    user.split_words(spark)
    return spark.sql("SELECT item_id, COUNT(*) AS words FROM {b} AS b, LATERAL split_words(b.text) GROUP BY item_id", b=load(spark, d, "benchmark"))


def _stream(spark: SparkSession, d: str) -> DataFrame:
    """Events replayed as micro-batches through a universe sampler and windows; the last state of each window."""
    events, source, sink = load(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp")), scratch(spark, "in"), scratch(spark, "out")
    events.repartition(3, "event_id").write.parquet(source)
    stream = samplers.universe(streams.read_stream(spark, source, events.schema), ["user_id"], 0.3, 52, "w", "md5")
    out = streams.windowed_estimate(stream, "ts", "40 days", "10 days", ["event_type"], "w")
    done = streams.write_batches(out, lambda df, i: df.withColumn("batch", F.lit(i)).write.mode("append").parquet(sink), scratch(spark, "state"), "update")
    done.awaitTermination()
    return spark.read.parquet(sink).groupBy("window_start", "event_type").agg(F.max_by("n", "batch").alias("n")).groupBy("event_type").agg(F.round(F.sum("n"), 4).alias("n"))


QUERIES: dict[str, Query] = {
    **{f"source_{k}": _format(k) for k in ("csv", "json", "orc")}, "source_text": _text, "source_folders": _by_folder, "source_days": _days, "builtin_samples": _built_in, "weighted_user_aggregate": _geometric, "table_function": _words, "stream_windows": _stream,
}

ORACLES: dict[str, str] = {
    **{f"source_{k}": "SELECT event_id, user_id, event_type, value, props FROM events" for k in ("csv", "json", "orc")},
    "source_text": "SELECT event_id, user_id, event_type FROM events",
    "source_folders": "SELECT event_id, event_type FROM events WHERE event_type = 'error'",
    "source_days": "SELECT CAST(ts AS DATE) AS day, COUNT(*) AS n FROM events WHERE CAST(ts AS DATE) BETWEEN DATE '2024-01-05' AND DATE '2024-01-07' GROUP BY 1",
    "weighted_user_aggregate": f"SELECT p_type, ROUND(exp(avg(ln(p_retailprice))), 4) AS mean FROM part WHERE {duckdb_keeps(['p_partkey'], 0.4, 51)} GROUP BY 1",
    "table_function": "SELECT item_id, len(list_filter(regexp_split_to_array(text, '\\s+'), lambda x: x <> '')) AS words FROM benchmark",
    "stream_windows": f"SELECT event_type, ROUND(COUNT(*) / 0.3::DOUBLE, 4) AS n FROM events WHERE {duckdb_keeps(['user_id'], 0.3, 52)} GROUP BY 1",
}
