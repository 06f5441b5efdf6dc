"""Studies of the engine's own runs, costs of the case studies, and the uses of samples that are no estimates."""

from __future__ import annotations

import datetime
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import advisor, baselines, telemetry, workload
from ..engine import Engine
from ..functions.hashing import NULL_MARK, duckdb_hash, duckdb_keeps, threshold
from ..operators import samplers, slicing
from ..plans import ir
from ..sources.tables import Catalog, drain, load
from ..streaming import samplers as streams
from . import cases, planned, sources, tpch

Query = Callable[[SparkSession, str], DataFrame]


# --- records of the sampled suite ---------------------------------------------------------------------------------------


def records(spark: SparkSession, d: str, run: bool = False) -> tuple[DataFrame, DataFrame]:
    """``sampler_runs`` and ``job_runs`` of the sampled queries and scripts; costs are zero unless they are run."""
    runs, jobs, day = [], [], datetime.date(2024, 1, 1)
    for n, build in tpch.SAMPLED.items():
        e = Engine(spark, Catalog(spark, d), extensions=planned.MORE.get(n, ()))
        choice = e.plan(build(e, True))
        cost = telemetry.measure(spark, lambda e=e, b=build: drain(e.run(b(e, True)))) if run else telemetry.Cost(0.0, 0.0, 0, 0, 0)
        rows = telemetry.sampler_rows(e, choice) if run else None
        r, j = telemetry.record(spark, f"q{n:02d}", day, choice, tpch.SAMPLED_SQL[n], cost, rows)
        runs.append(r)
        jobs.append(j)
    together = lambda frames: spark.createDataFrame([x for f in frames for x in f], schema=frames[0].schema)
    # A row per sampler and a row per query: plan-sized.
    return together([_Rows(r) for r in runs]), together([_Rows(j) for j in jobs])


class _Rows(list):
    def __init__(self, df: DataFrame):
        super().__init__(df.collect())
        self.schema = df.schema


def _sampler_rows(spark: SparkSession, d: str) -> DataFrame:
    """Rows into and out of every sampler where it runs, with its logical and planned height."""
    runs, _ = records(spark, d, run=True)
    return runs.groupBy("job_id", "kind", "p").agg(F.sum("n_in").alias("n_in"), F.sum("n_out").alias("n_out"), F.max("logical_height").alias("written_height"), F.max("planned_height").alias("planned_height"))


def _job_sizes(spark: SparkSession, d: str) -> DataFrame:
    return workload.job_size(records(spark, d, run=True)[1])


def _written(spark: SparkSession, d: str) -> DataFrame:
    """The samplers of the suite as they are written, before the rules make pairs of some."""
    rows = []
    for n, build in tpch.SAMPLED.items():
        e = Engine(spark, Catalog(spark, d), extensions=planned.MORE.get(n, ()))
        rows += [(f"q{n:02d}", s.kind, s.p, list(s.on), len(s.child.columns), len(s.columns), bool(s.weight)) for s in ir.samplers(e.plan(build(e, True)).written)]
    return spark.createDataFrame(rows, "job_id string, kind string, p double, on array<string>, in_width int, out_width int, weight boolean")


def _log(spark: SparkSession, d: str) -> DataFrame:
    """Events as a stand-in for a log of the suite: each is a run of its user's job, which runs one script of the suite, by the user's number."""
    scripts = F.array(*(F.lit(f"q{n:02d}") for n in tpch.SAMPLED))
    runs = load(spark, d, "events").where("user_id IS NOT NULL")
    return runs.select(F.col("user_id").cast("string").alias("job_id"), F.get(scripts, F.pmod("user_id", F.lit(len(tpch.SAMPLED))).cast("int")).alias("script"))


def _logged(spark: SparkSession, d: str, facts: DataFrame) -> DataFrame:
    """Every run of the log with what is on record of its script: plan-sized rows, one per sampler or per script."""
    return _log(spark, d).join(F.broadcast(facts.withColumnRenamed("job_id", "script")), "script")


def _by_type(spark: SparkSession, d: str) -> DataFrame:
    return workload.by_type(_logged(spark, d, _written(spark, d)))


def _column_sets(spark: SparkSession, d: str) -> DataFrame:
    return workload.column_sets(_logged(spark, d, _written(spark, d))).select("kind", "columns", "samplers")


def _script_sizes(spark: SparkSession, d: str) -> DataFrame:
    """For every job of the log the size of its script, and how often it ran."""
    sizes = records(spark, d)[1].select("job_id", "selects", "lines", "chars")
    return _logged(spark, d, sizes).groupBy("job_id", "selects", "lines", "chars").agg(F.count("*").alias("runs"))


def _per_query(spark: SparkSession, d: str) -> DataFrame:
    jobs = _logged(spark, d, records(spark, d)[1].select("job_id", "n_logical", "n_physical"))
    written, run = (workload.per_query(jobs, c).withColumn("counted", F.lit(c)) for c in ("n_logical", "n_physical"))
    return written.unionByName(run)


# --- costs of the case studies ------------------------------------------------------------------------------------------


def _cost_rows(spark: SparkSession, actions: dict[str, Callable[[], DataFrame]]) -> DataFrame:
    """One row per measure, one column per action: each is run once to warm up and once to be measured."""
    costs = {}
    for name, action in actions.items():
        drain(action())
        costs[name] = telemetry.measure(spark, lambda a=action: drain(a()))
    fields = ("latency_s", "compute_s", "bytes_read", "bytes_written", "tasks")
    names = list(costs)
    rows = [(f, *(float(getattr(costs[n], f)) for n in names)) for f in fields]
    out = spark.createDataFrame(rows, "measure string, " + ", ".join(f"{n} double" for n in names))
    return out.select("*", *((F.col(n) / F.col(names[0]) - 1).alias(f"{n}_change") for n in names[1:]))


def _case1_cost(spark: SparkSession, d: str) -> DataFrame:
    e = Engine(spark, Catalog(spark, d))
    rel = cases.case1_plan(e)
    return _cost_rows(spark, {"original": lambda: e.exact(rel), "sampled": lambda: e.run(rel)})


def _case2_cost(spark: SparkSession, d: str) -> DataFrame:
    e = Engine(spark, Catalog(spark, d))
    rel = cases.case2_plan(e)
    return _cost_rows(spark, {"original": lambda: e.exact(rel), "sampled": lambda: e.run(rel, estimate=False)})


def case3_work(rows: DataFrame, on: list[str]) -> DataFrame:
    """What stands above the sampler: many sums for each of the strata, then a rank of them."""
    sums = [F.sum(F.col("value") * i).alias(f"s{i}") for i in range(12)] + [F.max(F.sha2(F.concat_ws("|", *on[:8], "event_id"), 256)).alias("digest")]
    return rows.groupBy(*on).agg(*sums).groupBy((F.col("user_id") % 10).alias("decile")).agg(F.sum("s1").alias("s"), F.max("digest").alias("digest"))


def _case3_cost(spark: SparkSession, d: str) -> DataFrame:
    """The input many times over: no sampler, one that every task passes nearly all rows of, and one dealt by the strata."""
    rows, on = cases.wide_strata(spark, d)
    wide = rows.withColumn("copy", F.explode(F.sequence(F.lit(1), F.lit(8)))).repartition(64)
    kept = lambda mode: samplers.distinct(wide, on, 0.3, 200, seed=13, weight=None, mode=mode)
    return _cost_rows(spark, {"original": lambda: case3_work(wide, on), "unpartitioned": lambda: case3_work(kept("sketch"), on), "partitioned": lambda: case3_work(kept("partitioned"), on)})


DRAWS = 50


def _tiny_rate(spark: SparkSession, d: str) -> DataFrame:
    """A rate of two in a million, by a hash of the line: each line is drawn under many seeds, so that some are kept."""
    lines = load(spark, d, "lineitem").select(*tpch.LINE)
    drawn = lines.withColumn("seed", F.explode(F.sequence(F.lit(0), F.lit(DRAWS - 1))))
    text = F.concat_ws("|", F.col("seed").cast("string"), *(F.coalesce(F.col(c).cast("long").cast("string"), F.lit(NULL_MARK)) for c in tpch.LINE))
    return drawn.where(F.conv(F.substring(F.md5(text), 1, 13), 16, 10).cast("long") < F.lit(threshold(2e-6))).select("seed", *tpch.LINE)


# --- uses of samples ----------------------------------------------------------------------------------------------------


def _split_distinct(spark: SparkSession, d: str) -> DataFrame:
    """Training rows by a distinct sampler, so that no kind of event is missing; the others test."""
    train, test = slicing.split_distinct(load(spark, d, "events"), ["event_type"], 0.2, 50, ["event_id"], seed=71, family="md5")
    count = lambda df, name: df.groupBy("event_type").agg(F.count("*").alias("n"), F.sum("event_id").alias("ids")).withColumn("part", F.lit(name))
    return count(train, "train").unionByName(count(test, "test"))


def _slices(spark: SparkSession, d: str) -> DataFrame:
    """Three slices of the events, each by another kind of sampler."""
    found = slicing.overlapping_slices(load(spark, d, "events"), [
        ("errors", "event_type = 'error'", lambda x: samplers.distinct(x, ["user_id"], 0.2, 2, 72, "w", "exact", by=["event_id"], family="md5")),
        ("users", "value > 0", lambda x: samplers.universe(x, ["user_id"], 0.2, 73, "w", "md5")),
        ("rest", "event_type <> 'error'", lambda x: samplers.uniform(x, 0.05, 74, "w", ["event_id"], "md5")),
    ])
    return found.groupBy("slice").agg(F.count("*").alias("n"), F.sum("event_id").alias("ids"), F.round(F.sum("w"), 4).alias("estimate"))


def _output_sample(table: str, keep: Callable[[DataFrame], DataFrame], columns: list[str]) -> Query:
    def run(spark: SparkSession, d: str) -> DataFrame:
        path = sources.scratch(spark, "output-sample")
        slicing.write_output_sample(keep(load(spark, d, table)), path)
        return spark.read.parquet(path).select(*columns)

    return run


# --- baselines ----------------------------------------------------------------------------------------------------------


def _online_join(spark: SparkSession, d: str) -> DataFrame:
    orders, customers = load(spark, d, "orders"), load(spark, d, "customer")
    out = baselines.online_join(orders, customers, [("o_custkey", "c_custkey")], "o_totalprice", ["o_orderkey"], ["c_custkey"], steps=5, family="md5")
    return out.select("step", F.round("estimate", 2).alias("estimate"))


def _equal_effect(spark: SparkSession, d: str) -> DataFrame:
    out = advisor.equal_effect(cases.lineitem_skew(spark, d), ["skew_key"], 0.1, 20)
    return out.select("groups", *(F.round(c, 8).alias(c) for c in ("distinct_share", "uniform_rate")))


# --- streams ------------------------------------------------------------------------------------------------------------


def _replayed(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    """Events, and the same as micro-batches of files."""
    events, path = load(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp")), sources.scratch(spark, "in")
    events.repartition(3, "event_id").write.parquet(path)
    return events, streams.read_stream(spark, path, events.schema)


def _collected(spark: SparkSession, out: DataFrame, mode: str) -> DataFrame:
    sink = sources.scratch(spark, "out")
    done = streams.write_batches(out, lambda df, i: df.withColumn("batch", F.lit(i)).write.mode("append").parquet(sink), sources.scratch(spark, "state"), mode)
    done.awaitTermination()
    rows = spark.read.parquet(sink)
    if mode != "complete":
        return rows.drop("batch")
    return rows.where(F.col("batch") == F.lit(rows.agg(F.max("batch")).first()[0])).drop("batch")


def _stream_sessions(spark: SparkSession, d: str) -> DataFrame:
    """Sessions of a share of the users; as whole users are kept, their sessions are whole."""
    _, stream = _replayed(spark, d)
    kept = samplers.universe(stream, ["user_id"], 0.4, 75, "w", "md5")
    out = _collected(spark, streams.session_estimate(kept, "ts", "40 days", "6 hours", ["user_id"], "w"), "complete")
    return out.select("user_id", *(F.date_format(c, "yyyy-MM-dd HH:mm:ss").alias(n) for c, n in (("window_start", "begin"), ("window_end", "end_"))), "n")


def _stream_dedup(spark: SparkSession, d: str) -> DataFrame:
    events, path = load(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp")), sources.scratch(spark, "in")
    events.unionAll(events).repartition(3).write.parquet(path)
    out = _collected(spark, streams.dedup(streams.read_stream(spark, path, events.schema), "ts", "40 days", ["event_id"]), "append")
    return out.groupBy("event_type").agg(F.count("*").alias("n"), F.sum("event_id").alias("ids"))


def _stream_enrich(spark: SparkSession, d: str) -> DataFrame:
    _, stream = _replayed(spark, d)
    kept = samplers.uniform(stream, 0.5, 76, "w", ["event_id"], "md5")
    people = load(spark, d, "customer").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    return _collected(spark, streams.enrich(kept, people, ["user_id"]), "append").groupBy("c_mktsegment").agg(F.sum("w").alias("n"))


QUERIES: dict[str, Query] = {
    "own_sampler_rows": _sampler_rows, "own_job_sizes": _job_sizes, "own_by_type": _by_type, "own_column_sets": _column_sets, "own_script_sizes": _script_sizes, "own_samplers_per_query": _per_query,
    "case1_cost": _case1_cost, "case2_cost": _case2_cost, "case3_cost": _case3_cost, "case2_tiny_rate": _tiny_rate,
    "split_distinct": _split_distinct, "slices_of_three_kinds": _slices,
    "output_sample_pages": _output_sample("pages", lambda x: samplers.uniform(x, 0.2, 77, by=["page_id"], family="md5"), ["page_id", "url"]),
    "output_sample_conversations": _output_sample("conversations", lambda x: samplers.universe(x, ["conv_id"], 0.2, 77, family="md5"), ["conv_id", "turn", "role"]),
    "online_join": _online_join, "equal_effect_rate": _equal_effect, "stream_sessions": _stream_sessions, "stream_dedup": _stream_dedup, "stream_enrich": _stream_enrich,
}

#: Kind and number of columns of the sampler of each sampled query, as they are written.
_WRITTEN = "(VALUES (1, 'distinct', 2), (4, 'universe', 1), (5, 'uniform', 0), (6, 'uniform', 0), (7, 'uniform', 0), (8, 'uniform', 0), (9, 'uniform', 0), (12, 'uniform', 0), (14, 'uniform', 0), (15, 'distinct', 1), (17, 'universe', 1), (19, 'uniform', 0), (20, 'universe', 2), (22, 'universe', 1)) AS q(n, kind, cols)"
#: Samplers of each sampled query as it runs; as they are written, each has one.
_PLANNED = "(VALUES (1, 1), (4, 2), (5, 1), (6, 1), (7, 1), (8, 1), (9, 1), (12, 1), (14, 1), (15, 1), (17, 3), (19, 1), (20, 2), (22, 1)) AS q(n, samplers)"
#: Texts of the scripts.
_SCRIPTS = "(VALUES " + ", ".join("({}, '{}')".format(n, sql.replace("'", "''")) for n, sql in tpch.SAMPLED_SQL.items()) + ") AS q(n, script)"
_BARE = r"regexp_replace(script, '''(?:[^'']|'''')*''|--[^\n]*|/\*.*?\*/', ' ', 'gs')"


def _log_sql(facts: str) -> str:
    """Events beside the facts of the script that each runs; ``facts`` has a row per script, with its number n."""
    places = len(tpch.SAMPLED)
    return f"(SELECT * FROM events JOIN (SELECT *, row_number() OVER (ORDER BY n) - 1 AS place FROM {facts}) ON (user_id % {places} + {places}) % {places} = place)"


_STEP = lambda c: f"CAST(floor({duckdb_hash([c], 17)} * 5 / 4503599627370496.0::DOUBLE) + 1 AS INTEGER)"
_LINES = ", ".join(f"coalesce(cast({c} as varchar), '{NULL_MARK}')" for c in tpch.LINE)
ORACLES: dict[str, str] = {
    "case2_tiny_rate": f"SELECT CAST(seed AS INTEGER) AS seed, {', '.join(tpch.LINE)} FROM lineitem, range({DRAWS}) AS s(seed) WHERE ('0x' || substr(md5(concat_ws('|', cast(seed as varchar), {_LINES})), 1, 13))::BIGINT < {threshold(2e-6)}",
    "split_distinct": f"SELECT event_type, COUNT(*) AS n, CAST(SUM(event_id) AS BIGINT) AS ids, part FROM (SELECT *, CASE WHEN place <= 50 OR {duckdb_keeps(['event_id'], 0.2, 72)} THEN 'train' ELSE 'test' END AS part FROM (SELECT *, row_number() OVER (PARTITION BY event_type ORDER BY {duckdb_hash(['event_id'], 71)}, event_id) AS place FROM events)) GROUP BY event_type, part",
    "slices_of_three_kinds": "SELECT slice, COUNT(*) AS n, CAST(SUM(event_id) AS BIGINT) AS ids, ROUND(SUM(w), 4) AS estimate FROM ("
    f"SELECT 'errors' AS slice, event_id, CASE WHEN place <= 2 THEN 1.0::DOUBLE ELSE 5.0::DOUBLE END AS w FROM (SELECT *, row_number() OVER (PARTITION BY user_id ORDER BY {duckdb_hash(['event_id'], 72)}, event_id) AS place FROM events WHERE event_type = 'error') WHERE place <= 2 OR {duckdb_keeps(['event_id'], 0.2, 73)} "
    f"UNION ALL SELECT 'users', event_id, 5.0::DOUBLE FROM events WHERE value > 0 AND {duckdb_keeps(['user_id'], 0.2, 73)} UNION ALL SELECT 'rest', event_id, 20.0::DOUBLE FROM events WHERE event_type <> 'error' AND {duckdb_keeps(['event_id'], 0.05, 74)}) GROUP BY slice",
    "output_sample_pages": f"SELECT page_id, url FROM pages WHERE {duckdb_keeps(['page_id'], 0.2, 77)}",
    "output_sample_conversations": f"SELECT conv_id, turn, role FROM conversations WHERE {duckdb_keeps(['conv_id'], 0.2, 77)}",
    "online_join": f"SELECT step, ROUND(SUM(s) OVER (ORDER BY step) * (5.0::DOUBLE / step) * (5.0::DOUBLE / step), 2) AS estimate FROM (SELECT greatest({_STEP('o_orderkey')}, {_STEP('c_custkey')}) AS step, SUM(o_totalprice) AS s FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1)",
    "equal_effect_rate": f"SELECT COUNT(*) AS groups, ROUND(SUM(kept) / SUM(n), 8) AS distinct_share, ROUND(MAX(kept / n), 8) AS uniform_rate FROM (SELECT n, least(n, 20) + 0.1::DOUBLE * greatest(n - 20, 0) AS kept FROM (SELECT {cases._SKEW_SQL} AS skew_key, COUNT(*) AS n FROM lineitem GROUP BY 1))",
    "own_by_type": f"SELECT kind, COUNT(*) AS samplers, COUNT(*)::DOUBLE / SUM(COUNT(*)) OVER () AS share, AVG(CASE WHEN n = 20 THEN 0.0 ELSE 1.0 END)::DOUBLE AS weight_share FROM {_log_sql(_WRITTEN)} GROUP BY kind",
    "own_column_sets": f"SELECT kind, CAST(cols AS INTEGER) AS columns, COUNT(*) AS samplers FROM {_log_sql(_WRITTEN)} GROUP BY kind, cols",
    "own_samplers_per_query": " UNION ALL ".join(
        f"SELECT CAST(least({n}, 4) AS INTEGER) AS samplers, COUNT(*) AS jobs, COUNT(*)::DOUBLE / SUM(COUNT(*)) OVER () AS share, '{counted}' AS counted FROM {_log_sql(_PLANNED)} GROUP BY 1" for n, counted in (("1", "n_logical"), ("samplers", "n_physical"))
    ),
    "own_script_sizes": f"SELECT CAST(user_id AS VARCHAR) AS job_id, CAST(len(regexp_extract_all({_BARE}, '(?i)\\bselect\\b')) AS INTEGER) AS selects, CAST(length(script) - length(replace(script, chr(10), '')) + 1 AS INTEGER) AS lines, CAST(length(script) AS INTEGER) AS chars, COUNT(*) AS runs FROM {_log_sql(_SCRIPTS)} GROUP BY ALL",
    "stream_sessions": "SELECT user_id, strftime(MIN(ts), '%Y-%m-%d %H:%M:%S') AS begin, strftime(MAX(ts) + INTERVAL 6 HOUR, '%Y-%m-%d %H:%M:%S') AS end_, COUNT(*) * 2.5::DOUBLE AS n FROM (SELECT *, SUM(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS own FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh "
    f"FROM events WHERE {duckdb_keeps(['user_id'], 0.4, 75)})) GROUP BY user_id, own",
    "stream_dedup": "SELECT event_type, COUNT(*) AS n, CAST(SUM(event_id) AS BIGINT) AS ids FROM events GROUP BY 1",
    "stream_enrich": f"SELECT c_mktsegment, COUNT(*) * 2.0::DOUBLE AS n FROM events LEFT JOIN customer ON c_custkey = user_id WHERE {duckdb_keeps(['event_id'], 0.5, 76)} GROUP BY 1",
}
