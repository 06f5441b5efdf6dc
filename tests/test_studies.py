import pytest
from pyspark.sql import functions as F

from sampled_analytics import telemetry
from sampled_analytics.engine import Engine
from sampled_analytics.operators import samplers, slicing
from sampled_analytics.plans.ir import Agg
from sampled_analytics.sources.tables import drain, load
from sampled_analytics.streaming import samplers as streams
from sampled_analytics.workloads import tpch


def test_planning_runs_nothing_and_asks_no_counts(spark, engine):
    """Rules look at names, keys and predicates: a plan costs no job and is the same for other data."""
    group = "planning-alone"
    spark.sparkContext.setJobGroup(group, group)
    rels = [build(engine, False) for build in tpch.SAMPLED.values()]
    before = set(spark.sparkContext.statusTracker().getJobIdsForGroup(group))  # reading schemas may run jobs
    told = [engine.describe(engine.plan(r)) for r in rels]
    assert set(spark.sparkContext.statusTracker().getJobIdsForGroup(group)) == before
    spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)

    class Empty(type(engine.catalog)):
        def load(self, name):
            return super().load(name).limit(0)

    empty = Engine(spark, Empty(spark, engine.catalog.sf_dir))
    assert [empty.describe(empty.plan(build(empty, False))) for build in tpch.SAMPLED.values()] == told


def test_columns_that_follow_from_join_columns_leave_the_strata(engine):
    rel = engine.table("orders").join(engine.table("customer"), [("o_custkey", "c_custkey")]).distinct(["o_custkey", "c_mktsegment"], 0.1, 3, weight="w")
    plain, more = engine.plan(rel), Engine(engine.spark, engine.catalog, extensions=("X-D",)).plan(rel)
    assert [s.rule for s in plain.trace] == [] and [(s.rule, s.after) for s in more.trace] == [("X-D", ("o_custkey",))]
    undeclared = engine.table("orders").join(engine.table("customer").rename(k="c_custkey").select("k", "c_mktsegment").union(engine.table("customer").select(k="c_custkey", c_mktsegment="c_mktsegment")), [("o_custkey", "k")])
    assert not Engine(engine.spark, engine.catalog, extensions=("X-D",)).plan(undeclared.distinct(["o_custkey", "c_mktsegment"], 0.1, 3)).trace


def test_task_passes_go_along_the_longest_path(spark, engine):
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        a = spark.range(100).groupBy((F.col("id") % 7).alias("k")).count()
        b = spark.range(50).groupBy((F.col("id") % 5).alias("k")).agg(F.max("id").alias("m")).groupBy("m").agg(F.min("k").alias("k"))
        joined = a.join(b.withColumn("j", F.col("k") + 1), a["k"] == F.col("j"))
        assert telemetry.passes(spark.range(5)) == 1 and telemetry.passes(a) == 2
        assert telemetry.passes(joined) == 4 and telemetry.exchanges(joined) == 4  # three on the longer side
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    assert telemetry.task_heights(engine, tpch.q05(engine, False)) == [1]


def test_rows_through_samplers(engine):
    choice = engine.plan(tpch.q05(engine, True))
    ((before, after),) = telemetry.sampler_rows(engine, choice)
    assert before == engine.catalog.load("lineitem").count() and 0.02 * before < after < 0.09 * before


def test_rates_are_measured_or_bounded(spark, small):
    lines = load(spark, small, "lineitem")
    rate = telemetry.sampler_rate(spark, lines, lambda d: samplers.distinct(d, ["l_suppkey"], 0.1, 5, 1), 1_000_000, runs=2, most_times=2)
    assert (rate["mbps"] is None or rate["mbps"] > 0) and 0 < rate["at_least"]


def test_distinct_sampler_keeps_rows_out_of_python(spark, small):
    df = load(spark, small, "lineitem").withColumn("rank", F.lit(1)).withColumn("coin", F.lit("mine"))
    kept = samplers.distinct(df, ["l_suppkey"], 0.1, 3, 1)
    plan = kept._jdf.queryExecution().executedPlan().toString()
    assert "MapInArrow" not in plan and "ArrowEvalPython" in plan
    assert kept.columns == [*df.columns, "weight"] and kept.where("rank <> 1 or coin <> 'mine'").count() == 0
    scan = next(line for line in samplers.distinct(df.select("l_suppkey", "l_tax"), ["l_suppkey"], 0.1, 3, 1)._jdf.queryExecution().executedPlan().toString().splitlines() if "ReadSchema" in line)
    assert "l_quantity" not in scan


@pytest.mark.parametrize("kind", ["uniform", "universe", "distinct"])
def test_every_kind_splits_slices_and_writes(spark, small, tmp_path, kind):
    events = load(spark, small, "events")
    if kind == "distinct":
        train, test = slicing.split_distinct(events, ["event_type"], 0.2, 10, ["event_id"])
        assert all(r["count"] >= 10 for r in train.groupBy("event_type").count().collect())
    else:
        train, test = slicing.split_train_test(events, 0.3, ["event_id"] if kind == "uniform" else ["user_id"])
    a, b = ({r[0] for r in x.select("event_id").collect()} for x in (train, test))
    assert not a & b and len(a | b) == events.count() and train.columns == events.columns
    op = {"uniform": lambda x: samplers.uniform(x, 0.3, 1), "universe": lambda x: samplers.universe(x, ["user_id"], 0.3, 1), "distinct": lambda x: samplers.distinct(x, ["event_type"], 0.1, 5, 1, None)}[kind]
    both = slicing.overlapping_slices(events, [("a", "event_type = 'error'", op), ("b", "value > 0", op)])
    assert {r[0] for r in both.select("slice").distinct().collect()} <= {"a", "b"} and both.count() > 0
    slicing.write_output_sample(op(events), f"{tmp_path}/out", rows_per_file=50)
    back = spark.read.parquet(f"{tmp_path}/out")
    assert back.columns == events.columns and 0 < back.count() < events.count()
    assert all(r["count"] <= 50 for r in back.groupBy(F.input_file_name()).count().collect())


def test_every_kind_at_the_root_is_an_output_sample(engine):
    for rel in (engine.table("pages").uniform(0.5), engine.table("pages").universe(["page_id"], 0.5), engine.table("conversations").distinct(["role"], 0.1, 2)):
        choice = engine.plan(rel)
        assert engine.run(rel).count() > 0 and not choice.trace


def test_late_rows_are_counted(spark, small, tmp_path):
    events = load(spark, small, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    newest = events.agg(F.max("ts")).first()[0]
    events.where(F.col("ts") > F.lit(newest) - F.expr("INTERVAL 2 DAYS")).coalesce(1).write.parquet(f"{tmp_path}/in/a")
    stream = streams.read_stream(spark, f"{tmp_path}/in/*", events.schema)
    out = streams.windowed_estimate(stream.withColumn("w", F.lit(1.0)), "ts", "1 hour", "1 hour", ["event_type"], "w")
    first = streams.write_batches(out, lambda df, i: drain(df), f"{tmp_path}/state", "update")
    first.awaitTermination()
    assert streams.late_rows(first) == 0
    early = events.where(F.col("ts") < F.lit(newest) - F.expr("INTERVAL 10 DAYS"))
    early.coalesce(1).write.parquet(f"{tmp_path}/in/b")
    second = streams.write_batches(out, lambda df, i: drain(df), f"{tmp_path}/state", "update")
    second.awaitTermination()
    assert streams.late_rows(second) > 0


def test_summaries_of_repeated_runs(spark):
    runs = spark.createDataFrame([("q", float(v)) for v in (5, 1, 2, 3, 4)], "query string, s double")
    r = telemetry.summarise(runs, ["query"], "s").first()
    assert (r.runs, r.median, r.least, r.most, r["mean"]) == (5, 3.0, 1.0, 5.0, 3.0)


def test_advice_needs_a_row(engine):
    from sampled_analytics import advisor

    rel = engine.table("lineitem").group(["l_returnflag"], Agg("n", "count"))
    earlier = advisor.strata_statistics(engine.catalog.load("lineitem"), ["l_returnflag"])
    placed = advisor.inject(rel, *earlier)
    assert placed.child.kind == "distinct" and placed.child.on == ("l_returnflag",)
    assert engine.run(placed).count() == 3
