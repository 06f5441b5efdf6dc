import datetime

import pytest
from pyspark.sql import functions as F

from sampled_analytics.functions import user
from sampled_analytics.operators import samplers
from sampled_analytics.plans import ir
from sampled_analytics.sources.tables import load
from sampled_analytics.sqlfront import Script, marked, statements
from sampled_analytics.streaming import samplers as streams


def test_statements():
    got = statements("a = SELECT ';' AS x; -- note; here\nLET b := SELECT 1;\nSELECT * FROM a")
    assert [n for n, _ in got] == ["a", "b", None]


def test_script_with_sampling_statement(engine):
    script = Script(engine, seed=3)
    out = script.run("kept = SELECT * FROM sampled_universe(orders, 0.3, 'o_custkey', 'w');\n SELECT o_orderstatus, SUM(w) AS n FROM kept GROUP BY o_orderstatus")
    exact = engine.catalog.load("orders").count()
    assert abs(sum(r.n for r in out.collect()) - exact) / exact < 0.5
    assert script.run("SELECT COUNT(*) AS n FROM sampled_distinct(lineitem, 0.1, 3, 'l_returnflag,l_linestatus') AS t").first().n > 0
    assert script.run("SELECT COUNT(*) AS n FROM sampled_uniform(nation, 1.0) AS a JOIN region ON n_regionkey = r_regionkey").first().n == 25


def test_clause_form(engine):
    script = Script(engine, seed=3)
    n = script.run("SELECT COUNT(*) AS n FROM lineitem WHERE l_quantity > 0 SAMPLE UNIFORM 0.2").first().n
    assert 1000 < n < 1400
    for bad in ("SELECT * FROM lineitem SAMPLE UNIFORM 0.2 WEIGHT w", "SELECT * FROM lineitem SAMPLE DISTINCT 0.2", "SELECT * FROM lineitem SAMPLE UNIFORM 2"):
        with pytest.raises(ValueError):
            script.run(bad)


def test_clause_keeps_to_its_own_select(engine):
    script = Script(engine, seed=3)
    lines = engine.catalog.load("lineitem").count()
    either = script.run("SELECT COUNT(*) AS n FROM lineitem WHERE l_quantity > 0 OR l_tax >= 0 SAMPLE UNIFORM 0.2").first().n
    assert abs(either - 0.2 * lines) < 5 * (0.16 * lines) ** 0.5
    inner = script.run("SELECT COUNT(*) AS n FROM (SELECT l_quantity FROM lineitem WHERE l_quantity > 0 OR l_tax > 1) AS q SAMPLE UNIFORM 0.2").first().n
    assert abs(inner - 0.2 * lines) < 5 * (0.16 * lines) ** 0.5
    twice = script.run("SELECT COUNT(*) AS n FROM (SELECT l_quantity FROM lineitem SAMPLE UNIFORM 0.5) AS q WHERE l_quantity > 0 OR l_quantity < 0 SAMPLE UNIFORM 0.4").first().n
    assert abs(twice - 0.2 * lines) < 5 * (0.16 * lines) ** 0.5  # the two clauses draw apart
    assert marked("SELECT 'SAMPLE UNIFORM 0.5' FROM t") == "SELECT 'SAMPLE UNIFORM 0.5' FROM t"


STAR = """
small = SELECT n_nationkey, r_name FROM nation, region WHERE n_regionkey = r_regionkey AND r_name = 'ASIA';
wide = SELECT l.l_extendedprice * (1 - l.l_discount) AS price, o_orderdate, c_nationkey, l_orderkey
       FROM lineitem l JOIN orders ON l.l_orderkey = o_orderkey JOIN customer AS c ON o_custkey = c.c_custkey
       WHERE o_orderdate >= TIMESTAMP_NTZ '1994-01-01 00:00:00' OR c_acctbal < -999;
kept = SELECT * FROM sampled_uniform(wide, 0.3, 'w');
SELECT r_name, SUM(price * w) AS revenue, COUNT(*) / 2 AS half, SUM(w) AS n FROM kept JOIN small ON c_nationkey = n_nationkey GROUP BY r_name HAVING COUNT(*) > 0 ORDER BY revenue DESC LIMIT 5
"""


def test_statements_are_planned_through(engine):
    told = Script(engine, seed=3).explain(STAR)
    assert "rules: U1 U2 U3 U3" in told
    lines = [x.strip() for x in told.splitlines()]
    at = next(i for i, x in enumerate(lines) if x.startswith("Sampler"))
    assert any(x.startswith("Scan lineitem") for x in lines[at + 1 : at + 3])
    (row,) = Script(engine, seed=3).run(STAR).collect()
    (full,) = Script(engine, seed=3).run(STAR.replace("sampled_uniform(wide, 0.3, 'w')", "sampled_uniform(wide, 1, 'w')")).collect()
    assert row.r_name == "ASIA" and abs(row.n - full.n) < 0.4 * full.n and full.half * 2 == full.n


PLANNED = [
    "SELECT o_orderstatus AS s, COUNT(*) AS n, COUNT(DISTINCT o_custkey) AS c, SUM(o_totalprice) FILTER (WHERE o_custkey > 7) / COUNT(*) AS m FROM orders WHERE NOT o_custkey IN (1, 2) AND o_totalprice BETWEEN 1000 AND 200000 GROUP BY 1 HAVING SUM(o_totalprice) > 5 ORDER BY 2 DESC, s LIMIT 2",
    "WITH q AS (SELECT c_custkey AS k, c_name FROM customer WHERE c_name LIKE '%1' OR c_name = 'it''s') SELECT DISTINCT o.o_orderstatus, year(o_orderdate) AS y FROM q LEFT JOIN orders AS o ON q.k = o.o_custkey AND o_totalprice > 10",
    "SELECT a.n_name AS x, b.n_name AS y FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey",
    "SELECT n_name AS x FROM nation UNION ALL SELECT r_name FROM region",
    "SELECT n_name AS x FROM nation UNION SELECT r_name FROM region",
    "SELECT year(o_orderdate) AS y, CASE WHEN o_totalprice > 100000 THEN 'big' ELSE 'small' END AS size, AVG(o_totalprice) AS a FROM orders GROUP BY year(o_orderdate), CASE WHEN o_totalprice > 100000 THEN 'big' ELSE 'small' END",
    "SELECT c_custkey, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_custkey) AS place FROM customer",
    "SELECT c_name FROM customer SEMI JOIN orders ON c_custkey = o_custkey AND o_totalprice > 300000",
    "SELECT * FROM nation, region WHERE n_regionkey = r_regionkey AND r_name <> 'ASIA'",
]
UNPLANNED = [
    "SELECT c_name FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders)",
    "SELECT explode(array(1, 2)) AS x FROM region",
    "SELECT n_regionkey, collect_set(n_nationkey) AS s FROM nation GROUP BY n_regionkey",
    "SELECT MAX(n_nationkey) AS m, (SELECT COUNT(*) FROM region) AS k FROM nation",
]


@pytest.mark.parametrize("sql", PLANNED + UNPLANNED)
def test_plans_mean_what_the_text_means(engine, sql):
    script = Script(engine)
    got = script.query(sql)
    assert isinstance(got, ir.Rel) == (sql in PLANNED)
    for t in engine.catalog.keys:
        engine.catalog.load(t).createOrReplaceTempView(t)
    want = engine.spark.sql(sql)
    got = script.frame(got)
    assert got.columns == want.columns
    key = lambda df: sorted(map(str, (tuple(round(v, 6) if isinstance(v, float) else sorted(v) if isinstance(v, list) else v for v in r) for r in df.collect())))
    assert key(got) == key(want)


def test_a_sampled_name_used_twice_is_one_set_of_rows(engine):
    text = "kept = SELECT o_orderkey, o_custkey FROM sampled_uniform(orders, 0.2); SELECT COUNT(*) AS n, COUNT(b_key) AS same FROM kept LEFT JOIN (SELECT o_orderkey AS b_key FROM kept) AS b ON kept.o_orderkey = b_key"
    row = Script(engine, seed=5).run(text).first()
    assert row.n == row.same > 0


def test_seeds_differ_between_statements_and_repeat_between_runs(engine):
    text = "a = SELECT o_orderkey FROM sampled_uniform(orders, 0.5); b = SELECT o_orderkey AS k FROM sampled_uniform(orders, 0.5); SELECT COUNT(*) AS n FROM a JOIN b ON o_orderkey = k"
    n, total = Script(engine, seed=1).run(text).first().n, engine.catalog.load("orders").count()
    assert abs(n - total / 4) < 6 * (total * 3 / 16) ** 0.5 and Script(engine, seed=1).run(text).first().n == n


def test_table_function_and_sql_functions(spark):
    user.split_words(spark)
    assert [r.word for r in spark.sql("SELECT word FROM split_words('a b  c')").collect()] == ["a", "b", "c"]
    user.register_sql(spark)
    assert 10 < spark.sql("SELECT COUNT(*) AS n FROM range(200) WHERE keep_value(1, 0.2D, id)").first().n < 80
    import pyarrow.compute as pc

    user.register_scalar(spark, "twice", lambda x: pc.multiply(x, 2), "long")
    assert spark.sql("SELECT SUM(twice(id)) AS s FROM range(5)").first().s == 20


@pytest.fixture
def event_files(spark, small, tmp_path):
    events = load(spark, small, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    for i in range(3):
        events.where(F.pmod("event_id", F.lit(3)) == i).coalesce(1).write.parquet(f"{tmp_path}/in/batch{i}")
    return events, f"{tmp_path}/in/*", str(tmp_path)


def drained(query):
    query.awaitTermination(120)
    assert query.exception() is None


def test_stateless_samplers_on_streams(spark, event_files):
    events, path, tmp = event_files
    stream = streams.read_stream(spark, path, events.schema)
    kept = samplers.universe(stream, ["user_id"], 0.4, 7)
    got = []
    drained(streams.write_batches(kept, lambda df, i: got.extend(df.select("event_id").collect()), f"{tmp}/c1"))
    assert {r[0] for r in got} == {r[0] for r in samplers.universe(events, ["user_id"], 0.4, 7).select("event_id").collect()}


def test_distinct_stream(spark, event_files):
    events, path, tmp = event_files
    stream = streams.read_stream(spark, path, events.schema)
    kept = streams.distinct_stream(stream, ["event_type"], 0.1, 4, "ts", "40 days", "60 days")
    got = []
    drained(streams.write_batches(kept, lambda df, i: got.extend(df.select("event_type", "weight").collect()), f"{tmp}/c2"))
    full = {r[0]: r[1] for r in events.groupBy("event_type").count().collect()}
    for kind, n in full.items():
        assert sum(r.event_type == kind for r in got) >= min(n, 4)
    assert {r.weight for r in got} <= {1.0, 10.0}


def test_windowed_estimates(spark, event_files):
    events, path, tmp = event_files
    stream = streams.read_stream(spark, path, events.schema, files_per_batch=10)
    weighted = samplers.universe(stream, ["user_id"], 1.0, 7, "w")
    out = streams.windowed_estimate(weighted, "ts", "1 day", "5 days", ["event_type"], "w", "value")
    got = []
    drained(streams.write_batches(out, lambda df, i: got.extend(df.collect()), f"{tmp}/c3", "update"))
    assert sum(r.n for r in got) == events.count()
    assert isinstance(got[0].window_start, datetime.datetime)
