"""Queries take in the whole of their tables; what is expected is counted here, without SQL."""

from collections import Counter

import pyarrow.parquet as pq

from sampled_analytics.workloads import registry, tpch

MEDIUM = "/root/testdata/sf0.01"


def column(table, name):
    return pq.read_table(f"{MEDIUM}/{table}.parquet", columns=[name])[name].to_pylist()


def test_null_safe_join_of_all_customers(spark):
    sides = [Counter(None if k == 3 else k for k in column(t, c)) for t, c in (("customer", "c_nationkey"), ("supplier", "s_nationkey"))]
    got = {r.k: r.n for r in registry.queries()["rel_join_null_safe"](spark, MEDIUM).collect()}
    assert got == {k: n * sides[1][k] for k, n in sides[0].items() if k in sides[1]} and None in got


def test_full_join_of_all_days(spark):
    ordered, shipped = ({x.date() for x in column(t, c)} for t, c in (("orders", "o_orderdate"), ("lineitem", "l_shipdate")))
    got = sorted(map(tuple, registry.queries()["rel_join_full"](spark, MEDIUM).select("k", "no_a", "no_b").collect()))
    assert got == [(k, k not in ordered, k not in shipped) for k in sorted(ordered | shipped)]
    assert ordered - shipped and shipped - ordered and ordered & shipped


def test_error_measures_of_all_customers(spark):
    m = registry.queries()["err_metrics_example"](spark, MEDIUM).first()
    customers = set(column("orders", "o_custkey"))
    assert m.true_groups == len(customers) and m.extra_groups == 0
    assert 0 < m.missed_groups < 1 and m.avg_avg_rel_err <= m.avg_max_rel_err <= 9.0  # of ten times a part of a sum


def test_one_group_is_all_events_of_a_kind(spark):
    r = registry.queries()["one_group_eleven_tasks"](spark, MEDIUM).first()
    n = Counter(column("events", "event_type"))["view"]
    assert (r.rows_in, r.f, r.sketch) == (n, -(-n // 10), n)  # no task has more than f rows
    rest = n - r.f
    assert abs(r.partitioned - r.f - 0.1 * rest) < 5 * (0.09 * rest) ** 0.5


def runs_of_scripts():
    """How often the log has each script of the suite: every event is a run."""
    scripts = list(tpch.SAMPLED)
    return Counter(scripts[u % len(scripts)] for u in column("events", "user_id"))


def test_samplers_by_type_over_all_runs(spark):
    runs = runs_of_scripts()
    kinds = {"distinct": (1, 15), "universe": (4, 17, 20, 22), "uniform": (5, 6, 7, 8, 9, 12, 14, 19)}
    got = {r.kind: (r.samplers, round(r.share * runs.total()), round(r.weight_share * r.samplers)) for r in registry.queries()["own_by_type"](spark, MEDIUM).collect()}
    assert got == {k: (n := sum(runs[q] for q in qs), n, n - (runs[20] if 20 in qs else 0)) for k, qs in kinds.items()}


def test_column_sets_over_all_runs(spark):
    runs, sets = runs_of_scripts(), {("distinct", 2): (1,), ("distinct", 1): (15,), ("universe", 1): (4, 17, 22), ("universe", 2): (20,), ("uniform", 0): (5, 6, 7, 8, 9, 12, 14, 19)}
    got = {(r.kind, r["columns"]): r.samplers for r in registry.queries()["own_column_sets"](spark, MEDIUM).collect()}
    assert got == {k: sum(runs[q] for q in qs) for k, qs in sets.items()}


def test_samplers_per_query_over_all_runs(spark):
    runs = runs_of_scripts()
    got = {(r.counted, r.samplers): (r.jobs, round(r.share * runs.total())) for r in registry.queries()["own_samplers_per_query"](spark, MEDIUM).collect()}
    two, three = runs[4] + runs[20], runs[17]  # pairs that the rules make of one sampler
    wanted = {("n_logical", 1): runs.total(), ("n_physical", 1): runs.total() - two - three, ("n_physical", 2): two, ("n_physical", 3): three}
    assert got == {k: (n, n) for k, n in wanted.items()}


def test_script_sizes_of_all_jobs(spark):
    scripts = list(tpch.SAMPLED)
    jobs = Counter(column("events", "user_id"))
    rows = registry.queries()["own_script_sizes"](spark, MEDIUM).collect()
    assert {int(r.job_id): r.runs for r in rows} == jobs and len(rows) == len(jobs)
    assert all((r.lines, r.chars) == (1, len(tpch.SAMPLED_SQL[scripts[int(r.job_id) % len(scripts)]])) for r in rows) and {r.selects for r in rows} == {1, 2, 3}


def test_rows_at_the_heights_of_samplers(spark):
    got = {r["query"]: (r.written_height, r.planned_height, r.rows_written, r.rows_planned) for r in registry.queries()["heights"](spark, MEDIUM).collect()}
    shipped, ordered = column("lineitem", "l_shipdate"), set(column("orders", "o_orderkey"))
    in_1997 = sum(t.year == 1997 and k in ordered for t, k in zip(shipped, column("lineitem", "l_orderkey"), strict=True))
    spring = sum(t.year == 1997 and t.month < 4 for t in shipped)
    assert set(got) == set(tpch.SAMPLED)
    assert got[12] == (4, 2, in_1997, len(shipped)) and got[15] == (4, 3, spring, spring)  # every line has its order and its supplier
    assert got[5][:2] == (7, 2) and 0 < got[5][2] < got[5][3] == len(shipped)


def test_rows_at_the_task_heights_of_samplers(spark):
    got = sorted(tuple(r) for r in registry.queries()["task_heights"](spark, MEDIUM).where("query IN (4, 5, 17)").collect())
    lines, orders, parts = (len(column(t, c)) for t, c in (("lineitem", "l_orderkey"), ("orders", "o_orderkey"), ("part", "p_partkey")))
    summer = sum(t.year == 1997 and 7 <= t.month < 10 for t in column("orders", "o_orderdate"))
    assert got == sorted([(4, 1, summer), (4, 1, lines), (4, 1, orders), (5, 1, lines), (17, 1, lines), (17, 1, parts), (17, 1, lines)])
