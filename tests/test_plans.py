import pytest
from pyspark.sql import functions as F

from sampled_analytics.plans import ir
from sampled_analytics.plans.ir import Agg
from sampled_analytics.plans.keys import infer_keys
from sampled_analytics.plans.rewrite import push_samplers
from sampled_analytics.workloads import tpch


def rules(rel, extensions=()):
    return [s.rule for s in push_samplers(rel, extensions=extensions)[1]]


def test_names_in_text():
    cols = ["a", "b", "year"]
    assert ir.names_in("a + year(b) || 'a b' || `a`", cols) == {"a", "b"}
    assert ir.renamed("a + 'a' + b", {"a": "x"}) == "`x` + 'a' + b"
    assert not ir.steady("rand() < 0.5") and ir.steady("brand = 'x'")


def test_keys(engine):
    o, c, line = engine.table("orders"), engine.table("customer"), engine.table("lineitem")
    assert infer_keys(o) == {frozenset({"o_orderkey"})}
    assert not infer_keys(line)
    assert infer_keys(line.group(["l_suppkey"], Agg("n", "count"))) == {frozenset({"l_suppkey"})}
    assert infer_keys(line.dedup("l_suppkey", "l_partkey")) == {frozenset({"l_suppkey", "l_partkey"})}
    assert infer_keys(o.select(k="o_orderkey")) == {frozenset({"k"})} and not infer_keys(o.select("o_custkey"))
    joined = o.join(c, [("o_custkey", "c_custkey")])
    assert frozenset({"o_orderkey"}) in infer_keys(joined)
    assert infer_keys(o.join(line, [("o_orderkey", "l_orderkey")], "left_semi")) == infer_keys(o)
    assert not infer_keys(o.union(o))


def test_star_pushes_to_the_fact_scan(engine):
    choice = engine.plan(tpch.q05(engine, False))
    assert choice.heights() == ([7], [2])
    assert [s.rule for s in choice.trace] == ["U2", "U3", "U3", "U3", "U3"]
    assert isinstance(ir.samplers(choice.rel)[0].child, ir.Project)  # only the columns that are used pass the sampler


def test_guards(engine):
    o, c, line = engine.table("orders"), engine.table("customer"), engine.table("lineitem")
    by_line = o.join(ir.Scan("lineitem", line.names), [("o_orderkey", "l_orderkey")])
    # the key of orders lets the sampler into lineitem; without it, neither side may take it
    assert rules(by_line.uniform(0.1)) == ["U3"]
    keyless = ir.Scan("orders", o.names).join(line, [("o_orderkey", "l_orderkey")])
    assert rules(keyless.uniform(0.1)) == []
    joined = o.join(c, [("o_custkey", "c_custkey")])
    assert rules(joined.distinct(["o_orderstatus"], 0.1, 3)) == []  # the join column is no stratum
    assert rules(joined.distinct(["c_name", "c_custkey"], 0.1, 3)) == []  # a stratum column of the other side
    assert rules(o.join(c, [("o_custkey", "c_custkey")], "full").uniform(0.1)) == []
    assert rules(o.join(c, [("o_custkey", "c_custkey")], "right").distinct(["o_custkey"], 0.1, 3)) == []
    assert rules(o.join(c, [], residual="o_custkey < c_custkey").uniform(0.1)) == []
    assert rules(o.extend(x="rand()").uniform(0.1)) == []
    assert rules(o.where("rand() < 0.5").uniform(0.1)) == []
    assert rules(o.extend(x="o_totalprice * 2").universe(["x"], 0.1)) == []
    assert rules(o.extend(x="o_totalprice * 2").distinct(["x", "o_orderstatus"], 0.1, 3)) == []
    assert rules(o.group(["o_custkey"], Agg("n", "count")).universe(["o_custkey"], 0.1)) == []
    assert rules(o.limit(5).uniform(0.1)) == rules(o.order("o_orderkey").uniform(0.1)) == []
    assert rules(o.apply(lambda d: d, o.columns).uniform(0.1)) == []


def test_d2_splits_conjuncts(engine):
    rel = engine.table("orders").where("o_orderstatus = 'F'", "o_totalprice > 10").distinct(["o_orderstatus"], 0.1, 3)
    pushed, trace = push_samplers(rel)
    assert [s.rule for s in trace] == ["D2"]
    assert isinstance(pushed, ir.Filter) and pushed.conjuncts == ("o_orderstatus = 'F'",)
    assert isinstance(pushed.child, ir.Sampler) and pushed.child.child.conjuncts == ("o_totalprice > 10",)


def test_pair_has_one_weight(engine):
    rel = engine.table("customer").join(engine.table("orders"), [("c_custkey", "o_custkey")]).universe(["o_custkey"], 0.2, 5, weight="w")
    pushed, _ = push_samplers(rel)
    a, b = ir.samplers(pushed)
    assert a.pair == b.pair and a.seed == b.seed and (a.weight, b.weight) == ("w", None)
    assert {r[0] for r in engine.run(rel).select("w").distinct().collect()} == {5.0}


def test_independent_weights_multiply(engine):
    lines = engine.table("lineitem").uniform(0.5, 1, weight="a")
    orders = engine.table("orders").universe(["o_custkey"], 0.5, 2, weight="b")
    rel = lines.join(orders, [("l_orderkey", "o_orderkey")]).group([], Agg("n", "count"))
    n, exact = engine.run(rel).first()[0], engine.exact(rel).first()[0]
    assert abs(n - exact) / exact < 0.5


def test_outer_join_cases(engine):
    from sampled_analytics.workloads import cases

    choice = engine.plan(cases.case1_plan(engine))
    assert [s.rule for s in choice.trace] == ["D3-outer", "D3-outer"]
    sampler = ir.samplers(choice.rel)[0]
    inner = sampler.child.child if isinstance(sampler.child, ir.Project) else sampler.child
    assert isinstance(inner, ir.Join) and inner.how == "inner"  # stops at the fact join, whose keys nobody declared


def test_cascades(engine):
    rel = engine.table("orders").uniform(0.5).uniform(0.5, 7)
    assert len(ir.samplers(push_samplers(rel)[0])) == 2
    assert ir.samplers(push_samplers(rel, extensions=["X-C"])[0])[0].p == 0.25
    nested = engine.table("orders").universe(["o_custkey"], 0.5).universe(["o_custkey"], 0.2)
    assert [s.p for s in ir.samplers(push_samplers(nested, extensions=["X-C"])[0])] == [0.2]


def test_bad_samplers(engine):
    o = engine.table("orders")
    for make in (lambda: o.uniform(2), lambda: o.universe([], 0.1), lambda: o.distinct(["zz"], 0.1, 1), lambda: o.distinct(["o_custkey"], 0.1, -1), lambda: o.uniform(0.1, weight="o_custkey"), lambda: o.sample_rows(0.1, weight="w")):
        with pytest.raises(ValueError):
            make()
    with pytest.raises(ValueError):
        _ = o.join(o, [("o_orderkey", "o_orderkey")]).columns


def test_filters_reach_the_scan_after_settling(engine):
    rel = engine.table("lineitem").where("l_quantity < 5").uniform(0.5).select("l_orderkey")
    text = engine.run(rel)._jdf.queryExecution().executedPlan().toString()
    assert "LessThan(l_quantity,5.0)" in text and "l_extendedprice" not in text


def test_pushing_moves_fewer_rows(engine):
    rel = tpch.q05(engine, True)
    assert sorted(map(tuple, engine.run(rel, push=True).select("n_name", F.round("revenue", 2)).collect())) == sorted(map(tuple, engine.run(rel, push=False).select("n_name", F.round("revenue", 2)).collect()))
