import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from sampled_analytics.functions.hashing import key_hash
from sampled_analytics.operators import samplers, slicing
from sampled_analytics.operators.sketch import ExactCounter, LossyCounter
from sampled_analytics.sources.tables import load


def test_uniform_size_is_binomial(spark, small):
    lines = load(spark, small, "lineitem")
    n, p = lines.count(), 0.2
    kept = samplers.uniform(lines, p, seed=3).count()
    assert abs(kept - n * p) < 5 * (n * p * (1 - p)) ** 0.5


def test_same_seed_same_rows(spark, small):
    lines = load(spark, small, "lineitem")
    rows = lambda s, df=lines: sorted(map(tuple, samplers.uniform(df, 0.1, s).collect()))
    assert rows(1) == rows(1) != rows(2)
    keyed = lambda df: sorted(map(tuple, samplers.uniform(df, 0.1, 1, by=["l_orderkey", "l_linenumber"]).collect()))
    assert keyed(lines) == keyed(lines.repartition(7))


def test_universe_keeps_whole_values(spark, small):
    orders = load(spark, small, "orders")
    full = {r[0]: r[1] for r in orders.groupBy("o_custkey").count().collect()}
    kept = {r[0]: r[1] for r in samplers.universe(orders, ["o_custkey"], 0.3, 4).groupBy("o_custkey").count().collect()}
    assert 0 < len(kept) < len(full) and all(full[k] == n for k, n in kept.items())


def test_universe_sides_agree_over_types(spark):
    a, b = spark.range(1000).select(F.col("id").cast("int").alias("k")), spark.range(1000).select(F.col("id").alias("k"))
    assert {r[0] for r in samplers.universe(a, ["k"], 0.2).collect()} == {r[0] for r in samplers.universe(b, ["k"], 0.2).collect()}


def test_nulls_have_a_place(spark):
    df = spark.createDataFrame([(None, 5), (5, None), (None, None), (5, 5)], "a int, b long")
    for family in ("xx64", "md5"):
        assert df.select(key_hash(df, ["a", "b"], 1, family).alias("h")).distinct().count() == 4


def test_negative_zero_is_zero(spark):
    df = spark.createDataFrame([(-0.0,), (0.0,)], "x double")
    assert df.select(key_hash(df, ["x"]).alias("h")).distinct().count() == 1


@pytest.mark.parametrize("mode", samplers.MODES)
def test_distinct_keeps_f_rows_of_each_value(spark, small, mode):
    lines, f, p = load(spark, small, "lineitem").repartition(3, "l_orderkey"), 7, 0.1
    full = {r[0]: r[1] for r in lines.groupBy("l_suppkey").count().collect()}
    out = samplers.distinct(lines, ["l_suppkey"], p, f, seed=5, weight="w", mode=mode)
    kept = {r[0]: (r[1], r[2]) for r in out.groupBy("l_suppkey").agg(F.count("*"), F.sum("w")).collect()}
    assert all(kept[k][0] >= min(n, f) for k, n in full.items())
    assert {r[0] for r in out.select("w").distinct().collect()} <= {1.0, 1 / p}
    total = sum(full.values())
    assert abs(sum(w for _, w in kept.values()) - total) < 5 * (total * (1 - p) / p) ** 0.5


def test_distinct_parallelism(spark):
    rows, f = spark.range(0, 1000, 1, 11).select(F.lit(1).alias("g"), "id"), 100
    assert samplers.distinct(rows, ["g"], 0.1, f).count() == 1000
    assert 130 < samplers.distinct(rows, ["g"], 0.1, f, mode="partitioned").count() < 260


def test_distinct_special_cases(spark, small):
    n = load(spark, small, "nation")
    assert samplers.distinct(n, ["n_name"], 0.1, 1).count() == n.count()
    assert {r["weight"] for r in samplers.distinct(n, ["n_regionkey"], 1.0, 1).collect()} == {1.0}
    assert samplers.distinct(n, ["n_regionkey"], 0.0, 2, weight=None, mode="partitioned").count() == 10
    assert samplers.distinct(n.limit(0), ["n_regionkey"], 0.5, 2).count() == 0
    for bad in ({"p": 0.0}, {"p": 1.5}, {"f": -1}, {"on": []}, {"on": ["x"]}, {"mode": "x"}, {"weight": "n_name"}):
        with pytest.raises(ValueError):
            samplers.distinct(n, **({"on": ["n_regionkey"], "p": 0.1, "f": 1} | bad))


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(0, 30), min_size=1, max_size=400), st.sampled_from([0.3, 0.1, 0.02]), st.integers(1, 40))
def test_lossy_counter_never_counts_too_high(keys, error, batch):
    counter, truth, size = LossyCounter(error), {}, 0
    for a in range(0, len(keys), batch):
        part = np.array(keys[a : a + batch], dtype=np.int64)
        for k, rank in zip(part.tolist(), counter.ranks(part).tolist(), strict=True):
            truth[k] = truth.get(k, 0) + 1
            size += 1
            assert truth[k] - error * size - 1 <= rank <= truth[k]
    assert ExactCounter(error).ranks(np.array(keys, dtype=np.int64)).max() == max(truth.values())


def test_sketch_stays_small():
    rng = np.random.default_rng(0)
    keys = np.minimum(rng.zipf(2.0, 200_000), 10_000)
    sizes = {}
    for error in (1e-2, 1e-3):
        c = LossyCounter(error)
        for a in range(0, len(keys), 10_000):
            c.ranks(keys[a : a + 10_000])
        sizes[error] = c.most_entries
        assert c.most_entries <= (1 / error) * (1 + np.log(error * len(keys)))
    assert sizes[1e-2] < sizes[1e-3]


def test_splits(spark, small):
    docs = load(spark, small, "documents")
    train, test = slicing.split_train_test(docs, 0.8, ["doc_id"])
    a, b = {r[0] for r in train.select("doc_id").collect()}, {r[0] for r in test.select("doc_id").collect()}
    assert not a & b and len(a | b) == docs.count() and 0.6 < len(a) / docs.count() < 0.95
    parts = slicing.split_many(docs, [0.5, 0.3, 0.2], ["doc_id"])
    assert sum(p.count() for p in parts) == docs.count()


def test_slices(spark):
    df = spark.range(20_000).select("id", (F.col("id") % 10).alias("k"))
    out = slicing.slice_sample(df, [("k = 0", 1.0), ("k < 5", 0.1)], ["id"], otherwise=0.5, weight="w")
    n = {r[0]: (r[1], r[2]) for r in out.groupBy("k").agg(F.count("*"), F.sum("w")).collect()}
    assert n[0] == (2000, 2000.0) and 130 < n[3][0] < 280 and 850 < n[7][0] < 1150
    both = slicing.overlapping_slices(df, [("a", "k < 3", lambda d: d), ("b", "k < 1", lambda d: d)])
    assert both.count() == 8000 and set(both.columns) == {"id", "k", "slice"}
