import itertools
import re

import numpy as np
from pyspark.sql import functions as F

from sampled_analytics.llm import near_duplicates as nd
from sampled_analytics.llm.components import components
from sampled_analytics.llm.textkit import mix, seeds
from sampled_analytics.sources.tables import load


def shingles(text, k):
    w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    return {tuple(w[i : i + k]) for i in range(len(w) - k + 1)} if len(w) >= k else ({tuple(w)} if w else set())


def brute(rows, k, percent):
    sets, root = [(i, shingles(t, k)) for i, t in rows], {i: i for i, _ in rows}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for (a, x), (b, y) in itertools.combinations(sets, 2):
        if x and y and 100 * len(x & y) >= percent * len(x | y):
            p, q = sorted((find(a), find(b)))
            root[q] = p
    return {i: (len(s), find(i)) for i, s in sets}


def test_against_brute_force(spark, small):
    rows = [tuple(r) for r in load(spark, small, "documents").select("doc_id", "text").collect()]
    for k, percent in ((3, 85), (5, 80)):
        got = {r[0]: (r[1], r[2], r[3]) for r in nd.near_duplicates(load(spark, small, "documents"), k, percent).collect()}
        assert got == {i: (n, c, i == c) for i, (n, c) in brute(rows, k, percent).items()}


def chained(n=60, seed=1):
    """Copies of one text with growing numbers of edits: neighbours are alike, ends are not."""
    rng = np.random.default_rng(seed)
    words = [f"w{i}" for i in range(150)]
    out = []
    for i in range(n):
        if i % 3:
            words = list(words)
            words[int(rng.integers(150))] = f"e{i}"
        out.append((i * 2, " ".join(words)))
    return out


def test_chains_and_blocks(spark, monkeypatch):
    rows = chained() + [(1000 + i, f"lonely text number {i} with its own words {i * 7}") for i in range(30)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    want = {i: c for i, (_, c) in brute(rows, 3, 85).items()}
    assert len(set(want.values())) > 3
    assert {r.doc_id: r.component_id for r in nd.near_duplicates(df, 3, 85).collect()} == want
    monkeypatch.setattr(nd, "BLOCK_DOCS", 7)
    assert {r.doc_id: r.component_id for r in nd.near_duplicates(df, 3, 85).collect()} == want


def test_edges(spark):
    rows = [(1, None, 5), (2, "", 5), (3, " \t\n", 5), (4, "one two", 5), (5, "ONE  two", 5), (6, "one two", 5), (None, "one two", 5), (7, "long " * 5000, 5), (8, "long " * 5000 + "x", 5), (9, "one two", 5), (9, "other words here now", 5), (10, "other words here now", 5)]
    df = spark.createDataFrame(rows, "doc_id long, text string, n_shingles int")
    got = nd.near_duplicates(df, 3, 85).collect()
    assert len(got) == len(rows)
    by = {(r.doc_id, r.n_shingles): (r.component_id, r.kept) for r in got}
    assert by[1, 0] == (1, True) and by[2, 0] == (2, True) and by[3, 0] == (3, True)
    assert by[4, 1] == (4, True) and by[5, 1] == by[6, 1] == (4, False) and by[None, 1] == (None, True)
    assert by[7, 1] == (7, True) and by[8, 2][0] == 8
    assert by[9, 1] == by[9, 2] == by[10, 2] == (4, False)  # an id given twice ties its texts together
    kept = nd.keep_one(df, 3, 85).collect()
    assert sorted((r.doc_id or 0) for r in kept) == [0, 1, 2, 3, 4, 7, 8] and kept[0].asDict().keys() == {"doc_id", "text", "n_shingles"}
    assert nd.near_duplicates(df.limit(0)).count() == 0
    twice = spark.createDataFrame([(1, "a b c d"), (1, "a b c d"), (2, "q r s t")], "doc_id long, text string")
    assert sorted(r.doc_id for r in nd.keep_one(twice).collect()) == [1, 2]


def test_sketch_estimates_similarity():
    rng = np.random.default_rng(0)
    errors = []
    for trial in range(40):
        common, own = mix(rng.integers(0, 2**63, 300).astype(np.uint64)), mix(rng.integers(0, 2**63, 200).astype(np.uint64))
        a, b = np.concatenate([common, own[:100]]), np.concatenate([common, own[100:]])
        s = nd.sketch(np.concatenate([a, b]), np.array([0, 400, 800]), 128)
        assert (s != np.uint64(0xFFFFFFFFFFFFFFFF)).all()
        errors.append((s[0] == s[1]).mean() - 300 / 500)
    assert abs(np.mean(errors)) < 0.02 and np.std(errors) < 0.07
    tiny = nd.sketch(seeds(1, 1), np.array([0, 1, 1]), 16)
    assert (tiny[0] != tiny[1]).all()


def test_bands():
    for t in (0.8, 0.85):
        bands, rows = nd.bands_for(t)
        assert (1 - t**rows) ** bands <= 1e-7


def test_components(spark):
    edges = [(i, i + 1) for i in range(40)] + [(100, 100), (101, 105), (105, 103), (5, 2)]
    got = {r.node: r.root for r in components(spark.createDataFrame(edges, "u long, v long")).collect()}
    assert got == {**{i: 0 for i in range(41)}, 101: 101, 103: 101, 105: 101}
    assert components(spark.createDataFrame([], "u long, v long")).count() == 0
    hub = spark.range(1, 3000).select(F.lit(0).cast("long").alias("u"), F.col("id").alias("v"))
    assert components(hub).where("root = 0").count() == 3000
