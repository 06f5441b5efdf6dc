import re

import numpy as np
import pyarrow as pa
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from sampled_analytics.llm import ann, decontamination, substrings
from sampled_analytics.llm.queries import op8_learned_partitions, op9_leaks
from sampled_analytics.llm.textkit import texts_of

MEDIUM = "/root/testdata/sf0.01"


# --- repeated passages ---------------------------------------------------------------------------------------------


def prose(rng, n):
    return " ".join("".join(rng.choice(list("abcdefghij"), rng.integers(2, 8))) for _ in range(n))


def test_chunks_cover_texts_and_resist_shifts():
    rng = np.random.default_rng(1)
    base = prose(rng, 400)
    texts = [base, "inserted words " + base, "", "x" * 2000, "é" * 700, base[:15]]
    t = texts_of(pa.array(texts))
    starts, ends, words, doc = substrings.chunks_of(t)
    for i, text in enumerate(texts):
        mine = doc == i
        assert b"".join(bytes(t.data[a:b]) for a, b in zip(starts[mine], ends[mine], strict=True)) == text.encode()
        for a, b in zip(starts[mine], ends[mine], strict=True):
            bytes(t.data[a:b]).decode()
        assert words[mine].sum() == len(text.split())
    sets = [{bytes(t.data[a:b]) for a, b in zip(starts[doc == i], ends[doc == i], strict=True)} for i in (0, 1)]
    assert len(sets[0] & sets[1]) >= len(sets[0]) - 3


def test_passages_are_cut_and_the_rest_stays(spark):
    rng = np.random.default_rng(2)
    shared = [prose(rng, 60) for _ in range(40)]
    rows = [(i, f"{prose(rng, 80)} {shared[i % 40]} {prose(rng, 70)}", "a") for i in range(120)] + [(500 + i, prose(rng, 150), "b") for i in range(50)]
    df = spark.createDataFrame(rows, "doc_id long, text string, start string").repartition(4)
    out = {r.doc_id: r for r in substrings.cut_repeats(df).collect()}
    assert len(out) == len(rows) and out[0].asDict().keys() == {"doc_id", "text", "start", "removed"}
    caught = 0
    for i, text, _ in rows:
        if i < 40 or i >= 500:
            assert out[i].text == text and not out[i].removed
        else:
            caught += bool(out[i].removed)
            rest = out[i].text.split()
            assert rest[:70] == text.split()[:70] and rest[-60:] == text.split()[-60:]
            # the passage is whole, and longer only where the words next to it agree by chance
            assert all(r.first_id == i % 40 and shared[i % 40] in r.passage and r.passage.strip() in rows[i % 40][1] for r in out[i].removed)
    assert caught == 80
    found = substrings.repeated_passages(df).collect()
    assert {r.doc_id for r in found} == {i for i in out if out[i].removed}


def test_passage_edges(spark):
    rng = np.random.default_rng(3)
    p = prose(rng, 60)
    rows = [(1, p, 1), (2, p, 1), (3, None, 1), (4, "", 1), (None, p, 1), (5, f"{p} {p}", 1), (6, "word " * 30000, 1), (7, "word " * 30000, 1), (8, "z" * 50000, 1), (2, p, 1), (9, f"ümläut {p} ß", 1)]
    got = substrings.cut_repeats(spark.createDataFrame(rows, "doc_id long, text string, spans int")).collect()
    assert len(got) == len(rows)
    by = {r.doc_id: r.text for r in got}
    assert by[1] == p and by[2] == "" and by[3] is None and by[4] == "" and by[None] == p and by[6] == rows[6][1] and by[8] == rows[8][1]
    assert len(by[7]) < 200 and len(by[5].split()) < 60 and by[9].startswith("ümläut")
    assert substrings.cut_repeats(spark.createDataFrame(rows, "doc_id long, text string, spans int").limit(0)).count() == 0


def test_passages_of_fifty_words_in_the_table(spark):
    docs = spark.read.parquet(f"{MEDIUM}/documents.parquet")
    rows = docs.select("doc_id", "text").orderBy("doc_id").collect()
    flagged = {r.doc_id for r in substrings.repeated_passages(docs).collect()}
    first, need, some = {}, set(), set()
    for n, out in ((51, need), (substrings.LEAST_WORDS, some)):
        first.clear()
        for i, text in rows:
            w = text.split()
            for k in range(len(w) - n + 1):
                if first.setdefault(tuple(w[k : k + n]), i) != i:
                    out.add(i)
    assert len(need - flagged) <= 0.002 * len(need) and flagged <= some


def test_passages_of_few_words_more_than_fifty_are_found_whole(spark):
    rng = np.random.default_rng(12)
    shared = [prose(rng, 51) for _ in range(300)]
    rows = [(i, f"{prose(rng, 40)} {shared[i % 300]} {prose(rng, 40)}") for i in range(600)]
    found = {r.doc_id: r for r in substrings.repeated_passages(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert set(found) <= set(range(300, 600)) and len(found) >= 299
    assert all(shared[i % 300] in r.passage and 51 <= r.words <= 54 for i, r in found.items())


def test_runs_of_one_word_and_of_equal_ids(spark):
    rng = np.random.default_rng(13)
    a, b, p = prose(rng, 50), prose(rng, 50), prose(rng, 60)
    rows = [(1, f"{a} {'the ' * 90}{b}"), (2, f"{prose(rng, 33)} {'the ' * 70}{prose(rng, 20)}"), (3, p), (4, f"{a[:99]} other {p}"), (4, p), (4, p)]
    got = substrings.cut_repeats(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    cut = {}
    for r in got:
        cut.setdefault(r.doc_id, []).append(r.text)
    assert cut[1] == [rows[0][1]] and cut[3] == [p] and "the the" not in cut[2][0]
    assert sorted(cut[4]) == ["", "", f"{a[:99]} other "]


def test_a_long_run_of_one_word_is_not_hidden_by_an_earlier_short_one(spark):
    rng = np.random.default_rng(14)
    rows = [(1, f"{prose(rng, 60)} {'the ' * 20}{prose(rng, 60)}"), (2, f"{prose(rng, 60)} {'the ' * 90}{prose(rng, 60)}"), (3, f"{prose(rng, 60)} {'the ' * 80}{prose(rng, 60)}")]
    found = substrings.repeated_passages(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert [(r.doc_id, r.first_id) for r in found] == [(3, 2)] and 78 <= found[0].words <= 80


def test_equal_runs_are_whole_words():
    for own, other, head, tail, want in [("a b c", "a b c", True, True, [(0, 5, 3)]), ("a b c", "a b c", False, False, [(2, 4, 1)]), ("a b xc d e", "a b yc d e", True, True, [(0, 4, 2), (7, 10, 2)]), ("xa b c", "ya b c", True, True, [(3, 6, 2)]), ("", "", True, True, [])]:
        least, substrings.LEAST_WORDS = substrings.LEAST_WORDS, 1
        try:
            got = substrings.equal_runs(*(np.frombuffer(t.encode(), np.uint8) for t in (own, other)), head, tail)
        finally:
            substrings.LEAST_WORDS = least
        assert got == want


# --- benchmark leaks -----------------------------------------------------------------------------------------------


def naive_tiles(doc, item, least):
    """The longest common run again and again, by comparing every pair of places."""
    a, b, tiles = [False] * len(doc), [False] * len(item), []
    while True:
        best = None
        for j in range(len(item)):
            for i in range(len(doc)):
                n = 0
                while i + n < len(doc) and j + n < len(item) and doc[i + n] == item[j + n] and not a[i + n] and not b[j + n]:
                    n += 1
                if n >= least and (best is None or n > best[2]):
                    best = (i, j, n)
        if best is None:
            return tiles
        i, j, n = best
        tiles.append(best)
        a[i : i + n], b[j : j + n] = [True] * n, [True] * n


@settings(max_examples=120, deadline=None)
@given(st.lists(st.integers(0, 5), max_size=40), st.lists(st.integers(0, 5), min_size=1, max_size=16), st.integers(1, 4))
def test_tiling_against_brute_force(doc, item, least):
    code = lambda x: np.array(x, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(12345)
    got, want = decontamination.tile(code(doc), code(item), least), naive_tiles(doc, item, least)
    assert [t[2] for t in got] == sorted((t[2] for t in got), reverse=True)
    if got or want:
        assert got[0][2] == want[0][2]
    a, b = set(), set()
    for i, j, n in got:
        assert doc[i : i + n] == item[j : j + n] and n >= least
        assert not a & set(range(i, i + n)) and not b & set(range(j, j + n))
        a |= set(range(i, i + n))
        b |= set(range(j, j + n))
    # nothing is left that could still be a tile
    for i in range(len(doc) - least + 1):
        for j in range(len(item) - least + 1):
            assert doc[i : i + least] != item[j : j + least] or a & set(range(i, i + least)) or b & set(range(j, j + least))


def test_leaks(spark):
    rng = np.random.default_rng(4)
    items = [(i, prose(rng, 40)) for i in range(30)] + [(90, None), (91, ""), (92, "tiny item here")]
    w = items[3][1].split()
    moved = " ".join(w[20:] + prose(rng, 30).split() + w[:20])
    docs = [(i, prose(rng, 120), 0) for i in range(40)] + [
        (100, prose(rng, 50) + " " + items[0][1] + " " + prose(rng, 50), 0), (101, items[1][1].upper().replace(" ", ", "), 0), (102, moved, 0), (103, " ".join(items[5][1].split()[:12]) + " " + prose(rng, 60), 0),
        (104, None, 0), (105, "", 0), (106, "a Tiny Item, here!", 0), (106, items[7][1], 0), (107, "the the " * 20000 + items[8][1], 0),
    ]
    d, b = spark.createDataFrame(docs, "doc_id long, text string, item_id int"), spark.createDataFrame(items, "item_id long, text string")
    found = {(r.doc_id, r.item_id): (r.coverage, r.tiles) for r in decontamination.find_leaks(d, b).collect()}
    # the item of three words is too short for a tile
    assert set(found) == {(100, 0), (101, 1), (102, 3), (106, 7), (107, 8)} and found[102, 3] == (1.0, 2)
    kept = decontamination.drop_leaks(d, b)
    assert kept.columns == d.columns and sorted(r.doc_id for r in kept.collect()) == [*range(40), 103, 104, 105, 106]
    assert decontamination.find_leaks(d.limit(0), b).count() == decontamination.find_leaks(d, b.limit(0)).count() == 0
    assert decontamination.drop_leaks(d, b.limit(0)).count() == len(docs)


def test_leaks_in_blocks(spark, monkeypatch):
    whole = sorted(map(tuple, op9_leaks(spark, MEDIUM).collect()))
    monkeypatch.setattr(decontamination, "BLOCK_TOKENS", 400)
    assert sorted(map(tuple, op9_leaks(spark, MEDIUM).collect())) == whole and whole


def test_leaks_against_words(spark):
    docs, items = spark.read.parquet(f"{MEDIUM}/documents.parquet"), spark.read.parquet(f"{MEDIUM}/benchmark.parquet")
    grams = {}
    for i, t in items.collect():
        w = re.findall(r"\w+", t.lower())
        for k in range(len(w) - 4):
            grams.setdefault(tuple(w[k : k + 5]), set()).add((i, len(w) - 4))
    near = {}
    for r in docs.select("doc_id", "text").collect():
        w, hit = re.findall(r"\w+", r.text.lower()), {}
        for g in {tuple(w[k : k + 5]) for k in range(len(w) - 4)}:
            for i, n in grams.get(g, ()):
                hit[i, n] = hit.get((i, n), 0) + 1
        near.update({(r.doc_id, i): n / total for (i, total), n in hit.items()})
    found = {(r.doc_id, r.item_id) for r in op9_leaks(spark, MEDIUM).collect()}
    assert {k for k, v in near.items() if v > 0.9} <= found <= {k for k, v in near.items() if v > 0.3}


# --- nearest neighbours --------------------------------------------------------------------------------------------


def brute(rows, queries, k):
    ids, x = np.array([r[0] for r in rows]), np.array([r[1] for r in rows], dtype=float)
    out = {}
    for q in queries:
        d = np.sqrt(((x - x[ids == q][0]) ** 2).sum(axis=1))
        d[ids == q] = np.inf
        order = np.lexsort((ids, d))[: min(k, int((ids != q).sum()))]
        out[q] = [(int(ids[i]), d[i]) for i in order]
    return out


def test_recall_on_the_table(spark):
    rows = [(r[0], r[1]) for r in spark.read.parquet("/root/testdata/sf0.1/embeddings.parquet").select("vec_id", "embedding").collect()]
    want = brute(rows, [i for i, _ in rows if i % 100 == 0], 10)
    got = {}
    for r in op8_learned_partitions(spark, "/root/testdata/sf0.1").collect():
        got.setdefault(r.query_id, {})[r.rank] = (r.vec_id, r.score)
    assert got.keys() == want.keys() and all(sorted(v) == list(range(1, 11)) for v in got.values())
    assert np.mean([len({v for v, _ in got[q].values()} & {v for v, _ in want[q]}) / 10 for q in want]) >= 0.9


def test_exact_with_one_part_and_many_blocks(spark, monkeypatch):
    monkeypatch.setattr(ann, "BLOCK", 16)
    monkeypatch.setattr(ann, "QUERY_BLOCK", 3)
    rng = np.random.default_rng(5)
    rows = [(i, [float(v) for v in rng.normal(size=4)]) for i in range(150)] + [(i, [1.0, 2.0, 3.0, 4.0]) for i in range(200, 260)]
    bad = [(900, None), (901, [0.0] * 4), (902, [1.0, None, 0.0, 0.0]), (903, [float("nan")] * 4), (904, [float("inf"), 0.0, 0.0, 0.0]), (905, []), (906, [1.0, 2.0]), (None, [1.0, 1.0, 1.0, 1.0]), (1000, None)]
    df = spark.createDataFrame([(i, v, 1) for i, v in rows + bad], "vec_id long, embedding array<double>, part int").repartition(3)
    got = {}
    for r in ann.nearest(df, F.col("vec_id") % 20 == 0, 10, parts=1).collect():
        got.setdefault(r.query_id, []).append((r.rank, r.vec_id, r.score))
    want = brute(rows, [i for i, _ in rows if i % 20 == 0], 10)
    assert got.keys() == want.keys()
    for q, found in got.items():
        assert [v for _, v, _ in sorted(found)] == [v for v, _ in want[q]]
        assert np.allclose([s for _, _, s in sorted(found)], [d for _, d in want[q]])
    few = ann.nearest(df.where("vec_id < 4"), F.col("vec_id") == 0, 10).collect()
    assert len(few) == 3
    assert ann.nearest(df.limit(0), F.col("vec_id") == 0).count() == ann.nearest(df.where("vec_id >= 900"), F.lit(True)).where("score is null").count() == 0


def found_by(df, queries, **options):
    got = {}
    for r in ann.nearest(df, queries, 10, **options).collect():
        got.setdefault(r.query_id, []).append((r.rank, r.vec_id, r.score))
    return {q: [(v, s) for _, v, s in sorted(found)] for q, found in got.items()}


def test_exact_far_from_the_origin_and_with_huge_numbers(spark):
    rng = np.random.default_rng(15)
    for offset, spread in ((1e8, 1.0), (0.0, 1e-160), (1e150, 1e149), (-1e12, 1e-3)):
        rows = [(i, [offset + float(v) * spread for v in rng.normal(size=6)]) for i in range(300)]
        want = brute(rows, range(0, 300, 50), 10)
        got = found_by(spark.createDataFrame(rows, "vec_id long, embedding array<double>"), F.col("vec_id") % 50 == 0, parts=1)
        assert got.keys() == want.keys()
        for q, found in got.items():
            assert [v for v, _ in found] == [v for v, _ in want[q]]
            assert [s for _, s in found] == [s for _, s in want[q]] or np.allclose([s for _, s in found], [s for _, s in want[q]], rtol=1e-12)


def test_every_length_is_searched_by_itself_and_repeated_rows_count(spark):
    rng = np.random.default_rng(16)
    rows = [(i, [float(v) for v in rng.normal(size=3 + i % 2)]) for i in range(120)] + [(500, [9.0])] + [(600, [1.0, 1.0, 1.0])] * 15
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").repartition(3)
    got = found_by(df, F.col("vec_id").isin(0, 1, 500, 600), recall=1.0, parts=1)
    assert got.keys() == {0, 1, 600}
    for q in (0, 1):
        assert got[q] == [(v, s) for v, s in brute([r for r in rows if len(r[1]) == 3 + q], [q], 10)[q]]
    one = df.where("vec_id = 600").limit(2).union(df.where("vec_id in (0, 2)"))
    assert {v for v, _ in found_by(one, F.col("vec_id") == 600)[600]} == {0, 2}
    assert found_by(df.where("vec_id = 0"), F.lit(True)) == {}


def test_partition_is_balanced():
    rng = np.random.default_rng(6)
    x = np.concatenate([rng.normal(size=(300, 8)) + c * 3 for c in range(4)]).astype(np.float32)
    part = ann.balanced_partition(x, ann.neighbour_graph(x, 10), 8)
    assert np.bincount(part, minlength=8).max() <= np.ceil(1200 / 8 * 1.1)
    router = ann.train_router(x, part, 8)
    assert (router.likeliest(x, 3) == part[:, None]).any(axis=1).mean() > 0.9


def test_sparse_parts_are_filled_up(spark, monkeypatch):
    weights = np.zeros((66, 3), np.float32)
    weights[0] = [-1, 0, 1]  # left and right; the middle part stays empty
    router = ann.Router(np.zeros(2), 1.0, np.zeros((2, 64), np.float32), weights, np.zeros(3, np.float32))
    monkeypatch.setattr(ann, "fit", lambda *a: (router, 1))
    rows = [(i, [-10.0 - i, 1.0]) for i in range(40)] + [(i, [10.0 + i, 1.0]) for i in range(50, 54)] + [(60, [20.0, 1.0])] * 8 + [(60, [20.0, 2.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").repartition(3)
    got = {}
    for r in ann.nearest(df, F.col("vec_id").isin(0, 50), 10).collect():
        got.setdefault(r.query_id, []).append((r.rank, r.vec_id))
    assert [v for _, v in sorted(got[0])] == list(range(1, 11))
    assert [v for _, v in sorted(got[50])] == [51, 52, 53] + [60] * 7
    one = (F.col("vec_id") == 60) & (F.col("embedding")[1] == 2.0)
    few = ann.nearest(df.where("vec_id in (1, 2) or vec_id >= 60"), one, 10).collect()
    assert {r.vec_id for r in few} == {1, 2}
    own = {r.vec_id for r in ann.nearest(df.where("vec_id < 50 or vec_id = 60"), one, 10).collect()}
    assert own == set(range(10))
    assert [r.vec_id for r in ann.nearest(df.where("vec_id < 54"), F.col("vec_id") == 53, 10).orderBy("rank").collect()] == [52, 51, 50, *range(7)]
