import hashlib
import random
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from sampled_analytics.llm import chat, sharding, url_filter
from sampled_analytics.llm.queries import URL_RULES, op2_link_graph_urls, op6_chat, op10_hilbert_shards

MEDIUM = "/root/testdata/sf0.01"


def test_only_native_operations(spark):
    for query in (op2_link_graph_urls, op6_chat):
        text = query(spark, MEDIUM)._jdf.queryExecution().executedPlan().toString()
        assert "Python" not in text and "Arrow" not in text and "Pandas" not in text


# --- chat ----------------------------------------------------------------------------------------------------------


def test_chat_round_trip(spark):
    rng = random.Random(7)
    bits = ["[INST] ", " [/INST]", "</s>", "<s>", "\\", "[\\INST]", "[\\\\/INST]", "<\\s>", "[ANS] ", "[ROLE] ", " [/ROLE] ", " [/TURN]", "[", "<", "]", "a b", "\n", " ", "é", "$1", "😀", ""]
    rows = []
    for c in range(300):
        for t in range(rng.randint(1, 5)):
            role = rng.choice(["user", "assistant", "system", "tool", "x [/ROLE] y", "[INST] ", None, ""])
            text = None if rng.random() < 0.05 else "".join(rng.choice(bits) for _ in range(rng.randint(0, 8)))
            rows.append((c, t // 2 if rng.random() < 0.1 else t, role, text, 1))
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string, state int")
    got = {r.conv_id: r for r in chat.chat_digests(df.repartition(3)).collect()}
    for c in range(300):
        turns = sorted((t, r or "", s or "") for i, t, r, s, _ in rows if i == c)
        assert got[c].n_turns == len(turns)
        assert got[c].turns_sha256 == hashlib.sha256("".join(f"{r}\n{s}\n" for _, r, s in turns).encode()).hexdigest()
        loss = "".join(s for _, r, s in turns if r == "assistant")
        assert (got[c].loss_chars, got[c].loss_sha256) == (len(loss), hashlib.sha256(loss.encode()).hexdigest())
    whole = chat.format_chats(df).collect()
    assert all("".join(s.text for s in r.segments) == r.formatted for r in whole)
    assert chat.format_chats(df.limit(0)).count() == 0


def test_long_texts_and_rows_given_twice(spark):
    long = "[INST] text </s> " * 30000
    rows = [(1, 0, "user", long), (1, 1, "assistant", long), (1, 1, "assistant", long)]
    r = chat.chat_digests(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")).first()
    assert (r.n_turns, r.loss_chars) == (3, 2 * len(long)) and r.loss_sha256 == hashlib.sha256((long * 2).encode()).hexdigest()


def test_turn_order(spark):
    cases = {"user assistant": "answered", "system user": "asked", "assistant": "invalid", "user user": "invalid", "system": "briefed", "user assistant system": "invalid", "tool": "invalid", "user assistant user assistant": "answered"}
    rows = [(i, t, role, "x") for i, roles in enumerate(cases) for t, role in enumerate(roles.split())]
    got = {r.conv_id: (r.state, r.valid) for r in chat.format_chats(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")).collect()}
    assert got == {i: (s, s in chat.ACCEPTED) for i, s in enumerate(cases.values())}


# --- shards --------------------------------------------------------------------------------------------------------


def test_hilbert_curve_is_one_path():
    for dims, bits in ((2, 4), (3, 3)):
        grid = np.indices((2**bits,) * dims).reshape(dims, -1)
        index = sharding.hilbert_index(list(grid), bits)
        assert sorted(index.tolist()) == list(range(2 ** (bits * dims)))
        path = grid[:, np.argsort(index)]
        assert (np.abs(np.diff(path, axis=1)).sum(axis=0) == 1).all()


def test_shards_of_the_table(spark):
    docs = spark.read.parquet(f"{MEDIUM}/documents.parquet")
    rows, texts = op10_hilbert_shards(spark, MEDIUM).collect(), {r.doc_id: r.text for r in docs.collect()}
    assert len(rows) == len(texts) and {r.law for r in rows} == {"rows"}
    slots = {}
    for r in rows:
        assert r.size == len(texts[r.doc_id].encode()) + 8 and r.text_crc32 == zlib.crc32(texts[r.doc_id].encode())
        slots.setdefault(r.shard, []).append(r.slot)
    assert sorted(slots) == list(range(24)) and {len(s) for s in slots.values()} <= {41, 42}
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    mixed = np.mean([len({r.lang for r in docs.where(F.col("doc_id").isin([x.doc_id for x in rows if x.shard == s])).collect()}) for s in (0, 8, 16)])
    assert mixed <= 4


def test_shard_edges(spark, tmp_path):
    rows = [(1, None, "en", "a", 3), (2, "", None, "a", 3), (3, "x", "de", None, 3), (3, "x", "de", None, 3), (None, "same", "fr", "b", 3), (5, "y" * 300000, "en", "c", 3)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, shard int")
    got = sharding.hilbert_shards(df, 4).collect()
    assert sorted(r.size for r in got) == [8, 8, 9, 9, 12, 300008] and {r.shard for r in got} == {0, 1, 2, 3}
    assert sorted((r.shard, r.slot) for r in got) == [(0, 0), (0, 1), (1, 0), (1, 1), (2, 0), (3, 0)]
    assert sharding.hilbert_shards(df.limit(0)).count() == 0
    assert sorted(r.shard for r in sharding.hilbert_shards(df.limit(2), 5).collect()) == [0, 1]
    ranges = sharding.write_shards(spark.read.parquet(f"{MEDIUM}/documents.parquet"), f"{tmp_path}/s", 8).collect()
    assert sum(r.rows for r in ranges) == 1000 and all(r.min_lang <= r.max_lang for r in ranges)


# --- urls ----------------------------------------------------------------------------------------------------------


def judged(url, rules):
    host = path = ""
    if url and "://" in url:
        rest = url.split("://", 1)[1]
        cut = min([rest.index(c) for c in "/?#" if c in rest] or [len(rest)])
        host, rest = "".join(c.lower() if "A" <= c <= "Z" else c for c in rest[:cut]), rest[cut:]
        path = rest[: min([rest.index(c) for c in "?#" if c in rest] or [len(rest)])]
    fits = [r for _, r in rules if (host == (h := r.partition("/")[0]) or host.endswith("." + h)) and path.startswith("/" + r.partition("/")[2])]
    return host, path, max(fits, key=len, default=None)


def test_rules(spark):
    urls = [None, "", "nothing", "http://", "HTTP://A.Net", "http://a.net/", "http://a.net/x?y#z", "https://Example.NET/en/1", "http://example.net/de/", "http://notexample.com/de/", "http://www.example.com/de/1?x=/fr/", "http://x.org/fr/", "http://x.org/FR/", "http://org/fr/q", "a://b.org?/fr/", "x\ny://\u00c4B.net/\n?", "http://u@a.net:80/", "http://net/", "http://a.b.c.example.net/en/", "://x.net/", "a://b://c.net/"]
    df = spark.createDataFrame([(i, u, None, "h") for i, u in enumerate(urls)], "page_id long, url string, html string, host string")
    got = {r.page_id: r for r in url_filter.judge_urls(df, URL_RULES).collect()}
    for i, u in enumerate(urls):
        assert (got[i].host, got[i].path, got[i].rule) == judged(u, URL_RULES), u
    assert got[0].verdict == "allow" and got[5].verdict == "block"
    assert url_filter.judge_urls(df.limit(0), URL_RULES).count() == 0
    assert {r.rule for r in url_filter.judge_urls(df, []).collect()} == {None}
    many = [("block", f"h{i}.com/") for i in range(300)] + [("allow", "h7.com/a/")]
    out = url_filter.judge_urls(spark.createDataFrame([(1, "http://x.h7.com/a/b", None), (2, "http://h299.com/", None), (3, "http://h300.com/", None)], "page_id long, url string, html string"), many).collect()
    assert {r.page_id: (r.rule, r.verdict) for r in out} == {1: ("h7.com/a/", "allow"), 2: ("h299.com/", "block"), 3: (None, "allow")}


def test_rules_on_the_table(spark):
    got = {r.page_id: r for r in op2_link_graph_urls(spark, MEDIUM).collect()}
    verdict = {r: v for v, r in URL_RULES}
    for r in spark.read.parquet(f"{MEDIUM}/pages.parquet").collect():
        want = judged(r.url, URL_RULES)
        assert (got[r.page_id].host, got[r.page_id].path, got[r.page_id].rule) == want
        assert want[2] is None or got[r.page_id].verdict == verdict[want[2]]


def test_page_rank_against_dense(spark):
    rng = np.random.default_rng(8)
    n, edges = 12, {}
    for _ in range(30):
        a, b = rng.integers(0, n, 2)
        if a != b and a < 10:  # two hosts link nowhere
            edges[f"h{a}", f"h{b}"] = float(rng.integers(1, 4))
    seeds = {"h0": 2.0, "h3": 1.0, "h11": 1.0}
    m = np.zeros((n, n))
    for (a, b), w in edges.items():
        m[int(b[1:]), int(a[1:])] = w
    out = m.sum(axis=0)
    m = m / np.where(out > 0, out, 1)
    s = np.zeros(n)
    for h, w in seeds.items():
        s[int(h[1:])] = w / 4
    r = s.copy()
    for _ in range(60):
        moved = 0.85 * m @ r
        r = moved + (1 - moved.sum()) * s
    got = url_filter.spread_rank(spark.createDataFrame([("k", a, b, w) for (a, b), w in edges.items()], "kind string, src string, dst string, weight double"), spark.createDataFrame([("k", h, w) for h, w in seeds.items()], "kind string, host string, weight double"), rounds=60, tolerance=1e-9).collect()
    assert np.allclose([{g.host: g.score for g in got}.get(f"h{i}", 0) for i in range(n)], r, atol=1e-6)


def test_distrust_runs_against_links(spark):
    rows = [(1, "http://good.org/fr/", '<a href="http://friend.info/x">'), (2, "http://friend.info/", ""), (3, "http://linker.info/", "<a href='//bad.net/y'>"), (4, "http://bad.net/", '<a HREF=http://victim.info/>'), (5, "http://victim.info/", None), (6, "http://self.info/", '<a href="/local"><a href="http://self.info/">')]
    got = {r.page_id: r for r in url_filter.judge_urls(spark.createDataFrame(rows, "page_id long, url string, html string"), URL_RULES).collect()}
    assert got[2].trust > 0 and got[2].verdict == "allow"
    assert got[3].distrust > 0 and got[3].verdict == "block"
    assert got[5].distrust == 0 and got[5].verdict == "allow" and got[6].verdict == "allow"


def test_trust_reaches_the_end_of_a_long_chain(spark):
    links = [("k", f"h{i}", f"h{i + 1}", 1.0) for i in range(30)]
    edges, seeds = spark.createDataFrame(links, "kind string, src string, dst string, weight double"), spark.createDataFrame([("k", "h0", 1.0)], "kind string, host string, weight double")
    got = {r.host: r.score for r in url_filter.spread_rank(edges, seeds).collect()}
    want = np.array([0.85**i for i in range(31)])  # the end's mass returns to the seed
    assert np.allclose([got.get(f"h{i}", 0) for i in range(31)], want / want.sum(), atol=1e-5)
    with pytest.raises(RuntimeError):
        url_filter.spread_rank(edges, seeds, rounds=20)


def test_rare_names_have_narrow_cells(spark):
    counts = {f"n{i:03d}": 1 + i % 3 for i in range(300)} | {"n150é": 400}
    rows = [(n,) for n, k in counts.items() for _ in range(k)] + [(None,)] * 3
    df = spark.createDataFrame(rows, "source string").repartition(3)
    cell = {r.source: r.cell for r in df.select("source", sharding._name_cells(df, "source", 6).alias("cell")).collect()}
    assert cell.pop(None) == 0 and [cell[n] for n in sorted(counts)] == sorted(cell.values())
    assert min(cell.values()) == 1 and max(cell.values()) <= 63
    for c in set(cell.values()):  # a cell ends with the name that goes beyond its share
        names = sorted(n for n in cell if cell[n] == c)
        assert sum(counts[n] for n in names[:-1]) <= sum(counts.values()) / 63 + 1
    few = spark.createDataFrame([("b",), ("a",), ("a",), (None,)], "source string")
    assert {r.source: r.cell for r in few.select("source", sharding._name_cells(few, "source", 6).alias("cell")).collect()} == {None: 0, "a": 1, "b": 2}


def test_rules_from_a_table_are_those_of_a_list(spark):
    rng = random.Random(3)
    rules = [(rng.choice(["allow", "block"]), f"{rng.choice(['net', 'a.net', 'b.a.net', 'org', 'x.org', 'com'])}/{rng.choice(['', 'p', 'p/q/', 'z'])}") for _ in range(30)] + [("block", "org/p"), ("allow", "org/p")]
    urls = [f"http://{rng.choice(['', 'www.', 'b.'])}{rng.choice(['a.net', 'net', 'x.org', 'org', 'com', 'other'])}/{rng.choice(['', 'p', 'p/q/r', 'zz', 'q'])}" for _ in range(400)] + [None, "", "http:///p", "http://a.net/p"] * 2
    pages = spark.createDataFrame([(i % 300, u, None, "mine", 1) for i, u in enumerate(urls)], "page_id long, url string, html string, rule string, at int").repartition(3)
    table = spark.createDataFrame([*rules, ("block", None)], "verdict string, rule string")
    keys = ("page_id", "host", "path", "rule", "verdict", "trust", "distrust")
    one, other = (sorted((tuple(r[k] for k in keys) for r in url_filter.judge_urls(pages, given).collect()), key=str) for given in (rules, table))
    assert one == other and len(one) == len(urls)
    found = url_filter.judge_urls(pages, table).where("path = '/p' and host = 'org'").select("rule", "verdict").distinct().collect()
    assert [tuple(r) for r in found] == [("org/p", "allow")]
    assert url_filter.judge_urls(pages.limit(0), table).count() == 0 and url_filter.judge_urls(pages, table.limit(0)).count() == len(urls)


def test_equal_trust_and_distrust_is_no_reason_to_block(spark):
    # allowed pages link to m, and m links to blocked pages: both reach it alike
    pages = [(1, "http://good.org/", '<a href="http://m.com/">'), (2, "http://m.com/", '<a href="http://bad.net/">'), (2, "http://m.com/", '<a href="http://bad.net/">'), (3, "http://bad.net/", "x" * 400000)]
    rows = url_filter.judge_urls(spark.createDataFrame(pages, "page_id long, url string, html string"), [("allow", "org/"), ("block", "net/")]).collect()
    got = {r.page_id: r for r in rows}
    assert len(rows) == 4 and abs(got[2].trust - got[2].distrust) < 1e-6 and got[2].trust > 0
    assert (got[1].verdict, got[3].verdict) == ("allow", "block")
    assert got[2].verdict == ("block" if got[2].distrust > got[2].trust else "allow")
