import re
import tracemalloc

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from sampled_analytics.llm import language, toxicity
from sampled_analytics.llm.queries import op3_language, op5_toxicity
from sampled_analytics.llm.textkit import texts_of

MEDIUM, SMALL = "/root/testdata/sf0.01", "/root/testdata/sf0.001"


def test_codewords_are_apart():
    for n in (2, 4, 7, 12, 40):
        code = language.codewords(n, np.random.default_rng(0))
        d = [(code[i] != code[j]).sum() for i in range(n) for j in range(i)]
        assert min(d) >= (1 if n == 2 else 2) and len(code) == n


def test_language_held_out(spark):
    out = op3_language(spark, MEDIUM)
    docs = spark.read.parquet(f"{MEDIUM}/documents.parquet")
    acc = out.where("held_out").join(docs, "doc_id").agg(F.avg((F.col("lang_pred") == F.col("lang")).cast("double"))).first()[0]
    assert acc > 0.97 and out.count() == docs.count()
    assert out.where("score < 0 or score > 1").count() == 0


def test_language_edges(spark):
    train = spark.createDataFrame([(i, t, g) for i, (t, g) in enumerate([("the cat and the dog went over there", "en"), ("der hund und die katze gingen nach hause", "de")] * 20)] + [(99, None, "en"), (98, "no label", None), (97, "123", "de")], "doc_id long, text string, lang string")
    model = language.train(train)
    rows = [(1, None, "x"), (2, "", "x"), (3, "12 !?", "x"), (4, "the dog and the cat", "x"), (4, "die katze und der hund", "x"), (5, "the cat " * 20000, "x"), (6, "日本語", "x")]
    got = language.identify(spark.createDataFrame(rows, "doc_id long, text string, lang_pred string"), model).collect()
    assert [r.lang_pred for r in got] == ["und", "und", "und", "en", "de", "en", got[6].lang_pred] and got[6].lang_pred in ("en", "de")
    assert got[0].score == 0 and all(0 <= r.score <= 1 for r in got)
    assert language.identify(train.limit(0), model).count() == 0
    assert language.train(train.limit(0)) is None and {r.lang_pred for r in language.identify(train, None).collect()} == {"und"}
    one = language.train(train.where("lang = 'en'"))
    assert language.identify(train.where("doc_id = 0"), one).first().lang_pred == "en"


def test_number_signs_are_no_letters(spark):
    train = spark.createDataFrame([(1, "the cat and the dog", "en"), (2, "der hund und die katze", "de")], "doc_id long, text string, lang string")
    model = language.train(train)
    texts = ["\u00b2", "\u00bd \u2460", "\u2163 12", "_", "\u00aa", "\U00010400", None]
    got = [r.p.lang_pred for r in spark.createDataFrame(list(enumerate(texts)), "i int, text string").orderBy("i").select(language.language_of(model, F.col("text")).alias("p")).collect()]
    assert [g == "und" for g in got] == [True, True, True, True, False, False, True]


def test_repeated_texts_count_once_and_ids_do_not_matter(spark):
    rows = [(7, "the cat and the dog", "en")] * 3000 + [(None, "der hund und die katze", "de"), (7, "noch ein hund im haus", "de")]
    model = language.train(spark.createDataFrame(rows, "doc_id long, text string, lang string"), most_texts=10)
    assert model.names == ["de", "en"]


def slow_vector(text):
    """Byte 1- to 4-grams counted one by one."""
    salts = [int(s) & 0xFFFFFFFF | 1 for s in language.seeds(4, 9)]
    data = [int(language._LETTERS[b]) for b in text.encode()]
    out = np.zeros(language.FEATURES, np.float32)
    for size in range(1, 5):
        for i in range(len(data) - size + 1):
            part = data[i : i + size]
            if size == 1 and part == [32] or size > 1 and part[0] == part[-1] == 32:
                continue
            gram = int.from_bytes(bytes(part), "big")
            spun = (gram ^ gram >> 15) * salts[size - 1] & 0xFFFFFFFF
            out[((spun ^ spun >> 13) * 0x85EBCA6B & 0xFFFFFFFF) >> 20] += 1
    out = np.sqrt(out)
    return out / max(float(np.linalg.norm(out)), 1e-9)


def test_language_fit_leaves_the_vectors_in_a_task(spark):
    """The driver gets the model alone, and it is the one that the same texts give in one process."""
    docs = spark.read.parquet(f"{MEDIUM}/documents.parquet")
    tracemalloc.start()
    try:
        model = language.train(docs)
        peak = tracemalloc.get_traced_memory()[1]
    finally:
        tracemalloc.stop()
    assert peak < 8_000_000
    rows = docs.where(F.col("lang").isNotNull() & F.col("text").rlike(language.LETTER)).select("lang", "text").distinct().collect()
    found = language.features(texts_of(pa.array([r.text for r in rows]))).astype(np.float16)
    order = sorted(range(len(rows)), key=lambda i: (rows[i].lang, found[i].tobytes()))
    plain = language.fit(found[order].astype(np.float32), np.array([rows[i].lang for i in order]))
    assert model.names == plain.names and np.allclose(model.weights, plain.weights, atol=1e-3) and np.allclose(model.bias, plain.bias, atol=1e-3)


def test_language_query_against_decoding_one_by_one(spark, monkeypatch):
    kept, train = [], language.train
    monkeypatch.setattr(language, "train", lambda *a, **k: kept.append(train(*a, **k)) or kept[0])
    got = {r.doc_id: r for r in op3_language(spark, SMALL).collect()}
    model = kept[0]
    for r in spark.read.parquet(f"{SMALL}/documents.parquet").collect():
        margin = slow_vector(r.text) @ model.weights + model.bias
        loss = [sum(t * np.log1p(np.exp(-m * c)) for t, m, c in zip(model.trust, margin, word, strict=True)) for word in model.code]
        like = np.exp(-np.array(loss))
        share = like / like.sum()
        assert abs(got[r.doc_id].score - share.max()) < 1e-3 and (got[r.doc_id].lang_pred == model.names[int(share.argmax())] or np.sort(share)[-1] - np.sort(share)[-2] < 1e-3)


def test_toxicity_query_against_sentences_one_by_one(spark, monkeypatch):
    kept, train = [], toxicity.train
    monkeypatch.setattr(toxicity, "train", lambda *a, **k: kept.append(train(*a, **k)) or kept[0])
    got = {r.doc_id: r for r in op5_toxicity(spark, SMALL).collect()}
    model = kept[0]
    weights = dict(zip(model.vocabulary.tolist(), model.weights.tolist(), strict=True))
    one = lambda word, salt: int(toxicity.hash_runs(np.frombuffer(word, np.uint8), np.array([0]), np.array([len(word)]))[0]) ^ salt
    salts = [int(s) for s in toxicity.seeds(len(toxicity.PREFIXES), 13)]
    for r in spark.read.parquet(f"{SMALL}/documents.parquet").collect():
        none = 1.0
        for sentence in re.split(rb"[.!?\n]", r.text.encode()):
            words = re.findall(rb"[a-z0-9\x80-\xff]+", bytes(toxicity.lowered(np.frombuffer(sentence, np.uint8))))
            if words:
                marks = [one(w, 0) for w in words] + [one(w[:n], s) for w in words for n, s in zip(toxicity.PREFIXES, salts, strict=True) if len(w) > n]
                none *= 1 - 1 / (1 + np.exp(-np.clip(model.bias + sum(weights.get(m, 0.0) for m in marks), -30, 30)))
        assert abs(got[r.doc_id].score - (1 - none)) < 1e-6 and got[r.doc_id].predicted == int(got[r.doc_id].score >= 0.7)


def test_a_score_at_the_threshold_is_toxic(spark):
    model = toxicity.ToxicityModel(np.zeros(0, np.uint64), np.zeros(0), 0.0)  # every sentence has chance one half
    got = toxicity.score_toxicity(spark.createDataFrame([(1, "one."), (2, "one. two.")], "doc_id long, text string"), model, threshold=0.5).orderBy("doc_id").collect()
    assert [(r.score, r.predicted) for r in got] == [(0.5, 1), (0.75, 1)]


def test_the_toxicity_sample_is_bounded(spark):
    docs = spark.createDataFrame([(i % 400, f"plain words here. {'awful insult' if i % 2 else 'kind praise'} at the end of row {i}.") for i in range(2000)] + [(5000, "bad long text. " * 50000)], "doc_id long, text string")
    labels = docs.select("doc_id", (F.col("doc_id") % 2).cast("int").alias("toxic")).distinct()
    model = toxicity.train(docs, labels, most_bytes=100_000)
    assert len(model.vocabulary)
    got = toxicity.score_toxicity(spark.createDataFrame([(1, "awful insult at the end"), (2, "kind praise at the end")], "doc_id long, text string"), model).orderBy("doc_id").collect()
    assert [r.predicted for r in got] == [1, 0]


def test_noisy_or_and_fit():
    assert np.allclose(toxicity.noisy_or(np.array([0.5, 0.5, 0.2]), np.array([0, 0, 2]), 3), [0.75, 0, 0.2])
    rng = np.random.default_rng(0)
    words, sentence, doc, labels = [], [], [], []
    for d in range(300):
        bad = d % 3 == 0
        labels.append(float(bad))
        for s in range(4):
            doc.append(d)
            own = rng.integers(100, 160, 6).tolist() + ([7] if bad and s == 2 else [])
            words += own
            sentence += [len(doc) - 1] * len(own)
    words, sentence, doc = np.array(words, np.uint64), np.array(sentence), np.array(doc)
    model = toxicity.fit(words, sentence, doc, np.array(labels))
    p = model.instances(words, sentence, len(doc))
    score = toxicity.noisy_or(p, doc, 300)
    assert (score[::3] > 0.7).all() and (np.delete(score, np.arange(0, 300, 3)) < 0.5).all()
    assert (p.reshape(300, 4)[::3].argmax(axis=1) == 2).all()  # the label was the document's; the sentence is found


def test_toxicity_held_out(spark):
    out, labels = op5_toxicity(spark, MEDIUM), spark.read.parquet(f"{MEDIUM}/labels.parquet")
    r = out.where("held_out").join(labels, "doc_id").agg(F.avg(F.when(F.col("toxic") == 1, F.col("predicted"))).alias("recall"), F.avg(F.when(F.col("toxic") == 0, F.col("predicted"))).alias("false")).first()
    assert r.recall >= 0.6 and r.false <= 0.03


def test_toxicity_edges(spark):
    docs = spark.createDataFrame([(i, f"plain words here. and more of them. {'awful insult' if i % 2 else 'kind praise'} at the end.") for i in range(80)], "doc_id long, text string")
    labels = docs.select("doc_id", (F.col("doc_id") % 2).cast("int").alias("toxic")).union(spark.createDataFrame([(5, None), (None, 1), (5, 1)], "doc_id long, toxic int"))
    model = toxicity.train(docs, labels)
    rows = [(1, None, 1.0), (2, "", 1.0), (3, "...", 1.0), (4, "fine. An awful insult here! Fine again.", 1.0), (4, "kind praise", 1.0), (6, "plain words. " * 20000, 1.0)]
    got = toxicity.score_toxicity(spark.createDataFrame(rows, "doc_id long, text string, score double"), model).collect()
    assert [r.score for r in got[:3]] == [0, 0, 0] and [r.worst_start for r in got[:3]] == [-1, -1, -1]
    assert got[3].predicted == 1 and rows[3][1][got[3].worst_start : got[3].worst_end] == "An awful insult here"
    assert got[4].predicted == 0 and 0 <= got[5].score <= 1
    assert toxicity.score_toxicity(docs.limit(0), model).count() == 0
    empty = toxicity.train(docs, labels.limit(0))
    assert {r.predicted for r in toxicity.score_toxicity(docs, empty).collect()} == {0}


def test_sentences():
    import pyarrow as pa

    words, sentence, doc, starts, ends = toxicity.sentences_of(texts_of(pa.array(["One two. three!", None, "four"])))
    assert doc.tolist() == [0, 0, 2] and starts.tolist() == [0, 9, 15] and ends.tolist() == [7, 14, 19]
