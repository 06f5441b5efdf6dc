import corpus_pipeline

MEDIUM = "/root/testdata/sf0.01"


def test_stages_one_by_one(spark, tmp_path):
    docs = spark.read.parquet(f"{MEDIUM}/documents.parquet")
    columns, before = docs.columns, {r.doc_id: r.text for r in docs.collect()}
    kept = {}
    for name, stage in corpus_pipeline.STAGES:
        stage(spark, docs, MEDIUM).write.parquet(f"{tmp_path}/{name}")
        docs = spark.read.parquet(f"{tmp_path}/{name}")
        if name != "packing":
            assert docs.columns == columns
            kept[name] = {r.doc_id: r for r in docs.collect()}
    assert len(kept["language_id"]) >= 0.99 * len(before)
    assert 0.8 * len(before) < len(kept["near_duplicates"]) < len(before)
    assert kept["near_duplicates"].keys() == kept["substring_dedup"].keys()
    assert any(r.text != before[i] for i, r in kept["substring_dedup"].items())
    assert all(r.n_chars == len(r.text) for i, r in kept["substring_dedup"].items() if r.text != before[i])
    assert set(kept["decontamination"]) < set(kept["substring_dedup"])
    packed = docs.collect()
    assert {r.doc_id for r in packed} == set(kept["decontamination"])
    assert sorted(map(tuple, corpus_pipeline.run(spark, MEDIUM).select("doc_id", "piece", "ids_crc32").collect())) == sorted((r.doc_id, r.piece, r.ids_crc32) for r in packed)


SMALL = "/root/testdata/sf0.001"
ODD = [(None, None, None, None, None), (5001, "", "en", "s", 0), (5002, None, "en", None, None), (None, "some text here", None, None, 3), (5003, "\u00b2 12", "de", "s", 4), (5003, "\u00b2 12", "de", "s", 4)]
#: Names that stages might want for columns of their own.
CLASHING = ["spans", "found", "_p", "_id", "_spans", "_kept", "kept_id", "key", "own", "done", "removed", "Removed_", "n_shingles", "part", "length"]


def odd_docs(spark):
    from pyspark.sql import functions as F

    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    docs = docs.unionByName(spark.createDataFrame(ODD, docs.schema))
    return docs.withColumns({c: F.lit(f"mine {i}") for i, c in enumerate(CLASHING)})


def ids(df):
    return sorted((r.doc_id for r in df.select("doc_id").collect()), key=lambda i: (i is None, i))


def test_stages_on_odd_rows(spark):
    docs = odd_docs(spark)
    before, columns = ids(docs), docs.columns
    texts = {r.doc_id: r.text for r in docs.collect()}
    for name, stage in corpus_pipeline.STAGES:
        assert stage(spark, docs.limit(0), SMALL).count() == 0
        out = stage(spark, docs, SMALL)
        if name != "packing":
            assert out.columns == columns
            assert all(r[c] == f"mine {i}" for r in out.select(*CLASHING).collect() for i, c in enumerate(CLASHING))
        after = ids(out)
        if name == "language_id":  # without a letter a row goes; a null id alone is no reason
            assert not {5001, 5002, 5003} & set(after) and after.count(None) <= 1
        elif name == "near_duplicates":  # nothing to compare: kept; equal texts: one stays; of rows of an id one
            assert {5001, 5002} <= set(after) and after.count(5003) == 1 and after.count(None) == 2
        elif name == "substring_dedup":  # no row goes
            assert after == before
            assert {r.doc_id: r.text for r in out.collect() if r.doc_id in (5001, 5002, 5003)} == {5001: "", 5002: None, 5003: "\u00b2 12"}
        elif name == "decontamination":
            assert {5001, 5002, 5003} <= set(after) and after.count(5003) == 2 and after.count(None) == 2
        else:  # every row becomes at least one piece
            assert len(after) >= len(before) and set(after) == set(before) and after.count(5003) == 2 and after.count(None) == 2
    assert len(texts) > 200
