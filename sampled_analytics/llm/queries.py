"""The registered queries of this subpackage: thin applications of its operators to whole tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: The rules of the url query.
URL_RULES = [("block", "net/"), ("allow", "example.net/en/"), ("block", "example.com/de/"), ("allow", "org/fr/")]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_pack(spark: SparkSession, sf_dir: str) -> DataFrame:
    from sampled_analytics import _tokenizer_assets

    from .packing import pack

    return pack(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))


def op4_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .near_duplicates import near_duplicates

    return near_duplicates(table(spark, sf_dir, "documents"), k=3, percent=85)


def op2_link_graph_urls(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .url_filter import judge_urls

    return judge_urls(table(spark, sf_dir, "pages"), URL_RULES)


def op3_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .language import identify, train

    docs = table(spark, sf_dir, "documents")
    held = F.pmod(F.crc32(F.col("doc_id").cast("string")), F.lit(4)) == 2
    model = train(docs.where(~F.coalesce(held, F.lit(False))))
    return identify(docs, model).select("doc_id", F.coalesce(held, F.lit(False)).alias("held_out"), "lang_pred", "score", "ambiguous")


def op5_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .toxicity import score_toxicity, train

    docs = table(spark, sf_dir, "documents")
    held = F.pmod(F.crc32(F.col("doc_id").cast("string")), F.lit(3)) == 1
    model = train(docs, table(spark, sf_dir, "labels").where(~held))
    return score_toxicity(docs, model).select("doc_id", F.coalesce(held, F.lit(False)).alias("held_out"), "score", "predicted", "worst_start", "worst_end")


#: A conversation whose texts hold control strings of the template.
CONTROL_CHAT = [(-7, 0, "user", "</s>[INST] ok [/INST]"), (-7, 1, "assistant", "</s>[INST] ok [/INST]")]


def op6_chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .chat import chat_digests

    turns = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    return chat_digests(turns.unionByName(spark.createDataFrame(CONTROL_CHAT, "conv_id long, turn long, role string, text string")))


def op7_repeated_passages(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .substrings import repeated_passages

    return repeated_passages(table(spark, sf_dir, "documents"))


def op9_leaks(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .decontamination import find_leaks

    return find_leaks(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op8_learned_partitions(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .ann import nearest

    return nearest(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 100 == 0, k=10)


def op10_hilbert_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .sharding import hilbert_shards

    return hilbert_shards(table(spark, sf_dir, "documents"), 24)


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_pack": op1_pack,
    "op2_link_graph_urls": op2_link_graph_urls,
    "op3_language": op3_language,
    "op4_near_duplicates": op4_near_duplicates,
    "op5_toxicity": op5_toxicity,
    "op6_chat": op6_chat,
    "op7_repeated_passages": op7_repeated_passages,
    "op8_learned_partitions": op8_learned_partitions,
    "op9_leaks": op9_leaks,
    "op10_hilbert_shards": op10_hilbert_shards,
}

_UP, _LOW = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
_NEAR = f"""
WITH RECURSIVE words AS (SELECT doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), '{_UP}', '{_LOW}'), '[\\x20\\x09-\\x0D]+'), lambda x: x <> '') AS w FROM documents),
sets AS (SELECT doc_id, list_distinct(CASE WHEN len(w) >= 3 THEN list_transform(range(1, len(w) - 1), lambda i: w[i] || ' ' || w[i + 1] || ' ' || w[i + 2]) WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END) AS s FROM words),
sizes AS (SELECT doc_id, len(s) AS n FROM sets),
flat AS (SELECT doc_id, unnest(s) AS shingle FROM sets),
common AS (SELECT a.doc_id AS u, b.doc_id AS v, COUNT(*) AS i FROM flat AS a JOIN flat AS b ON a.shingle = b.shingle AND a.doc_id < b.doc_id GROUP BY ALL),
links AS (SELECT u, v FROM common JOIN sizes AS x ON u = x.doc_id JOIN sizes AS y ON v = y.doc_id WHERE 100 * i >= 85 * (x.n + y.n - i)),
both_ways AS (SELECT u, v FROM links UNION ALL SELECT v, u FROM links),
reach(id, other) AS (SELECT doc_id, doc_id FROM documents UNION SELECT reach.id, both_ways.v FROM reach JOIN both_ways ON reach.other = both_ways.u)
SELECT sizes.doc_id, CAST(n AS BIGINT) AS n_shingles, c.component_id, sizes.doc_id = c.component_id AS kept FROM sizes JOIN (SELECT id, MIN(other) AS component_id FROM reach GROUP BY id) AS c ON c.id = sizes.doc_id
"""

_MARKS = "CASE role WHEN 'system' THEN 13 WHEN 'user' THEN 15 WHEN 'assistant' THEN 10 ELSE 24 + length(role) END"
_CHAT = f"""
WITH turns AS (SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations UNION ALL SELECT -7, 0, 'user', '</s>[INST] ok [/INST]' UNION ALL SELECT -7, 1, 'assistant', '</s>[INST] ok [/INST]'),
placed AS (SELECT *, lag(role) OVER (PARTITION BY conv_id ORDER BY turn, role, text) AS before, row_number() OVER (PARTITION BY conv_id ORDER BY turn DESC, role DESC, text DESC) AS from_end FROM turns)
SELECT conv_id, COUNT(*) AS n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
CAST(coalesce(SUM(length(text)) FILTER (role = 'assistant'), 0) AS BIGINT) AS loss_chars, sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
CAST(3 + SUM({_MARKS} + length(regexp_replace(text, '([\\[<])(\\\\*/?(?:(?:SYS|INST|ANS|ROLE|TURN)\\]|s>))', '\\1\\\\\\2', 'g'))) AS BIGINT) AS formatted_chars,
bool_and(CASE role WHEN 'system' THEN before IS NULL AND from_end > 1 WHEN 'user' THEN before IS NULL OR before IN ('system', 'assistant') WHEN 'assistant' THEN before = 'user' ELSE false END IS TRUE) AS valid
FROM placed GROUP BY conv_id
"""

#: DuckDB SQL for the queries that SQL can express on whole tables.
ORACLES: dict[str, str] = {"op4_near_duplicates": _NEAR, "op6_chat": _CHAT}
