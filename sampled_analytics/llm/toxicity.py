"""Toxicity by multiple-instance learning: sentences are instances, documents carry the labels.

A sentence's probability comes from a linear model over its words and their beginnings; a document's is the noisy-or of its sentences, one minus the chance that
none offends.  The likelihood of document labels trains the sentence model directly, so it can point to the sentence at fault.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import stash
from .textkit import LOWER, Texts, blocks, hash_runs, lowered, seeds, texts_of, words_of

_BYTES = np.arange(256)
#: Letters, digits and bytes of other alphabets make words; these end a sentence.
_WORD = ((LOWER >= 97) & (LOWER <= 122)) | ((_BYTES >= 48) & (_BYTES <= 57)) | (_BYTES >= 128)
_END = np.isin(_BYTES, [ord(c) for c in ".!?\n"])


#: Besides itself, a word counts by its beginnings of these lengths in bytes, so that inflected and compound forms are known too.
PREFIXES = (3, 4, 5)


def sentences_of(texts: Texts):
    """Features (hashes of words and their beginnings), the sentence of each, each sentence's document, first and last byte."""
    data = lowered(texts.data)
    hashes, starts, ends, doc, _ = words_of(texts, data, _WORD[data])
    if not len(starts):
        return hashes, np.zeros(0, np.int64), np.zeros(0, np.int64), starts, ends
    stops = np.concatenate([[0], np.cumsum(_END[data])])[starts]
    new = np.ones(len(starts), dtype=bool)
    new[1:] = (stops[1:] != stops[:-1]) | (doc[1:] != doc[:-1])
    first = np.flatnonzero(new)
    last = np.append(first[1:], len(starts)) - 1
    sentence = np.cumsum(new) - 1
    found, where = [hashes], [sentence]
    for n, salt in zip(PREFIXES, seeds(len(PREFIXES), 13), strict=True):
        longer = ends - starts > n
        found.append(hash_runs(data, starts[longer], starts[longer] + n) ^ salt)
        where.append(sentence[longer])
    return np.concatenate(found), np.concatenate(where), doc[first], starts[first], ends[last]


def _expit(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


@dataclass
class ToxicityModel:
    vocabulary: np.ndarray  # sorted feature hashes
    weights: np.ndarray
    bias: float

    def instances(self, hashes: np.ndarray, sentence: np.ndarray, n: int) -> np.ndarray:
        """Probability of each sentence."""
        total = np.zeros(n)
        if len(self.vocabulary) and len(hashes):
            at = np.minimum(np.searchsorted(self.vocabulary, hashes), len(self.vocabulary) - 1)
            known = self.vocabulary[at] == hashes
            total = np.bincount(sentence[known], weights=self.weights[at[known]], minlength=n)
        return _expit(total + self.bias)


def noisy_or(p: np.ndarray, doc: np.ndarray, docs: int) -> np.ndarray:
    """Chance that at least one instance of each document is positive; none gives 0."""
    return -np.expm1(np.bincount(doc, weights=np.log1p(-np.minimum(p, 1 - 1e-12)), minlength=docs))


def fit(words: np.ndarray, sentence: np.ndarray, doc: np.ndarray, labels: np.ndarray, least: int = 3, apart: float = 4.0, steps: int = 200, rate: float = 0.1, ridge: float = 1e-4) -> ToxicityModel:
    """Maximise the noisy-or likelihood of the labels.

    words, sentence: per feature; doc: per sentence; labels: per document.  A feature enters if ``least`` documents have it and its shares among
    either label's documents lie ``apart`` standard errors from each other.
    """
    docs, n = len(labels), len(doc)
    vocabulary, times = np.unique(words, return_counts=True)
    vocabulary = vocabulary[times >= least]  # most features are rare: they go before anything is held per occurrence
    if not len(vocabulary):
        return ToxicityModel(vocabulary, np.zeros(0), -5.0)
    index = np.minimum(np.searchsorted(vocabulary, words), len(vocabulary) - 1).astype(np.int32)
    held = vocabulary[index] == words
    index, sentence = index[held], sentence[held].astype(np.int32)
    del words, times, held
    pair = np.unique(index.astype(np.int64) * docs + doc[sentence])
    seen = np.bincount(pair // docs, minlength=len(vocabulary)).astype(float)
    positive = np.bincount(pair // docs, weights=labels[pair % docs], minlength=len(vocabulary))
    del pair
    n1, n0 = labels.sum(), docs - labels.sum()
    share = seen / max(docs, 1)
    error = np.sqrt(share * (1 - share) * (1 / max(n1, 1) + 1 / max(n0, 1))) + 1e-12
    z_score = (positive / max(n1, 1) - (seen - positive) / max(n0, 1)) / error
    keep = (seen >= least) & (np.abs(z_score) >= apart)
    used, new = keep[index], np.cumsum(keep) - 1
    index, sentence, vocabulary = new[index[used]], sentence[used], vocabulary[keep]
    odds = np.log((positive[keep] + 0.5) / (n1 + 1)) - np.log((seen[keep] - positive[keep] + 0.5) / (n0 + 1))
    w, b = 0.5 * odds, -5.0
    weight = np.where(labels == 1, 0.5 / max(n1, 1), 0.5 / max(n0, 1))
    mw, vw, mb, vb = np.zeros_like(w), np.zeros_like(w), 0.0, 0.0
    for t in range(1, steps + 1):
        p = _expit(np.bincount(sentence, weights=w[index], minlength=n) + b)
        doc_p = np.clip(noisy_or(p, doc, docs), 1e-9, 1 - 1e-9)
        pull = np.where(labels == 1, -(1 - doc_p) / doc_p, 1.0) * weight
        g = p * pull[doc]
        gw, gb = np.bincount(index, weights=g[sentence], minlength=len(w)) + ridge * w, g.sum()
        mw, vw, mb, vb = 0.9 * mw + 0.1 * gw, 0.99 * vw + 0.01 * gw**2, 0.9 * mb + 0.1 * gb, 0.99 * vb + 0.01 * gb**2
        a, z = 1 - 0.9**t, 1 - 0.99**t
        w, b = w - rate * (mw / a) / (np.sqrt(vw / z) + 1e-8), b - rate * (mb / a) / (np.sqrt(vb / z) + 1e-8)
    return ToxicityModel(vocabulary, w, float(b))


def train(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", most_texts: int = 4000, most_bytes: int = 48_000_000) -> ToxicityModel:
    """Fit on a sample of about ``most_texts`` labelled whole texts, half from either label if there are as many, and about ``most_bytes`` of their features.

    Both are documented bounds of what reaches the driver.  Texts are drawn by a hash of their id, then by one of id and text; a text with more than an
    eighth of the bytes is not used to fit.  Rows without a label are not used; a label given twice counts by its maximum.
    """
    known = labels.where(F.col(label_col).isNotNull() & F.col(id_col).isNotNull()).groupBy(F.col(id_col).alias("key")).agg(F.max(F.col(label_col) > 0).cast("int").alias("y"))
    counts = {r[0]: r[1] for r in known.groupBy("y").count().collect()}
    nothing = ToxicityModel(np.zeros(0, np.uint64), np.zeros(0), -5.0)
    if not counts:
        return nothing
    cut = F.create_map(*(x for y, n in counts.items() for x in (F.lit(y), F.lit(min(1.0, most_texts / 2 / n)))))
    drawn = known.where(F.pmod(F.xxhash64(F.lit(5), "key"), F.lit(1_000_003)) < F.try_element_at(cut, "y") * 1_000_003)

    @F.arrow_udf("words binary, sentence binary, sentences int")
    def instances(text: pa.Array) -> pa.Array:
        out = ([], [], [])
        for _, _, part in blocks(texts_of(text)):
            words, sentence, doc, _, _ = sentences_of(part)
            by_doc = np.searchsorted(doc, np.arange(len(part) + 1))
            order = np.argsort(sentence, kind="stable")
            words, sentence = words[order], sentence[order]
            edges = np.searchsorted(sentence, by_doc)
            for i in range(len(part)):
                a, b = edges[i], edges[i + 1]
                out[0].append(words[a:b].tobytes())
                out[1].append((sentence[a:b] - by_doc[i]).astype(np.int32).tobytes())
                out[2].append(int(by_doc[i + 1] - by_doc[i]))
        return pa.StructArray.from_arrays([pa.array(out[0], pa.binary()), pa.array(out[1], pa.binary()), pa.array(out[2], pa.int32())], names=["words", "sentence", "sentences"])

    # The sample of ids is bounded by most_texts, so it is a side of checked size.
    named = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    rows = named.join(F.broadcast(drawn), F.col("id") == F.col("key")).select("key", "y", F.xxhash64(F.lit(6), "key", "text").alias("order"), instances("text").alias("x"))
    rows = rows.select("key", "y", "order", "x.*", (F.octet_length("x.words") + F.octet_length("x.sentence")).cast("long").alias("bytes"))
    rows = stash(rows.where(F.col("bytes") <= most_bytes // 8), "instances")
    total = rows.agg(F.sum("bytes")).first()[0] or 0
    rows = rows.where(F.pmod("order", F.lit(1_000_003)) < min(1.0, most_bytes / max(total, 1)) * 1_000_003)
    got = rows.select("key", "order", "y", "words", "sentence", "sentences").toArrow().sort_by([("key", "ascending"), ("order", "ascending")])
    if not got.num_rows:
        return nothing
    many = got["sentences"].to_numpy()
    base = np.cumsum(many) - many
    words = np.frombuffer(b"".join(got["words"].to_pylist()), dtype=np.uint64)
    sentence = np.concatenate([np.frombuffer(s, dtype=np.int32) + np.int32(at) for s, at in zip(got["sentence"].to_pylist(), base, strict=True)])
    labelled = got["y"].to_numpy().astype(float)
    del got, rows
    return fit(words, sentence, np.repeat(np.arange(len(many)), many), labelled)


def toxicity_of(model: ToxicityModel, text: Column) -> Column:
    """Struct (score, worst_start, worst_end, worst): the document's chance, and the bytes and chance of its worst sentence."""

    @F.arrow_udf("score double, worst_start long, worst_end long, worst double")
    def score(column: pa.Array) -> pa.Array:
        out = [[], [], [], []]
        for _, _, part in blocks(texts_of(column)):
            words, sentence, doc, starts, ends = sentences_of(part)
            p = model.instances(words, sentence, len(doc))
            whole = noisy_or(p, doc, len(part))
            order = np.lexsort((np.arange(len(p)), -p, doc))  # worst first, then the earlier
            head = order[np.flatnonzero(np.diff(doc[order], prepend=-1))]
            at = np.full(len(part), -1)
            at[doc[head]] = head
            has = at >= 0
            begin = np.where(has, starts[at] - texts_start(part, at, doc), -1) if len(p) else np.full(len(part), -1)
            end = np.where(has, ends[at] - texts_start(part, at, doc), -1) if len(p) else np.full(len(part), -1)
            for to, values in zip(out, (whole, begin, end, np.where(has, p[at], 0.0) if len(p) else np.zeros(len(part))), strict=True):
                to.append(values)
        whole, begin, end, worst = (np.concatenate(v) if v else np.zeros(0) for v in out)
        return pa.StructArray.from_arrays([pa.array(whole, pa.float64()), pa.array(begin.astype(np.int64)), pa.array(end.astype(np.int64)), pa.array(worst, pa.float64())], names=["score", "worst_start", "worst_end", "worst"])

    return score(text)


def texts_start(part: Texts, at: np.ndarray, doc: np.ndarray) -> np.ndarray:
    """First byte of the document that each chosen sentence belongs to."""
    return part.offsets[:-1][doc[at]]


def score_toxicity(docs: DataFrame, model: ToxicityModel, threshold: float = 0.7, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``id_col``, score, predicted, worst_start, worst_end, worst for every row.

    Only the text is looked at, all of it.  Null and empty texts and texts without a word have no sentence: score 0, spans -1.  Repeated rows each get their
    row, other columns are ignored, an empty table gives an empty result.
    """
    scored = docs.select(F.col(id_col), toxicity_of(model, F.col(text_col)).alias("p"))
    return scored.select(id_col, "p.score", (F.col("p.score") >= threshold).cast("int").alias("predicted"), "p.worst_start", "p.worst_end", "p.worst")
