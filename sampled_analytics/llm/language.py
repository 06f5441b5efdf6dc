"""Language identification with error-correcting output codes.

Each language has a codeword; for each bit a binary linear classifier over hashed byte n-grams is trained.  A text's languages are
ranked by the loss of the bits' margins against each codeword, every bit weighted by how reliable it was in training; the nearest wins.  Where
the two nearest are close, the result is flagged as ambiguous.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .textkit import LOWER, Texts, blocks, seeds, texts_of

FEATURES = 4096
#: Documents whose feature vectors are held at once.
MOST_DOCS = 500
#: A text without one has no language; categories of number signs are no letters.
LETTER = r"\p{L}"
#: Bytes that are no letters become one blank; bytes of other alphabets stay.
_LETTERS = np.where(np.isin(LOWER, np.arange(97, 123)) | (np.arange(256) >= 128), LOWER, 32).astype(np.uint8)
UNKNOWN = "und"


def features(texts: Texts) -> np.ndarray:
    """Documents x hashed 1- to 4-grams of bytes: roots of frequencies, scaled to length 1."""
    data = _LETTERS[texts.data]
    n, docs = len(data), len(texts)
    out = np.zeros(docs * FEATURES, dtype=np.float32)
    if not n:
        return out.reshape(docs, FEATURES)
    doc = np.repeat(np.arange(docs, dtype=np.int64) * FEATURES, np.diff(texts.offsets))
    gram, wide = np.zeros(n, dtype=np.uint32), data.astype(np.uint32)
    salts = (seeds(4, 9) & np.uint64(0xFFFFFFFF)).astype(np.uint32) | np.uint32(1)
    with np.errstate(over="ignore"):
        for size in range(1, 5):
            gram = (gram[: n - size + 1] if size > 1 else gram) * np.uint32(256) + wide[size - 1 :]
            if not len(gram):
                break
            spun = (gram ^ (gram >> np.uint32(15))) * salts[size - 1]
            at = ((spun ^ (spun >> np.uint32(13))) * np.uint32(0x85EBCA6B)) >> np.uint32(20)
            inside = doc[: len(at)] == doc[size - 1 :]
            keep = inside & ~((data[: len(at)] == 32) & (data[size - 1 :] == 32)) if size > 1 else data != 32
            out += np.bincount((doc[: len(at)] + at)[keep], minlength=len(out)).astype(np.float32)
    out = np.sqrt(out.reshape(docs, FEATURES))
    return out / np.maximum(np.linalg.norm(out, axis=1, keepdims=True), 1e-9)


def codewords(n: int, rng: np.random.Generator) -> np.ndarray:
    """n codewords of -1 and 1: all splits of up to 7 languages; beyond that random ones, the best separated of several draws."""
    if n <= 1:
        return np.ones((n, 1), dtype=np.float32)
    if n <= 7:
        return np.array([[1 if (split >> i) & 1 else -1 for split in range(1, 2 ** (n - 1))] for i in range(n)], dtype=np.float32)
    bits, best, apart = int(np.ceil(10 * np.log2(n))), None, -1
    for _ in range(50):
        code = rng.choice([-1.0, 1.0], size=(n, bits)).astype(np.float32)
        code = code[:, np.abs(code.sum(axis=0)) < n]
        d = (code.shape[1] - code @ code.T) / 2 + np.eye(n) * bits
        if d.min() > apart:
            best, apart = code, d.min()
    return best


@dataclass
class LanguageModel:
    names: list[str]
    code: np.ndarray
    weights: np.ndarray
    bias: np.ndarray
    trust: np.ndarray

    def decode(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Index of the nearest codeword, its share of the likelihood, and the gap to the second."""
        margin = x @ self.weights + self.bias
        loss = np.logaddexp(0, -margin[:, None, :] * self.code[None, :, :]) @ self.trust
        like = np.exp(-(loss - loss.min(axis=1, keepdims=True)))
        share = like / like.sum(axis=1, keepdims=True)
        best = share.argmax(axis=1)
        two = -np.partition(-share, 1, axis=1)[:, :2] if share.shape[1] > 1 else np.hstack([share, np.zeros_like(share)])
        return best, share[np.arange(len(best)), best], two[:, 0] - two[:, 1]


def fit(x: np.ndarray, labels: np.ndarray, steps: int = 250, rate: float = 4.0, ridge: float = 1e-5) -> LanguageModel:
    """Train every bit at once by gradient descent with momentum; languages weigh alike."""
    names = sorted(set(labels.tolist()))
    index = np.array([names.index(v) for v in labels.tolist()], dtype=np.int64)
    code = codewords(len(names), np.random.default_rng(7))
    goal = code[index]
    per = (1.0 / np.bincount(index, minlength=len(names)))[index][:, None].astype(np.float32) / max(len(names), 1)
    w, b = np.zeros((x.shape[1], code.shape[1]), np.float32), np.zeros(code.shape[1], np.float32)
    vw, vb = np.zeros_like(w), np.zeros_like(b)
    for _ in range(steps):
        pull = -goal * per / (1 + np.exp(np.clip(goal * (x @ w + b), -30, 30)))
        vw, vb = 0.9 * vw - rate * (x.T @ pull + ridge * w), 0.9 * vb - rate * pull.sum(axis=0)
        w, b = w + vw, b + vb
    scale = 6.0 / max(float(np.median(np.abs(x @ w + b))), 1e-3) if len(names) > 1 else 1.0
    w, b = w * scale, b * scale
    right = ((np.sign(x @ w + b) == goal) * per).sum(axis=0)
    trust = np.log(np.clip(right, 0.51, 0.999) / (1 - np.clip(right, 0.51, 0.999)))
    return LanguageModel(names, code, w, b, (trust / trust.sum()).astype(np.float32) * min(4.0, code.shape[1]))


def train(labelled: DataFrame, text_col: str = "text", lang_col: str = "lang", most_texts: int = 4000) -> LanguageModel | None:
    """Fit on a sample of about ``most_texts`` different whole texts (the documented bound), equal shares of each language.

    Texts are drawn by a hash of what they hold, so the sample does not depend on the layout, and repeated rows count once.  Their feature vectors, of
    fixed size, meet in one task, which fits; only the model reaches the driver.  None without any labelled text.
    """
    labelled = labelled.select(F.col(lang_col).alias("lang"), F.col(text_col).alias("text")).where(F.col("lang").isNotNull() & F.col("text").rlike(LETTER))
    different = F.approx_count_distinct(F.xxhash64("text")).alias("n")
    counts = {r["lang"]: max(1, r["n"]) for r in labelled.groupBy("lang").agg(different).limit(most_texts + 1).collect()}
    if not counts:
        return None
    if 2 * len(counts) > most_texts:
        raise ValueError(f"more than {most_texts // 2} languages; raise most_texts")
    share = most_texts // len(counts)
    cut = F.create_map(*(x for name, n in counts.items() for x in (F.lit(name), F.lit(min(1.0, share / n)))))
    drawn = F.pmod(F.xxhash64(F.lit(20), F.col("text")), F.lit(1_000_003)) < F.try_element_at(cut, F.col("lang")) * 1_000_003

    @F.arrow_udf("binary")
    def vectors(text: pa.Array) -> pa.Array:
        found = []
        for _, _, part in blocks(texts_of(text), most=MOST_DOCS):
            found += [row.tobytes() for row in features(part).astype(np.float16)]
        return pa.array(found, pa.binary())

    def fitted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        got = [batch for batch in batches if batch.num_rows]
        if got:
            got = pa.Table.from_batches(got).sort_by([("lang", "ascending"), ("x", "ascending")])
            x, names = np.frombuffer(b"".join(got["x"].to_pylist()), dtype=np.float16).reshape(got.num_rows, FEATURES).astype(np.float32), np.array(got["lang"].to_pylist())
            del got
            yield pa.RecordBatch.from_arrays([pa.array([pickle.dumps(fit(x, names))], pa.binary())], names=["model"])

    drawn = labelled.where(drawn).dropDuplicates().select("lang", vectors("text").alias("x"))
    made = drawn.repartition(1).mapInArrow(fitted, "model binary").collect()
    return pickle.loads(made[0].model) if made else None


def language_of(model: LanguageModel | None, text: Column, gap: float = 0.05) -> Column:
    """Struct (lang_pred, score, ambiguous) of whole texts; ``und`` with score 0 for null texts and texts without a letter.

    Of languages that are equally near the first by name wins, and the result is flagged as ambiguous.
    """

    @F.arrow_udf("lang_pred string, score double, ambiguous boolean")
    def predict(column: pa.Array) -> pa.Array:
        names, scores, unsure = [], [], []
        present = column.is_valid().to_numpy(zero_copy_only=False)
        for first, end, part in blocks(texts_of(column), most=MOST_DOCS):
            known = present[first:end] & (model is not None)
            if model is None:
                best, share, apart = np.zeros(len(known), np.int64), np.zeros(len(known)), np.zeros(len(known))
            else:
                best, share, apart = model.decode(features(part))
            names += [model.names[i] if k else UNKNOWN for i, k in zip(best.tolist(), known.tolist(), strict=True)]
            scores.append(np.where(known, share, 0.0))
            unsure.append(~known | (apart < gap))
        flat = lambda parts, kind: pa.array(np.concatenate(parts) if parts else [], kind)
        return pa.StructArray.from_arrays([pa.array(names, pa.string()), flat(scores, pa.float64()), flat(unsure, pa.bool_())], names=["lang_pred", "score", "ambiguous"])

    return predict(F.when(text.rlike(LETTER), text))


def identify(docs: DataFrame, model: LanguageModel | None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``id_col``, lang_pred, score, ambiguous for every row.

    Only the text is looked at.  Repeated rows each get their row, extra columns are ignored, an empty table gives an empty result; without a model
    (no labelled text) everything is ``und``.
    """
    return docs.select(F.col(id_col), language_of(model, F.col(text_col)).alias("p")).select(id_col, "p.lang_pred", "p.score", "p.ambiguous")
