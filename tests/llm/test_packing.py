import itertools
import zlib

import numpy as np
import pyarrow as pa
from sampled_analytics import _tokenizer_assets
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from sampled_analytics.llm import packing
from sampled_analytics.llm.packing import WordEncoder, fullest, pack, plan
from sampled_analytics.llm.textkit import texts_of

PATH = _tokenizer_assets.path("word_bpe_49k.json")
WORDS, WHOLE = WordEncoder(PATH), Tokenizer.from_file(PATH)


@settings(max_examples=150, deadline=None)
@given(st.lists(st.integers(1, 25), max_size=9), st.integers(0, 60))
def test_fullest_is_the_fullest(lengths, room):
    counts = np.bincount(np.array(lengths, dtype=int), minlength=61)
    got = fullest(room, counts)
    assert all(n <= counts[k] for k, n in got)
    best = max(s for r in range(len(lengths) + 1) for c in itertools.combinations(lengths, r) if (s := sum(c)) <= room)
    assert sum(k * n for k, n in got) == best


@settings(max_examples=60, deadline=None)
@given(st.dictionaries(st.integers(1, 64), st.integers(1, 40), max_size=20))
def test_plan_places_everything_once(histogram):
    rows, fill, placed = plan(histogram, 64), {}, {}
    for length, first, per, bins, at, offset in rows:
        assert first == placed.get(length, 0)
        placed[length] = first + per * bins
        for b in range(at, at + bins):
            fill.setdefault(b, []).extend((offset + i * length, length) for i in range(per))
    assert placed == histogram
    for places in fill.values():
        end = 0
        for offset, length in sorted(places):
            assert offset == end
            end += length
        assert end <= 64
    total = sum(k * n for k, n in histogram.items())
    assert len(fill) <= max(2 * -(-total // 64), 1)


TEXTS = ["", "Hello, World's end", "a\x1cb c", "x\x01y z", "ÉCOLE ǅ İstanbul ὈΔΥΣΣΕΎΣ", "don't!'t 12a3 <|endoftext|> ok", "    a b　c\r\n", "é café ́x", "!'ll we'll *** a***'s", "İ! Straße, ×, ÷! É) éa* naïve; x€,", "tab\tnew\x85line ​ zero"]


@settings(max_examples=300, deadline=None)
@given(st.lists(st.text(max_size=40), min_size=1, max_size=5))
def test_words_encode_like_whole_texts(texts):
    for _ in range(2):  # met for the first time, then remembered
        ids, counts = WORDS.encode(texts_of(pa.array([*texts, *TEXTS])))
        for text, mine in zip([*texts, *TEXTS], np.split(ids, np.cumsum(counts)[:-1]), strict=True):
            assert mine.tolist() == WHOLE.encode(text, add_special_tokens=False).ids


def test_small_memory_and_long_texts_change_nothing(monkeypatch):
    whole = Tokenizer.from_file(PATH)
    texts = [" ".join(f"w{i % 97}x{j} École, ABC{i}." for i in range(j * 7)) for j in range(30)] + ["x" * 500, "a " * 300, ""]
    monkeypatch.setattr(packing, "MEMORY_WORDS", 40)
    monkeypatch.setattr(packing, "RUN_BYTES", 100)
    words = WordEncoder(PATH)
    ids, counts = words.encode(texts_of(pa.array(texts)))
    assert len(words.key) <= 140
    for text, mine in zip(texts, np.split(ids, np.cumsum(counts)[:-1]), strict=True):
        assert mine.tolist() == whole.encode(text, add_special_tokens=False).ids


def test_pack_round_trip(spark):
    tokenizer = Tokenizer.from_file(PATH)
    texts = [None, "", "a", "word " * 150, "some longer text here " * 9, "a", "x y z"] + [f"text number {i} " * (i % 17) for i in range(60)]
    rows = [(i, t, 7, 8, 9) for i, t in enumerate(texts)] + [(2, "a", 7, 8, 9), (None, "b c", 7, 8, 9)]
    df = spark.createDataFrame(rows, "doc_id long, text string, length int, part int, n int").repartition(3)
    out = pack(df, PATH, capacity=64).collect()
    expected = sorted(zlib.crc32(np.array((tokenizer.encode(t or "", add_special_tokens=False).ids + [0])[a : a + 64], "<u4").tobytes()) for _, t, *_ in rows for a in range(0, len(tokenizer.encode(t or "", add_special_tokens=False).ids) + 1, 64))
    assert sorted(r.ids_crc32 for r in out) == expected
    by = {}
    for r in out:
        by.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for places in by.values():
        end = 0
        for offset, length in sorted(places):
            assert offset == end
            end += length
        assert end <= 64
    assert len(by) <= -(-sum(r.length for r in out) // 64) + 1
    assert pack(df.limit(0), PATH).count() == 0


@pytest.mark.parametrize("n", [1])
def test_whole_table(spark, small, n):
    from sampled_analytics.llm.queries import op1_pack

    out = op1_pack(spark, small).collect()
    assert len({r.doc_id for r in out}) == 200 and max(r.offset + r.length for r in out) <= 2048
