"""Repeated passages across documents by content-defined chunking.

A gear hash rolls over the bytes and looks at the last 16 of them; a chunk ends after white space where the hash falls into a fixed share of
its range, so chunks are runs of whole words whose borders depend on near-by bytes alone, and an insertion moves no border further on.  What is
looked up by digest is a window: a chunk with the fewest following ones that together hold enough words.  Of any ``AMONG`` windows in a row the one with the
smallest digest is looked up, which two documents that share the row choose alike.

Digests only say where to look.  Where a document's window has the digest of one in an earlier document, the two texts are laid against each other
at that place and their bytes are compared; runs of enough equal words are passages, exactly from their first to their last whole word.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import free_name
from .textkit import SPACE, U64, Texts, blocks, hash_runs, mix, runs, seeds, texts_of

#: Mean words in a chunk, bytes after which a chunk without a border is cut, words of a window, windows of which one is looked up, words of a passage worth cutting.
CHUNK_WORDS, CHUNK_BYTES, WINDOW_WORDS, AMONG, LEAST_WORDS = 2, 256, 12, 8, 48
#: Bytes on either side of the windows found: equal text that goes on further would have had another window.
AROUND = (AMONG + 3) * CHUNK_BYTES
_GEAR = (seeds(256, 23) & U64(0xFFFF)).astype(np.uint16)


def gear(data: np.ndarray) -> np.ndarray:
    """Gear hash of the 16 bytes up to each position; every doubling pass widens the window."""
    h = _GEAR[data]
    with np.errstate(over="ignore"):
        for width in (1, 2, 4, 8):
            wider = h.copy()
            wider[width:] += h[:-width] << np.uint16(width)
            h = wider
    return h


def _again(data: np.ndarray, space: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Starts of words that repeat the word before them: a run of one word has no other border that its content defines."""
    starts, ends = runs(~space, offsets)
    size = ends - starts
    same = np.flatnonzero((size[1:] == size[:-1]) & (data[starts[1:]] == data[starts[:-1]]) & (data[ends[1:] - 1] == data[ends[:-1] - 1])) + 1
    if not len(same):
        return same
    both = np.unique(np.concatenate([same - 1, same]))
    key = np.zeros(len(starts), dtype=U64)
    key[both] = hash_runs(data, starts[both], ends[both])
    return starts[same[key[same] == key[same - 1]]]


def chunks_of(texts: Texts) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Start, end, words and document of every chunk; the chunks of a document cover it."""
    data, offsets = texts.data, texts.offsets
    n = len(data)
    if not n:
        none = np.zeros(0, np.int64)
        return none, none, none, none
    space = SPACE[data]
    border = np.zeros(n + 1, dtype=bool)
    # after white space and before a word, where the hash says so; the first 16 bytes of a document have no full hash
    border[1:n] = space[:-1] & ~space[1:] & (gear(data)[:-1] < 65536 // CHUNK_WORDS)
    for i in range(16):
        early = offsets[:-1] + i
        border[np.minimum(early, n)[np.minimum(early, offsets[1:]) == early]] = False
    border[_again(data, space, offsets)] = True
    border[offsets] = True
    cut = np.flatnonzero(border)
    long = np.flatnonzero(np.diff(cut) > CHUNK_BYTES)
    if len(long):  # cut on at even steps, moved back to the first byte of a character
        more = np.concatenate([np.arange(cut[i] + CHUNK_BYTES, cut[i + 1], CHUNK_BYTES) for i in long])
        for _ in range(3):
            more = np.where((data[more] & 0xC0) == 0x80, more - 1, more)
        border[more] = True
        cut = np.flatnonzero(border)
    starts, ends = cut[:-1], cut[1:]
    word_starts, _ = runs(~space, offsets)
    words = np.diff(np.searchsorted(word_starts, cut))
    return starts, ends, words, np.searchsorted(offsets, starts, side="right") - 1


def windows_of(texts: Texts):
    """Digest, document, first byte and end byte (in the document) of every window to look up."""
    starts, ends, words, doc = chunks_of(texts)
    none = np.zeros(0, np.int64)
    if not len(starts):
        return np.zeros(0, U64), none, none, none
    digest = hash_runs(texts.data, starts, ends)
    total = np.concatenate([[0], np.cumsum(words)])
    last = np.searchsorted(total, total[:-1] + WINDOW_WORDS)  # chunks [i, last) are the window
    same = last <= len(starts)
    same[same] &= doc[last[same] - 1] == doc[same]
    i = np.flatnonzero(same)
    last, out, factor = last[i], np.zeros(len(i), dtype=U64), seeds(2, 41)
    if not len(i):
        return out, none, none, none
    with np.errstate(over="ignore"):
        at = i.copy()
        while (go := at < last).any():
            out[go] = mix(out[go] * (factor[0] | U64(1)) + digest[at[go]] + factor[1])
            at[go] += 1
    mine = doc[i]
    edges = np.searchsorted(mine, np.arange(len(texts) + 1))
    # The smallest digest, the first of equal ones, of the AMONG windows from each place on; a document with fewer windows has one row of them.
    at, end = np.arange(len(i)), edges[1:][mine]
    ahead, lowest = out.copy(), at.copy()
    for step in range(1, AMONG):
        there = np.flatnonzero(at + step < end)
        better = there[out[there + step] < ahead[there]]
        ahead[better], lowest[better] = out[better + step], better + step
    chosen = np.zeros(len(i), dtype=bool)
    chosen[lowest[(at + AMONG <= end) | (at == edges[:-1][mine])]] = True
    # Equal windows in a row lie in a run of one word: the first stands for all and reaches to the end of the last.
    again = np.zeros(len(i), dtype=bool)
    again[1:] = (out[1:] == out[:-1]) & (mine[1:] == mine[:-1])
    chosen = chosen & ~again | ~again & np.append(again[1:], False)
    heads = np.flatnonzero(~again)
    after = np.append(heads, len(i))[np.searchsorted(heads, at, side="right")]
    last = last[after - 1]
    # A run that is a passage by itself is looked up among those alone: the first document with the window may have too short a run.
    alone = (after - at > 1) & (after - at + WINDOW_WORDS > LEAST_WORDS)
    with np.errstate(over="ignore"):
        out = np.where(alone, mix(out + factor[1]), out)
    i, last, out, mine = i[chosen], last[chosen], out[chosen], mine[chosen]
    base = texts.offsets[mine]
    return out, mine, starts[i] - base, ends[last - 1] - base


def windows(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(digest, id, later, place) of every window looked up; later: the document has had the digest before; place holds start and stop in one number."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column(0).to_numpy()
            for first, _, texts in blocks(texts_of(batch.column(1))):
                digest, doc, start, stop = windows_of(texts)
                later = np.ones(len(doc), dtype=bool)
                order = np.lexsort((start, digest, doc))
                new = np.ones(len(doc), dtype=bool)
                new[1:] = (digest[order[1:]] != digest[order[:-1]]) | (doc[order[1:]] != doc[order[:-1]])
                later[order[new]] = False
                yield pa.RecordBatch.from_arrays(
                    [pa.array(digest.view(np.int64)), pa.array(ids[first + doc]), pa.array(later.astype(np.int8)), pa.array(start << 32 | stop)], names=["digest", "id", "later", "place"]
                )

    return _named(docs, id_col, text_col).mapInArrow(run, "digest long, id long, later byte, place long")


def _named(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(id, text) of the rows that can hold a passage."""
    return docs.where(F.col(id_col).isNotNull() & F.col(text_col).isNotNull()).select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))


def places(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Where to compare: (id, first_id, shift, low, high).  Byte x of a document meets byte x - shift of the earlier one; windows were found from low to high."""
    made = windows(docs, id_col, text_col)
    order = F.col("id") * 2 + F.col("later")
    # The holders of a digest are aggregated before the shuffle, so a passage that a third of all documents share is one row per task.
    first = made.groupBy("digest").agg(F.min(order).alias("first"), F.min_by("place", order).alias("there"), F.max("id").alias("last_id"))
    # The join's key on the right is an expression that the optimizer does not know to be the aggregation's: both sides are shuffled for the
    # join, and the adaptive skew join may split the holders of a hot digest.  Sort-merge at every size.
    first = first.select(F.col("digest").bitwiseXOR(F.lit(1)).alias("other"), F.shiftright("first", 1).alias("first_id"), "there", "last_id").where("first_id < last_id")
    found = made.join(first.hint("merge"), F.col("digest") == F.col("other").bitwiseXOR(F.lit(1))).where("id <> first_id")
    start, stop = F.shiftright("place", 32), F.col("place").bitwiseAND(F.lit(0xFFFFFFFF))
    found = found.select("id", "first_id", (start - F.shiftright("there", 32)).alias("shift"), start.alias("start"), stop.alias("stop"))
    return found.groupBy("id", "first_id", "shift").agg(F.min("start").alias("low"), F.max("stop").alias("high"))


def equal_runs(mine: np.ndarray, other: np.ndarray, open_left: bool, open_right: bool) -> list[tuple[int, int, int]]:
    """(start, stop, words) of runs of at least ``LEAST_WORDS`` whole words that two stretches of the same length share at the same places.

    open: whether no word of either text goes on beyond the first, or the last, byte of its stretch.  A word that differs ends a run.
    """
    n = len(mine)
    equal = np.zeros(n + 2, dtype=bool)
    equal[1:-1] = mine == other
    change = np.flatnonzero(equal[1:] != equal[:-1])
    out = []
    for a, b in zip(change[::2].tolist(), change[1::2].tolist(), strict=True):
        if b - a < 2 * LEAST_WORDS - 1:
            continue
        space = SPACE[mine[a:b]]
        gaps = np.flatnonzero(space)
        left = a == 0 and open_left or a > 0 and SPACE[mine[a - 1]] and SPACE[other[a - 1]]
        right = b == n and open_right or b < n and SPACE[mine[b]] and SPACE[other[b]]
        if not left:
            if not len(gaps):
                continue
            a, space = a + int(gaps[0]), space[gaps[0] :]
        words = np.flatnonzero(~space)
        if not right:
            gaps = np.flatnonzero(space)
            if not len(gaps):
                continue
            b = a + int(gaps[-1]) + 1
            space = space[: b - a]
            words = np.flatnonzero(~space)
        if len(words):
            count = int((~space & np.append(True, space[:-1])).sum())
            if count >= LEAST_WORDS:
                out.append((a + int(words[0]), b, count))
    return out


def _stretch(column: str, begin: Column, end: Column) -> Column:
    """Bytes of a binary column from ``begin`` up to ``end``, or to its own end."""
    return F.substring(F.col(column), (begin + 1).cast("int"), (end - begin).cast("int"))


def _edge(column: str, at: Column) -> Column:
    """Whether the binary column begins or ends at that byte, or has white space right before or after it."""
    size, near = F.length(column), lambda place: F.hex(F.substring(F.col(column), place.cast("int"), F.lit(1))).isin("20", "09", "0A", "0B", "0C", "0D")
    return (at <= 0) | (at >= size) | near(at) | near(at + 1)


def passages(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Runs of words that an earlier document has: (id, text_hash, start, stop, first_id, passage); those of one text may overlap."""
    # Both joins take the texts by id under the same names: Spark shuffles them once.
    where, texts = places(docs, id_col, text_col), _named(docs, id_col, text_col).withColumnsRenamed({"id": "owner", "text": "whole"})
    there = where.join(texts.hint("merge"), F.col("first_id") == F.col("owner"))
    # Only the stretch to compare goes on: its length follows the windows found, not the length of the earlier text.
    begin = F.greatest(F.col("low") - AROUND, F.lit(0), F.col("shift"))
    end = F.least(F.col("high") + AROUND, F.octet_length("whole") + F.col("shift"))
    there = there.select("id", "first_id", F.col("whole").cast("binary").alias("theirs"), begin.alias("begin"), (begin - F.col("shift")).alias("a"), (end - F.col("shift")).alias("b")).where("a < b")
    there = there.select("id", "first_id", "begin", _stretch("theirs", F.col("a"), F.col("b")).alias("other"), _edge("theirs", F.col("a")).alias("head"), _edge("theirs", F.col("b")).alias("tail"))
    pairs = there.join(texts.hint("merge"), F.col("id") == F.col("owner"))
    pairs = pairs.select("id", "first_id", "begin", (F.col("begin") + F.length("other")).alias("end"), "other", "head", "tail", F.xxhash64("whole").alias("text_hash"), F.col("whole").cast("binary").alias("text"))
    pairs = pairs.select("id", "text_hash", "first_id", "begin", "other", _stretch("text", F.col("begin"), F.col("end")).alias("mine"),
                         (F.col("head") & _edge("text", F.col("begin"))).alias("head"), (F.col("tail") & _edge("text", F.col("end"))).alias("tail"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = ([], [], [], [], [], [])
            for who, key, first, begin, other, mine, head, tail in zip(*(c.to_pylist() if c.type != pa.binary() else c for c in batch.columns), strict=True):
                a, b = (np.frombuffer(x.as_buffer(), dtype=np.uint8) for x in (mine, other))
                n = min(len(a), len(b))
                for start, stop, _ in equal_runs(a[:n], b[:n], head, tail and len(a) == len(b)):
                    for to, value in zip(out, (who, key, begin + start, begin + stop, first, a[start:stop].tobytes()), strict=True):
                        to.append(value)
            kinds = (pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int64(), pa.binary())
            yield pa.RecordBatch.from_arrays([pa.array(v, k) for v, k in zip(out, kinds, strict=True)], names=["id", "text_hash", "start", "stop", "first_id", "passage"])

    found = pairs.mapInArrow(run, "id long, text_hash long, start int, stop int, first_id long, passage binary")
    return found.select("id", "text_hash", "start", "stop", "first_id", F.col("passage").cast("string").alias("passage"))




def _merged(found: list[dict]) -> list[dict]:
    """Overlapping or touching spans made one; of the earlier documents the smallest id counts.  Passages, where there, are put together."""
    out: list[dict] = []
    for s in sorted(found, key=lambda s: (s["start"], -s["stop"], s["first_id"])):
        if not out or s["start"] > out[-1]["stop"]:
            out.append(dict(s))
            continue
        last = out[-1]
        if s["stop"] > last["stop"]:
            if "passage" in s:
                more = s["passage"].encode()[last["stop"] - s["start"] :]
                last["passage"] = (last["passage"].encode() + more).decode()
            last["stop"] = s["stop"]
        last["first_id"] = min(last["first_id"], s["first_id"])
    return out


_REMOVED = pa.list_(pa.struct([("start", pa.int32()), ("stop", pa.int32()), ("first_id", pa.int64()), ("passage", pa.string())]))
_REMOVED_SQL = "array<struct<start:int,stop:int,first_id:bigint,passage:string>>"


def cut_spans(text: Column, found: Column) -> Column:
    """Struct (text, removed): the text without its spans, and those with what they held."""

    @F.arrow_udf(f"text string, removed {_REMOVED_SQL}")
    def cut(text: pa.Array, found: pa.Array) -> pa.Array:
        kept, removed = [], []
        for whole, cuts in zip(text.to_pylist(), found.to_pylist(), strict=True):
            data, out, gone, at = (whole or "").encode(), [], [], 0
            for s in _merged(cuts or []):
                out.append(data[at : s["start"]])
                at = s["stop"]
                gone.append(s | {"passage": data[s["start"] : s["stop"]].decode()})
            kept.append((b"".join(out) + data[at:]).decode() if gone else whole)
            removed.append(gone)
        return pa.StructArray.from_arrays([pa.array(kept, pa.string()), pa.array(removed, _REMOVED)], names=["text", "removed"])

    return cut(text, found)


def cut_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", removed_col: str = "removed") -> DataFrame:
    """All columns of ``docs`` with repeated passages cut from the text, and a last column ``removed_col`` of what was cut.

    The document with the smallest id keeps a passage; from the others it is cut where at least ``LEAST_WORDS`` whole words in a row are those of one
    earlier document.  ``removed_col`` holds start, stop (bytes), first_id (an earlier document that holds a part of it) and passage.  Rows are never dropped: a text
    that repeats another altogether becomes empty.  Ids are integers below 2**62.  Null texts and null ids stay as they are; rows that repeat an id do not
    repeat each other, and each is cut by its own text; a passage twice in one document is no repeat.  An empty table gives an empty result.
    """
    key, own, found, done = (free_name(n, docs) for n in ("key", "own", "found", "done"))
    spans = passages(docs, id_col, text_col).groupBy(F.col("id").alias(key), F.col("text_hash").alias(own)).agg(F.collect_set(F.struct("start", "stop", "first_id")).alias(found))
    whole = docs.join(spans.hint("merge"), (F.col(id_col) == F.col(key)) & (F.xxhash64(F.col(text_col)) == F.col(own)), "left")
    # Only documents with spans pass through Python again.
    cut = whole.withColumn(done, F.when(F.col(found).isNotNull(), cut_spans(F.when(F.col(found).isNotNull(), F.col(text_col)), F.col(found))))
    text = F.when(F.col(found).isNotNull(), F.col(f"{done}.text")).otherwise(F.col(text_col))
    return cut.select(*(text.alias(c) if c == text_col else F.col(c) for c in docs.columns), F.coalesce(F.col(f"{done}.removed"), F.array()).alias(removed_col))


def repeated_passages(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per passage that ``cut_repeats`` cuts: ``id_col``, start, stop, first_id, words, passage.  Equal rows of an id count once."""

    @F.arrow_udf(_REMOVED_SQL)
    def merged(found: pa.Array) -> pa.Array:
        return pa.array([_merged(f) for f in found.to_pylist()], _REMOVED)

    each = passages(docs, id_col, text_col).groupBy("id", "text_hash").agg(F.collect_set(F.struct("start", "stop", "first_id", "passage")).alias("found"))
    rows = each.select(F.col("id").alias(id_col), F.explode(merged("found")).alias("r"))
    return rows.select(id_col, "r.start", "r.stop", "r.first_id", F.regexp_count("r.passage", F.lit(r"[^\x20\x09-\x0D]+")).alias("words"), "r.passage")
