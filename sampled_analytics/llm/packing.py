"""Best-fit packing of token sequences by minimum bin slack.

Documents are tokenised, cut into pieces no longer than a sequence, and packed so that as few sequences
as possible result.  Minimum bin slack fills one bin at a time: the largest length left is put in, a bitset
subset-sum over the lengths still available finds the fullest completion, and that combination is taken
out.  Equal lengths are interchangeable, so the search needs only how many pieces there are of each length:
a histogram of at most ``capacity`` counts, whatever the size of the corpus.  A combination is taken as often as
the counts allow before the next search, hence the number of searches does not follow the number of pieces
either.  Which piece of a length fills which place is settled on the executors by ranks inside each length.

Null and empty texts are one separator token; equal lengths and repeated rows are placed in any order; an empty
table gives an empty result.
"""

from __future__ import annotations

import functools
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .shared import stash
from .textkit import LOWER, SPACE, Texts, blocks, hash_runs, runs, texts_of

#: Stands between words that are encoded together; one token of its own.
_MARK = b"\x01"
_ASCII = np.zeros(256, dtype=bool)
_ASCII[[*range(65, 91), *range(97, 123)]] = True
#: Punctuation that may close a word.
_CLOSING = np.zeros(256, dtype=bool)
_CLOSING[list(b"*$%&#.,!?;:)")] = True
#: Words that a worker remembers, and bytes of their ids: some ten megabytes in all.
MEMORY_WORDS, MEMORY_BYTES = 300_000, 8_000_000
#: Bytes of text encoded together.
RUN_BYTES = 1_000_000


def _letters(data: np.ndarray) -> np.ndarray:
    """Bytes of letters below U+0180 that lower case leaves one letter; no token spans one of these and closing punctuation."""
    lead = (data >= 0xC3) & (data <= 0xC5)
    after = np.append(data[1:], np.uint8(0))
    odd = (data == 0xC3) & ((after == 0x97) | (after == 0xB7)) | (data == 0xC4) & (after == 0xB0)
    lead &= ~odd
    both = lead.copy()
    both[1:] |= lead[:-1]
    return _ASCII[data] | both


class WordEncoder:
    """Token ids (little-endian, 32 bit) of whole texts, encoding each distinct word once.

    The tokenizer's pre-splitting never lets a token span white space, so a text's ids are its words' ids in order.  Words are
    known by a 64-bit hash in sorted arrays of bounded size: a word that none of the remembered ones is meets one of their hashes by chance
    once in 6e13.  When the bound is reached only the words of the run at hand stay.
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        mark = self.tokenizer.encode(_MARK.decode(), add_special_tokens=False).ids
        self.mark = mark[0] if len(mark) == 1 else None
        vocabulary = self.tokenizer.get_vocab(with_added_tokens=True)
        self.ends = np.zeros(max(vocabulary.values()) + 1, dtype=bool)
        self.ends[[i for token, i in vocabulary.items() if token.endswith("</w>")]] = True
        self.key, self.at, self.many, self.ids = np.zeros(0, np.uint64), np.zeros(0, np.int32), np.zeros(0, np.int32), np.zeros(0, "<u4")

    def _encoded(self, text: bytes) -> np.ndarray:
        (got,) = self.tokenizer.encode_batch_fast([text.decode()], add_special_tokens=False)
        return np.asarray(got.ids, dtype="<u4")

    def _one_by_one(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        each = [self._encoded(w) for w in words]
        return np.concatenate(each), np.array([len(e) for e in each])

    def _marked(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Ids, and how many each word has, of words in one text with a mark between them."""
        if self.mark is None or any(_MARK in w for w in words):
            return self._one_by_one(words)
        ids = self._encoded((b" " + _MARK + b" ").join(words))
        marks = np.flatnonzero(ids == self.mark)
        if len(marks) != len(words) - 1:
            return self._one_by_one(words)
        return ids[ids != self.mark], np.diff(marks, prepend=-1, append=len(ids)) - 1

    def _spelt(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Words of letters alone are one pre-token each: the token that ends a word says where the next begins."""
        ids = self._encoded(b" ".join(words))
        ends = np.flatnonzero(self.ends[ids]) + 1
        return (ids, np.diff(ends, prepend=0)) if len(ends) == len(words) else self._marked(words)

    def _learn(self, data: np.ndarray, starts: np.ndarray, ends: np.ndarray, spelt: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Ids of new words, where each word's begin and how many they are."""
        raw, at, many, found, size = data.tobytes(), np.zeros(len(starts), np.int64), np.zeros(len(starts), np.int64), [], 0
        for mine, encode in ((np.flatnonzero(spelt), self._spelt), (np.flatnonzero(~spelt), self._marked)):
            for first in range(0, len(mine), 2000):
                part = mine[first : first + 2000]
                ids, counts = encode([raw[a:b] for a, b in zip(starts[part].tolist(), ends[part].tolist(), strict=True)])
                at[part], many[part] = size + np.cumsum(counts) - counts, counts
                found.append(ids)
                size += len(ids)
        return np.concatenate(found), at, many

    def _keep(self, chosen: np.ndarray) -> None:
        """Forget all words but the chosen ones."""
        at, many = self.at[chosen], self.many[chosen]
        self.ids, self.key, self.many = self.ids[_places(at, many)], self.key[chosen], many
        self.at = (np.cumsum(many) - many).astype(np.int32)

    def _run(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of a run of texts, and how many each text has."""
        starts, ends = runs(~SPACE[data], offsets)
        if not len(starts):
            return np.zeros(0, "<u4"), np.zeros(len(offsets) - 1, np.int64)
        # A word of letters and closing punctuation is two units, known apart; case does not count in its letters.
        letters = _letters(data)
        last = np.maximum.accumulate(np.where(letters, np.arange(1, len(data) + 1, dtype=np.int32), 0))
        core = np.maximum(last[ends - 1], starts)
        seen = np.concatenate([[0], np.cumsum(letters, dtype=np.int32)])
        closing = np.concatenate([[0], np.cumsum(_CLOSING[data], dtype=np.int32)])
        spelt = (core > starts) & (seen[core] - seen[starts] == core - starts) & (closing[ends] - closing[core] == ends - core)
        two = spelt & (core < ends)
        width = 1 + two
        first = np.cumsum(width) - width
        begin, end, plain = (np.empty(int(width.sum()), dtype=k) for k in (np.int64, np.int64, bool))
        begin[first], end[first], plain[first] = starts, np.where(spelt, core, ends), spelt
        tail = first[two] + 1
        begin[tail], end[tail], plain[tail] = core[two], ends[two], False
        inside = np.zeros(len(data) + 1, dtype=np.int8)
        inside[starts[spelt]], inside[core[spelt]] = 1, -1
        data = np.where(np.cumsum(inside[:-1], dtype=np.int8) > 0, LOWER[data], data)
        key, example, unit = np.unique(hash_runs(data, begin, end), return_index=True, return_inverse=True)
        place = np.searchsorted(self.key, key)
        known = np.zeros(len(key), dtype=bool)
        some = place < len(self.key)
        known[some] = self.key[place[some]] == key[some]
        if not known.all():
            if len(self.key) + (~known).sum() > MEMORY_WORDS or 4 * len(self.ids) > MEMORY_BYTES:
                self._keep(place[known])
                place = np.searchsorted(self.key, key)
            new = example[~known]
            ids, at, many = self._learn(data, begin[new], end[new], plain[new])
            self.key = np.insert(self.key, place[~known], key[~known])
            self.at = np.insert(self.at, place[~known], len(self.ids) + at)
            self.many = np.insert(self.many, place[~known], many)
            self.ids = np.concatenate([self.ids, ids])
            place = np.searchsorted(self.key, key)
        mine = place[unit]
        many = self.many[mine]
        edges = np.concatenate([[0], np.cumsum(many, dtype=np.int64)])
        return self.ids[_places(self.at[mine], many)], np.diff(edges[np.searchsorted(begin, offsets)])

    def encode(self, texts: Texts) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts in turn, and how many each has.  Longer texts are encoded in runs of whole words."""
        ids, counts, first = [], np.zeros(len(texts), dtype=np.int64), 0
        while first < len(texts.data):
            end = min(first + RUN_BYTES, len(texts.data))
            while end < len(texts.data) and not SPACE[texts.data[end]]:
                more = np.flatnonzero(SPACE[texts.data[end : end + 65536]])
                end = end + int(more[0]) if len(more) else min(end + 65536, len(texts.data))
            got, many = self._run(texts.data[first:end], np.clip(texts.offsets - first, 0, end - first))
            ids.append(got)
            counts += many
            first = end
        return np.concatenate(ids) if ids else np.zeros(0, "<u4"), counts


def _places(at: np.ndarray, many: np.ndarray) -> np.ndarray:
    """Places at, at + 1, ... of every run of ``many``, one run after another."""
    before = np.cumsum(many, dtype=np.int64) - many
    return np.repeat(at - before, many) + np.arange(int(many.sum()), dtype=np.int64)


@functools.cache
def encoder(path: str) -> WordEncoder:
    return WordEncoder(path)


def pieces_of(docs: DataFrame, tokenizer: str, capacity: int, separator: int, id_col: str, text_col: str) -> DataFrame:
    """One row per piece: id, piece, start, length, ids_crc32, and its place (part, nth) among equal lengths."""
    id_type = docs.schema[id_col].dataType.simpleString()

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        words, part = encoder(tokenizer), TaskContext.get().partitionId()
        end = np.array([separator], dtype="<u4").tobytes()
        seen = np.zeros(capacity + 1, dtype=np.int64)
        for batch in batches:
            for head, _, texts in blocks(texts_of(batch.column(1)), RUN_BYTES):
                ids, counts = words.encode(texts)
                raw, out = memoryview(ids.view(np.uint8)), {k: [] for k in ("row", "piece", "start", "length", "crc", "nth")}
                for row, (stop, total) in enumerate(zip(np.cumsum(counts).tolist(), (counts + 1).tolist(), strict=True), head):
                    base = stop - total + 1
                    for piece, start in enumerate(range(0, total, capacity)):
                        length = min(capacity, total - start)
                        crc = zlib.crc32(raw[4 * (base + start) : 4 * min(base + start + length, stop)])
                        out["row"].append(row)
                        out["piece"].append(piece)
                        out["start"].append(start)
                        out["length"].append(length)
                        out["crc"].append(zlib.crc32(end, crc) if start + length == total else crc)
                        out["nth"].append(seen[length])
                        seen[length] += 1
                n = len(out["row"])
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).take(pa.array(out["row"], pa.int32())), pa.array(out["piece"], pa.int32()), pa.array(out["start"], pa.int64()), pa.array(out["length"], pa.int64()),
                     pa.array(out["crc"], pa.int64()), pa.array(np.full(n, part), pa.int32()), pa.array(out["nth"], pa.int64())],
                    names=[id_col, "piece", "start", "length", "ids_crc32", "part", "nth"],
                )

    schema = f"`{id_col}` {id_type}, piece int, start long, length long, ids_crc32 long, part int, nth long"
    return docs.select(F.col(id_col), F.col(text_col)).mapInArrow(cut, schema)


def fullest(room: int, counts: np.ndarray) -> list[tuple[int, int]]:
    """The fullest set of pieces of at most ``room`` tokens: [(length, how many)].

    Bit i of the bitset says that i tokens can be reached.  Lengths enter from the largest, each in powers of two
    of copies up to what is available; the search ends early when the room can be filled to the last token.
    """
    full, steps = (1 << (room + 1)) - 1, []
    reach, goal = 1, 1 << room
    for length in np.flatnonzero(counts[: room + 1])[::-1].tolist():
        left, many = min(int(counts[length]), room // length), 1
        while left and not reach & goal:
            many = min(many, left)
            steps.append((reach, length, many))
            reach |= (reach << (length * many)) & full
            left, many = left - many, many * 2
        if reach & goal:
            break
    at, used = reach.bit_length() - 1, {}
    for before, length, many in reversed(steps):
        if not before >> at & 1:  # this step was needed to get here
            at -= length * many
            used[length] = used.get(length, 0) + many
    return sorted(used.items(), reverse=True)


def plan(histogram: dict[int, int], capacity: int) -> list[tuple[int, int, int, int, int, int]]:
    """Combinations until nothing is left: rows (length, first rank, per bin, bins, first bin, offset)."""
    counts = np.zeros(capacity + 1, dtype=np.int64)
    for length, many in histogram.items():
        counts[length] = many
    taken, rows, bins = np.zeros(capacity + 1, dtype=np.int64), [], 0
    while counts.any():
        largest = int(np.flatnonzero(counts)[-1])
        rest = counts.copy()
        rest[largest] -= 1
        use = dict(fullest(capacity - largest, rest))
        use[largest] = use.get(largest, 0) + 1
        times, offset = min(int(counts[length]) // n for length, n in use.items()), 0
        for length, n in sorted(use.items(), reverse=True):
            rows.append((length, int(taken[length]), n, times, bins, offset))
            offset += n * length
            taken[length] += n * times
            counts[length] -= n * times
        bins += times
    return rows


def pack(docs: DataFrame, tokenizer: str, capacity: int = 2048, separator: int = 0, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Pack whole documents into sequences of at most ``capacity`` tokens.

    One row per piece: ``id_col``, piece, start, length, ids_crc32, sequence_id, offset.  The driver receives the
    histogram of lengths (at most ``capacity`` rows) and sends back the plan, whose rows are bounded by the number of
    lengths times the logarithm of the largest count times the lengths in a bin, not by the corpus.
    """
    spark = docs.sparkSession
    pieces = stash(pieces_of(docs, tokenizer, capacity, separator, id_col, text_col), "pieces")
    by_part = pieces.groupBy("part", "length").agg(F.count("*").alias("n"))
    histogram = {int(r["length"]): int(r["n"]) for r in by_part.groupBy("length").agg(F.sum("n").alias("n")).collect()}
    rows = np.array(plan(histogram, capacity) or np.zeros((0, 6)), dtype=np.int64).reshape(-1, 6)
    rows = rows[np.lexsort((rows[:, 1], rows[:, 0]))]
    sent = spark.sparkContext.broadcast(rows)
    id_type = docs.schema[id_col].dataType.simpleString()

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = sent.value
        top = rows[:, 1:4].astype(np.int64)
        edges = np.searchsorted(rows[:, 0], np.arange(capacity + 2))
        for batch in batches:
            length, rank = batch.column("length").to_numpy(), batch.column("rank").to_numpy()
            at = np.empty(len(length), dtype=np.int64)
            for one in np.unique(length):
                mine, (a, b) = length == one, edges[one : one + 2]
                at[mine] = a + np.searchsorted(rows[a:b, 1], rank[mine], side="right") - 1
            nth = rank - top[at, 0]
            sequence, slot = rows[at, 4] + nth // top[at, 1], nth % top[at, 1]
            yield pa.RecordBatch.from_arrays(
                [*(batch.column(k) for k in (id_col, "piece", "start", "length", "ids_crc32")), pa.array(sequence), pa.array(rows[at, 5] + slot * length)],
                names=[id_col, "piece", "start", "length", "ids_crc32", "sequence_id", "offset"],
            )

    before = Window.partitionBy("length").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    first = by_part.select("part", "length", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("first"))
    ranked = pieces.join(first, ["part", "length"]).select(id_col, "piece", "start", "length", "ids_crc32", (F.col("first") + F.col("nth")).alias("rank"))
    return ranked.mapInArrow(place, f"`{id_col}` {id_type}, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")
