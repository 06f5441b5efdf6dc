"""Vectorised text primitives over Arrow string columns.

Everything here works on the UTF-8 bytes of a whole Arrow batch at once, so the
Python side of an operator costs a few numpy passes per byte and never a Python
loop per word.  Long batches are cut into runs of whole documents first
(``blocks``), which bounds memory by the block size or the longest document.
"""

from __future__ import annotations

import ctypes
from collections.abc import Iterator

import numpy as np
import pyarrow as pa

U64 = np.uint64
_GOLDEN = U64(0x9E3779B97F4A7C15)
_POW_BASE = U64(0x9DDFEA08EB382D69)
BLOCK_BYTES = 1_000_000


def mix(x: np.ndarray) -> np.ndarray:
    """Finaliser that spreads every input bit over all 64 output bits."""
    x = x ^ (x >> U64(30))
    x = x * U64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> U64(27))
    x = x * U64(0x94D049BB133111EB)
    return x ^ (x >> U64(31))


def seeds(n: int, salt: int) -> np.ndarray:
    """n fixed 64-bit values derived from a salt by a counter, the same on every machine."""
    start = mix(np.array([salt & 0xFFFFFFFF], dtype=U64))[0]
    with np.errstate(over="ignore"):
        return mix(start + np.arange(1, n + 1, dtype=U64) * _GOLDEN)


_BYTE = seeds(256, 1)
_POW = np.cumprod(np.full(64, _POW_BASE, dtype=U64), dtype=U64)

SPACE = np.zeros(256, dtype=bool)
SPACE[[0x20, *range(0x09, 0x0E)]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


class Texts:
    """Bytes of a run of documents: ``data`` and ``offsets`` (n + 1); null texts are empty."""

    __slots__ = ("data", "offsets")

    def __init__(self, data: np.ndarray, offsets: np.ndarray):
        self.data, self.offsets = data, offsets

    def __len__(self) -> int:
        return len(self.offsets) - 1


def texts_of(column: pa.Array) -> Texts:
    """Bytes of a string column without copying them; a null counts as an empty text."""
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    if column.null_count:
        column = column.fill_null("")
    column = column.cast(pa.large_string())
    _, off, dat = column.buffers()
    offsets = np.frombuffer(off, dtype=np.int64)[column.offset : column.offset + len(column) + 1]
    data = np.frombuffer(dat, dtype=np.uint8) if dat is not None and dat.size else np.zeros(0, np.uint8)
    return Texts(data[offsets[0] : offsets[-1]], offsets - offsets[0])


def give_back() -> None:
    """Return freed memory to the system: Python workers live on after a task, beside the next operators' ones."""
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)


def blocks(texts: Texts, limit: int = BLOCK_BYTES, most: int = 20_000) -> Iterator[tuple[int, int, Texts]]:
    """Cut into runs of whole documents of about ``limit`` bytes and at most ``most`` documents: (first, end, texts)."""
    first, n = 0, len(texts)
    while first < n:
        end = int(np.searchsorted(texts.offsets, texts.offsets[first] + limit, side="right")) - 1
        end = min(max(end, first + 1), first + most, n)
        a, b = texts.offsets[first], texts.offsets[end]
        yield first, end, Texts(texts.data[a:b], texts.offsets[first : end + 1] - a)
        first = end
    give_back()


def lowered(data: np.ndarray) -> np.ndarray:
    """A-Z to a-z, other bytes as they are."""
    return LOWER[data]


def runs(inside: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of maximal runs of ``inside`` that do not cross a document's edge."""
    n = len(inside)
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    edge = np.zeros(n + 1, dtype=bool)
    edge[offsets] = True
    before = np.empty(n, dtype=bool)
    before[0] = False
    before[1:] = inside[:-1]
    starts = np.flatnonzero(inside & (~before | edge[:n]))
    after = np.empty(n, dtype=bool)
    after[-1] = False
    after[:-1] = inside[1:]
    ends = np.flatnonzero(inside & (~after | edge[1:])) + 1
    return starts, ends


def hash_runs(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit hash of each byte run; runs must be disjoint and ascending."""
    if not len(starts):
        return np.zeros(0, U64)
    lengths = ends - starts
    with np.errstate(over="ignore"):
        at = np.arange(int(lengths.sum()), dtype=np.int64)
        first = np.cumsum(lengths) - lengths
        inner = at - np.repeat(first, lengths)
        where = inner + np.repeat(starts, lengths)
        spun = _BYTE[data[where]] * _POW[inner & 63]
        if len(inner) and int(lengths.max()) > 64:  # beyond 64 bytes the block number enters as well
            spun = np.where(inner > 63, mix(spun + (inner >> 6).astype(U64) * _GOLDEN), spun)
        total = np.add.reduceat(spun, first)
        return mix(total + lengths.astype(U64) * _GOLDEN)


def words_of(texts: Texts, data: np.ndarray | None = None, inside: np.ndarray | None = None):
    """Word runs of every document: (hashes, starts, ends, doc index, first word of each document)."""
    data = lowered(texts.data) if data is None else data
    inside = ~SPACE[data] if inside is None else inside
    starts, ends = runs(inside, texts.offsets)
    edges = np.searchsorted(starts, texts.offsets)
    doc = np.repeat(np.arange(len(texts)), np.diff(edges))
    return hash_runs(data, starts, ends), starts, ends, doc, edges


def shingles_of(words: np.ndarray, edges: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of k consecutive words inside each document, and each document's edges among them.

    A document of 1 to k - 1 words has its whole sequence as its one shingle; one without words has none.
    """
    counts = np.diff(edges)
    n_docs = len(counts)
    factors = seeds(k, 77)
    with np.errstate(over="ignore"):
        out = np.zeros(max(0, len(words) - k + 1), dtype=U64)
        for j in range(k):
            out += words[j : j + len(out)] * (factors[j] | U64(1))
        out = mix(out)
        keep = np.zeros(len(out), dtype=bool)
        usable = np.maximum(counts - k + 1, 0)
        # a window is kept when it starts at least k words before its document's end
        pos = np.arange(len(out))
        doc = np.repeat(np.arange(n_docs), counts)[: len(out)]
        keep = pos + k <= edges[1:][doc] if len(out) else keep
        out = out[keep]
        short = np.flatnonzero((counts > 0) & (counts < k))
        if len(short):
            sizes = usable.copy()
            sizes[short] = 1
            new_edges = np.concatenate([[0], np.cumsum(sizes)])
            full = np.empty(new_edges[-1], dtype=U64)
            is_short = np.zeros(new_edges[-1], dtype=bool)
            is_short[new_edges[short]] = True
            full[~is_short] = out
            for d in short:
                seq = words[edges[d] : edges[d + 1]]
                total = U64(len(seq))
                for j, w in enumerate(seq):
                    total = mix(np.array([total * _GOLDEN + w * (factors[j] | U64(1))], dtype=U64))[0]
                full[new_edges[d]] = total
            return full, new_edges
    return out, np.concatenate([[0], np.cumsum(usable)])
