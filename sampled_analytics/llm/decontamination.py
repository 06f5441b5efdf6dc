"""Benchmark decontamination by greedy string tiling.

Documents that share a run of tokens with a benchmark item are the seeds.  For each such pair the longest common run of unmarked tokens is
looked for by rolling hashes over both token sequences, marked in both as a tile, and again until no run of the least length is
left; tiles do not overlap and may come in any order.  An item whose tokens are covered by tiles to the threshold has leaked, even if its sentences were
put in another order.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .textkit import LOWER, U64, blocks, lowered, mix, seeds, shingles_of, texts_of, words_of

_BYTES = np.arange(256)
_WORD = ((LOWER >= 97) & (LOWER <= 122)) | ((_BYTES >= 48) & (_BYTES <= 57)) | (_BYTES >= 128)
#: Tokens of benchmark items that one pass over the documents carries to every task; a larger benchmark takes more passes.
BLOCK_TOKENS = 1_000_000
_STEP = U64(0x9DDFEA08EB382D69)


def tokens_of(texts):
    """Hashes of words (letters and digits, case folded), and the edges of each text."""
    data = lowered(texts.data)
    hashes, _, _, _, edges = words_of(texts, data, _WORD[data])
    return hashes, edges


class Rolling:
    """Hashes of any run of a token sequence from prefix sums: one subtraction and one product each."""

    def __init__(self, tokens: np.ndarray):
        with np.errstate(over="ignore"):
            self.power = np.cumprod(np.concatenate([[U64(1)], np.full(len(tokens), _STEP, dtype=U64)]), dtype=U64)
            self.prefix = np.concatenate([np.zeros(1, U64), np.cumsum(tokens * self.power[:-1], dtype=U64)])

    def runs(self, starts: np.ndarray, size: int, longest: int) -> np.ndarray:
        """Hash of the run of ``size`` tokens at each start, comparable between sequences of up to ``longest`` tokens."""
        with np.errstate(over="ignore"):
            raw = self.prefix[starts + size] - self.prefix[starts]
            lift = np.full(longest + 1, U64(1))
            lift[1:] = np.cumprod(np.full(longest, _STEP, dtype=U64), dtype=U64)
            return raw * lift[longest - starts]


def _free(marked: np.ndarray, size: int) -> np.ndarray:
    """Starts of runs of ``size`` unmarked tokens."""
    total = np.concatenate([[0], np.cumsum(marked)])
    return np.flatnonzero(total[size:] == total[: len(total) - size]) if size <= len(marked) else np.zeros(0, np.int64)


def tile(doc: np.ndarray, item: np.ndarray, least: int) -> list[tuple[int, int, int]]:
    """Tiles (document start, item start, length), longest first; ties to the earliest in the item, then in the document."""
    # Only document tokens that the item has can be in a tile, and the rest parts runs: they are marked from the start.
    mine, theirs = ~np.isin(doc, item), ~np.isin(item, doc)
    a, b, longest, tiles = Rolling(doc), Rolling(item), max(len(doc), len(item)), []

    def common(size: int):
        at, to = _free(mine, size), _free(theirs, size)
        x, y = a.runs(at, size, longest), b.runs(to, size, longest)
        order = np.argsort(x, kind="stable")
        place = np.searchsorted(x[order], y)
        hit = (place < len(x)) & (x[order[np.minimum(place, max(len(x) - 1, 0))]] == y) if len(x) else np.zeros(len(y), bool)
        return x, at, order, y, to, hit

    high = min(len(doc), len(item))
    while high >= least:
        low, size = least, 0
        while low <= high:  # a common run of some length implies one of each smaller length
            middle = (low + high) // 2
            if common(middle)[-1].any():
                size, low = middle, middle + 1
            else:
                high = middle - 1
        if not size:
            break
        x, at, order, y, to, hit = common(size)
        for j in np.flatnonzero(hit):
            if theirs[to[j] : to[j] + size].any():
                continue
            k = np.searchsorted(x[order], y[j])
            while k < len(x) and x[order[k]] == y[j]:
                start = at[order[k]]
                if not mine[start : start + size].any():
                    tiles.append((int(start), int(to[j]), size))
                    mine[start : start + size] = True
                    theirs[to[j] : to[j] + size] = True
                    break
                k += 1
        high = size
    return tiles


@dataclass
class Items:
    """One block of the benchmark: ids, token hashes with edges, and a table from seed hashes to items."""

    ids: list
    tokens: np.ndarray
    edges: np.ndarray
    seed: np.ndarray
    owner: np.ndarray
    least: int

    @classmethod
    def of(cls, ids: list, texts: pa.Array, least: int) -> Items:
        tokens, edges = tokens_of(texts_of(texts))
        seed, cut = shingles_of(tokens, edges, least)
        owner = np.repeat(np.arange(len(ids)), np.diff(cut))
        long = np.diff(edges)[owner] >= least  # shorter items can have no tile
        seed, owner = seed[long], owner[long]
        order = np.argsort(seed, kind="stable")
        return cls(ids, tokens, edges, seed[order], owner[order], least)

    def leaks(self, texts: pa.Array, threshold: float) -> list[list[tuple]]:
        """For each text its leaked items: (item id, coverage, tiles)."""
        out = []
        known = np.unique(self.seed)
        gate = np.zeros(1 << 20, dtype=bool)  # most seeds end here: one look-up instead of a search
        gate[(known >> U64(44)).astype(np.int64)] = True
        for _, _, part in blocks(texts_of(texts)):
            tokens, edges = tokens_of(part)
            seed, cut = shingles_of(tokens, edges, self.least)
            maybe = np.flatnonzero(gate[(seed >> U64(44)).astype(np.int64)])
            place = np.minimum(np.searchsorted(known, seed[maybe]), max(len(known) - 1, 0))
            maybe = maybe[known[place] == seed[maybe]] if len(known) else maybe[:0]
            doc = np.searchsorted(cut, maybe, side="right") - 1
            by_doc = np.searchsorted(doc, np.arange(len(part) + 1))
            for i in range(len(part)):
                found = []
                if by_doc[i] < by_doc[i + 1]:
                    hits = np.unique(seed[maybe[by_doc[i] : by_doc[i + 1]]])
                    a, b = np.searchsorted(self.seed, hits), np.searchsorted(self.seed, hits, side="right")
                    owners = np.unique(np.concatenate([self.owner[x:y] for x, y in zip(a, b, strict=True)]))
                    mine = tokens[edges[i] : edges[i + 1]]
                    for item in owners.tolist():
                        item_tokens = self.tokens[self.edges[item] : self.edges[item + 1]]
                        # Each distinct shared seed covers at most ``least`` tokens for each of its places in the item.
                        places = np.isin(shingles_of(item_tokens, np.array([0, len(item_tokens)]), self.least)[0], hits).sum()
                        if min(places * self.least, len(item_tokens)) < threshold * len(item_tokens):
                            continue
                        tiles = tile(mine, item_tokens, self.least)
                        covered = sum(t[2] for t in tiles) / len(item_tokens)
                        if covered >= threshold:
                            found.append((self.ids[item], covered, len(tiles)))
                out.append(found)
        return out


def item_blocks(benchmark: DataFrame, least: int, id_col: str, text_col: str) -> Iterator[Items]:
    """The benchmark in blocks of bounded size, each small enough to send to every task."""
    rows = benchmark.where(F.col(text_col).isNotNull()).select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    total = rows.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    many = int(np.ceil(total / 5 / BLOCK_TOKENS)) or 1
    for block in range(many):
        got = rows.where(F.pmod(F.xxhash64("id", "text"), F.lit(many)) == block).toArrow()
        if got.num_rows:
            got = got.sort_by("id").combine_chunks()
            yield Items.of(got["id"].to_pylist(), got["text"], least)


def leaks_in(text: Column, items: Items, threshold: float, id_type: str = "long") -> Column:
    """Array of (item_id, coverage, tiles) of the items of a block that a text holds."""
    kind = pa.list_(pa.struct([("item_id", pa.int64() if id_type == "long" else pa.string()), ("coverage", pa.float64()), ("tiles", pa.int32())]))

    @F.arrow_udf(f"array<struct<item_id:{id_type},coverage:double,tiles:int>>")
    def find(column: pa.Array) -> pa.Array:
        return pa.array([[{"item_id": i, "coverage": c, "tiles": t} for i, c, t in found] for found in items.leaks(column, threshold)], kind)

    return find(text)


def find_leaks(docs: DataFrame, benchmark: DataFrame, threshold: float = 0.6, least: int = 5, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id") -> DataFrame:
    """One row per document and leaked item: ``id_col``, item_id, coverage, tiles.

    ``threshold`` is the share of an item's tokens under tiles of at least ``least`` tokens; an item of fewer tokens tells nothing and never leaks.  Null and
    empty texts leak nothing; repeated rows of either table each count; items go by integer id.  An empty table on either side
    gives an empty result.  Documents are read once per block of the benchmark and never shuffled.
    """
    parts = []
    for items in item_blocks(benchmark, least, item_col, "text"):
        found = docs.select(F.col(id_col), leaks_in(F.col(text_col), items, threshold).alias("l"))
        parts.append(found.select(id_col, F.explode("l").alias("l")).select(id_col, "l.item_id", "l.coverage", "l.tiles"))
    if not parts:
        return docs.select(F.col(id_col), F.lit(0).cast("long").alias("item_id"), F.lit(0.0).alias("coverage"), F.lit(0).alias("tiles")).limit(0)
    out = parts[0]
    for more in parts[1:]:
        out = out.unionByName(more)
    return out


def drop_leaks(docs: DataFrame, benchmark: DataFrame, threshold: float = 0.6, least: int = 5, text_col: str = "text", item_col: str = "item_id") -> DataFrame:
    """The rows of ``docs`` in which no item leaks, all columns as they are; no shuffle."""
    for items in item_blocks(benchmark, least, item_col, "text"):
        docs = docs.where(F.size(leaks_in(F.col(text_col), items, threshold)) == 0)
    return docs
