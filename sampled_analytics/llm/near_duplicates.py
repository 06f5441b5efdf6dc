"""Near-duplicate classes by fast similarity sketching, banding and exact confirmation.

A document is its set of word shingles.  Its sketch has a fixed number of bins; in each round every element is
hashed to one bin, and an empty bin takes the smallest value that lands there in the first round in which one does.  After
as many rounds as bins, elements go to every bin in turn, so all bins fill.  Two sketches agree in a bin with the
Jaccard similarity as probability, concentrated like that of independent hashes, at a cost of about n + t log t.

Documents with equal sets fold into one representative first.  Bands of sketch bins give buckets of candidates.  A bucket
is confirmed on full sets in blocks: members are cut into blocks of bounded size and every pair of
blocks is one unit of work, which returns no more links than it has members (a spanning forest of the links it
found).  So neither a task's memory nor the number of rows follows the square of a bucket, while no link is lost between
different classes.  Components of those forests are the classes.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .components import components
from .shared import free_name, spread, stash
from .textkit import U64, Texts, blocks, mix, seeds, shingles_of, texts_of, words_of

#: Documents, and shingles, in one block of a bucket.
BLOCK_DOCS, BLOCK_SHINGLES = 512, 750_000
_EMPTY = U64(0xFFFFFFFFFFFFFFFF)


def distinct_sets(shingles: np.ndarray, edges: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct shingles of each document and their edges."""
    parts = [np.unique(shingles[a:b]) for a, b in zip(edges[:-1], edges[1:], strict=True)]
    sizes = np.array([len(p) for p in parts], dtype=np.int64)
    return np.concatenate(parts) if parts else np.zeros(0, U64), np.concatenate([[0], np.cumsum(sizes)])


def sketch(elements: np.ndarray, edges: np.ndarray, bins: int) -> np.ndarray:
    """Sketches (documents x bins) of non-empty sets; an empty set's bins hold the largest value."""
    docs = len(edges) - 1
    sizes = np.diff(edges)
    out = np.full(docs * bins, _EMPTY, dtype=U64)
    doc = np.repeat(np.arange(docs, dtype=np.int64), sizes)
    salts, left, x = seeds(2 * bins, 4099), sizes > 0, elements
    with np.errstate(over="ignore"):
        for round_ in range(2 * bins):
            h = mix(x ^ salts[round_])
            if round_ < bins:
                at = doc * bins + ((h >> U64(40)) % U64(bins)).astype(np.int64)
            else:
                at = doc * bins + (round_ - bins)
            value = (mix(h + salts[round_]) >> U64(9)) | (U64(round_) << U64(55))  # earlier rounds first
            np.minimum.at(out, at, value)
            empty = (out.reshape(docs, bins) == _EMPTY).any(axis=1) & left
            if not empty.any():
                break
            keep = empty[doc]
            if not keep.all():
                doc, x = doc[keep], x[keep]
    return out.reshape(docs, bins)


def bands_for(threshold: float, miss: float = 1e-7) -> tuple[int, int]:
    """Bands and rows of a band.

    A pair at the threshold agrees in a whole band with a chance near 0.42, so rows grow with the threshold and unlike texts rarely meet; there are as many bands as
    let such a pair share none with at most the given chance.
    """
    rows = min(16, max(1, round(np.log(0.42) / np.log(min(threshold, 0.99)))))
    return int(np.ceil(np.log(miss) / np.log1p(-(min(threshold, 0.99) ** rows)))), rows


def _sketches(docs: DataFrame, id_col: str, text_col: str, k: int, bands: int, rows: int) -> DataFrame:
    id_type = docs.schema[id_col].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = [id_col, "n_shingles", "d1", "d2", "bands"]
        for batch in batches:
            for first, end, texts in blocks(texts_of(batch.column(1))):
                words, _, _, _, word_edges = words_of(texts)
                elements, edges = distinct_sets(*shingles_of(words, word_edges, k))
                sizes = np.diff(edges)
                with np.errstate(over="ignore"):
                    one, two = (np.add.reduceat(np.append(mix(elements ^ s), U64(0)), edges[:-1]) * (sizes > 0) for s in seeds(2, 31))
                    got = sketch(elements, edges, bands * rows)
                    key = np.repeat(seeds(bands, 5)[None, :], end - first, axis=0)
                    for r in range(rows):
                        key = mix(key * U64(0x9E3779B97F4A7C15) + got[:, r::rows])
                lists = pa.ListArray.from_arrays(pa.array(np.arange(0, (end - first) * bands + 1, bands), pa.int32()), pa.array(key.reshape(-1).view(np.int64)))
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(first, end - first), pa.array(sizes), pa.array(one.view(np.int64)), pa.array(two.view(np.int64)), lists], names=names)

    return docs.select(id_col, text_col).mapInArrow(run, f"`{id_col}` {id_type}, n_shingles long, d1 long, d2 long, bands array<long>")


def linked(sets: list[np.ndarray], percent: int) -> np.ndarray:
    """Smallest index that each set reaches by links of at least ``percent`` similarity, all pairs compared.

    Only shingles that two sets share can count; their incidence matrix is multiplied in slices.
    """
    n = len(sets)
    sizes = np.array([len(s) for s in sets], dtype=np.int64)
    flat = np.concatenate(sets)
    _, inverse, counts = np.unique(flat, return_inverse=True, return_counts=True)
    owner = np.repeat(np.arange(n), sizes)
    shared = counts[inverse] > 1
    column = (np.cumsum(counts > 1) - 1)[inverse[shared]]
    owner, width = owner[shared], int((counts > 1).sum())
    common = np.zeros((n, n), dtype=np.float32)
    order = np.argsort(column, kind="stable")
    column, owner, step = column[order], owner[order], 4096
    for at in range(0, width, step):
        a, b = np.searchsorted(column, [at, at + step])
        part = np.zeros((n, min(step, width - at)), dtype=np.float32)
        part[owner[a:b], column[a:b] - at] = 1
        common += part @ part.T
    both = common.astype(np.int64)
    link = 100 * both >= percent * (sizes[:, None] + sizes[None, :] - both)
    np.fill_diagonal(link, False)
    root = np.arange(n)
    while True:  # minimum over neighbours, then over the neighbours' own minimum, until settled
        low = np.where(link, root[None, :], n).min(axis=1, initial=n)
        new = np.minimum(root, low)
        new = new[new]
        if (new == root).all():
            return root
        root = new


def _confirm(k: int, percent: int):
    def forest(ids: np.ndarray, texts: Texts) -> pd.DataFrame:
        sets = []
        for _, _, part in blocks(texts):
            words, _, _, _, edges = words_of(part)
            elements, cut = distinct_sets(*shingles_of(words, edges, k))
            sets += [elements[a:b] for a, b in zip(cut[:-1], cut[1:], strict=True)]
        root = linked(sets, percent)
        mine = np.flatnonzero(root != np.arange(len(root)))
        return pd.DataFrame({"u": ids[mine], "v": ids[root[mine]]})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names, held = ["u", "v"], None

        def units(table: pa.Table, last: bool):
            nonlocal held
            keys = np.stack([table[c].to_numpy() for c in ("bucket", "i", "j")])
            edges = np.concatenate([[0], np.flatnonzero((keys[:, 1:] != keys[:, :-1]).any(axis=0)) + 1, [table.num_rows]])
            if not last:
                held = table.slice(edges[-2])
                edges = edges[:-1]
            for a, b in zip(edges[:-1], edges[1:], strict=True):
                if b - a > 1:
                    unit = table.slice(a, b - a).sort_by("rep")
                    got = forest(unit["rep"].to_numpy(), texts_of(unit["text"]))
                    if len(got):
                        yield pa.RecordBatch.from_pandas(got, preserve_index=False)

        for batch in batches:
            if batch.num_rows:
                table = pa.Table.from_batches([batch])
                yield from units(pa.concat_tables([held, table]).combine_chunks() if held is not None else table, False)
        if held is not None and held.num_rows:
            yield from units(held.combine_chunks(), True)
        yield pa.RecordBatch.from_arrays([pa.array([], pa.int64())] * 2, names=names)

    return run


def near_duplicates(docs: DataFrame, k: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Class of every document: ``id_col``, n_shingles, component_id (smallest id reachable), kept.

    Two documents are linked when 100 * common >= percent * union over their k-word shingle sets; classes are the connected
    components.  Ids are integers.  Null and empty texts have no shingles, are linked with nothing and kept.  Rows that
    repeat an id are one node, linked through any of their texts, and each has its row.  A null id is never linked: its
    component_id is null and it is kept.  Ties go to the smaller id; an empty table gives an empty result; other columns are ignored.
    """
    bands, rows = bands_for(percent / 100)
    docs = docs.select(F.col(id_col), F.col(text_col).alias("text"))
    made = stash(_sketches(docs, id_col, "text", k, bands, rows), "sketches")
    ids = F.col(id_col).cast("long").alias("id")
    full = made.where(f"n_shingles > 0 and `{id_col}` is not null").select(ids, "n_shingles", "d1", "d2", "bands")
    same = full.groupBy("d1", "d2", "n_shingles").agg(F.min("id").alias("rep"), F.first("bands").alias("bands"))
    folded = stash(same, "folded")
    # A repeated id ties the sets of its rows together, as does an equal set its ids.
    ties = full.join(folded.select("d1", "d2", "n_shingles", "rep"), ["d1", "d2", "n_shingles"]).where("id <> rep").select(F.col("id").alias("u"), F.col("rep").alias("v"))
    members = folded.select("rep", "n_shingles", F.explode("bands").alias("bucket"))
    found = members.groupBy("bucket").agg(F.count("*").alias("n"), F.sum("n_shingles").alias("size"), F.min("rep").alias("low"), F.max("rep").alias("high"), F.expr("bit_xor(xxhash64(rep))").alias("x")).where("n > 1")
    # Buckets with the same members are one.
    once = found.groupBy("n", "low", "high", "x").agg(F.min("bucket").alias("bucket"), F.min("size").alias("size"))
    parts = F.greatest(F.ceil(F.col("n") / BLOCK_DOCS), F.ceil(F.col("size") / BLOCK_SHINGLES)).cast("int")
    placed = members.join(once.select("bucket", parts.alias("parts")), "bucket").select("bucket", "rep", "parts", F.pmod(F.xxhash64("rep"), "parts").cast("int").alias("part"))
    placed = stash(placed, "members")
    wanted = placed.select("rep").distinct()
    # Sort-merge at every size: a broadcast of small candidate tables would only make small runs differ from large ones.
    texts = docs.select(ids, "text").join(wanted.hint("merge"), F.col("id") == F.col("rep"), "left_semi")
    pairs = F.transform(F.sequence(F.lit(0), F.col("parts") - 1), lambda o: F.struct(F.least("part", o).alias("i"), F.greatest("part", o).alias("j")))
    work = placed.select("bucket", "rep", F.explode(pairs).alias("p")).select("bucket", "rep", "p.i", "p.j")
    work = spread(work.join(texts.hint("merge"), F.col("rep") == F.col("id")).select("bucket", "i", "j", "rep", "text"), "bucket", "i", "j").sortWithinPartitions("bucket", "i", "j")
    links = work.mapInArrow(_confirm(k, percent), "u long, v long")
    classes = components(links.union(ties))
    return made.select(id_col, "n_shingles").join(classes, F.col(id_col) == F.col("node"), "left").select(
        id_col, "n_shingles", F.coalesce("root", F.col(id_col)).cast("long").alias("component_id"), F.coalesce(F.col("root") == F.col(id_col), F.lit(True)).alias("kept")
    )


def keep_one(docs: DataFrame, k: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One document of each class of ``near_duplicates``, the one with the smallest id, with all its columns.

    Of rows that repeat an id one stays; rows with a null id all stay.
    """
    classes = near_duplicates(docs, k, percent, id_col, text_col)
    key = free_name("kept_id", docs)
    kept = classes.where(f"kept and `{id_col}` is not null").groupBy(F.col(id_col).alias(key)).agg(F.count("*").alias("n"))
    kept = stash(kept, "kept")
    out = docs.join(kept.select(key).hint("merge"), F.col(id_col) == F.col(key), "left_semi")
    if not kept.where("n > 1").isEmpty():
        out = out.dropDuplicates([id_col])
    return out.unionByName(docs.where(F.col(id_col).isNull()))
