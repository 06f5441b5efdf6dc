"""Approximate nearest neighbours by learned partitions.

On a bounded sample: a neighbour graph, a balanced partition of that graph (neighbours together, parts of near equal
size), and a small classifier that learns to tell a vector's part.  Every vector of the table is put into the part that the classifier finds
likeliest; a query goes to its several likeliest parts, whose vectors are all compared with it exactly.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .shared import spread, stash

#: Vectors of the sample on which graph, partition and classifier are made.
SAMPLE = 10_000
#: Vectors of a part that meet its queries in one unit of work, and queries in one unit.
BLOCK, QUERY_BLOCK = 8192, 2048


def neighbour_graph(x: np.ndarray, k: int) -> np.ndarray:
    """Indices of the k nearest other rows of each row, in blocks."""
    k = min(k, len(x) - 1)
    norms, out = (x * x).sum(axis=1), np.empty((len(x), k), dtype=np.int64)
    for a in range(0, len(x), 1024):
        d = norms[None, :] - 2 * (x[a : a + 1024] @ x.T)
        d[np.arange(len(d)), np.arange(a, a + len(d))] = np.inf
        out[a : a + 1024] = np.argpartition(d, k - 1, axis=1)[:, :k]
    return out


def balanced_partition(x: np.ndarray, graph: np.ndarray, parts: int, slack: float = 1.1, rounds: int = 12) -> np.ndarray:
    """Part of each sample row: seeds apart from each other grow, then rows move to the part most of their neighbours are in.

    A part takes at most ``slack`` times the mean; the rows that want it most go first.
    """
    n, rng = len(x), np.random.default_rng(3)
    most = int(np.ceil(n / parts * slack))
    centre, seeds = np.full(n, np.inf), [int(rng.integers(n))]
    for _ in range(parts - 1):  # each next seed with a chance by its distance from the nearest seed
        centre = np.minimum(centre, ((x - x[seeds[-1]]) ** 2).sum(axis=1))
        total = centre.sum()
        seeds.append(int(rng.choice(n, p=centre / total)) if total > 0 else int(rng.integers(n)))
    means = x[seeds]
    part = np.zeros(n, dtype=np.int64)
    source = np.concatenate([np.repeat(np.arange(n), graph.shape[1]), graph.reshape(-1)])  # links count both ways
    target = np.concatenate([graph.reshape(-1), np.repeat(np.arange(n), graph.shape[1])])
    for step in range(rounds):
        near = (means * means).sum(axis=1)[None, :] - 2 * (x @ means.T)
        want = -near / max(float(near.std()), 1e-9)
        if step:
            votes = np.zeros((n, parts), dtype=np.float32)
            np.add.at(votes, (source, part[target]), 1.0)
            want = want * 0.1 + votes
        room, left, new = np.full(parts, most), np.arange(n), np.full(n, -1, dtype=np.int64)
        while len(left):
            choice = want[left].argmax(axis=1)
            order = left[np.argsort(-want[left, choice], kind="stable")]
            choice = want[order].argmax(axis=1)
            rank = np.empty(len(order), dtype=np.int64)
            by = np.argsort(choice, kind="stable")
            starts = np.searchsorted(choice[by], np.arange(parts))
            rank[by] = np.arange(len(order)) - starts[choice[by]]
            fits = rank < room[choice]
            new[order[fits]] = choice[fits]
            room -= np.bincount(choice[fits], minlength=parts)
            want[:, room <= 0] = -np.inf
            left = order[~fits]
        part = new
        means = np.stack([x[part == p].mean(axis=0) if (part == p).any() else means[p] for p in range(parts)])
    return part


@dataclass
class Router:
    """A softmax classifier over standardised vectors with their squares' sum as a further input."""

    mean: np.ndarray
    scale: float
    hidden: np.ndarray
    weights: np.ndarray
    bias: np.ndarray

    def inputs(self, x: np.ndarray) -> np.ndarray:
        z = np.clip((x - self.mean) / self.scale, -1e15, 1e15)  # beyond that only the direction could matter
        return np.hstack([z, np.tanh(z @ self.hidden)]).astype(np.float32)

    def scores(self, x: np.ndarray) -> np.ndarray:
        return self.inputs(x) @ self.weights + self.bias

    def likeliest(self, x: np.ndarray, many: int) -> np.ndarray:
        s = self.scores(x)
        many = min(many, s.shape[1])
        return np.argsort(-s, axis=1, kind="stable")[:, :many]


def train_router(x: np.ndarray, part: np.ndarray, parts: int, steps: int = 150, rate: float = 0.05) -> Router:
    """Fit by Adam, starting from the parts' means, over a fixed random hidden layer."""
    rng = np.random.default_rng(11)
    mean, scale = x.mean(axis=0), float(x.std()) or 1.0
    router = Router(mean, scale, (rng.normal(size=(x.shape[1], 64)) / np.sqrt(x.shape[1])).astype(np.float32), np.zeros(0), np.zeros(0))
    z = router.inputs(x)
    w, b = np.zeros((z.shape[1], parts), np.float32), np.zeros(parts, np.float32)
    for p in range(parts):
        if (part == p).any():
            w[: x.shape[1], p] = ((x[part == p].mean(axis=0) - mean) / scale).astype(np.float32)
            b[p] = -0.5 * (w[: x.shape[1], p] ** 2).sum()
    m, v, mb, vb = np.zeros_like(w), np.zeros_like(w), np.zeros_like(b), np.zeros_like(b)
    goal = np.zeros((len(x), parts), np.float32)
    goal[np.arange(len(x)), part] = 1
    for t in range(1, steps + 1):
        s = z @ w + b
        p = np.exp(s - s.max(axis=1, keepdims=True))
        pull = (p / p.sum(axis=1, keepdims=True) - goal) / len(x)
        g, gb = z.T @ pull + 1e-4 * w, pull.sum(axis=0)
        m, v, mb, vb = 0.9 * m + 0.1 * g, 0.99 * v + 0.01 * g * g, 0.9 * mb + 0.1 * gb, 0.99 * vb + 0.01 * gb * gb
        a, c = 1 - 0.9**t, 1 - 0.99**t
        w, b = w - rate * (m / a) / (np.sqrt(v / c) + 1e-8), b - rate * (mb / a) / (np.sqrt(vb / c) + 1e-8)
    router.weights, router.bias = w, b
    return router


def usable(vector: Column) -> Column:
    """Neither null nor empty nor zero, and every component a finite number."""
    finite = lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < float("inf"))
    return F.coalesce((F.size(vector) > 0) & F.forall(vector, finite) & F.exists(vector, lambda v: v != 0), F.lit(False))


def _matrix(column: pa.Array, width: int | None = None) -> np.ndarray:
    """Vectors as rows; with a width, shorter ones are filled up with zeros and longer ones end there, which only routes look at."""
    flat, sizes = column.flatten().to_numpy(zero_copy_only=False), column.value_lengths().to_numpy()
    if len(sizes) and (sizes == (width or sizes[0])).all():
        return flat.reshape(len(column), -1)
    out, at = np.zeros((len(sizes), width or 0), dtype=flat.dtype), np.cumsum(sizes) - sizes
    for i, (a, n) in enumerate(zip(at.tolist(), np.minimum(sizes, out.shape[1]).tolist(), strict=True)):
        out[i, :n] = flat[a : a + n]
    return out


def probes_for(router: Router, x: np.ndarray, recall: float, neighbours: int = 10) -> int:
    """Fewest parts to probe so that the wanted share of the rows' nearest neighbours among themselves is found."""
    if len(x) < 2:
        return 1
    cell = router.likeliest(x, 1)[:, 0]
    ranks = np.argsort(router.likeliest(x, len(router.bias)), axis=1)  # place of each part in each row's order
    near = neighbour_graph(x, neighbours)
    needed = np.take_along_axis(ranks, cell[near], axis=1).reshape(-1) + 1
    return int(np.quantile(needed, recall, method="higher"))


def fit(vectors: DataFrame, width: int, count: int, recall: float, parts: int | None = None, neighbours: int = 12) -> tuple[Router, int]:
    """Router for ``count`` vectors, and how many parts a query has to probe.

    About ``SAMPLE`` different vectors are drawn by a hash of what they hold; a fifth of them only measures recall against brute force.  Without a number
    of parts it grows with the root of the count, up to an eighth of the sample.
    """
    share = min(1.0, SAMPLE / max(count, 1))
    drawn = vectors.where(F.pmod(F.xxhash64(F.lit(8), "v"), F.lit(1_000_003)) < share * 1_000_003)
    got = drawn.select(F.col("v").cast("array<float>").alias("x")).distinct().select("x", F.xxhash64("x").alias("order")).toArrow().sort_by("order")
    x = _matrix(got["x"].combine_chunks(), width).astype(np.float64) if got.num_rows else np.zeros((1, width))
    x = np.clip(np.nan_to_num(x), -1e30, 1e30)
    apart = np.arange(len(x)) % 5 == 4
    own, held = (x[~apart], x[apart]) if apart.sum() > 1 else (x, x)
    parts = max(1, min(parts or int(np.sqrt(count) / 6) + 1, SAMPLE // 8, len(own)))
    graph = neighbour_graph(own, neighbours) if len(own) > 1 else np.zeros((1, 1), np.int64)
    router = train_router(own, balanced_partition(own, graph, parts), parts)
    return router, probes_for(router, held, recall)


def nearest(embeddings: DataFrame, queries: Column, k: int = 10, recall: float = 0.95, parts: int | None = None, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """The k nearest of each query row found: query_id, rank, vec_id, score (Euclidean distance in double precision).

    ``queries`` selects the query rows; every other usable row is a candidate of each.  A query looks into as many parts as reach ``recall`` on vectors
    held out of the fit, and into further ones, likeliest first, until they hold k candidates.  Inside a part nothing is left out.  Nearest first, ties to the smaller
    id.  Vectors that are null, empty, zero or hold null or non-finite components take no part, nor do null ids; vectors of different lengths have no distance, so
    each length is searched by itself.  A row that repeats an id is a candidate of its own, but no row is a candidate of a query with its
    own id.  With fewer candidates than k in the whole table all of them are returned.

    A part of any size is dealt out in blocks of bounded size, each with every query that probes it; each block returns its k
    best per query, and the k best of those are kept.
    """
    spark = embeddings.sparkSession
    rows = embeddings.select(F.col(id_col).cast("long").alias("id"), F.col(vector_col).cast("array<double>").alias("v"), F.coalesce(queries, F.lit(False)).alias("q")).where(usable(F.col("v")) & F.col("id").isNotNull())
    rows = rows.withColumn("width", F.size("v"))
    common = rows.groupBy("width").count().orderBy(F.desc("count"), "width").first()
    if common is None:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    width = common["width"]
    router, probed = fit(rows, width, common["count"], recall, parts)

    @F.arrow_udf("int")
    def part_of(column: pa.Array) -> pa.Array:
        return pa.array(router.likeliest(_matrix(column, width), 1)[:, 0], pa.int32())

    routed = stash(rows.withColumn("part", part_of("v")), "routed")
    # One row per length and part: a table of lengths times at most an eighth of the sample.
    sizes = routed.groupBy("width", "part").agg(F.count("*").alias("rows"))
    counted = {(r["width"], r["part"]): r["rows"] for r in sizes.collect()}
    holds: dict[int, np.ndarray] = {}
    for (w, p), n in counted.items():
        holds.setdefault(w, np.zeros(len(router.bias), dtype=np.int64))[p] = n

    @F.arrow_udf("array<int>")
    def routes(column: pa.Array, own: pa.Array) -> pa.Array:
        order = router.likeliest(_matrix(column, width), len(router.bias))
        there = np.stack([holds[w] for w in column.value_lengths().to_pylist()]) if len(column) else np.zeros((0, len(router.bias)), np.int64)
        short = np.cumsum(np.take_along_axis(there, order, axis=1), axis=1) < k + own.to_numpy(zero_copy_only=False)[:, None]
        many = np.minimum(np.maximum(probed, short.sum(axis=1) + 1), len(router.bias))
        taken = order[np.arange(len(router.bias)) < many[:, None]]
        return pa.ListArray.from_arrays(pa.array(np.append(0, np.cumsum(many)), pa.int32()), pa.array(taken, pa.int32()))

    base = routed.select("id", "v", "width", "part")
    of_part = F.broadcast(spark.createDataFrame([(w, p, -(-n // BLOCK)) for (w, p), n in counted.items()], "width int, part int, blocks int"))
    held = base.join(of_part, ["width", "part"]).select("width", "part", F.pmod(F.xxhash64("id", "v"), F.col("blocks")).cast("int").alias("block"), F.lit(0).alias("side"), "id", "v")
    # Rows of a query's own id are no candidates; ids that repeat are few.
    again = routed.groupBy("id").agg(F.count("*").alias("own"), F.max("q").alias("asks")).where("asks and own > 1").select("id", "own")
    asked = routed.where("q").select("id", "v", "width").join(again, "id", "left")
    asked = asked.select("id", "v", "width", F.explode(routes("v", F.coalesce("own", F.lit(1)))).alias("part")).join(of_part, ["width", "part"])
    asked = asked.select("width", "part", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("block"), F.lit(1).alias("side"), "id", "v")
    work = spread(held.unionByName(asked), "width", "part", "block").sortWithinPartitions("width", "part", "block", "side")

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, ids, found, ask_ids, ask = None, [], [], [], []

        def answers():
            if not (ids and ask):
                return
            base_id, x, q_id, q = np.concatenate(ids), np.concatenate(found), np.concatenate(ask_ids), np.concatenate(ask)
            # Seen from the block's middle numbers are small, so that products lose little; how little is bounded, and what the bound cannot tell apart is
            # measured directly.
            with np.errstate(all="ignore"):
                middle = np.nan_to_num(x.mean(axis=0))
                near_x, norms = x - middle, ((x - middle) ** 2).sum(axis=1)
                for a in range(0, len(q), 256):
                    some, own = q[a : a + 256], q_id[a : a + 256]
                    length = ((some - middle) ** 2).sum(axis=1)
                    rough = norms[None, :] - 2 * ((some - middle) @ near_x.T) + length[:, None]
                    unsure = 8 * (x.shape[1] + 8) * np.finfo(float).eps * (norms[None, :] + length[:, None]) + 1e-290
                    low, high = np.where(np.isfinite(rough), rough - unsure, -np.inf), np.where(np.isfinite(rough), rough + unsure, np.inf)
                    itself = own[:, None] == base_id[None, :]
                    high[itself] = np.inf
                    many = min(k, len(x))
                    edge = np.partition(high, many - 1, axis=1)[:, many - 1]
                    out = ([], [], [])
                    for i in range(len(some)):
                        near = np.flatnonzero((low[i] <= edge[i]) & ~itself[i])
                        d = np.sqrt(((x[near] - some[i]) ** 2).sum(axis=1))
                        best = np.lexsort((base_id[near], d))[:k]
                        out[0].append(np.full(len(best), own[i]))
                        out[1].append(base_id[near][best])
                        out[2].append(d[best])
                    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in out], names=["query_id", "vec_id", "score"])

        for batch in batches:
            if not batch.num_rows:
                continue
            unit = np.stack([batch.column(c).to_numpy() for c in ("width", "part", "block")])
            side, who = batch.column("side").to_numpy(), batch.column("id").to_numpy()
            edges = np.concatenate([[0], np.flatnonzero((np.diff(unit, axis=1) != 0).any(axis=0)) + 1, [batch.num_rows]])
            for a, b in zip(edges[:-1].tolist(), edges[1:].tolist(), strict=True):
                if (now := tuple(unit[:, a])) != key:
                    yield from answers()
                    key, ids, found, ask_ids, ask = now, [], [], [], []
                is_query, x = side[a:b] == 1, _matrix(batch.column("v").slice(a, b - a))
                if (~is_query).any():
                    ids.append(who[a:b][~is_query])
                    found.append(x[~is_query])
                if is_query.any():
                    ask_ids.append(who[a:b][is_query])
                    ask.append(x[is_query])
                if sum(map(len, ask_ids)) >= QUERY_BLOCK:  # queries come after all of the block's vectors
                    yield from answers()
                    ask_ids, ask = [], []
        yield from answers()

    hits = work.mapInArrow(search, "query_id long, vec_id long, score double")
    # Each task keeps its own k best of a query before the shuffle.
    place = F.row_number().over(Window.partitionBy("query_id").orderBy("score", "vec_id"))
    return hits.withColumn("rank", place).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
