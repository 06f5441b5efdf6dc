"""Connected components of a graph held in DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import stash, unstash


def _with_smallest(edges: DataFrame) -> DataFrame:
    """Edges (u, v) with m, the smallest v of each u; a hub's is pre-aggregated before any shuffle.

    The join's key on the right is an expression that the optimizer does not know to be the aggregation's, so both sides
    are shuffled for the join and the adaptive skew join may split a hub's edges.
    """
    m = edges.groupBy("u").agg(F.min("v").alias("m")).select((F.col("u").bitwiseXOR(F.lit(1))).alias("k"), "m")
    return edges.join(m.hint("merge"), F.col("u") == F.col("k").bitwiseXOR(F.lit(1))).select("u", "v", "m")


def _large_star(edges: DataFrame) -> DataFrame:
    """Every larger neighbour of a node is tied to the smallest node of that neighbourhood."""
    both = edges.select("u", "v").union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    return _with_smallest(both).where("v > u").select(F.col("v").alias("u"), F.least("u", "m").alias("v"))


def _small_star(edges: DataFrame) -> DataFrame:
    """A node and its smaller neighbours are tied to the smallest of them."""
    tied = _with_smallest(edges).where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return tied.union(edges.groupBy("u").agg(F.min("v").alias("v")))


def components(edges: DataFrame, most_rounds: int = 60) -> DataFrame:
    """(node, root) for every node of ``edges`` (u, v), root being the smallest node that it reaches.

    Alternates large-star and small-star steps, each a join and a pre-aggregated minimum, until the edges no longer
    change; the number of rounds grows with the logarithm of the component size.  Each round's edges are written to the
    shared folder, so a lost executor never recomputes an earlier round, and takes the place of the round before.  Self-loops, repeated edges and an
    empty table are fine; a node without any edge is not in the result.
    """
    now = stash(edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).where("u > v").distinct(), "edges")
    state = None
    for _ in range(most_rounds):
        before, now = now, stash(_small_star(_large_star(now)).distinct(), "edges")
        unstash(before)
        seen = now.agg(F.count("*"), F.sum(F.hash("u", "v").cast("long")), F.sum(F.xxhash64("v", "u").cast("decimal(38,0)"))).first()
        if seen == state:
            break
        state = seen
    else:
        raise RuntimeError("components did not settle")
    return now.select(F.col("u").alias("node"), F.col("v").alias("root")).union(now.select("v", "v").distinct())
