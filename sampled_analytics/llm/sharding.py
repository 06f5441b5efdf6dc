"""Sharding along a Hilbert curve, so that files can be pruned by several columns at once.

Each metadata dimension is quantised to a grid, a row's cell becomes its index on the Hilbert curve, rows are sorted by that
index, and the order is cut into runs of equal length.  A shard then covers a compact region of all dimensions, and the minima
and maxima of each are narrow.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .shared import stash, tasks_of

BITS = 6


def hilbert_index(cells: list[np.ndarray], bits: int) -> np.ndarray:
    """Position on the Hilbert curve of grid points given by one coordinate array per dimension."""
    n = len(cells)
    x = [c.astype(np.uint64) for c in cells]
    one = np.uint64(1)
    for level in range(bits - 1, 0, -1):  # undo the rotations of the larger cells
        bit, low = one << np.uint64(level), (one << np.uint64(level)) - one
        for i in range(n):
            high = (x[i] & bit) != 0
            swap = (x[0] ^ x[i]) & low
            first = np.where(high, x[0] ^ low, x[0] ^ swap)
            x[i] = np.where(high, x[i], x[i] ^ swap)
            x[0] = first
    for i in range(1, n):  # Gray code
        x[i] = x[i] ^ x[i - 1]
    turn = np.zeros_like(x[0])
    for level in range(bits - 1, 0, -1):
        turn = np.where((x[-1] >> np.uint64(level)) & one, turn ^ ((one << np.uint64(level)) - one), turn)
    out = np.zeros_like(x[0])
    for level in range(bits - 1, -1, -1):
        for i in range(n):
            out = (out << one) | (((x[i] ^ turn) >> np.uint64(level)) & one)
    return out


def _name_cells(df: DataFrame, column: str, bits: int) -> Column:
    """Cell of a string column: its range in the sorted order of names, each name a range where cells suffice, else ranges of about equal row counts; null is cell 0.

    The names are never on the driver as a whole, only sums per sorted partition and the first name of each cell.
    """
    spark, cells = df.sparkSession, 2**bits - 1
    counted = df.select(F.col(column).alias("name")).where("name is not null").groupBy("name").count()
    starts = [r["name"] for r in counted.select("name").limit(cells + 1).collect()]
    if len(starts) > cells:
        # written, as a range partitioning need not come out the same twice
        ordered = stash(counted.repartitionByRange(tasks_of(spark), "name").withColumn("part", F.spark_partition_id()), "names")
        sums = sorted((r["part"], r["rows"]) for r in ordered.groupBy("part").agg(F.sum("count").alias("rows")).collect())
        ends = np.cumsum([n for _, n in sums])
        before = spark.createDataFrame([(p, int(e) - n) for (p, n), e in zip(sums, ends, strict=True)], "part int, before long")
        own = F.coalesce(F.sum("count").over(Window.partitionBy("part").orderBy("name").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
        placed = ordered.join(F.broadcast(before), "part").select("name", F.floor((F.col("before") + own) / F.lit(int(ends[-1])) * cells).alias("cell"))
        starts = [r["name"] for r in placed.groupBy("cell").agg(F.min("name").alias("name")).collect()]
    # Code points and UTF-8 bytes sort alike.
    return F.coalesce(F.size(F.filter(F.lit(sorted(starts)).cast("array<string>"), lambda s: s <= F.col(column))), F.lit(0)) if starts else F.lit(0)


def _number_cells(df: DataFrame, column: str, bits: int) -> Column:
    """Cell of a number: how many of the equally spaced quantiles lie below it."""
    q = [i / 2**bits for i in range(1, 2**bits)]
    cuts = df.agg(F.percentile_approx(column, q, 2000).alias("q")).first()["q"] or []
    return F.size(F.filter(F.lit([float(c) for c in cuts]).cast("array<double>"), lambda c: c < F.col(column))) if cuts else F.lit(0)


def hilbert_shards(docs: DataFrame, shards: int = 24, names: tuple[str, ...] = ("lang", "source"), id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Shard and place of every row: ``id_col``, size, text_crc32, hilbert, law, shard, slot, grown_shard.

    Dimensions are the named string columns and the size in bytes.  Shard sizes in rows differ by one at most (law ``rows``).  Equal curve
    indices go by the text's checksum and then the id, which keeps equal texts with equal metadata together; a null text has
    size 8 and the checksum of an empty one.  Ties among repeated rows are placed in any order; null ids and names are values of
    their own.  An empty table gives an empty result.  The driver sees one count per sorted partition.
    """
    spark = docs.sparkSession
    text = F.coalesce(F.col(text_col), F.lit(""))
    rows = docs.select(F.col(id_col), *names, (F.octet_length(text) + 8).cast("long").alias("size"), F.crc32(text).alias("text_crc32"))
    cells = [*(_name_cells(docs, n, BITS) for n in names), _number_cells(rows, "size", BITS)]

    @F.arrow_udf("long")
    def curve(*parts: pa.Array) -> pa.Array:
        return pa.array(hilbert_index([p.to_numpy(zero_copy_only=False) for p in parts], BITS).astype(np.int64))

    order = ["hilbert", "text_crc32", id_col]
    keyed = rows.select(id_col, "size", "text_crc32", curve(*(c.cast("int") for c in cells)).alias("hilbert"))
    ordered = keyed.repartitionByRange(tasks_of(spark), *order).sortWithinPartitions(*order).withColumn("at", F.monotonically_increasing_id())
    ordered = stash(ordered, "ordered")
    counts = sorted((r["part"], r["count"]) for r in ordered.groupBy(F.shiftright("at", 33).alias("part")).count().collect())
    total = sum(n for _, n in counts)
    before = np.concatenate([[0], np.cumsum([n for _, n in counts])])[:-1] if counts else []
    starts = spark.createDataFrame([(p, int(b)) for (p, _), b in zip(counts, before, strict=True)], "part long, before long")
    rank = ordered.join(F.broadcast(starts), F.shiftright("at", 33) == F.col("part")).withColumn("rank", F.col("before") + F.col("at").bitwiseAND(F.lit((1 << 33) - 1)))
    whole, extra = divmod(total, shards)  # the first ``extra`` shards hold one row more
    edge = extra * (whole + 1)
    shard = F.when(F.col("rank") < edge, F.floor(F.col("rank") / (whole + 1))).otherwise(extra + F.floor((F.col("rank") - edge) / max(whole, 1))).cast("int")
    start = F.when(F.col("shard") < extra, F.col("shard") * F.lit(whole + 1)).otherwise(F.col("shard") * F.lit(whole) + extra)
    return rank.withColumn("shard", shard).select(
        id_col, "size", "text_crc32", "hilbert", F.lit("rows").alias("law"), "shard", (F.col("rank") - start).cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard")
    )


def write_shards(docs: DataFrame, path: str, shards: int = 24, id_col: str = "doc_id", **options) -> DataFrame:
    """Write whole rows as one folder per shard, in curve order, and return the ranges of each shard.  Ids must be unique."""
    placed = hilbert_shards(docs, shards, id_col=id_col, **options).select(F.col(id_col).alias("_id"), F.col("shard").alias("_shard"), F.col("slot").alias("_slot"))
    whole = docs.join(placed, F.col(id_col).eqNullSafe(F.col("_id"))).drop("_id")
    whole.repartition(shards, "_shard").sortWithinPartitions("_shard", "_slot").drop("_slot").write.partitionBy("_shard").parquet(path)
    back = docs.sparkSession.read.parquet(path)
    ranged = [c for c, kind in docs.dtypes if kind in ("string", "bigint", "int", "double", "date", "timestamp")]
    return back.groupBy("_shard").agg(F.count("*").alias("rows"), *(f(c).alias(f"{n}_{c}") for c in ranged for n, f in (("min", F.min), ("max", F.max))))
