"""Intermediate tables in the folder that all executors share."""

from __future__ import annotations

import atexit
import contextlib
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_WRITTEN: list[tuple[SparkSession, str]] = []


def free_name(name: str, *taken: DataFrame) -> str:
    """The name, with underscores put before it until no column of the frames has it; letter case does not tell names apart."""
    there = {c.lower() for df in taken for c in df.columns}
    while name.lower() in there:
        name = f"_{name}"
    return name


def shared_folder(spark: SparkSession) -> str:
    """The cluster's ``spark.checkpoint.dir``.

    Only where all tasks run in this one process may a folder of its own stand in; elsewhere other machines could not read it.
    """
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if not folder:
        context = spark.sparkContext
        folder = context.getConf().get("spark.checkpoint.dir") or context.getCheckpointDir()
    if not folder:
        if not spark.sparkContext.master.split("[")[0] == "local":
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        folder = tempfile.mkdtemp(prefix="shared-tables-")
        spark.sparkContext.setCheckpointDir(folder)
    return folder.rstrip("/")


def stash(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` once to the shared folder and go on from the files, with no lineage behind them.

    Column pruning and compression are Parquet's; a lost executor costs only the reads it had under way.
    """
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    _WRITTEN.append((spark, path))
    back = spark.read.schema(df.schema).parquet(path)
    back.stashed_at = path
    return back


def _delete(spark: SparkSession, path: str) -> None:
    target = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)
    _WRITTEN.remove((spark, path))


def unstash(df: DataFrame) -> None:
    """Delete what ``stash`` wrote for exactly this DataFrame, once a later table has taken its place; others are left alone."""
    path = getattr(df, "stashed_at", None)
    if path is not None and (df.sparkSession, path) in _WRITTEN:
        _delete(df.sparkSession, path)


def drop_stashed(spark: SparkSession) -> None:
    """Delete every table that ``stash`` wrote for this session; call it when the results are read."""
    for own, path in list(_WRITTEN):
        if own is spark:
            _delete(own, path)


def _at_exit() -> None:
    for spark in {id(s): s for s, _ in _WRITTEN}.values():
        with contextlib.suppress(Exception):
            drop_stashed(spark)


atexit.register(_at_exit)


def tasks_of(spark: SparkSession) -> int:
    """Partitions to deal rows to, as the session is set."""
    return max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))


def spread(df: DataFrame, *cols) -> DataFrame:
    """Deal rows by key, in a number of tasks that adaptive execution does not shrink below the session's."""
    return df.repartition(tasks_of(df.sparkSession), *cols)
