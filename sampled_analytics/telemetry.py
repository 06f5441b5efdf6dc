"""What runs cost and how samplers behave, read from Spark's own counters."""

from __future__ import annotations

import time
import uuid
from collections.abc import Callable, Sequence
from dataclasses import asdict, dataclass

import pyarrow as pa
from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from .engine import Choice
from .functions.hashing import stratum_hash
from .plans import ir
from .plans.lower import to_dataframe
from .sources.tables import drain
from .workload import script_size


@dataclass
class Cost:
    latency_s: float
    compute_s: float
    bytes_read: int
    bytes_written: int
    tasks: int


def measure(spark: SparkSession, action: Callable[[], object]) -> Cost:
    """Latency, summed task time, bytes read and written with shuffles, and tasks of what ``action`` runs.

    Counters come from the live status store, which is there without a user interface or an event log.
    """
    context, group = spark.sparkContext, f"measured-{uuid.uuid4().hex}"
    context.setJobGroup(group, group)
    began = time.perf_counter()
    try:
        action()
    finally:
        context.setLocalProperty("spark.jobGroup.id", None)
    took = time.perf_counter() - began
    tracker, store = context.statusTracker(), context._jsc.sc().statusStore()
    context._jsc.sc().listenerBus().waitUntilEmpty(10_000)
    cost = Cost(took, 0.0, 0, 0, 0)
    for job in tracker.getJobIdsForGroup(group):
        info = tracker.getJobInfo(job)
        for stage in info.stageIds if info else ():
            data = _stage(store, stage)
            if data is not None:
                cost.compute_s += data.executorRunTime() / 1000
                cost.bytes_read += data.inputBytes() + data.shuffleReadBytes()
                cost.bytes_written += data.outputBytes() + data.shuffleWriteBytes()
                cost.tasks += data.numCompleteTasks()
    return cost


def _stage(store, stage: int):
    try:
        return store.lastStageAttempt(stage)
    except Exception:  # a stage that was skipped has no attempt
        return None


def _physical(df: DataFrame):
    """The physical plan, as it stands before the adaptive execution changes it."""
    plan = df._jdf.queryExecution().executedPlan()
    return plan.initialPlan() if plan.getClass().getSimpleName() == "AdaptiveSparkPlanExec" else plan


def _below(plan) -> list:
    kids = plan.children()
    return [kids.apply(i) for i in range(kids.size())]


def exchanges(df: DataFrame) -> int:
    """Shuffles and broadcasts that the physical plan makes; one that is used again counts once."""

    def count(plan) -> int:
        return plan.getClass().getSimpleName().endswith("ExchangeExec") * (not plan.getClass().getSimpleName().startswith("Reused")) + sum(map(count, _below(plan)))

    return count(_physical(df))


def passes(df: DataFrame) -> int:
    """Task passes on the longest path from a leaf: one more than the exchanges on it."""

    def deepest(plan) -> int:
        return plan.getClass().getSimpleName().endswith("ExchangeExec") + max(map(deepest, _below(plan)), default=0)

    return 1 + deepest(_physical(df))


def operator_height(df: DataFrame) -> int:
    """Levels of the physical plan, by its indentation."""
    text = df._jdf.queryExecution().executedPlan().toString()
    return 1 + max((len(line) - len(line.lstrip(" :+-*")) for line in text.splitlines() if line.strip()), default=0) // 3


def task_heights(engine, rel: ir.Rel) -> list[int]:
    """For each sampler of the planned query the task pass that it runs in, counted along the longest path below it."""
    planned = engine.plan(rel).rel
    return [passes(to_dataframe(s.child, engine.catalog.load)) for s in ir.samplers(planned)]


def rows_into(engine, sampler: ir.Sampler) -> DataFrame:
    """The number ``n`` of rows that reach a sampler where it stands."""
    return to_dataframe(sampler.child, engine.catalog.load).agg(F.count("*").alias("n"))


def sampler_rows(engine, choice: Choice) -> list[tuple[int, int]]:
    """Rows into and out of each sampler of a planned query, in the order of the plan; all are counted in one run."""
    parts = []
    for i, s in enumerate(ir.samplers(choice.rel)):
        for side, rel in enumerate((s.child, s)):
            parts.append(to_dataframe(rel, engine.catalog.load).agg(F.count("*").alias("n")).select(F.lit(i).alias("i"), F.lit(side).alias("side"), "n"))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionAll(p)
    found = {(r.i, r.side): r.n for r in out.collect()}
    return [(found[i, 0], found[i, 1]) for i in range(len(parts) // 2)]


def sketch_memory(df: DataFrame, on: Sequence[str], error: float = 1e-4) -> DataFrame:
    """Per task the rows, largest number of entries and bytes of the distinct sampler's counter."""
    from .operators.sketch import LossyCounter

    def run(batches):
        from pyspark import TaskContext

        counter, rows = LossyCounter(error), 0
        for batch in batches:
            rows += batch.num_rows
            counter.ranks(batch.column(0).to_numpy())
        yield pa.RecordBatch.from_pydict({"task": [TaskContext.get().partitionId()], "rows": [rows], "entries": [counter.most_entries], "bytes": [counter.bytes()]})

    return df.select(stratum_hash(df, on).alias("k")).mapInArrow(run, "task long, rows long, entries long, bytes long")


def selectivity(df: DataFrame, operator: Callable[[DataFrame], DataFrame]) -> tuple[int, int]:
    """Rows into and out of an operator, both counted in the one pass that runs it."""
    before, after = Observation(), Observation()
    drain(operator(df.observe(before, F.count(F.lit(1)).alias("n"))).observe(after, F.count(F.lit(1)).alias("n")))
    return before.get["n"], after.get["n"]


def sampler_rate(spark: SparkSession, scan: DataFrame, operator: Callable[[DataFrame], DataFrame], bytes_in: int, runs: int = 3, most_times: int = 16) -> dict[str, float | None]:
    """Megabits per second through an operator in one task: bytes over the task time that it adds to a bare scan, summed over tasks.

    The input is repeated until the time added is clearly more than what equal runs differ by.  If it never is, there is no rate, only a bound: ``at_least``.
    """

    def spent(df: DataFrame) -> list[float]:
        return sorted(measure(spark, lambda: drain(df)).compute_s for _ in range(runs))

    times = 1
    while True:
        rows = scan
        for _ in range(times - 1):
            rows = rows.unionAll(scan)
        bare, loaded = spent(rows), spent(operator(rows))
        noise = max(bare[-1] - bare[0], loaded[-1] - loaded[0], 1e-3)
        own = loaded[0] - bare[0]
        if own > 2 * noise or times >= most_times:
            break
        times *= 2
    megabits = bytes_in * times * 8 / 1e6
    return {"scan_s": bare[0], "with_operator_s": loaded[0], "mbps": megabits / own if own > 2 * noise else None, "at_least": megabits / max(own + noise, noise)}


SAMPLER_RUNS = (
    "run_id string, job_id string, day date, kind string, p double, f int, on array<string>, n_in long, n_out long, in_width int, out_width int, logical_height int, planned_height int, weight boolean, seed long"
)
JOB_RUNS = ("run_id string, job_id string, day date, n_logical int, n_physical int, selects int, lines int, chars int, latency_s double, compute_s double, bytes_read long, bytes_written long, tasks long")


def record(spark: SparkSession, job_id: str, day, choice: Choice, text: str, cost: Cost, rows_through: Sequence[tuple[int, int]] | None = None) -> tuple[DataFrame, DataFrame]:
    """A run as rows of ``sampler_runs`` and ``job_runs``; ``rows_through``: rows into and out of each sampler."""
    run = uuid.uuid4().hex
    written, planned = ir.samplers(choice.written), ir.samplers(choice.rel)
    rows = []
    for i, s in enumerate(planned):
        above = written[min(i, len(written) - 1)]
        rows.append((run, job_id, day, s.kind, s.p, s.f, list(s.on), *(rows_through[i] if rows_through else (None, None)), len(s.child.columns), len(s.columns), ir.height(above), ir.height(s), bool(s.weight), s.seed))
    selects, lines, chars = script_size(text)
    job = [(run, job_id, day, len(written), len(planned), selects, lines, chars, *asdict(cost).values())]
    return spark.createDataFrame(rows, SAMPLER_RUNS), spark.createDataFrame(job, JOB_RUNS)


def summarise(runs: DataFrame, by: Sequence[str], value: str) -> DataFrame:
    """Median, least, greatest and mean of repeated runs."""
    v = F.col(value)
    return runs.groupBy(*by).agg(F.count("*").alias("runs"), F.median(v).alias("median"), F.min(v).alias("least"), F.max(v).alias("most"), F.avg(v).alias("mean"))
