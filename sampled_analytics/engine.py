"""Front door: tables, plans, runs and comparisons."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from .plans import ir
from .plans.estimators import bounds, weighted
from .plans.lower import to_dataframe
from .plans.rewrite import RULES, Step, plan
from .sources.tables import Catalog


@dataclass(frozen=True)
class Choice:
    """A planned query: the plan as written, as it runs, the rules that led there, and sampler heights in both."""

    written: ir.Rel
    rel: ir.Rel
    trace: tuple[Step, ...]

    def heights(self) -> tuple[list[int], list[int]]:
        return [ir.height(s) for s in ir.samplers(self.written)], [ir.height(s) for s in ir.samplers(self.rel)]


    def bounds(self) -> list[str]:
        """Outputs that only bound the answer: least and greatest values of a sample."""
        return bounds(self.written)


class Engine:
    """``salt`` enters the seeds that are fixed when a query is planned: another salt draws another sample."""

    def __init__(self, spark: SparkSession, catalog: Catalog, rules=RULES, extensions=(), salt: int = 0):
        self.spark, self.catalog, self.rules, self.extensions, self.salt = spark, catalog, rules, extensions, salt

    def table(self, name: str) -> ir.Scan:
        return self.catalog.scan(name)

    def plan(self, rel: ir.Rel, push: bool = True, estimate: bool = True, level: float | None = None) -> Choice:
        """Fix seeds, weight the aggregates over sampled inputs, then move the samplers."""
        written = ir.seeded(rel, self.salt)
        if estimate:
            written = weighted(written, level)
            if level and not any(isinstance(n, ir.Aggregate) and n.level for n in written.walk()):
                raise ValueError("the result shows no weighted aggregate to give an interval for")
        done, trace = plan(written, push, self.rules, self.extensions)
        return Choice(written, done, tuple(trace))

    def run(self, rel: ir.Rel, push: bool = True, estimate: bool = True, level: float | None = None) -> DataFrame:
        """Estimates; with a level also name_lo and name_hi of every sum, count and mean that the result shows."""
        return to_dataframe(self.plan(rel, push, estimate, level).rel, self.catalog.load)

    def exact(self, rel: ir.Rel) -> DataFrame:
        """The same query without its samplers: the baseline of every comparison."""
        return to_dataframe(plan(ir.strip_samplers(rel), False)[0], self.catalog.load)

    def explain(self, rel: ir.Rel) -> str:
        """The plan that runs, one node per line, and the rules applied."""
        return self.describe(self.plan(rel))

    @staticmethod
    def describe(choice: Choice) -> str:

        def lines(node: ir.Rel, depth: int):
            label = type(node).__name__
            if isinstance(node, ir.Sampler):
                label += f" {node.kind} p={node.p:g}" + (f" on {', '.join(node.on)}" if node.on else "") + (f" f={node.f}" if node.kind == "distinct" else "")
            elif isinstance(node, ir.Scan):
                label += f" {node.table}"
            elif isinstance(node, ir.Filter):
                label += " " + " AND ".join(node.conjuncts)
            yield "  " * depth + label
            for c in node.children:
                yield from lines(c, depth + 1)

        return "\n".join([*lines(choice.rel, 0), "rules: " + (" ".join(s.rule for s in choice.trace) or "none")])
