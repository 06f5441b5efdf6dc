"""Estimates from weighted samples, with their confidence intervals.

A row's weight is the inverse of its chance, so weighted sums are unbiased for any sampler here.  Variances differ: rows of uniform and
distinct samples are kept one by one, those of a universe sample in whole values, which are the units of its variance.
"""

from __future__ import annotations

import dataclasses
import re
from collections.abc import Sequence
from statistics import NormalDist

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..operators.ranks import running_sum
from . import ir
from .keys import covers, infer_keys


def _drawn(rel: ir.Rel) -> list[list[ir.Sampler]]:
    """Samplers whose weights reach the node, those that decide alike together.

    Universe samplers with one seed on columns that joins make one keep the same values: a row passes all of them if it passes the one of the lowest rate.
    """
    equal, found = ir.EqualColumns(rel), {}
    for i, s in enumerate(s for s in ir.samplers(rel) if s.weight and s.weight in rel.columns):
        alike = (s.seed, s.family, tuple(equal.of(c) for c in s.on)) if s.kind == "universe" and s.seed is not None else (i,)
        group = found.setdefault(alike, [])
        if all(s.weight != o.weight for o in group):
            group.append(s)
    return list(found.values())


def sample_weights(rel: ir.Rel) -> list[str]:
    """SQL of the independent weights that reach the node."""
    return [f"`{g[0].weight}`" if len(g) == 1 else f"greatest({', '.join(f'`{s.weight}`' for s in g)})" for g in _drawn(rel)]


def _unit(rel: ir.Rel, columns: Sequence[str]) -> tuple[str, ...] | None:
    """The columns of a universe sampler as they are called at the node."""
    equal = ir.EqualColumns(rel)
    there = [next((c for c in rel.columns if equal.of(c) == equal.of(o)), None) for o in columns]
    return None if None in there else tuple(there)


def _multiplied(rel: ir.Rel, sampler: ir.Sampler) -> bool:
    """Whether a join above the sampler may give one of its rows several partners."""
    if rel is sampler or not any(n is sampler for n in rel.walk()):
        return False
    if isinstance(rel, ir.Join) and rel.how not in ("left_semi", "left_anti"):
        here = any(n is sampler for n in rel.left.walk())
        other, columns = (rel.right, [r for _, r in rel.pairs]) if here else (rel.left, [x for x, _ in rel.pairs])
        if not covers(frozenset(columns), infer_keys(other)):
            return True
    return any(_multiplied(c, sampler) for c in rel.children)


def _estimated(node: ir.Aggregate, level: float | None) -> ir.Aggregate:
    groups = _drawn(node.child)
    whole = [g for g in groups if g[0].kind == "universe"]
    only = whole[0] if len(groups) == len(whole) == 1 else None
    unit = _unit(node.child, only[0].on) if only else None
    aggs = []
    for a in node.aggs:
        if a.fn == "count_distinct":
            equal = ir.EqualColumns(node.child)
            counted = {equal.of(c) for c in ir.names_in(a.arg or "", node.child.columns)}
            if not only or counted != {equal.of(c) for c in only[0].on} or not re.fullmatch(r"[\w`,\s()]+", a.arg):
                raise ValueError(f"{a.name}: distinct values can be estimated from a universe sample of the columns counted")
            a = dataclasses.replace(a, fn="distinct_universe")
        aggs.append(a)
    weights = sample_weights(node.child)
    if len(weights) == 1 and weights[0].strip("`") in node.child.columns:
        node = dataclasses.replace(node, aggs=tuple(aggs), weight=weights[0].strip("`"))
    else:
        node = dataclasses.replace(node, aggs=tuple(aggs), child=node.child.extend(_weight=" * ".join(weights)), weight="_weight")
    if level:
        if len(groups) > 1 or (whole and unit is None):
            raise ValueError("an interval needs one sampler, or one pair of universe samplers, and its columns in the aggregate's input")
        if not whole and _multiplied(node.child, groups[0][0]):
            raise ValueError("a join gives a sampled row several partners, which share its chance; sample above the join, or by whole values")
        node = dataclasses.replace(node, level=level, unit=unit or (), rate=min(s.p for s in only) if only else None)
    return node


def weighted(rel: ir.Rel, level: float | None = None) -> ir.Rel:
    """Every aggregate over a sampled input estimates the whole: weights of independent samplers multiply.

    With a level, the aggregates that the result shows get the ends of their intervals as further columns.
    """
    shown = level if isinstance(rel, (ir.Filter, ir.Sort, ir.Limit)) else None
    over = isinstance(rel, ir.Aggregate) and not rel.weight
    rel = rel.with_children([weighted(c, shown) for c in rel.children])
    if over and _drawn(rel.child):
        return _estimated(rel, level)
    return rel


def bounds(rel: ir.Rel) -> list[str]:
    """Outputs that are no estimates: the least and greatest values of a sample only bound those of the whole."""
    return [a.name for n in rel.walk() if isinstance(n, ir.Aggregate) and (n.weight or ir.samplers(n.child)) for a in n.aggs if a.fn in ("min", "max")]


def _terms(x: str, weight: str, unit: Sequence[str] | None) -> tuple[Column, Column]:
    w, v = F.col(weight), F.expr(x).cast("double")
    return F.sum(v * w), F.sum(w * (w - 1) * v * v)


def with_intervals(df: DataFrame, groups: Sequence[str], sums: dict[str, str], weight: str, level: float = 0.95, unit: Sequence[str] | None = None, p: float | None = None) -> DataFrame:
    """Sums (name -> SQL; ``1`` for a count) per group with name_lo and name_hi at the level.

    unit: the sampled columns of a universe sample, whose rate is ``p``; rows of one value are then one draw, which takes a second aggregation.
    """
    z = NormalDist().inv_cdf(0.5 + level / 2)
    if unit:
        inner = df.groupBy(*groups, *(c for c in unit if c not in groups)).agg(*(F.sum(F.expr(x).cast("double") * F.col(weight)).alias(f"_{n}") for n, x in sums.items()))
        made = [c for n in sums for c in (F.sum(f"_{n}").alias(n), (F.sum(F.col(f"_{n}") ** 2) * (1 - p)).alias(f"_v_{n}"))]
        out = inner.groupBy(*groups).agg(*made)
    else:
        made = [c for n, x in sums.items() for t, v in [_terms(x, weight, unit)] for c in (t.alias(n), v.alias(f"_v_{n}"))]
        out = df.groupBy(*groups).agg(*made)
    half = lambda n: F.lit(z) * F.sqrt(F.col(f"_v_{n}"))
    return out.select(*groups, *(c for n in sums for c in (F.col(n), (F.col(n) - half(n)).alias(f"{n}_lo"), (F.col(n) + half(n)).alias(f"{n}_hi"))))


def mean_with_interval(df: DataFrame, groups: Sequence[str], name: str, x: str, weight: str, level: float = 0.95) -> DataFrame:
    """Ratio estimate of a mean; its variance by linearisation, for rows kept one by one."""
    z = NormalDist().inv_cdf(0.5 + level / 2)
    w, v = F.col(weight), F.expr(x).cast("double")
    w = F.when(v.isNotNull(), w)
    s = df.groupBy(*groups).agg(F.sum(w).alias("_n"), F.sum(w * v).alias("_t"), F.sum(w * (w - 1)).alias("_a"), F.sum(w * (w - 1) * v).alias("_b"), F.sum(w * (w - 1) * v * v).alias("_c"))
    m = F.col("_t") / F.col("_n")
    half = F.lit(z) * F.sqrt(F.greatest(F.col("_c") - 2 * m * F.col("_b") + m * m * F.col("_a"), F.lit(0.0))) / F.col("_n")
    return s.select(*groups, m.alias(name), (m - half).alias(f"{name}_lo"), (m + half).alias(f"{name}_hi"))


def distinct_values(df: DataFrame, on: Sequence[str], p: float, groups: Sequence[str] = ()) -> DataFrame:
    """Estimated number of distinct values of a universe sample's own columns."""
    return df.groupBy(*groups).agg((F.count_distinct(*on) / F.lit(p)).alias("distinct_values"))


def weighted_quantile(df: DataFrame, groups: Sequence[str], x: str, weight: str, q: float, name: str = "quantile") -> DataFrame:
    """Smallest value at which the cumulative weight reaches a share q of the group's.

    Equal values are added up first, and the running total goes by ranges of values, so a large group is not one task's.
    """
    per = df.where(F.col(x).isNotNull()).groupBy(*groups, x).agg(F.sum(weight).alias("_w"))
    run = running_sum(per, groups, x, "_w", "_all", "_run")
    return run.where(F.col("_run") >= F.col("_all") * q).groupBy(*groups).agg(F.min(x).alias(name))
