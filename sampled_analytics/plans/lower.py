"""From plans to DataFrames; everything below that is left to the SQL optimizer."""

from __future__ import annotations

from collections.abc import Callable
from statistics import NormalDist

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..operators import samplers
from . import ir

_HOW = {"inner": "inner", "left": "left", "right": "right", "full": "full", "left_semi": "left_semi", "left_anti": "left_anti"}


def aggregate_column(a: ir.Agg, weight: str | None = None) -> Column:
    """An aggregate as a column; with a weight, its estimate for the whole table."""
    x = F.expr(a.arg) if a.arg and a.arg != "*" else F.lit(1)
    if a.where:
        x = F.when(F.expr(a.where), x)
    if not weight:
        plain = {"count": F.count, "sum": F.sum, "avg": F.avg, "min": F.min, "max": F.max, "count_distinct": F.count_distinct, "var": F.var_samp, "stddev": F.stddev_samp}
        return plain[a.fn](x).alias(a.name)
    w = F.col(weight)
    there = F.when(x.isNotNull(), w)
    mean = F.sum(x * w) / F.sum(there)
    spread = F.sum(x * x * w) / F.sum(there) - mean * mean
    # the divisor of a sample's variance, for the estimated number of rows
    spread = spread * F.sum(there) / (F.sum(there) - 1)
    made = {"distinct_universe": lambda: F.count_distinct(x) * F.max(w), "count": lambda: F.coalesce(F.sum(there), F.lit(0.0)), "sum": lambda: F.sum(x * w), "avg": lambda: mean, "min": lambda: F.min(x), "max": lambda: F.max(x), "var": lambda: spread, "stddev": lambda: F.sqrt(F.greatest(spread, F.lit(0.0)))}
    if a.fn not in made:
        raise ValueError(f"{a.fn} of {a.name} cannot be estimated from a weighted sample")
    return made[a.fn]().alias(a.name)


def with_estimates(df: DataFrame, rel: ir.Aggregate) -> DataFrame:
    """A weighted aggregate with the ends of its intervals, from the estimated variance and the normal distribution.

    Rows that are kept one by one add w (w - 1) x^2 each.  Where whole values of ``unit`` were kept at a rate, the rows of a value are one draw: they are
    added up first, and each value's total t adds (1 - rate) t^2.  A mean is a ratio of two totals, linearised.
    """
    z, w = NormalDist().inv_cdf(0.5 + rel.level / 2), F.col(rel.weight)
    plain = [a for a in rel.aggs if a.fn not in ir.WITH_INTERVALS]
    parts: list[Column] = []
    for i, a in enumerate(rel.aggs):
        x = F.expr(a.arg) if a.arg and a.arg != "*" else F.lit(1)
        there = x.isNotNull() & F.expr(a.where) if a.where else x.isNotNull()
        value = F.when(there, F.lit(1.0) if a.fn == "count" else x.cast("double")).otherwise(0.0)
        one = F.when(there, 1.0).otherwise(0.0)
        if a.fn not in ir.WITH_INTERVALS:
            continue
        parts += [value.alias(f"_x{i}"), one.alias(f"_n{i}")]
    rows = df.select("*", *parts)
    totals = [i for i, a in enumerate(rel.aggs) if a.fn in ir.WITH_INTERVALS]
    if rel.unit:
        if bad := [a.name for a in plain if a.fn not in ("min", "max")]:
            raise ValueError(f"{bad} have no place beside intervals of whole values")
        inner = [c for i in totals for c in (F.sum(w * F.col(f"_x{i}")).alias(f"_x{i}"), F.sum(w * F.col(f"_n{i}")).alias(f"_n{i}"))]
        rows = rows.groupBy(*rel.groups, *(c for c in rel.unit if c not in rel.groups)).agg(*inner, *(aggregate_column(a, rel.weight) for a in plain))
        by, spread = F.lit(1.0), F.lit(1 - rel.rate)
        plain_now = [{"min": F.min, "max": F.max}[a.fn](a.name).alias(a.name) for a in plain]
    else:
        by, spread = w, w * (w - 1)
        plain_now = [aggregate_column(a, rel.weight) for a in plain]
    made = []
    for i in totals:
        x, n = F.col(f"_x{i}"), F.col(f"_n{i}")
        made += [F.sum(by * x).alias(f"_t{i}"), F.sum(by * n).alias(f"_c{i}"), F.sum(spread * x * x).alias(f"_xx{i}"), F.sum(spread * x * n).alias(f"_xn{i}"), F.sum(spread * n * n).alias(f"_nn{i}")]
    summed = rows.groupBy(*rel.groups).agg(*made, *plain_now)
    out, ends = {a.name: F.col(a.name) for a in plain}, []
    for i in totals:
        a, t, n, xx, xn, nn = rel.aggs[i], *(F.col(f"_{k}{i}") for k in ("t", "c", "xx", "xn", "nn"))
        if a.fn == "avg":
            estimate = F.when(n > 0, t / n)
            half = F.when(n > 0, F.sqrt(F.greatest(xx - 2 * estimate * xn + estimate * estimate * nn, F.lit(0.0))) / n)
        else:
            estimate, half = (t if a.fn == "count" else F.when(n > 0, t)), F.sqrt(xx)
        out[a.name] = estimate.alias(a.name)
        ends += [(estimate - z * half).alias(f"{a.name}_lo"), (estimate + z * half).alias(f"{a.name}_hi")]
    return summed.select(*rel.groups, *(out[a.name] for a in rel.aggs), *ends)


def to_dataframe(rel: ir.Rel, table: Callable[[str], DataFrame]) -> DataFrame:
    """``table`` gives a base table by name."""
    kids = [to_dataframe(c, table) for c in rel.children]
    match rel:
        case ir.Scan():
            return table(rel.table).select(*rel.names)
        case ir.Project():
            return kids[0].select(*(F.expr(sql).alias(n) for n, sql in rel.items))
        case ir.Filter():
            df = kids[0]
            for c in rel.conjuncts:
                df = df.where(c)
            return df
        case ir.Join():
            left, right = kids
            if not rel.pairs and not rel.residual:
                return left.crossJoin(right)
            on = [left[x] == right[r] for x, r in rel.pairs]
            if rel.residual:
                on.append(F.expr(rel.residual))
            right = right.hint(rel.hint) if rel.hint else right
            return left.join(right, on, _HOW[rel.how])
        case ir.Aggregate():
            if rel.level:
                return with_estimates(kids[0], rel)
            grouped = kids[0].groupBy(*rel.groups)
            return grouped.agg(*(aggregate_column(a, rel.weight) for a in rel.aggs))
        case ir.Dedup():
            return kids[0].select(*rel.cols).distinct()
        case ir.SetOp():
            left, right = kids
            return {"union_all": left.unionAll, "union": lambda o: left.unionAll(o).distinct(), "intersect": left.intersect, "intersect_all": left.intersectAll, "except": left.subtract, "except_all": left.exceptAll}[rel.kind](right)
        case ir.WindowCalc():
            return kids[0].withColumn(rel.name, F.expr(rel.sql))
        case ir.Sort():
            return kids[0].orderBy(*(F.expr(k[:-5]).desc() if k.lower().endswith(" desc") else F.expr(k) for k in rel.keys))
        case ir.Limit():
            return kids[0].limit(rel.n)
        case ir.Opaque():
            return rel.fn(kids[0])
        case ir.Sampler():
            df = kids[0]
            if rel.kind == "uniform":
                return samplers.uniform(df, rel.p, rel.seed or 0, rel.weight, rel.by or None, rel.family)
            if rel.kind == "universe":
                return samplers.universe(df, rel.on, rel.p, rel.seed or 0, rel.weight, rel.family)
            return samplers.distinct(df, rel.on, rel.p, rel.f, rel.seed or 0, rel.weight, rel.mode, rel.error, by=rel.by or None, family=rel.family)
    raise TypeError(f"no such node: {type(rel).__name__}")
