"""Case studies, rule checks, estimates and measures as queries."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import accuracy, baselines, telemetry, workload
from ..engine import Engine
from ..functions.hashing import duckdb_hash, duckdb_keeps
from ..operators import samplers
from ..plans import estimators, ir
from ..plans.ir import Agg
from ..sources.tables import Catalog, load
from . import tpch
from .sqltext import plain_sql

Query = Callable[[SparkSession, str], DataFrame]


def _engine(spark: SparkSession, d: str, **options) -> Engine:
    return Engine(spark, Catalog(spark, d), **options)


# --- skewed lines -------------------------------------------------------------------------------------------------

_SKEW_SQL = "CAST(least(100, ceil(1.0::DOUBLE / ((('0x' || substr(md5(concat_ws('|', 'z', l_orderkey, l_partkey, l_suppkey, l_linenumber)), 1, 13))::BIGINT + 1) / 4503599627370496.0::DOUBLE))) AS INTEGER)"


def lineitem_skew(spark: SparkSession, d: str) -> DataFrame:
    """Line items with a key whose frequency falls with the square of its value."""
    h = F.conv(F.substring(F.md5(F.concat_ws("|", F.lit("z"), "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber")), 1, 13), 16, 10).cast("long")
    return load(spark, d, "lineitem").withColumn("skew_key", F.least(F.lit(100), F.ceil(1.0 / ((h + 1) / F.lit(4503599627370496.0)))).cast("int"))


def skewed_catalog(spark: SparkSession, d: str) -> Catalog:
    """The tables with suppliers of lines by that key: a hundred suppliers whose shares fall with the square of their number."""
    catalog, lines = Catalog(spark, d), lineitem_skew(spark, d)
    catalog.add("lineitem", lines.withColumn("l_suppkey", F.col("skew_key").cast("long")).drop("skew_key"))
    return catalog


def _zipf_groups(spark: SparkSession, d: str) -> DataFrame:
    return lineitem_skew(spark, d).groupBy("skew_key").agg(F.count("*").alias("n"))


def _zipf_missed(spark: SparkSession, d: str) -> DataFrame:
    """Groups that a uniform and a distinct sample at one rate miss."""
    rows = lineitem_skew(spark, d)
    kinds = {"uniform": samplers.uniform(rows, 0.01, seed=5), "universe": samplers.universe(rows, ["l_orderkey"], 0.01, seed=5), "distinct": samplers.distinct(rows, ["skew_key"], 0.01, 5, seed=5, mode="partitioned")}
    found = [baselines.missed_by(rows, ["skew_key"], s).withColumn("sampler", F.lit(k)) for k, s in kinds.items()]
    return found[0].unionByName(found[1]).unionByName(found[2])


# --- case studies -------------------------------------------------------------------------------------------------


CASE1_GROUPS = ["o_orderpriority", "l_suppkey", "l_returnflag"]


#: What the 24 aggregates are of: sums, counts, and sums over open lines of each.
CASE1_MEASURES = ["l_quantity", "l_extendedprice", "l_discount", "l_tax", "o_totalprice", "l_extendedprice * (1 - l_discount)", "l_quantity * l_discount", "c_spent"]


def case1_plan(e: Engine, p: float = 0.1, f: int = 5, mode: str = "partitioned", **how) -> ir.Rel:
    """A fact join with undeclared keys, two outer joins to aggregated tables whose keys follow from their grouping, 24 aggregates.

    The groups hold both outer joins' columns, so the sampler goes beneath both and stops at the fact join.
    """
    priorities = e.table("orders").group(["o_orderpriority"], Agg("c_orders", "count"), Agg("c_spent", "sum", "o_totalprice")).rename(cs_priority="o_orderpriority")
    suppliers = e.table("lineitem").group(["l_suppkey"], Agg("s_lines", "count"), Agg("s_qty", "sum", "l_quantity")).rename(ss_suppkey="l_suppkey")
    lines, orders = (ir.Scan(t, e.table(t).names) for t in ("lineitem", "orders"))  # no declared keys
    rows = lines.join(orders, [("l_orderkey", "o_orderkey")]).join(priorities, [("o_orderpriority", "cs_priority")], "left").join(suppliers, [("l_suppkey", "ss_suppkey")], "left")
    rows = rows.distinct(CASE1_GROUPS, p, f, seed=11, weight="w", mode=mode, **how)
    aggs = [Agg(f"sum{i}", "sum", x) for i, x in enumerate(CASE1_MEASURES)] + [Agg(f"count{i}", "count", x) for i, x in enumerate(CASE1_MEASURES)]
    aggs += [Agg(f"open{i}", "sum", x, "l_linestatus = 'O'") for i, x in enumerate(CASE1_MEASURES)]
    return rows.group(CASE1_GROUPS, *aggs)


def _case1(spark: SparkSession, d: str) -> DataFrame:
    e = _engine(spark, d)
    rel = case1_plan(e)
    return accuracy.compare_answers(e.exact(rel), e.run(rel), CASE1_GROUPS, [a.name for a in rel.aggs])


def _case1_keyed(spark: SparkSession, d: str) -> DataFrame:
    """The answer itself, from the exact distinct sample: its sampler stands beneath both outer joins."""
    e = _engine(spark, d)
    choice = e.plan(case1_plan(e, mode="exact", by=tpch.LINE, family="md5"))
    if [s.rule for s in choice.trace].count("D3-outer") != 2:
        raise AssertionError(f"the sampler did not go beneath both outer joins: {choice.trace}")
    out = e.run(case1_plan(e, mode="exact", by=tpch.LINE, family="md5"))
    # What customers spent in all is large: in millions, so that the order of addition does not show.
    spent = ("sum7", "open7")
    return out.select(*(F.round(F.col(c) / (1e6 if c in spent else 1.0), 2 if c in spent else 4).alias(c) if kind == "double" else F.col(c) for c, kind in out.dtypes))


def _case1_sql() -> str:
    unit = lambda i: "1e6::DOUBLE, 2" if i == 7 else "1.0::DOUBLE, 4"
    made = [f"ROUND(SUM(({x}) * w) / {unit(i)}) AS sum{i}, ROUND(COUNT(*) FILTER (({x}) IS NOT NULL AND w = 1) + {1 / 0.1}::DOUBLE * COUNT(*) FILTER (({x}) IS NOT NULL AND w <> 1), 2) AS count{i}, ROUND(SUM(CASE WHEN l_linestatus = 'O' THEN ({x}) * w END) / {unit(i)}) AS open{i}" for i, x in enumerate(CASE1_MEASURES)]
    joined = "lineitem JOIN orders ON l_orderkey = o_orderkey LEFT JOIN (SELECT o_orderpriority AS cs_priority, SUM(o_totalprice) AS c_spent FROM orders GROUP BY 1) ON o_orderpriority = cs_priority"
    groups = ", ".join(CASE1_GROUPS)
    place = f"row_number() OVER (PARTITION BY {groups} ORDER BY {duckdb_hash(tpch.LINE, 11)}, {', '.join(tpch.LINE)})"
    kept = f"SELECT *, CASE WHEN place <= 5 THEN 1.0::DOUBLE ELSE 10.0::DOUBLE END AS w FROM (SELECT *, {place} AS place FROM {joined}) WHERE place <= 5 OR {duckdb_keeps(tpch.LINE, 0.1, 12)}"
    return f"SELECT {groups}, {', '.join(made)} FROM ({kept}) GROUP BY {groups}"


def case2_plan(e: Engine, p: float = 0.01) -> ir.Rel:
    """A few raw rows by explicit sampling, each with what its user did within six hours; nothing is weighted."""
    seeds = e.table("events").where("event_type <> 'error'").uniform(p, seed=12, by=["event_id"], family="md5")
    around = e.table("events").select(a_user="user_id", a_ts="ts", a_type="event_type", a_value="value")
    near = seeds.join(around, [("user_id", "a_user")], residual="a_ts BETWEEN ts - INTERVAL 6 HOURS AND ts + INTERVAL 6 HOURS")
    return near.group(["user_id", "a_type"], Agg("events", "count"), Agg("users", "count_distinct", "event_id"))


def _case2(spark: SparkSession, d: str) -> DataFrame:
    e = _engine(spark, d)
    return e.run(case2_plan(e), estimate=False)


def wide_strata(spark: SparkSession, d: str) -> tuple[DataFrame, list[str]]:
    """Events with 21 columns that follow from the user, so that the strata are the users."""
    cols = [f"u{i}" for i in range(1, 21)]
    made = load(spark, d, "events").select("event_id", "user_id", "value", *((F.col("user_id") * i + F.pmod("user_id", F.lit(i + 1))).alias(c) for i, c in enumerate(cols, 1)))
    return made, ["user_id", *cols]


def _case3(spark: SparkSession, d: str) -> DataFrame:
    """Rows that pass with the input spread over many tasks, and with it dealt by the strata."""
    rows, on = wide_strata(spark, d)
    per = rows.count() / max(1, rows.select("user_id").distinct().count())
    f = max(1, int(per / 2))
    spread = samplers.distinct(rows.repartition(64), on, 0.3, f, seed=13)
    dealt = samplers.distinct(rows, on, 0.3, f, seed=13, mode="partitioned")
    count = lambda df, name: df.agg(F.count("*").alias(name))
    return count(rows, "rows_in").crossJoin(count(spread, "rows_unpartitioned")).crossJoin(count(dealt, "rows_partitioned")).select("*", (1 - F.col("rows_partitioned") / F.col("rows_unpartitioned")).alias("reduction"))


def _one_group(spark: SparkSession, d: str) -> DataFrame:
    """The events of one kind, 10 f rows of one value, over 11 tasks: each task passes what it has; dealt by value, f rows pass free."""
    rows = load(spark, d, "events").where("event_type = 'view'").select("event_type", "event_id")
    rows_in = rows.count()
    f = max(1, -(-rows_in // 10))
    spread = {"sketch": rows.repartition(11), "partitioned": rows}
    kept = {m: samplers.distinct(x, ["event_type"], 0.1, f, seed=14, mode=m).agg(F.count("*").alias(m)) for m, x in spread.items()}
    return kept["sketch"].crossJoin(kept["partitioned"]).select(F.lit(rows_in).cast("long").alias("rows_in"), F.lit(f).cast("long").alias("f"), "sketch", "partitioned")


# --- rules: the pushed plan here, the plan as written in the other engine ------------------------------------------


def _orders_customers(e: Engine) -> ir.Rel:
    return e.table("orders").join(e.table("customer"), [("o_custkey", "c_custkey")])


def _exact(rel: ir.Rel, on: list[str], by: str = "o_orderkey", p: float = 0.1, f: int = 3) -> ir.Rel:
    return rel.distinct(on, p, f, seed=21, weight="w", mode="exact", by=[by], family="md5")


_U = {"p": 0.1, "seed": 20, "by": ["o_orderkey"], "family": "md5"}
_JOINED = "orders JOIN customer ON o_custkey = c_custkey"


def _exact_sql(rows: str, columns: str, on: str, p: float = 0.1, f: int = 3, by: str = "o_orderkey") -> str:
    return f"SELECT {columns}, CASE WHEN place <= {f} THEN 1.0::DOUBLE ELSE {1 / p}::DOUBLE END AS w FROM (SELECT *, row_number() OVER (PARTITION BY {on} ORDER BY {duckdb_hash([by], 21)}) AS place FROM ({rows})) WHERE place <= {f} OR {duckdb_keeps([by], p, 22)}"


_KEPT = duckdb_keeps(["o_orderkey"], 0.1, 20)
RULES: dict[str, tuple[Callable[[Engine], ir.Rel], str]] = {
    "U1": (lambda e: e.table("orders").select("o_orderkey", half="CAST(o_custkey / 2 AS INT)").uniform(**_U), f"SELECT o_orderkey, CAST(floor(o_custkey / 2) AS INTEGER) AS half FROM orders WHERE {_KEPT}"),
    "U2": (lambda e: e.table("orders").where("o_orderstatus = 'F'").uniform(**_U).select("o_orderkey"), f"SELECT o_orderkey FROM orders WHERE o_orderstatus = 'F' AND {_KEPT}"),
    "U3": (lambda e: _orders_customers(e).uniform(**_U).select("o_orderkey", "c_name"), f"SELECT o_orderkey, c_name FROM {_JOINED} WHERE {_KEPT}"),
    "V1": (lambda e: e.table("orders").rename(who="o_custkey").universe(["who"], 0.1, 20, family="md5").select("o_orderkey", "who"), f"SELECT o_orderkey, o_custkey AS who FROM orders WHERE {duckdb_keeps(['o_custkey'], 0.1, 20)}"),
    "V2": (lambda e: e.table("orders").where("o_totalprice > 100000").universe(["o_custkey"], 0.1, 20, family="md5").select("o_orderkey"), f"SELECT o_orderkey FROM orders WHERE o_totalprice > 100000 AND {duckdb_keeps(['o_custkey'], 0.1, 20)}"),
    "V3a": (lambda e: _orders_customers(e).universe(["c_custkey", "o_orderstatus"], 0.1, 20, family="md5").select("o_orderkey"), f"SELECT o_orderkey FROM {_JOINED} WHERE {duckdb_keeps(['o_custkey', 'o_orderstatus'], 0.1, 20)}"),
    "V3b": (lambda e: e.table("customer").join(e.table("orders"), [("c_custkey", "o_custkey")]).universe(["c_custkey"], 0.1, 20, weight="w", family="md5").select("o_orderkey", "c_custkey", "w"), f"SELECT o_orderkey, c_custkey, 10.0::DOUBLE AS w FROM {_JOINED} WHERE {duckdb_keeps(['o_custkey'], 0.1, 20)}"),
    "D1": (lambda e: _exact(e.table("orders").select("o_orderkey", "o_custkey", odd="o_custkey % 2"), ["o_custkey", "odd"]), _exact_sql("SELECT o_orderkey, o_custkey, o_custkey % 2 AS odd FROM orders", "o_orderkey, o_custkey, odd", "o_custkey")),
    "D2": (lambda e: _exact(e.table("orders").where("o_orderpriority <> '5-LOW'", "o_totalprice > 50000"), ["o_orderpriority"]).select("o_orderkey", "w"), _exact_sql("SELECT * FROM orders WHERE o_orderpriority <> '5-LOW' AND o_totalprice > 50000", "o_orderkey", "o_orderpriority")),
    "D3": (lambda e: _exact(_orders_customers(e), ["c_custkey", "o_orderstatus"]).select("o_orderkey", "c_name", "w"), _exact_sql(f"SELECT * FROM {_JOINED}", "o_orderkey, c_name", "c_custkey, o_orderstatus")),
    "D3_outer": (
        lambda e: _exact(e.table("orders").join(e.table("customer").where("c_mktsegment = 'BUILDING'"), [("o_custkey", "c_custkey")], "left"), ["o_custkey", "o_orderstatus"]).select("o_orderkey", "c_name", "w"),
        _exact_sql("SELECT * FROM orders LEFT JOIN (SELECT * FROM customer WHERE c_mktsegment = 'BUILDING') AS c ON o_custkey = c_custkey", "o_orderkey, c_name", "o_custkey, o_orderstatus"),
    ),
    "X_D": (lambda e: _exact(_orders_customers(e), ["o_custkey", "c_mktsegment"]).select("o_orderkey", "c_name", "w"), _exact_sql(f"SELECT * FROM {_JOINED}", "o_orderkey, c_name", "o_custkey, c_mktsegment")),
    "X_U": (lambda e: e.table("customer").select(k="c_nationkey", i="c_custkey").union(e.table("supplier").select(k="s_nationkey", i="s_suppkey")).universe(["k"], 0.3, 20, family="md5"), f"SELECT k, i FROM (SELECT c_nationkey AS k, c_custkey AS i FROM customer UNION ALL SELECT s_nationkey, s_suppkey FROM supplier) WHERE {duckdb_keeps(['k'], 0.3, 20)}"),
    "X_S": (lambda e: e.table("customer").join(e.table("orders").where("o_totalprice > 300000"), [("c_custkey", "o_custkey")], "left_semi").universe(["c_custkey"], 0.2, 20, family="md5").select("c_custkey"), f"SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 300000) AND {duckdb_keeps(['c_custkey'], 0.2, 20)}"),
    "X_A": (lambda e: e.table("orders").group(["o_custkey"], Agg("n", "count")).universe(["o_custkey"], 0.2, 20, family="md5"), f"SELECT o_custkey, COUNT(*) AS n FROM orders WHERE {duckdb_keeps(['o_custkey'], 0.2, 20)} GROUP BY 1"),
    "X_O": (lambda e: _exact(e.table("orders").join(e.table("customer"), [("o_custkey", "c_custkey")], "left"), ["o_orderstatus"], f=50).select("o_orderkey", "c_name", "w"), _exact_sql(f"SELECT * FROM {_JOINED}", "o_orderkey, c_name", "o_orderstatus", f=50)),
}


def _rule(name: str) -> Query:
    def run(spark: SparkSession, d: str) -> DataFrame:
        wanted = name.replace("_", "-").replace("D3-outer", "D3-outer")
        e = _engine(spark, d, extensions=(wanted,) if wanted.startswith("X") else ())
        rel = RULES[name][0](e)
        choice = e.plan(rel)
        if wanted not in {s.rule for s in choice.trace}:
            raise AssertionError(f"{wanted} was not applied: {choice.trace}")
        return e.run(rel)

    return run


# --- estimates and their errors -----------------------------------------------------------------------------------


def _metric_example(spark: SparkSession, d: str) -> DataFrame:
    """All error measures of two aggregates per customer, answered from a tenth of the orders: many groups are missed, the others are off."""
    e = _engine(spark, d)
    rel = e.table("orders").uniform(0.1, seed=32, weight="w", by=["o_orderkey"], family="md5").group(["o_custkey"], Agg("a", "sum", "o_totalprice"), Agg("b", "count"))
    m = accuracy.compare_answers(e.exact(rel), e.run(rel), list(rel.groups), [a.name for a in rel.aggs])
    return m.select(*(F.round(c, 6).alias(c) if k == "double" else F.col(c) for c, k in m.dtypes))


def _metric_example_sql() -> str:
    truth = "SELECT o_custkey, SUM(o_totalprice) AS a, COUNT(*)::DOUBLE AS b FROM orders GROUP BY 1"
    answer = f"SELECT o_custkey, SUM(o_totalprice * 10) AS a, COUNT(*) * 10.0::DOUBLE AS b FROM orders WHERE {duckdb_keeps(['o_orderkey'], 0.1, 32)} GROUP BY 1"
    mean = lambda form: f"ROUND(({form.format('a')} + {form.format('b')}) / 2, 6)"
    relative = "CASE WHEN t.{0} <> 0 THEN abs(s.{0} - t.{0}) / abs(t.{0}) END"
    return (
        "SELECT COUNT(t.b) AS true_groups, ROUND(COUNT(CASE WHEN s.b IS NULL THEN 1 END)::DOUBLE / nullif(COUNT(t.b), 0), 6) AS missed_groups, COUNT(CASE WHEN t.b IS NULL THEN 1 END) AS extra_groups, "
        f"{mean(f'AVG({relative})')} AS avg_avg_rel_err, {mean(f'MAX({relative})')} AS avg_max_rel_err, {mean('AVG(abs(s.{0} - t.{0})) / AVG(CASE WHEN s.b IS NOT NULL THEN abs(t.{0}) END)')} AS avg_abs_over_true, "
        f"COUNT(CASE WHEN t.a = 0 AND s.a <> 0 THEN 1 END) + COUNT(CASE WHEN t.b = 0 AND s.b <> 0 THEN 1 END) AS zero_truth FROM ({truth}) AS t FULL JOIN ({answer}) AS s ON t.o_custkey IS NOT DISTINCT FROM s.o_custkey"
    )


def _errors_of(number: int) -> Query:
    def run(spark: SparkSession, d: str) -> DataFrame:
        e = _engine(spark, d)
        rel = tpch.SAMPLED[number](e, False)
        return accuracy.compare_answers(e.exact(rel), e.run(rel), list(rel.groups), [a.name for a in rel.aggs])

    return run


def _ci_uniform(spark: SparkSession, d: str) -> DataFrame:
    kept = samplers.uniform(load(spark, d, "orders"), 0.1, seed=31, weight="w", by=["o_orderkey"], family="md5")
    out = estimators.with_intervals(kept, ["o_orderstatus"], {"total": "o_totalprice", "n": "1"}, "w")
    return out.select("o_orderstatus", *(F.round(c, 2).alias(c) for c in out.columns[1:]))


def _ci_universe(spark: SparkSession, d: str) -> DataFrame:
    kept = samplers.universe(load(spark, d, "orders"), ["o_custkey"], 0.1, seed=31, weight="w", family="md5")
    out = estimators.with_intervals(kept, ["o_orderstatus"], {"total": "o_totalprice", "n": "1"}, "w", unit=["o_custkey"], p=0.1)
    return out.select("o_orderstatus", *(F.round(c, 2).alias(c) for c in out.columns[1:]))


def _mean(spark: SparkSession, d: str) -> DataFrame:
    kept = samplers.uniform(load(spark, d, "orders"), 0.1, seed=31, weight="w", by=["o_orderkey"], family="md5")
    out = estimators.mean_with_interval(kept, ["o_orderpriority"], "price", "o_totalprice", "w")
    return out.select("o_orderpriority", *(F.round(c, 2).alias(c) for c in out.columns[1:]))


def _distinct_estimate(spark: SparkSession, d: str) -> DataFrame:
    kept = samplers.universe(load(spark, d, "orders"), ["o_custkey"], 0.1, seed=31, family="md5")
    return estimators.distinct_values(kept, ["o_custkey"], 0.1)


def _weighted_median(spark: SparkSession, d: str) -> DataFrame:
    kept = samplers.distinct(load(spark, d, "events"), ["user_id"], 0.1, 5, seed=3, weight="w", mode="exact", by=["event_id"], family="md5")
    return estimators.weighted_quantile(kept, ["event_type"], "value", "w", 0.5, "median")


def _online(spark: SparkSession, d: str) -> DataFrame:
    out = baselines.online_aggregate(load(spark, d, "orders"), ["o_orderstatus"], "o_totalprice", ["o_orderkey"], family="md5")
    return out.select("o_orderstatus", "step", *(F.round(c, 2).alias(c) for c in ("estimate", "half_width")))


def _joint_rate(spark: SparkSession, d: str) -> DataFrame:
    """Rows of a join after uniform samples of both inputs, and after one universe sample of the key, at equal input rates."""
    a, b = load(spark, d, "lineitem").select("l_orderkey", "l_quantity"), load(spark, d, "orders").select("o_orderkey")
    kinds = {"both_uniform": (samplers.uniform(a, 0.1, 1), samplers.uniform(b, 0.1, 2)), "universe_pair": (samplers.universe(a, ["l_orderkey"], 0.1, 3), samplers.universe(b, ["o_orderkey"], 0.1, 3)), "exact": (a, b)}
    parts = [x.join(y, x["l_orderkey"] == y["o_orderkey"]).agg(F.count("*").alias("rows")).withColumn("kind", F.lit(k)) for k, (x, y) in kinds.items()]
    return parts[0].unionByName(parts[1]).unionByName(parts[2])


def _shape(name: str) -> Query:
    """Union, nested, top and having over estimates."""

    def run(spark: SparkSession, d: str) -> DataFrame:
        e = _engine(spark, d, extensions=("X-U",))
        orders = e.table("orders").uniform(0.1, seed=41, weight="w", by=["o_orderkey"], family="md5").group(["o_custkey"], Agg("spent", "sum", "o_totalprice"))
        shapes = {
            "top": orders.order("spent desc", "o_custkey").limit(10).select("o_custkey", spent="ROUND(spent, 2)"),
            "having": orders.where("spent > 3000000").select("o_custkey", spent="ROUND(spent, 2)"),
            "nested": orders.extend(class_="CAST(FLOOR(spent / 1000000) AS BIGINT)").group(["class_"], Agg("customers", "count")),
            "union": e.table("orders").select(day="CAST(o_orderdate AS DATE)", k="o_orderkey").union(e.table("lineitem").select(day="CAST(l_shipdate AS DATE)", k="l_orderkey")).universe(["k"], 0.1, 41, weight="w", family="md5").group(["day"], Agg("n", "count")),
        }
        return e.run(shapes[name])

    return run


_SPENT = f"(SELECT o_custkey, SUM(o_totalprice) * 10 AS spent FROM orders WHERE {duckdb_keeps(['o_orderkey'], 0.1, 41)} GROUP BY 1)"

# --- workload measures on events as a stand-in for a job log --------------------------------------------------------


def _jobs(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "events").select(F.col("event_id").cast("string").alias("run_id"), F.col("user_id").cast("string").alias("job_id"), F.to_date("ts").alias("day"), (F.col("user_id") % 5).cast("int").alias("n_logical"), "value")


def _union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionAll(p)
    return out


def _heights(spark: SparkSession, d: str) -> DataFrame:
    """Sampler heights in the plans as written and after the rules, for every sampled query, and the rows that reach the samplers there."""
    e = _engine(spark, d, extensions=("X-S", "X-A"))
    parts, places = [], ("rows_written", "rows_planned")
    for n, build in tpch.SAMPLED.items():
        choice = e.plan(build(e, False))
        written, planned = choice.heights()
        facts = {"query": n, "written_height": max(written), "planned_height": max(planned), "written_samplers": len(written), "planned_samplers": len(planned)}
        for place, rel in zip(places, (choice.written, choice.rel), strict=True):
            parts += [telemetry.rows_into(e, s).select(*(F.lit(v).alias(k) for k, v in facts.items()), F.lit(place).alias("place"), "n") for s in ir.samplers(rel)]
    return _union(parts).groupBy(*facts).agg(*(F.sum(F.when(F.col("place") == p, F.col("n"))).alias(p) for p in places))


#: Rows that the sampler of each sampled query stands on as it is written, and those that its samplers stand on after the rules.
_LATE = "EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_returnflag = 'R' AND l_shipdate > o_orderdate + INTERVAL 60 DAY)"
_Q1_ROWS, _Q4_ROWS = "lineitem WHERE l_shipdate <= DATE '2001-08-01'", "orders WHERE o_orderdate >= DATE '1997-07-01' AND o_orderdate < DATE '1997-10-01'"
_Q15_DAYS, _Q20_DAYS = "l_shipdate >= DATE '1997-01-01' AND l_shipdate < DATE '1997-04-01'", "l_shipdate >= DATE '1997-01-01' AND l_shipdate < DATE '1998-01-01'"
_Q22_ROWS = "customer WHERE c_nationkey IN (1, 3, 5, 7, 9, 11, 13) AND c_acctbal > 5000"
_PAIRS = "(SELECT DISTINCT l_partkey, l_suppkey FROM lineitem{})"
_BENEATH: dict[int, tuple[str, tuple[str, ...]]] = {
    1: (_Q1_ROWS, (_Q1_ROWS,)), 4: (f"{_Q4_ROWS} AND {_LATE}", (_Q4_ROWS, "lineitem", "orders")), 5: (tpch.Q5_ROWS, ("lineitem",)), 6: (tpch.Q6_ROWS, (tpch.Q6_ROWS,)), 7: (tpch.Q7_ROWS, ("lineitem",)), 8: (tpch.Q8_ROWS, ("lineitem",)),
    9: (tpch.Q9_ROWS, ("lineitem",)), 12: (tpch.Q12_ROWS, ("lineitem",)), 14: (tpch.Q14_ROWS, ("lineitem",)), 15: (f"lineitem JOIN supplier ON l_suppkey = s_suppkey WHERE {_Q15_DAYS}", (f"lineitem WHERE {_Q15_DAYS}",)),
    17: ("lineitem JOIN part ON l_partkey = p_partkey JOIN (SELECT l_partkey AS a_partkey, AVG(l_quantity) AS a_qty FROM lineitem GROUP BY l_partkey) AS a ON p_partkey = a_partkey WHERE p_brand = 'Brand#3' AND p_size BETWEEN 1 AND 25 AND l_quantity < 0.5 * a_qty", ("lineitem", "part", "lineitem")),
    19: (tpch.Q19_ROWS, ("lineitem",)), 20: (f"{_PAIRS.format('')} AS ps JOIN {_PAIRS.format(' WHERE ' + _Q20_DAYS)} AS sold USING (l_partkey, l_suppkey)", ("lineitem", f"lineitem WHERE {_Q20_DAYS}")),
    22: (f"{_Q22_ROWS} AND NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderdate >= DATE '2001-01-01')", (_Q22_ROWS,)),
}
#: Heights and number of samplers of each sampled query, as it is written and after the rules.
_HEIGHTS = "(VALUES (1, 3, 3, 1, 1), (4, 8, 3, 1, 3), (5, 7, 2, 1, 1), (6, 3, 3, 1, 1), (7, 8, 2, 1, 1), (8, 10, 2, 1, 1), (9, 7, 2, 1, 1), (12, 4, 2, 1, 1), (14, 4, 2, 1, 1), (15, 4, 3, 1, 1), (17, 6, 2, 1, 3), (19, 4, 2, 1, 1), (20, 5, 3, 1, 2), (22, 4, 3, 1, 1)) AS h(query, written_height, planned_height, written_samplers, planned_samplers)"


def _heights_sql() -> str:
    count = lambda rows: f"(SELECT COUNT(*) FROM {plain_sql(rows)})"
    counted = " UNION ALL ".join(f"SELECT {n} AS query, {count(written)} AS rows_written, {' + '.join(map(count, planned))} AS rows_planned" for n, (written, planned) in _BENEATH.items())
    return f"SELECT h.*, rows_written, rows_planned FROM {_HEIGHTS} JOIN ({counted}) AS c ON c.query = h.query"


def _task_heights(spark: SparkSession, d: str) -> DataFrame:
    """The task pass that each sampler of the planned queries runs in, and the rows that reach it there."""
    e = _engine(spark, d, extensions=("X-S", "X-A"))
    parts = []
    for n, build in tpch.SAMPLED.items():
        rel = e.plan(build(e, False)).rel
        for s, h in zip(ir.samplers(rel), telemetry.task_heights(e, build(e, False)), strict=True):
            parts.append(telemetry.rows_into(e, s).select(F.lit(n).alias("query"), F.lit(h).alias("task_height"), F.col("n").alias("rows_in")))
    return _union(parts)


def _task_heights_sql() -> str:
    """After the rules every sampler of the suite stands in the pass that scans."""
    return " UNION ALL ".join(f"SELECT {n} AS query, 1 AS task_height, COUNT(*) AS rows_in FROM {plain_sql(rows)}" for n, (_, planned) in _BENEATH.items() for rows in planned)


def _selectivity(spark: SparkSession, d: str) -> DataFrame:
    """Rows out of each sampler over rows in, beside the rate asked for."""
    lines, rows = load(spark, d, "lineitem"), []
    for p in (0.001, 0.01, 0.1, 0.25):
        for kind, op in (("uniform", lambda x, p=p: samplers.uniform(x, p, 1)), ("universe", lambda x, p=p: samplers.universe(x, ["l_orderkey"], p, 1)), ("distinct", lambda x, p=p: samplers.distinct(x, ["l_suppkey"], p, 5, 1))):
            before, after = telemetry.selectivity(lines, op)
            rows.append((kind, p, before, after, after / max(before, 1)))
    return spark.createDataFrame(rows, "kind string, p double, rows_in long, rows_out long, selectivity double")


def _bias(spark: SparkSession, d: str) -> DataFrame:
    orders = load(spark, d, "orders")
    truth = orders.agg(F.sum("o_totalprice")).first()[0]
    return accuracy.bias_study(truth, lambda s: samplers.uniform(orders, 0.1, s, "w").agg(F.sum(F.col("o_totalprice") * F.col("w"))), range(40))


QUERIES: dict[str, Query] = {
    "task_heights": _task_heights, "selectivity_by_rate": _selectivity, "bias_study": _bias, "sketch_memory": lambda s, d: telemetry.sketch_memory(lineitem_skew(s, d).repartition(4), ["l_partkey"], 1e-3),
    **{f"rule_{n.lower()}": _rule(n) for n in RULES},
    "zipf_groups": _zipf_groups, "zipf_missed_groups": _zipf_missed, "case1_outer_joins": _case1, "case1_keyed": _case1_keyed, "case2_explicit": _case2, "case3_wide_strata": _case3, "one_group_eleven_tasks": _one_group,
    "err_metrics_example": _metric_example, "err_metrics_q01": _errors_of(1), "err_metrics_q05": _errors_of(5), "ci_uniform": _ci_uniform, "ci_universe": _ci_universe, "ci_mean": _mean, "distinct_values_estimate": _distinct_estimate,
    "weighted_median": _weighted_median, "online_aggregation": _online, "join_of_samples": _joint_rate, **{f"shape_{n}": _shape(n) for n in ("top", "having", "nested", "union")},
    "usage_daily": lambda s, d: workload.daily(_jobs(s, d)), "usage_trend": lambda s, d: workload.trend(workload.daily(_jobs(s, d))).select(F.round("slope", 6).alias("slope")),
    "recurrence_cdf": lambda s, d: workload.recurrence(_jobs(s, d)), "samplers_per_query": lambda s, d: workload.per_query(_jobs(s, d)), "cdf_value": lambda s, d: workload.cdf(_jobs(s, d), "value"), "heights": _heights,
}

_Z = "1.959963984540054::DOUBLE"
ORACLES: dict[str, str] = {
    **{f"rule_{n.lower()}": sql for n, (_, sql) in RULES.items()},
    "zipf_groups": f"SELECT {_SKEW_SQL} AS skew_key, COUNT(*) AS n FROM lineitem GROUP BY 1",
    "case1_keyed": _case1_sql(),
    "case2_explicit": f"SELECT a.user_id, b.event_type AS a_type, COUNT(*) AS events, COUNT(DISTINCT a.event_id) AS users FROM (SELECT * FROM events WHERE event_type <> 'error' AND {duckdb_keeps(['event_id'], 0.01, 12)}) a JOIN events b ON a.user_id = b.user_id AND b.ts BETWEEN a.ts - INTERVAL 6 HOUR AND a.ts + INTERVAL 6 HOUR GROUP BY ALL",
    "heights": _heights_sql(), "task_heights": _task_heights_sql(),
    "err_metrics_example": _metric_example_sql(),
    "ci_uniform": f"SELECT o_orderstatus, ROUND(t, 2) AS total, ROUND(t - {_Z} * sqrt(vt), 2) AS total_lo, ROUND(t + {_Z} * sqrt(vt), 2) AS total_hi, ROUND(n, 2) AS n, ROUND(n - {_Z} * sqrt(vn), 2) AS n_lo, ROUND(n + {_Z} * sqrt(vn), 2) AS n_hi FROM (SELECT o_orderstatus, SUM(o_totalprice) * 10 AS t, SUM(o_totalprice * o_totalprice) * 90 AS vt, COUNT(*) * 10.0::DOUBLE AS n, COUNT(*) * 90.0::DOUBLE AS vn FROM orders WHERE {duckdb_keeps(['o_orderkey'], 0.1, 31)} GROUP BY 1)",
    "ci_universe": f"SELECT o_orderstatus, ROUND(t, 2) AS total, ROUND(t - {_Z} * sqrt(vt), 2) AS total_lo, ROUND(t + {_Z} * sqrt(vt), 2) AS total_hi, ROUND(n, 2) AS n, ROUND(n - {_Z} * sqrt(vn), 2) AS n_lo, ROUND(n + {_Z} * sqrt(vn), 2) AS n_hi FROM (SELECT o_orderstatus, SUM(x) * 10 AS t, SUM(x * x) * 90 AS vt, SUM(m) * 10.0::DOUBLE AS n, SUM(m * m) * 90.0::DOUBLE AS vn FROM (SELECT o_orderstatus, o_custkey, SUM(o_totalprice) AS x, COUNT(*)::DOUBLE AS m FROM orders WHERE {duckdb_keeps(['o_custkey'], 0.1, 31)} GROUP BY ALL) GROUP BY 1)",
    "ci_mean": f"SELECT o_orderpriority, ROUND(m, 2) AS price, ROUND(m - {_Z} * h, 2) AS price_lo, ROUND(m + {_Z} * h, 2) AS price_hi FROM (SELECT o_orderpriority, avg(o_totalprice) AS m, sqrt(90 * (SUM(o_totalprice * o_totalprice) - COUNT(*) * avg(o_totalprice) * avg(o_totalprice))) / (COUNT(*) * 10) AS h FROM orders WHERE {duckdb_keeps(['o_orderkey'], 0.1, 31)} GROUP BY 1)",
    "weighted_median": f"WITH kept AS (SELECT event_type, value, CASE WHEN place <= 5 THEN 1.0::DOUBLE ELSE 10.0::DOUBLE END AS w FROM (SELECT *, row_number() OVER (PARTITION BY user_id ORDER BY {duckdb_hash(['event_id'], 3)}, event_id) AS place FROM events) WHERE place <= 5 OR {duckdb_keeps(['event_id'], 0.1, 4)}), run AS (SELECT event_type, value, SUM(w) OVER (PARTITION BY event_type ORDER BY value) AS r, SUM(w) OVER (PARTITION BY event_type) AS t FROM kept) SELECT event_type, MIN(value) AS median FROM run WHERE r >= 0.5 * t GROUP BY 1",
    "distinct_values_estimate": f"SELECT COUNT(DISTINCT o_custkey) / 0.1::DOUBLE AS distinct_values FROM orders WHERE {duckdb_keeps(['o_custkey'], 0.1, 31)}",
    "online_aggregation": f"SELECT o_orderstatus, step, ROUND(s * 10 / step, 2) AS estimate, ROUND(1.96::DOUBLE * sqrt(q * (10.0::DOUBLE / step) * (10.0::DOUBLE / step - 1)), 2) AS half_width FROM (SELECT o_orderstatus, step, SUM(s) OVER w AS s, SUM(q) OVER w AS q FROM (SELECT o_orderstatus, CAST(floor({duckdb_hash(['o_orderkey'], 17)} * 10 / 4503599627370496.0::DOUBLE) + 1 AS INTEGER) AS step, SUM(o_totalprice) AS s, SUM(o_totalprice * o_totalprice) AS q FROM orders GROUP BY ALL) WINDOW w AS (PARTITION BY o_orderstatus ORDER BY step))",
    "shape_top": f"SELECT o_custkey, ROUND(spent, 2) AS spent FROM {_SPENT} ORDER BY spent DESC, o_custkey LIMIT 10",
    "shape_having": f"SELECT o_custkey, ROUND(spent, 2) AS spent FROM {_SPENT} WHERE spent > 3000000",
    "shape_nested": f"SELECT CAST(FLOOR(spent / 1000000) AS BIGINT) AS class_, COUNT(*) AS customers FROM {_SPENT} GROUP BY 1",
    "shape_union": f"SELECT day, COUNT(*) * 10.0::DOUBLE AS n FROM (SELECT CAST(o_orderdate AS DATE) AS day, o_orderkey AS k FROM orders UNION ALL SELECT CAST(l_shipdate AS DATE), l_orderkey FROM lineitem) WHERE {duckdb_keeps(['k'], 0.1, 41)} GROUP BY 1",
    "usage_daily": "SELECT CAST(ts AS DATE) AS day, COUNT(DISTINCT user_id) AS jobs FROM events GROUP BY 1",
    "usage_trend": "SELECT ROUND(regr_slope(jobs, datediff('day', DATE '1970-01-01', day)), 6) AS slope FROM (SELECT CAST(ts AS DATE) AS day, COUNT(DISTINCT user_id) AS jobs FROM events GROUP BY 1)",
    "recurrence_cdf": "SELECT runs, own::BIGINT AS own, SUM(own) OVER (ORDER BY runs)::DOUBLE / SUM(own) OVER () AS share FROM (SELECT runs, SUM(runs) AS own FROM (SELECT user_id, COUNT(*) AS runs FROM events GROUP BY 1) GROUP BY 1)",
    "samplers_per_query": "SELECT CAST(least(user_id % 5, 4) AS INTEGER) AS samplers, COUNT(*) AS jobs, COUNT(*)::DOUBLE / SUM(COUNT(*)) OVER () AS share FROM events WHERE user_id % 5 > 0 GROUP BY 1",
    "cdf_value": "SELECT value, SUM(n) OVER (ORDER BY value)::DOUBLE / SUM(n) OVER () AS share FROM (SELECT value, COUNT(*) AS n FROM events GROUP BY 1)",
}
