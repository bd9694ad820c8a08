"""Workloads on the given tables. Each states its base and detail as portable SQL and its aggregates as specs; the definition (a scalar
subquery for each aggregate) is generated from the same statement as the oracle, without any of the rewrites."""

from __future__ import annotations

import re
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, SparkSession, functions as F

from rangefold.io import load_table
from rangefold.model import AggregateSpec, AnyCondition
from rangefold.sqlfront import parse_condition
from rangefold.strategies import Options, condition_aggregate

#: The ten rows of the worked example (day, person, urgency, duration).
STAYS = "(VALUES (DATE '2013-01-31','P1',1,2),(DATE '2013-01-31','P2',1,4),(DATE '2013-01-31','P3',3,8),(DATE '2013-01-31','P4',2,4),(DATE '2013-01-31','P5',1,3),(DATE '2013-01-31','P6',2,3),(DATE '2013-02-01','P7',1,2),(DATE '2013-02-01','P8',1,3),(DATE '2013-02-01','P9',3,9),(DATE '2013-02-01','P10',3,6)) AS t(d, p, u, s)"


def spark_sql(spark: SparkSession, sf_dir: str, text: str) -> DataFrame:
    """Run SQL in which {orders} and the like stand for tables, and {range_n} for the numbers from 0 to n - 1 (column id)."""
    used = {}
    for name in set(re.findall(r"\{(\w+)\}", text)):
        used[name] = spark.range(int(name[6:])).toDF("id") if name.startswith("range_") else load_table(spark, sf_dir, name)
    return spark.sql(text, **used) if used else spark.sql(text)


def duck_sql(text: str) -> str:
    return re.sub(r"\{(\w+)\}", lambda m: f"(SELECT range AS id FROM range({m[1][6:]})) AS {m[1]}" if m[1].startswith("range_") else m[1], text).replace("element_at(", "list_extract(")


def _duck_value(s: AggregateSpec) -> str:
    a, b = s.arg, s.arg2
    n, x, xx = f"count({a})", f"sum(CAST({a} AS DOUBLE))", f"sum(CAST({a} AS DOUBLE) * CAST({a} AS DOUBLE))"
    spread = f"greatest({xx} - {x} * {x} / {n}, 0)"
    pair = f"(sum(CAST({a} AS DOUBLE) * CAST({b} AS DOUBLE)) - {x} * sum(CAST({b} AS DOUBLE)) / {n})"
    other = f"(sum(CAST({b} AS DOUBLE) * CAST({b} AS DOUBLE)) - sum(CAST({b} AS DOUBLE)) * sum(CAST({b} AS DOUBLE)) / {n})"
    return {
        "count_star": "count(*)", "count": f"count({a})", "sum": f"CAST(sum({a}) AS DOUBLE)", "min": f"min({a})", "max": f"max({a})", "avg": f"CAST(sum({a}) AS DOUBLE) / count({a})",
        "var_pop": f"round({spread} / {n}, 4)", "var_samp": f"round(CASE WHEN {n} > 1 THEN {spread} / ({n} - 1) END, 4)",
        "stddev_pop": f"round(sqrt({spread} / {n}), 4)", "stddev_samp": f"round(CASE WHEN {n} > 1 THEN sqrt({spread} / ({n} - 1)) END, 4)",
        "covar_pop": f"round({pair} / {n}, 4)", "covar_samp": f"round(CASE WHEN {n} > 1 THEN {pair} / ({n} - 1) END, 4)", "corr": f"round(CASE WHEN min({a}) < max({a}) AND min({b}) < max({b}) THEN {pair} / nullif(sqrt(({xx} - {x} * {x} / {n}) * {other}), 0) END, 4)",
        "bool_and": f"bool_and({a})", "bool_or": f"bool_or({a})", "bit_and": f"bit_and({a})", "bit_or": f"bit_or({a})", "bit_xor": f"bit_xor({a})",
        "min_by": f"arg_min({a}, ({b}, {a}))", "max_by": f"arg_max({a}, ({b}, {a}))", "count_distinct": f"count(DISTINCT {a})", "count_distinct_keyed": f"count(DISTINCT {a})",
        "percentile": f"round(CAST(quantile_cont({a}, {s.param if s.param is not None else 0.5}) AS DOUBLE), 4)", "mode": f"mode({a})",
        "collect_list": f"array_to_string(list_sort(list({a})), ',')", "product": f"round(product(CAST({a} AS DOUBLE)), 4)", "geometric_mean": f"round(exp(avg(ln(CAST({a} AS DOUBLE)))), 4)",
    }[s.func]


_ROUNDED = {"var_pop", "var_samp", "stddev_pop", "stddev_samp", "covar_pop", "covar_samp", "corr", "percentile", "product", "geometric_mean"}


@dataclass(frozen=True)
class Workload:
    base: str
    detail: str
    specs: tuple[AggregateSpec, ...]
    strategy: str = "merged"
    options: Options = field(default_factory=Options)

    def frames(self, spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
        return spark_sql(spark, sf_dir, self.base), spark_sql(spark, sf_dir, self.detail)

    def shaped(self, out: DataFrame) -> DataFrame:
        """Values in the types of the oracle: sums as doubles, spreads rounded, lists as text."""
        for s in self.specs:
            if s.func == "sum":
                out = out.withColumn(s.alias, F.col(s.alias).cast("double"))
            elif s.func in _ROUNDED:
                out = out.withColumn(s.alias, F.round(F.col(s.alias).cast("double"), 4))
            elif s.func == "collect_list":
                out = out.withColumn(s.alias, F.array_join(F.transform(F.col(s.alias), lambda x: x.cast("string")), ","))
        return out

    def run(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        base, detail = self.frames(spark, sf_dir)
        return self.shaped(condition_aggregate(base, detail, list(self.specs), self.strategy, self.options))

    def oracle(self) -> str:
        plain = lambda xs, side: {x: f"{side}.{x}" if re.fullmatch(r"\w+", x) else f"({x})" for x in xs}
        cells = []
        for s in self.specs:
            text = s.cond.sql(plain(s.cond.keys, "r"), plain(s.cond.bases, "b")).replace("<=>", "IS NOT DISTINCT FROM")
            where = " AND ".join([f"({text})", *(f"({f})" for f in s.filters())])
            cells.append(f"(SELECT {_duck_value(s)} FROM detail r WHERE {where}) AS {s.alias}")
        return f"WITH base AS ({duck_sql(self.base)}), detail AS ({duck_sql(self.detail)}) SELECT b.*, {', '.join(cells)} FROM base b"

    def by(self, strategy: str, **options) -> Workload:
        return replace(self, strategy=strategy, options=Options(**options))


def spec(func: str, alias: str, arg: str | None = None, cond: str | AnyCondition = "TRUE", **more) -> AggregateSpec:
    return AggregateSpec(func, alias, arg, parse_condition(cond) if isinstance(cond, str) else cond, **more)


def count_where(cond: str, alias: str = "n") -> AggregateSpec:
    return spec("count_star", alias, None, cond)


def cell(n: int, column: str = "o_totalprice", top: int = 500000) -> str:
    return f"cast(floor({column} * {n} / {top}) AS int)"


def cells(n: int) -> str:
    return f"SELECT cast(id AS int) AS bc FROM {{range_{n}}}"


def orders_cells(n: int, where: str = "TRUE") -> str:
    return f"SELECT {cell(n)} AS c FROM {{orders}} WHERE {where}"


def lineitem_cells(n: int) -> str:
    return f"SELECT {cell(n, 'l_extendedprice', 105000)} AS c FROM {{lineitem}}"


ORDERS = "SELECT cast(o_orderdate AS date) AS d, o_orderpriority AS u, o_orderstatus AS st, o_custkey AS ck, cast(o_totalprice AS decimal(18,2)) AS s FROM {orders}"
MONTH_ENDS = "SELECT DISTINCT last_day(cast(o_orderdate AS date)) AS bd FROM {orders}"
PRIORITIES = "SELECT DISTINCT o_orderpriority AS bu FROM {orders}"
Q1_BASE = f"SELECT bd, bu FROM ({MONTH_ENDS}) m CROSS JOIN ({PRIORITIES}) q"
Q1_SPECS = tuple(x for i, c in enumerate(("r.d <= b.bd", "r.d <= b.bd AND r.u <= b.bu"), 1) for x in (spec("sum", f"sum{i}", "s", c), spec("count_star", f"n{i}", None, c), spec("avg", f"avg{i}", "s", c)))
Q1 = Workload(Q1_BASE, ORDERS, Q1_SPECS)
STAYS_SPECS = tuple(x for i, c in enumerate(("r.d <= b.bd", "r.d <= b.bd AND r.u <= b.bu"), 1) for x in (spec("sum", f"sum{i}", "s", c), spec("count_star", f"n{i}", None, c)))
STAYS_DETAIL = f"SELECT * FROM {STAYS}"
STAYS_BASE = f"SELECT bd, bu FROM (SELECT DISTINCT d AS bd FROM {STAYS}) x CROSS JOIN (SELECT DISTINCT u AS bu FROM {STAYS} WHERE u IN (2, 3) ) y"
STAYS_PROJECTED = f"SELECT DISTINCT d AS bd, u AS bu FROM {STAYS} WHERE u IN (2, 3)"
#: The worked example's job on events: day, person, urgency (third of the day), duration (minute of the hour).
EVENT_STAYS = "SELECT cast(ts AS date) AS d, user_id AS p, cast(floor(hour(ts) / 8) AS int) + 1 AS u, cast(minute(ts) AS int) AS s, ts FROM {events}"
EVENT_STAYS_BASE = f"SELECT bd, bu FROM (SELECT DISTINCT d AS bd FROM ({EVENT_STAYS}) a) x CROSS JOIN (SELECT DISTINCT u AS bu FROM ({EVENT_STAYS}) c WHERE u IN (2, 3)) y"
#: The combinations that two days have from an afternoon on, three of four.
EVENT_STAYS_PROJECTED = f"SELECT DISTINCT d AS bd, u AS bu FROM ({EVENT_STAYS}) a WHERE u IN (2, 3) AND ts >= TIMESTAMP '2024-01-15 16:00:00' AND ts < TIMESTAMP '2024-01-17 00:00:00'"
#: Five keys of orders: year, priority, status, fifth of the price range, customer modulo four.
FIVE = f"SELECT cast(year(o_orderdate) AS int) AS k1, o_orderpriority AS k2, o_orderstatus AS k3, {cell(5)} AS k4, cast(o_custkey % 4 AS int) AS k5 FROM {{orders}}"
FIVE_BASE = f"SELECT k1 AS b1, k2 AS b2, k3 AS b3, k4 AS b4, k5 AS b5 FROM (SELECT *, row_number() OVER (ORDER BY k1, k2, k3, k4, k5) AS i, count(*) OVER () AS m FROM (SELECT DISTINCT * FROM ({FIVE}) f) g) h WHERE (i - 1) % greatest(cast(floor(m / 500) AS int), 1) = 0 AND i <= 500 * greatest(cast(floor(m / 500) AS int), 1)"
LINES = "SELECT cast(l_shipdate AS date) AS d, l_linenumber AS ln, cast(l_quantity AS int) AS q, cast(l_discount * 100 AS int) AS dis, cast(l_extendedprice AS decimal(18,2)) AS s, l_returnflag AS f FROM {lineitem}"
QUANTITIES = "SELECT DISTINCT cast(l_quantity AS int) AS bq FROM {lineitem}"
DAYS = "SELECT DISTINCT cast(o_orderdate AS date) AS bd FROM {orders}"


def catalogue() -> dict[str, Workload]:
    """Every workload whose result is the operator's own, by query name."""
    w: dict[str, Workload] = {}
    for s in ("direct", "shared", "separate", "merged", "auto"):
        w[f"q1_orders_cumulative_{s}"] = Q1.by(s)
        w[f"q1_stays_{s}"] = Workload(EVENT_STAYS_BASE, EVENT_STAYS, STAYS_SPECS, s)
    w["q1_three_row_base"] = Workload(EVENT_STAYS_PROJECTED, EVENT_STAYS, STAYS_SPECS)
    w["q1_lineitem_cumulative_merged"] = Workload("SELECT bd, bl FROM (SELECT DISTINCT last_day(cast(l_shipdate AS date)) AS bd FROM {lineitem}) x CROSS JOIN (SELECT DISTINCT l_linenumber AS bl FROM {lineitem}) y", LINES, (spec("sum", "sq1", "q", "r.d <= b.bd"), spec("count_star", "n1", None, "r.d <= b.bd"), spec("sum", "sq2", "q", "r.d <= b.bd AND r.ln <= b.bl"), spec("count_star", "n2", None, "r.d <= b.bd AND r.ln <= b.bl")))
    w["nested_same_keys"] = Workload(Q1_BASE, ORDERS, (count_where("r.d <= b.bd AND r.u <= b.bu", "n1"), spec("max", "top", "s", "r.d > b.bd AND r.u = b.bu")), "nested")
    for name, op in {"point_eq": "=", "range_le": "<=", "range_lt": "<", "range_ge": ">=", "range_gt": ">", "inequality_ne": "<>"}.items():
        w[name] = Workload(cells(500), orders_cells(500), (count_where(f"r.c {op} b.bc"),))
    w["nullsafe_eq"] = Workload("SELECT nullif(cast(id AS int), 7) AS bc FROM {range_20}", "SELECT nullif(cast(o_custkey % 20 AS int), 7) AS c FROM {orders}", (count_where("r.c <=> b.bc"),))
    w["band_between"] = Workload("SELECT cast(id * 50 AS int) AS lo, cast(id * 50 + 120 AS int) AS hi FROM {range_20}", orders_cells(1000), (count_where("r.c BETWEEN b.lo AND b.hi"), count_where("r.c > b.lo AND r.c < b.hi", "inner_n")))
    w["mixed_eq_le"] = Workload(Q1_BASE, ORDERS, (count_where("r.u = b.bu AND r.d <= b.bd"), spec("sum", "total", "s", "r.u = b.bu AND r.d <= b.bd"), spec("min", "least", "s", "r.u <> b.bu AND r.d > b.bd")))
    for k in range(1, 6):
        w[f"constraints_{k}"] = Workload(FIVE_BASE, FIVE, (count_where(" AND ".join(f"r.k{i} <= b.b{i}" for i in range(1, k + 1))),))
        w[f"conditions_{k}"] = Workload(FIVE_BASE, FIVE, tuple(count_where(f"r.k{i} <= b.b{i}", f"n{i}") for i in range(1, k + 1)))
    c = "r.q <= b.bq"
    for name, s in {
        "count_star": spec("count_star", "v", None, c), "count": spec("count", "v", "nullif(dis, 5)", c), "sum": spec("sum", "v", "s", c), "min": spec("min", "v", "s", c), "max": spec("max", "v", "s", c), "avg": spec("avg", "v", "s", c),
        "var_pop": spec("var_pop", "v", "dis", c), "var_samp": spec("var_samp", "v", "dis", c), "stddev_pop": spec("stddev_pop", "v", "dis", c), "stddev_samp": spec("stddev_samp", "v", "dis", c),
        "covar_pop": spec("covar_pop", "v", "dis", c, arg2="ln"), "covar_samp": spec("covar_samp", "v", "dis", c, arg2="ln"), "corr": spec("corr", "v", "dis", c, arg2="ln"),
        "bool_and": spec("bool_and", "v", "dis < 10", c), "bool_or": spec("bool_or", "v", "dis > 9", c), "bit_and": spec("bit_and", "v", "ln", c), "bit_or": spec("bit_or", "v", "ln", c), "bit_xor": spec("bit_xor", "v", "ln", c),
        "min_by": spec("min_by", "v", "s", c, arg2="d"), "max_by": spec("max_by", "v", "s", c, arg2="d"), "count_distinct": spec("count_distinct", "v", "ln * 100 + dis", c), "count_distinct_keyed": spec("count_distinct_keyed", "v", "d", c),
        "percentile": spec("percentile", "v", "dis", c, param=0.3), "median": spec("percentile", "v", "dis", c), "collect_list": spec("collect_list", "v", "dis", "r.q = b.bq", where="ln = 7"),
        "geometric_mean": spec("geometric_mean", "v", "ln", c), "product": spec("product", "v", "1 + ln / 1000.0", c, where="dis = 3 AND ln < 3"),
        "filter": spec("sum", "v", "s", c, where="f = 'R'"),
    }.items():
        w[f"agg_{name}"] = Workload(QUANTITIES, LINES, (s,))
    w["inequality_ne_double"] = Workload(cells(20), f"SELECT {cell(20)} AS c, o_totalprice AS p, cast(floor(o_totalprice) AS double) AS v FROM {{orders}}", (spec("sum", "total", "v", "r.c <> b.bc"), spec("min", "least", "p", "r.c <> b.bc"), count_where("r.c <> b.bc")))
    w["band_double"] = Workload("SELECT cast(id * 5 AS int) AS lo, cast(id * 5 + 12 AS int) AS hi FROM {range_20}", f"SELECT {cell(100)} AS c, cast(floor(o_totalprice) AS double) AS v FROM {{orders}}", (spec("sum", "total", "v", "r.c BETWEEN b.lo AND b.hi"), count_where("r.c BETWEEN b.lo AND b.hi")))
    w["agg_corr_constant"] = Workload(QUANTITIES, LINES, (spec("corr", "v", "0.1 * (q / q)", c, arg2="ln"), spec("corr", "w", "ln", c, arg2="3")))
    w["conditions_one_key"] = Workload(MONTH_ENDS, ORDERS, (count_where("r.d <= b.bd", "upto"), spec("max", "later", "s", "r.d > b.bd"), spec("sum", "total", "s", "r.d <= b.bd"), count_where("r.d <> b.bd", "other")))
    w["agg_mode"] = Workload(QUANTITIES, LINES, (spec("mode", "v", "dis", c),))
    w["sparse_base"] = Workload(f"SELECT * FROM ({Q1_BASE}) z WHERE bu <> '1-URGENT'", ORDERS, Q1_SPECS)
    w["base_keyed_covered"] = Workload("SELECT DISTINCT o_orderpriority AS u FROM {orders}", ORDERS, (count_where("r.u <= b.u"),), "base_keyed")
    w["duplicate_base_rows"] = Workload(f"SELECT bu FROM ({PRIORITIES}) a UNION ALL SELECT bu FROM ({PRIORITIES}) c", ORDERS, (count_where("r.u <= b.bu"),))
    w["empty_match_neutral"] = Workload("SELECT cast(id AS int) - 2 AS bc FROM {range_4}", orders_cells(500), (count_where("r.c < b.bc"), spec("sum", "total", "c", "r.c < b.bc"), spec("min", "least", "c", "r.c < b.bc"), spec("avg", "mean", "c", "r.c < b.bc")))
    w["empty_detail"] = Workload(cells(10), orders_cells(500, "o_totalprice < 0"), (count_where("r.c <= b.bc"), spec("max", "top", "c", "r.c <> b.bc")))
    w["true_condition"] = Workload(PRIORITIES, ORDERS, (count_where("TRUE"), spec("sum", "total", "s")))
    w["detail_filter"] = Workload(MONTH_ENDS, ORDERS, (count_where("r.d <= b.bd AND r.st = 'F'", "n_f"), count_where("r.d <= b.bd", "n"), spec("sum", "s_o", "s", "r.d > b.bd", where="st = 'O'")))
    w["base_filter"] = Workload(Q1_BASE, ORDERS, (count_where("r.d <= b.bd AND b.bu = '1-URGENT'"),))
    w["base_other_table"] = Workload("SELECT c_custkey, c_nationkey, c_acctbal FROM {customer}", "SELECT s_nationkey, s_acctbal FROM {supplier}", (count_where("r.s_nationkey = b.c_nationkey AND r.s_acctbal <= b.c_acctbal"),))
    w["any_of"] = Workload(Q1_BASE, ORDERS, (count_where("r.d <= b.bd OR r.u = b.bu"),))
    w["raw_condition"] = Workload("SELECT DISTINCT l_linenumber AS bl FROM {lineitem}", "SELECT cast(l_quantity AS int) AS q, l_linenumber AS ln FROM {lineitem}", (count_where("r.q + r.ln <= b.bl * 5 AND r.ln <> b.bl"),))
    cube_cond = "(b.bu IS NULL OR r.u = b.bu) AND (b.bst IS NULL OR r.st = b.bst)"
    w["cube_base"] = Workload("SELECT o_orderpriority AS bu, o_orderstatus AS bst FROM {orders} GROUP BY CUBE (o_orderpriority, o_orderstatus)", ORDERS, (count_where(cube_cond), spec("sum", "total", "s", cube_cond)))
    w["rollup_base"] = Workload("SELECT o_orderpriority AS bu, o_orderstatus AS bst FROM {orders} GROUP BY ROLLUP (o_orderpriority, o_orderstatus)", ORDERS, (count_where(cube_cond),))
    w["grouping_sets_base"] = Workload("SELECT o_orderpriority AS bu, o_orderstatus AS bst FROM {orders} GROUP BY GROUPING SETS ((o_orderpriority), (o_orderstatus))", ORDERS, (count_where(cube_cond),))
    w["share_scan_grouping_sets"] = Q1.by("merged", share_scan="grouping_sets")
    w["share_scan_rollup"] = Q1.by("merged", share_scan="rollup_from_finest")
    w["envelope_pruning"] = Workload(f"SELECT bd FROM ({MONTH_ENDS}) m WHERE bd < DATE '1997-01-01'", ORDERS, (count_where("r.d <= b.bd"),)).by("merged", prune_detail=True)
    two = "r.d <= b.bd AND r.u <= b.bu"
    for kernel, base, detail, specs in (
        ("equi", cells(500), orders_cells(500), (count_where("r.c = b.bc"),)), ("residual", Q1_BASE, ORDERS, (count_where("r.u = b.bu AND r.d <= b.bd"),)),
        ("nested", DAYS, ORDERS, (count_where("r.d <= b.bd"),)), ("prefix", DAYS, ORDERS, (count_where("r.d <= b.bd"), spec("max", "top", "s", "r.d <= b.bd"))),
        ("sides", cells(500), orders_cells(500), (count_where("r.c <> b.bc"), spec("max", "top", "c", "r.c <> b.bc"))), ("complement", cells(500), orders_cells(500), (count_where("r.c <> b.bc"), spec("sum", "total", "c", "r.c <> b.bc"))), ("grid", Q1_BASE, ORDERS, (count_where(two), spec("sum", "total", "s", two))),
        ("tiled", Q1_BASE, ORDERS, (count_where(two),)), ("band", DAYS, ORDERS, (count_where("r.d <= b.bd AND r.d >= b.bd - INTERVAL '90' DAY"), )),
    ):
        w[f"kernel_{kernel}"] = Workload(base, detail, specs).by("merged", kernel=kernel)
    w["kernel_band"] = Workload("SELECT bd, last_day(bd) AS bz FROM (SELECT DISTINCT cast(o_orderdate AS date) AS bd FROM {orders}) x", ORDERS, (count_where("r.d >= b.bd AND r.d <= b.bz"), spec("sum", "total", "s", "r.d >= b.bd AND r.d <= b.bz"))).by("merged", kernel="band")
    w["kernel_prefix_ranges"] = Workload(cells(500), orders_cells(500), (count_where("r.c < b.bc"), spec("max", "top", "c", "r.c < b.bc"))).by("merged", kernel="prefix", ranges=4)
    for name, op in {"eq": "=", "le": "<=", "ne": "<>"}.items():
        for s in ("direct", "merged"):
            w[f"w1_{name}_{s}"] = Workload(cells(500), orders_cells(500), (count_where(f"r.c {op} b.bc"),), s)
            w[f"w2_{name}_{s}"] = Workload(cells(245), orders_cells(245), (count_where(f"r.c {op} b.bc"),), s)
        w[f"w2b_{name}"] = Workload(cells(1224), orders_cells(1224), (count_where(f"r.c {op} b.bc"),))
        w[f"w5a_{name}"] = Workload(cells(1000), lineitem_cells(1000), (count_where(f"r.c {op} b.bc"),))
        for g in (194, 387, 775, 1549):
            w[f"w5b_{name}" if g == 387 else f"w5b_g{g}_{name}"] = Workload(cells(g), lineitem_cells(g), (count_where(f"r.c {op} b.bc"),))
    w["w6_regime_1"] = Workload(cells(100), orders_cells(100), (count_where("r.c <= b.bc"),))
    w["w6_regime_2"] = Workload(cells(2000), orders_cells(2000), (count_where("r.c <= b.bc"),))
    w["w6_regime_3"] = Workload("SELECT cast(id * 2500 AS double) AS bp FROM {range_200}", "SELECT o_totalprice AS p FROM {orders}", (count_where("r.p <= b.bp"),))
    w["events_hourly_running"] = Workload("SELECT DISTINCT cast(floor((day(ts) - 1) * 24 + hour(ts)) AS int) AS bh, event_type AS bt FROM {events}", "SELECT cast(floor((day(ts) - 1) * 24 + hour(ts)) AS int) AS h, event_type AS t FROM {events}", (count_where("r.h <= b.bh AND r.t = b.bt"),))
    w["documents_length_profile"] = Workload("SELECT DISTINCT cast(floor(n_chars / 100) AS int) AS bc, lang AS bl FROM {documents}", "SELECT cast(floor(n_chars / 100) AS int) AS c, lang AS l FROM {documents}", (count_where("r.l = b.bl AND r.c <= b.bc"), count_where("r.c <= b.bc", "n_all")))
    w["conversations_turn_profile"] = Workload("SELECT DISTINCT turn AS bt, role AS br FROM {conversations}", "SELECT turn AS t, role AS ro, length(text) AS len FROM {conversations}", (count_where("r.ro = b.br AND r.t <= b.bt"), spec("sum", "chars", "len", "r.ro = b.br AND r.t <= b.bt")))
    w["part_size_profile"] = Workload("SELECT DISTINCT p_size AS bs, p_brand AS bb FROM {part}", "SELECT p_size AS sz, p_brand AS br, p_retailprice AS pr FROM {part}", (count_where("r.br = b.bb AND r.sz <= b.bs"), spec("max", "top", "pr", "r.br = b.bb AND r.sz <= b.bs")))
    w["customer_balance_profile"] = Workload("SELECT DISTINCT c_nationkey AS bn, cast(floor(c_acctbal / 100) AS int) AS bc FROM {customer}", "SELECT c_nationkey AS n, cast(floor(c_acctbal / 100) AS int) AS c FROM {customer}", (count_where("r.n = b.bn AND r.c <= b.bc"), count_where("r.n = b.bn AND r.c > b.bc", "above")))
    w["embedding_component_profile"] = Workload("SELECT DISTINCT label AS bl FROM {embeddings}", "SELECT label AS l, cast(floor(cast(element_at(embedding, 1) AS double) * 1000) AS int) AS v FROM {embeddings}", (count_where("r.l <= b.bl"), spec("sum", "total", "v", "r.l <> b.bl"), spec("max", "top", "v", "r.l <= b.bl")))
    w["urgent_impact_ratio"] = Workload(MONTH_ENDS, ORDERS, (spec("avg", "avg_urgent", "s", "r.d <= b.bd", where="u = '1-URGENT'"), spec("avg", "avg_all", "s", "r.d <= b.bd")))
    w["trailing_week_and_month"] = Workload(DAYS, ORDERS, (count_where("r.d <= b.bd AND r.d > b.bd - INTERVAL '7' DAY", "week"), count_where("r.d <= b.bd AND r.d > b.bd - INTERVAL '30' DAY", "month"), count_where("r.d > b.bd", "later")))
    w["subset_keys_two_conditions"] = Workload(Q1_BASE, ORDERS, (count_where("r.d <= b.bd", "n1"), count_where("r.d <= b.bd AND r.u = b.bu", "n2")), "shared")
    return w
