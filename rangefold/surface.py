"""Queries over the relational surface. Where one SQL text means the same in Spark and DuckDB it serves as query and as oracle;
otherwise the query is built by the DataFrame API and the oracle stands beside it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from rangefold import basetables, baselines, measures, operators as O, strategies
from rangefold.io import MidStore, load_table, register_tables, write_then_read
from rangefold.model import AggregateSpec
from rangefold.point import merge_partials, negated, point_aggregates, key_names
from rangefold.scratch import scratch_path
from rangefold.sqlfront import parse_condition, to_sql
from rangefold.workloads import DAYS, MONTH_ENDS, ORDERS, PRIORITIES, Q1, Q1_BASE, STAYS_BASE, STAYS_DETAIL, STAYS_SPECS, Workload, catalogue, cells, count_where, duck_sql, orders_cells, spark_sql, spec

#: name -> SQL that both engines read alike; tables in braces.
SAME: dict[str, str] = {
    "project_rename": "SELECT o_orderkey AS id, o_totalprice * 2 AS twice, upper(o_orderpriority) AS priority FROM {orders}",
    "filter_comparisons": "SELECT o_orderkey FROM {orders} WHERE o_totalprice >= 1000 AND o_totalprice < 250000 AND o_orderstatus <> 'P' AND o_orderdate <= TIMESTAMP '1998-01-01 00:00:00'",
    "filter_lists": "SELECT p_partkey, p_name FROM {part} WHERE p_size BETWEEN 5 AND 20 AND p_brand IN ('Brand#11', 'Brand#12', 'Brand#13') AND NOT (p_name LIKE '%x%') OR p_type IS NULL",
    "distinct_rows": "SELECT DISTINCT o_orderstatus, o_orderpriority FROM {orders}",
    "conditional": "SELECT o_orderkey, CASE WHEN o_totalprice > 200000 THEN 'high' WHEN o_totalprice > 100000 THEN 'mid' ELSE 'low' END AS band, coalesce(nullif(o_orderstatus, 'P'), 'x') AS st FROM {orders}",
    "join_broadcast_hash": "SELECT n.n_name, count(*) AS n FROM {customer} c JOIN {nation} n ON c.c_nationkey = n.n_nationkey GROUP BY n.n_name",
    "join_left_outer": "SELECT c.c_custkey, count(o.o_orderkey) AS n FROM {customer} c LEFT JOIN {orders} o ON o.o_custkey = c.c_custkey GROUP BY c.c_custkey",
    "join_full_outer": "SELECT coalesce(s.s_nationkey, c.c_nationkey) AS nk, count(s.s_suppkey) AS ns, count(c.c_custkey) AS nc FROM (SELECT * FROM {supplier} WHERE s_acctbal > 5000) s FULL OUTER JOIN (SELECT * FROM {customer} WHERE c_acctbal < 0) c ON s.s_nationkey = c.c_nationkey GROUP BY coalesce(s.s_nationkey, c.c_nationkey)",
    "join_cross": "SELECT r_name, bu FROM {region} CROSS JOIN (SELECT DISTINCT o_orderpriority AS bu FROM {orders}) p",
    "join_self": "SELECT a.conv_id, a.turn, b.role AS next_role FROM {conversations} a JOIN {conversations} b ON a.conv_id = b.conv_id AND a.turn + 1 = b.turn",
    "group_hash": "SELECT o_orderpriority, count(*) AS n, min(o_totalprice) AS lo, max(o_totalprice) AS hi FROM {orders} GROUP BY o_orderpriority",
    "group_global": "SELECT count(*) AS n, cast(sum(cast(o_totalprice AS decimal(18,2))) AS double) AS total FROM {orders}",
    "group_distinct": "SELECT o_orderpriority, count(DISTINCT o_custkey) AS customers, count(DISTINCT o_orderstatus) AS states FROM {orders} GROUP BY o_orderpriority",
    "grouping_sets": "SELECT o_orderpriority, o_orderstatus, count(*) AS n, cast(grouping(o_orderpriority) AS int) AS g1, cast(grouping(o_orderstatus) AS int) AS g2 FROM {orders} GROUP BY GROUPING SETS ((o_orderpriority, o_orderstatus), (o_orderpriority), ())",
    "rollup": "SELECT year(o_orderdate) AS y, month(o_orderdate) AS m, count(*) AS n FROM {orders} GROUP BY ROLLUP (year(o_orderdate), month(o_orderdate))",
    "cube": "SELECT o_orderpriority, o_orderstatus, count(*) AS n FROM {orders} GROUP BY CUBE (o_orderpriority, o_orderstatus)",
    "having_filter": "SELECT c_nationkey, count(*) AS n, count(*) FILTER (WHERE c_acctbal < 0) AS negative FROM {customer} GROUP BY c_nationkey HAVING count(*) > 3",
    "statistics": "SELECT l_linenumber, round(var_samp(l_quantity), 4) AS v, round(stddev_pop(l_quantity), 4) AS s, round(corr(l_quantity, l_discount), 4) AS c, round(covar_pop(l_quantity, l_tax), 6) AS cv FROM {lineitem} GROUP BY l_linenumber",
    "rank_windows": "SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(4) OVER w AS nt, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM {orders} WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)",
    "analytic_windows": "SELECT event_id, lag(value) OVER w AS before, lead(value) OVER w AS after, first_value(value) OVER w AS head, nth_value(value, 2) OVER w AS second FROM {events} WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)",
    "running_rows": "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS n3 FROM {orders}",
    "running_range": "SELECT o_orderkey, count(*) OVER (PARTITION BY o_orderpriority ORDER BY o_orderdate RANGE BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS n FROM {orders}",
    "whole_partition": "SELECT o_orderpriority, n, round(n / sum(n) OVER (), 6) AS share FROM (SELECT o_orderpriority, cast(count(*) AS double) AS n FROM {orders} GROUP BY o_orderpriority) x",
    "order_nulls": "SELECT k, row_number() OVER (ORDER BY k DESC NULLS LAST) AS rn FROM (SELECT DISTINCT nullif(cast(o_custkey % 20 AS int), 7) AS k FROM {orders}) x",
    "top_k": "SELECT o_orderkey, o_totalprice FROM {orders} ORDER BY o_totalprice DESC, o_orderkey LIMIT 10 OFFSET 5",
    "union_all": "SELECT c_nationkey AS k FROM {customer} UNION ALL SELECT s_nationkey FROM {supplier}",
    "union_distinct": "SELECT c_nationkey AS k FROM {customer} UNION SELECT s_nationkey FROM {supplier}",
    "intersect_rows": "SELECT c_nationkey AS k FROM {customer} WHERE c_acctbal > 9000 INTERSECT SELECT s_nationkey FROM {supplier} WHERE s_acctbal > 5000",
    "except_rows": "SELECT n_nationkey AS k FROM {nation} EXCEPT SELECT s_nationkey FROM {supplier} WHERE s_acctbal > 5000",
    "except_all": "SELECT c_nationkey AS k FROM {customer} EXCEPT ALL SELECT s_nationkey FROM {supplier}",
    "intersect_all": "SELECT c_nationkey AS k FROM {customer} INTERSECT ALL SELECT s_nationkey FROM {supplier}",
    "string_functions": "SELECT p_partkey, upper(p_name) AS u, lower(p_brand) AS l, length(p_name) AS n, substring(p_name, 2, 4) AS sub, concat_ws('-', p_brand, p_type) AS cw, trim(concat(' ', p_name, ' ')) AS tr, replace(p_name, 'a', 'o') AS rep, lpad(cast(p_size AS string), 4, '0') AS pad, instr(p_name, 'e') AS pos FROM {part}",
    "date_functions": "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, day(o_orderdate) AS d, quarter(o_orderdate) AS q, last_day(cast(o_orderdate AS date)) AS ld, cast(o_orderdate AS date) + INTERVAL '3' DAY AS plus3, hour(o_orderdate) AS h FROM {orders}",
    "math_functions": "SELECT o_orderkey, cast(floor(o_totalprice / 7) AS bigint) AS f, cast(ceil(o_totalprice / 7) AS bigint) AS c, abs(o_totalprice - 100000) AS a, round(sqrt(o_totalprice), 4) AS s, round(ln(o_totalprice + 1), 6) AS l, round(exp(o_totalprice / 1000000), 6) AS e, round(power(o_totalprice, 0.5), 4) AS p, greatest(o_totalprice, 100000) AS g, least(o_totalprice, 100000) AS le, cast(sign(o_totalprice - 100000) AS int) AS sg FROM {orders}",
    "decimal_casts": "SELECT o_orderkey, cast(cast(o_totalprice AS decimal(18,2)) AS double) AS m, cast(floor(o_totalprice) AS bigint) AS b, cast(o_orderkey AS string) AS s FROM {orders}",
    "hash_md5": "SELECT o_orderkey, md5(o_orderpriority) AS h FROM {orders}",
    "json_functions": "SELECT event_id, cast(get_json_object(props, '$.k') AS int) AS k FROM {events}",
    "array_explode": "SELECT label, count(*) AS n FROM (SELECT label, explode(embedding) AS x FROM {embeddings}) e GROUP BY label",
}
DUCK_OVER: dict[str, str] = {
    "json_functions": "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INT) AS k FROM events",
    "array_explode": "SELECT label, count(*) AS n FROM (SELECT label, unnest(embedding) AS x FROM embeddings) e GROUP BY label",
    "date_functions": SAME["date_functions"].replace("cast(o_orderdate AS date) + INTERVAL '3' DAY", "CAST(cast(o_orderdate AS date) + INTERVAL '3' DAY AS DATE)"),
}

API: dict[str, tuple] = {}


def query(oracle: str | None = None):
    def add(fn):
        API[fn.__name__] = (fn, oracle and duck_sql(oracle))
        return fn

    return add


def _w(name: str) -> Workload:
    return catalogue()[name]


@query("SELECT * FROM (SELECT DISTINCT o_orderpriority AS k0, o_orderstatus AS k1 FROM orders) x WHERE k0 = '1-URGENT'")
def missing_keys(spark, d):
    detail = load_table(spark, d, "orders")
    return strategies.missing_keys(detail.where("o_orderpriority <> '1-URGENT'"), detail, ("o_orderpriority", "o_orderstatus"))


@query(catalogue()["mixed_eq_le"].oracle())
def baseline_range_join(spark, d):
    w = _w("mixed_eq_le")
    return w.shaped(baselines.range_join_baseline(*w.frames(spark, d), list(w.specs)))


@query(catalogue()["w2_le_merged"].oracle())
def baseline_range_join_le(spark, d):
    w = _w("w2_le_merged")
    return baselines.range_join_baseline(*w.frames(spark, d), list(w.specs))


@query("SELECT DISTINCT o_orderpriority, CAST(o_orderdate AS DATE) AS key, count(*) OVER (PARTITION BY o_orderpriority ORDER BY CAST(o_orderdate AS DATE)) AS n FROM orders")
def baseline_window_1d(spark, d):
    return baselines.window_baseline(load_table(spark, d, "orders"), "cast(o_orderdate as date)", ["o_orderpriority"], {"n": F.count("*")})


@query("SELECT o_orderpriority AS bu, o_orderstatus AS bst, count(*) AS n FROM orders GROUP BY CUBE (o_orderpriority, o_orderstatus)")
def baseline_cube_lookup(spark, d):
    orders = load_table(spark, d, "orders")
    base = basetables.cube_base(orders.selectExpr("o_orderpriority AS bu", "o_orderstatus AS bst"), ["bu", "bst"])
    return baselines.cube_baseline(base, orders, {"bu": "o_orderpriority", "bst": "o_orderstatus"}, "n")


@query(catalogue()["kernel_grid"].oracle())
def baseline_prefix_sum_cube(spark, d):
    w = _w("kernel_grid")
    return w.shaped(baselines.prefix_sum_cube(*w.frames(spark, d), list(w.specs)))


_TWO = (count_where("r.d <= b.bd", "n1"), count_where("r.d <= b.bd AND r.u <= b.bu", "n2"))
_B, _R = f"base AS ({Q1_BASE})", f"detail AS ({ORDERS})"


@query(f"WITH {_B}, {_R} SELECT 'n1' AS alias, count(*) AS updates FROM base b JOIN detail r ON r.d <= b.bd UNION ALL SELECT 'n2', count(*) FROM base b JOIN detail r ON r.d <= b.bd AND r.u <= b.bu")
def updates_direct(spark, d):
    return measures.direct_updates(*Workload(Q1_BASE, ORDERS, _TWO).frames(spark, d), list(_TWO))


@query(f"WITH {_B}, {_R} SELECT 'n1' AS alias, count(*) AS updates FROM base b JOIN (SELECT DISTINCT d FROM detail) r ON r.d <= b.bd UNION ALL SELECT 'n2', count(*) FROM base b JOIN (SELECT DISTINCT d, u FROM detail) r ON r.d <= b.bd AND r.u <= b.bu")
def updates_fold(spark, d):
    return measures.fold_updates(*Workload(Q1_BASE, ORDERS, _TWO).frames(spark, d), list(_TWO))


@query(f"WITH {_R}, k AS (SELECT DISTINCT d, u FROM detail) SELECT 'n1' AS alias, count(*) AS updates FROM detail r JOIN k ON r.d = k.d UNION ALL SELECT 'n2', count(*) FROM detail r JOIN k ON r.d = k.d AND r.u = k.u")
def updates_shared(spark, d):
    return measures.shared_updates(spark_sql(spark, d, ORDERS), list(_TWO))


@query("SELECT x AS alias, (SELECT count(*) FROM orders) AS updates FROM (VALUES ('n1'), ('n2')) v(x)")
def updates_separate(spark, d):
    return measures.separate_updates(spark_sql(spark, d, ORDERS), list(_TWO))


@query("SELECT x AS alias, (SELECT count(*) FROM orders) AS updates FROM (VALUES ('n1'), ('n2')) v(x)")
def updates_merged(spark, d):
    return measures.merged_updates(spark_sql(spark, d, ORDERS), list(_TWO))


@query(f"WITH {_B}, {_R} SELECT 'n1' AS alias, (SELECT count(*) FROM detail) AS n, (SELECT count(*) FROM base) AS g, (SELECT count(*) FROM (SELECT DISTINCT d, u FROM detail) x) AS p, 2 AS k, 2 AS m, 'II' AS regime")
def sizes_and_regime(spark, d):
    base, detail = Workload(Q1_BASE, ORDERS, _TWO).frames(spark, d)
    s = measures.sizes(base, detail, list(_TWO))
    kind = measures.regime(s["n"], s["g"], s["p"])
    return spark.createDataFrame([("n1", s["n"], s["g"], s["p"], s["k"], s["m"], kind)], "alias string, n long, g long, p long, k int, m int, regime string")


@query(f"WITH {_B}, {_R} SELECT round(count(*) / ((SELECT count(*) FROM detail) * (SELECT count(*) FROM base)), 6) AS selectivity, round(count(*) / (SELECT count(*) FROM detail), 4) AS u, (SELECT count(*) FROM base) + count(*) AS direct_cost FROM base b JOIN detail r ON r.d <= b.bd AND r.u <= b.bu")
def selectivity_and_cost(spark, d):
    base, detail = Workload(Q1_BASE, ORDERS, _TWO).frames(spark, d)
    updates = measures.direct_updates(base, detail, [_TWO[1]]).first().updates
    n, g = detail.count(), base.count()
    u = measures.average_updates(updates, n)
    return spark.createDataFrame([(round(measures.selectivity(updates, n, g), 6), round(u, 4), int(round(measures.model_cost("direct", n, g, 0, u))))], "selectivity double, u double, direct_cost long")


_FIRST = "(SELECT * FROM (SELECT *, row_number() OVER (ORDER BY o_orderkey) AS i FROM orders) z WHERE i <= 50)"


@query(f"WITH base AS (SELECT DISTINCT o_orderpriority AS bu FROM orders) SELECT bu, (SELECT count(*) FROM {_FIRST} r WHERE r.o_orderpriority <= b.bu) AS n FROM base b")
def trace_out(spark, d):
    return measures.trace(spark_sql(spark, d, PRIORITIES), load_table(spark, d, "orders"), [count_where("r.o_orderpriority <= b.bu")], "o_orderkey", 50)


@query(f"SELECT o_orderpriority AS k0, count(*) AS n__v FROM {_FIRST} r GROUP BY 1")
def trace_mid(spark, d):
    return measures.trace(spark_sql(spark, d, PRIORITIES), load_table(spark, d, "orders"), [count_where("r.o_orderpriority <= b.bu")], "o_orderkey", 50, "mid")


@query(f"SELECT o_orderpriority AS k0, count(*) AS n__v FROM {_FIRST} r GROUP BY 1")
def trace_shared(spark, d):
    return measures.trace(spark_sql(spark, d, PRIORITIES), load_table(spark, d, "orders"), [count_where("r.o_orderpriority <= b.bu")], "o_orderkey", 50, "shared")


@query("SELECT o_custkey % 5 AS k0, count(*) AS n__v, sum(o_orderkey) AS t__v FROM orders GROUP BY 1")
def incremental_merge(spark, d):
    o, specs = load_table(spark, d, "orders"), [spec("count_star", "n", None, "r.o_custkey % 5 <= b.x"), spec("sum", "t", "o_orderkey", "r.o_custkey % 5 <= b.x")]
    named = key_names(specs)
    mid = lambda x: point_aggregates(x, ("o_custkey % 5",), specs, named)
    return merge_partials(mid(o.where("o_orderkey % 2 = 0")), mid(o.where("o_orderkey % 2 <> 0")), specs, named).select("k0", "n__v", F.col("t__v").cast("decimal(38,0)").cast("long").alias("t__v"))


@query("SELECT o_custkey % 5 AS k0, count(*) AS n__v FROM orders WHERE o_orderkey % 3 <> 0 GROUP BY 1")
def incremental_delete(spark, d):
    o, specs = load_table(spark, d, "orders"), [spec("count_star", "n", None, "r.o_custkey % 5 <= b.x")]
    named = key_names(specs)
    mid = lambda x: point_aggregates(x, ("o_custkey % 5",), specs, named)
    return merge_partials(mid(o), negated(mid(o.where("o_orderkey % 3 = 0")), specs), specs, named)


@query("SELECT * FROM nation")
def source_csv_round_trip(spark, d):
    return write_then_read(load_table(spark, d, "nation"), f"{scratch_path(spark)}/csv", "csv")


@query("SELECT * FROM region")
def source_orc_round_trip(spark, d):
    return write_then_read(load_table(spark, d, "region"), f"{scratch_path(spark)}/orc", "orc")


@query("SELECT event_id, user_id, event_type, props FROM events")
def source_json_round_trip(spark, d):
    return write_then_read(load_table(spark, d, "events", ["event_id", "user_id", "event_type", "props"]), f"{scratch_path(spark)}/json", "json")


@query("SELECT year(o_orderdate) AS y, month(o_orderdate) AS m, count(*) AS n FROM orders WHERE year(o_orderdate) = 1996 GROUP BY 1, 2")
def mid_store_pruned(spark, d):
    store = MidStore(spark, f"{scratch_path(spark)}/mid")
    store.save("by_month", load_table(spark, d, "orders").groupBy(F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m")).agg(F.count("*").alias("n")), ("y",))
    return store.load("by_month").where("y = 1996").select("y", "m", "n")


@query("SELECT r_regionkey, r_name FROM region")
def source_views(spark, d):
    register_tables(spark, d, ("region",))
    return spark.table("region")


@query("SELECT p_brand, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY p_brand")
def join_shuffled_hash(spark, d):
    return load_table(spark, d, "lineitem", ["l_partkey"]).join(load_table(spark, d, "part", ["p_partkey", "p_brand"]).hint("shuffle_hash"), F.col("l_partkey") == F.col("p_partkey")).groupBy("p_brand").agg(F.count("*").alias("n"))


@query("SELECT o_orderstatus, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
def join_sort_merge(spark, d):
    return load_table(spark, d, "lineitem", ["l_orderkey"]).join(load_table(spark, d, "orders", ["o_orderkey", "o_orderstatus"]).hint("merge"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderstatus").agg(F.count("*").alias("n"))


@query("SELECT s.s_suppkey, c.c_custkey FROM supplier s JOIN customer c ON s.s_nationkey = c.c_nationkey AND s.s_acctbal < c.c_acctbal - 9000")
def join_theta(spark, d):
    out = O.theta_join(load_table(spark, d, "customer"), load_table(spark, d, "supplier"), "r.s_nationkey = l.c_nationkey AND r.s_acctbal < l.c_acctbal - 9000")
    return out.select("s_suppkey", "c_custkey")


@query("SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 400000)")
def join_semi(spark, d):
    return load_table(spark, d, "customer", ["c_custkey"]).join(load_table(spark, d, "orders").where("o_totalprice > 400000"), F.col("c_custkey") == F.col("o_custkey"), "left_semi")


@query("SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 450000)")
def join_anti(spark, d):
    dear = load_table(spark, d, "orders", ["o_custkey", "o_totalprice"]).where("o_totalprice > 450000")
    return load_table(spark, d, "customer", ["c_custkey"]).join(dear, F.col("c_custkey") == F.col("o_custkey"), "left_anti")


@query("SELECT a.k, a.n AS n, b.m AS m FROM (SELECT nullif(o_custkey % 9, 4) AS k, count(*) AS n FROM orders GROUP BY 1) a JOIN (SELECT nullif(c_custkey % 9, 4) AS k, count(*) AS m FROM customer GROUP BY 1) b ON a.k IS NOT DISTINCT FROM b.k")
def join_null_safe(spark, d):
    a = load_table(spark, d, "orders").groupBy(F.expr("nullif(o_custkey % 9, 4)").alias("k")).agg(F.count("*").alias("n"))
    return O.null_safe_join(a, load_table(spark, d, "customer").groupBy(F.expr("nullif(c_custkey % 9, 4)").alias("k")).agg(F.count("*").alias("m")), ["k"])


@query("SELECT o_orderkey, lo FROM orders JOIN (SELECT range * 20000.0 + 3000 AS lo, range * 20000.0 + 13000 AS hi FROM range(20)) b ON o_totalprice BETWEEN lo AND hi")
def join_band(spark, d):
    bands = spark.range(20).selectExpr("cast(id * 20000.0 + 3000 as double) AS lo", "cast(id * 20000.0 + 13000 as double) AS hi")
    return O.band_join(load_table(spark, d, "orders", ["o_orderkey", "o_totalprice"]), bands, "o_totalprice", "lo", "hi", 10000.0).select("o_orderkey", "lo")


@query("SELECT e.event_id, e.user_id, (SELECT max(p.ts) FROM events p WHERE p.user_id = e.user_id AND p.event_type = 'purchase' AND p.ts <= e.ts) AS bought FROM events e WHERE e.event_type <> 'purchase'")
def join_asof(spark, d):
    e = load_table(spark, d, "events", ["event_id", "user_id", "event_type", "ts"])
    right = e.where("event_type = 'purchase'").select("user_id", "ts", F.col("ts").alias("bought"))
    return O.asof_join(e.where("event_type <> 'purchase'").select("event_id", "user_id", "ts"), right, "ts", ["user_id"], ["bought"]).select("event_id", "user_id", F.col("asof_bought").alias("bought"))


@query("SELECT user_id, string_agg(event_type, ',' ORDER BY event_type) AS kinds FROM (SELECT DISTINCT user_id, event_type FROM events) x GROUP BY user_id")
def group_collect(spark, d):
    return load_table(spark, d, "events").groupBy("user_id").agg(F.array_join(F.array_sort(F.collect_set("event_type")), ",").alias("kinds"))


@query("SELECT year(o_orderdate) AS y, count(*) FILTER (WHERE o_orderstatus = 'F') AS F, count(*) FILTER (WHERE o_orderstatus = 'O') AS O, count(*) FILTER (WHERE o_orderstatus = 'P') AS P FROM orders GROUP BY 1")
def pivot(spark, d):
    return load_table(spark, d, "orders").groupBy(F.year("o_orderdate").alias("y")).pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count(F.lit(1))).na.fill(0)


@query("SELECT p_partkey, 'p_size' AS what, CAST(p_size AS DOUBLE) AS v FROM part UNION ALL SELECT p_partkey, 'p_retailprice', p_retailprice FROM part")
def unpivot(spark, d):
    return load_table(spark, d, "part").select("p_partkey", F.col("p_size").cast("double"), "p_retailprice").unpivot("p_partkey", ["p_size", "p_retailprice"], "what", "v")


@query("SELECT o_custkey, o_orderkey, rank_in_group FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS rank_in_group FROM orders) x WHERE rank_in_group <= 3")
def top_k_per_group(spark, d):
    return O.top_per_group(load_table(spark, d, "orders"), ["o_custkey"], [F.desc("o_totalprice"), F.asc("o_orderkey")], 3).select("o_custkey", "o_orderkey", "rank_in_group")


@query("SELECT o_orderkey, count(*) OVER (PARTITION BY o_orderpriority ORDER BY date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) RANGE BETWEEN 6 PRECEDING AND CURRENT ROW) AS n7 FROM orders")
def sliding_range(spark, d):
    rows = load_table(spark, d, "orders").withColumn("n", F.datediff(F.to_date("o_orderdate"), F.lit("1995-01-01").cast("date")))
    return O.running(rows, ["o_orderpriority"], "n", {"n7": F.count("*")}, -6).select("o_orderkey", "n7")


@query("SELECT event_type, CAST(sum(user_id) AS BIGINT) AS sum_user_id, count(*) AS n FROM events GROUP BY 1")
def group_salted(spark, d):
    return O.salted_sum(load_table(spark, d, "events", ["event_id", "event_type", "user_id"]), ["event_type"], "user_id")


@query("SELECT vec_id, len(embedding) AS n, round(CAST(embedding[1] AS DOUBLE), 5) AS first, list_contains(list_transform(embedding, lambda x: x > 0), true) AS any_positive, len(list_filter(embedding, lambda x: x > 0)) AS positive FROM embeddings")
def array_functions(spark, d):
    return load_table(spark, d, "embeddings").selectExpr("vec_id", "size(embedding) AS n", "round(cast(element_at(embedding, 1) AS double), 5) AS first", "exists(embedding, x -> x > 0) AS any_positive", "size(filter(embedding, x -> x > 0)) AS positive")


@query("SELECT user_id, nullif(count(*) FILTER (WHERE event_type = 'click'), 0) AS clicks, count(DISTINCT event_type) AS kinds FROM events GROUP BY 1")
def map_functions(spark, d):
    counts = load_table(spark, d, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    return counts.groupBy("user_id").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("event_type", "n")))).alias("m")).select("user_id", F.element_at("m", "click").alias("clicks"), F.size(F.map_keys("m")).alias("kinds"))


@query()
def group_approximate(spark, d):
    return load_table(spark, d, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id").alias("users"), F.percentile_approx("value", 0.5).alias("middle"))


@query()
def agg_approx_count_distinct(spark, d):
    w = Workload(PRIORITIES, ORDERS, (spec("approx_count_distinct", "v", "ck", "r.u <= b.bu"),))
    return w.run(spark, d)


@query()
def agg_approx_quantile(spark, d):
    return Workload(PRIORITIES, ORDERS, (spec("approx_quantile", "v", "s", "r.u <= b.bu", param=0.9),)).run(spark, d)


@query()
def sample_rows(spark, d):
    return load_table(spark, d, "orders", ["o_orderkey"]).sample(0.1, seed=7)


@query("SELECT CAST(floor(o_totalprice * 50 / 500000) AS INT) AS c, count(*) AS n FROM orders GROUP BY 1")
def udf_key_expression(spark, d):
    return load_table(spark, d, "orders", ["o_totalprice"]).groupBy(O.cell_by_pandas("o_totalprice", 50, 500000.0).alias("c")).agg(F.count("*").alias("n"))


@query("SELECT l_linenumber, round(exp(avg(ln(l_quantity))), 6) AS gmean FROM lineitem GROUP BY 1")
def udf_grouped_aggregate(spark, d):
    return O.geometric_mean_by_pandas(load_table(spark, d, "lineitem"), ["l_linenumber"], "l_quantity")


@query("SELECT n_nationkey, range AS cell FROM nation, range(n_nationkey + 1)")
def udtf_cells(spark, d):
    O.cell_rows(spark)
    load_table(spark, d, "nation").createOrReplaceTempView("rangefold_nation")
    return spark.sql("SELECT n_nationkey, cell FROM rangefold_nation, LATERAL cell_rows(n_nationkey)")


@query(Q1.oracle())
def transform_hook(spark, d):
    base, detail = Q1.frames(spark, d)
    return Q1.shaped(base.transform(strategies.with_condition_aggregate(detail, list(Q1.specs))))


def _sql_text(strategy: str):
    w = Workload(STAYS_BASE, STAYS_DETAIL, STAYS_SPECS)

    def run(spark, d):
        base, detail = w.frames(spark, d)
        base.createOrReplaceTempView("rangefold_base")
        detail.createOrReplaceTempView("rangefold_detail")
        return w.shaped(spark.sql(to_sql("rangefold_base", "rangefold_detail", list(w.specs), strategy)))

    return run, w.oracle()


API["sql_text_direct"], API["sql_text_merged"] = _sql_text("direct"), _sql_text("merged")


@query(f"SELECT count(*) AS n FROM ({MONTH_ENDS}) x")
def registered_result(spark, d):
    O.register_result("rangefold_result", spark_sql(spark, d, MONTH_ENDS))
    return spark.sql("SELECT count(*) AS n FROM rangefold_result")


@query("SELECT DISTINCT o_orderpriority AS u FROM orders WHERE o_orderstatus = 'F'")
def base_projection(spark, d):
    return basetables.project_base(load_table(spark, d, "orders"), ["o_orderpriority AS u"], "o_orderstatus = 'F'")


@query("SELECT * FROM (SELECT DISTINCT o_orderpriority AS u FROM orders) a CROSS JOIN (SELECT DISTINCT o_orderstatus AS s FROM orders) b")
def base_product(spark, d):
    o = load_table(spark, d, "orders")
    return basetables.cross_base(basetables.project_base(o, ["o_orderpriority AS u"]), basetables.project_base(o, ["o_orderstatus AS s"]))


@query("SELECT DISTINCT o_custkey AS k FROM orders ORDER BY 1 LIMIT 25")
def base_top(spark, d):
    return basetables.top_base(load_table(spark, d, "orders"), ["o_custkey as k"], 25)


@query("SELECT CAST(unnest(generate_series(min(o_orderdate), max(o_orderdate), INTERVAL 1 DAY)) AS DATE) AS d FROM orders")
def base_calendar(spark, d):
    return basetables.spanned_calendar_base(load_table(spark, d, "orders", ["o_orderdate"]), "o_orderdate")


@query("SELECT k, x FROM (VALUES (1, 'a'), (2, 'b'), (-1, 'c')) v(k, x) WHERE k IN (SELECT o_custkey FROM orders)")
def base_values(spark, d):
    return basetables.present_values_base(load_table(spark, d, "orders", ["o_custkey"]), "o_custkey", [(1, "a"), (2, "b"), (-1, "c")], "k int, x string")


@query("SELECT CAST(unnest(range(max(CAST(floor(o_totalprice * 100 / 500000) AS BIGINT)) + 1)) AS INT) AS cell FROM orders")
def base_cells(spark, d):
    return basetables.occupied_cells_base(load_table(spark, d, "orders", ["o_totalprice"]), "cast(floor(o_totalprice * 100 / 500000) AS int)")


def _stream(spark, d):
    from rangefold import streaming

    return streaming, streaming.event_stream(spark, d)


def _sunk(spark, streaming, df, mode) -> DataFrame:
    import uuid

    return streaming.collected(df, f"rangefold_{uuid.uuid4().hex}", mode, scratch_path(spark))


@query("SELECT CAST(CAST(ts AS DATE) AS VARCHAR) AS day, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def stream_tumbling(spark, d):
    t, s = _stream(spark, d)
    out = t.tumbling(t.with_lateness(s)).withColumn("day", F.date_format("start", "yyyy-MM-dd"))
    return _sunk(spark, t, out.select("day", "event_type", "n"), "complete")


@query("SELECT epoch_us(time_bucket(INTERVAL '6 hours', ts) - k * INTERVAL '6 hours') // 1000000 AS start, event_type, count(*) AS n FROM events, range(4) r(k) GROUP BY 1, 2")
def stream_sliding(spark, d):
    t, s = _stream(spark, d)
    return _sunk(spark, t, t.sliding(s).select(F.unix_timestamp("start").alias("start"), "event_type", "n"), "complete")


@query("WITH g AS (SELECT *, CASE WHEN ts - lag(ts) OVER w <= INTERVAL '30 minutes' THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)), s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS k FROM g) SELECT user_id, epoch_us(min(ts)) AS start, count(*) AS n FROM s GROUP BY user_id, k")
def stream_sessions(spark, d):
    t, s = _stream(spark, d)
    return _sunk(spark, t, t.sessions(s).select("user_id", F.unix_micros("start").alias("start"), "n"), "complete")


@query("SELECT event_type AS k0, count(*) AS n__v, CAST(sum(user_id) AS BIGINT) AS t__v FROM events GROUP BY 1")
def stream_point_state(spark, d):
    t, s = _stream(spark, d)
    specs = [spec("count_star", "n", None, "r.event_type <= b.bt"), spec("sum", "t", "user_id", "r.event_type <= b.bt")]
    return _sunk(spark, t, t.stream_point_aggregates(s, specs), "complete")


@query("SELECT bt, (SELECT count(*) FROM events WHERE event_type <= bt) AS n FROM (SELECT DISTINCT event_type AS bt FROM events) b")
def stream_fold_batches(spark, d):
    t, s = _stream(spark, d)
    folder = scratch_path(spark)
    base = load_table(spark, d, "events").select(F.col("event_type").alias("bt")).distinct()
    t.fold_in_batches(s, base, [spec("count_star", "n", None, "r.event_type <= b.bt")], f"{folder}/mid", lambda out, i: out.write.mode("overwrite").parquet(f"{folder}/out"), f"{folder}/log").awaitTermination()
    return spark.read.parquet(f"{folder}/out")


@query("SELECT count(DISTINCT event_id) AS n FROM events")
def stream_deduplicated(spark, d):
    t, s = _stream(spark, d)
    twice = t.with_lateness(s.unionByName(s), delay="40 days")
    return _sunk(spark, t, t.deduplicated(twice).select("event_id"), "append").agg(F.count("*").alias("n"))


@query("SELECT bt, count(*) AS n FROM events JOIN (SELECT DISTINCT event_type AS bt FROM events) b ON event_type <= bt GROUP BY bt")
def stream_direct_baseline(spark, d):
    t, s = _stream(spark, d)
    base = load_table(spark, d, "events").select(F.col("event_type").alias("bt")).distinct()
    return _sunk(spark, t, t.direct_on_stream(s, base, F.expr("event_type <= bt"), ("bt",)), "complete")


@query("SELECT a.event_id AS a_id, b.event_id AS b_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL '1 hour'")
def stream_interval_join(spark, d):
    t, s = _stream(spark, d)
    kind = lambda k: t.with_lateness(s.where(F.col("event_type") == k), delay="40 days")
    return _sunk(spark, t, t.interval_join(kind("click"), kind("purchase"), "user_id").select("a_id", "b_id"), "append")


@query("SELECT user_id, count(*) AS n, max(value) AS top FROM events GROUP BY 1")
def stream_custom_state(spark, d):
    t, s = _stream(spark, d)
    seen = _sunk(spark, t, t.running_state(s), "update")
    return seen.groupBy("user_id").agg(F.max("n").alias("n"), F.max("top").alias("top"))


def queries() -> dict:
    same = {k: (lambda spark, d, text=v: spark_sql(spark, d, text)) for k, v in SAME.items()}
    return same | {k: v[0] for k, v in API.items()}


def oracle_sql() -> dict[str, str]:
    return {k: duck_sql(DUCK_OVER.get(k, v)) for k, v in SAME.items()} | {k: v[1] for k, v in API.items() if v[1]}
