"""Edge cases, random tables against brute force, kernels against each other, and the shape of plans."""

import itertools
import math
import operator
import random

import pytest

from pyspark.sql import functions as F

from rangefold import algebra, combine, point, strategies
from rangefold.analysis import applicable_kernels, choose_kernel, choose_strategy, partition_by_keys, point_condition, regime
from rangefold.model import AggregateSpec, AnyOf, BaseOnly, Comparison, Condition, ConditionError, DetailOnly, RawCondition
from rangefold.sqlfront import parse_condition
from rangefold.strategies import Options, base_covers_keys, condition_aggregate, missing_keys
from rangefold.workloads import spec

OPS = {"=": operator.eq, "<>": operator.ne, "<": operator.lt, "<=": operator.le, ">": operator.gt, ">=": operator.ge}


def holds(a, op, b):
    if op == "<=>":
        return a == b
    return a is not None and b is not None and OPS[op](a, b)


def brute(base, detail, links):
    """(count, sum, min) of v for each base row, conjunctions of (detail column, op, base column) only."""
    out = []
    for b in base:
        v = [r["v"] for r in detail if all(holds(r[k], op, b[c]) for k, op, c in links)]
        known = [x for x in v if x is not None]
        out.append((b["x"], b["y"], len(v), sum(known) if known else None, min(known) if known else None))
    return sorted(out, key=repr)


def random_tables(rng, n=60, g=12):
    pick = lambda m: rng.choice([None, *range(m)])
    detail = [{"k": pick(6), "e": pick(3), "m": pick(4), "v": rng.choice([None, -3, 0, 2, 7])} for _ in range(n)]
    return [{"x": pick(7), "y": pick(3)} for _ in range(g)], detail


def frames(spark, base, detail):
    return spark.createDataFrame([(b["x"], b["y"]) for b in base], "x int, y int"), spark.createDataFrame([(r["k"], r["e"], r["m"], r["v"]) for r in detail], "k int, e int, m int, v int")


def specs_for(links):
    cond = Condition(*(Comparison(k, op, c) for k, op, c in links))
    return [AggregateSpec("count_star", "n", None, cond), AggregateSpec("sum", "s", "v", cond), AggregateSpec("min", "lo", "v", cond)]


def rows(df):
    return sorted((tuple(r) for r in df.collect()), key=repr)


CASES = [[("k", op, "x")] for op in ("=", "<=>", "<>", "<", "<=", ">", ">=")] + [[("k", "<=", "x"), ("e", "=", "y")], [("k", "<", "x"), ("m", ">=", "y")], [("k", "<>", "x"), ("e", "<=>", "y")], [("k", ">=", "y"), ("k", "<", "x")], [("k", "<>", "x"), ("m", "<>", "y")], []]


@pytest.mark.parametrize("i", range(len(CASES)))
def test_strategies_agree_with_brute_force(spark, i):
    rng = random.Random(i)
    base, detail = random_tables(rng)
    want = brute(base, detail, CASES[i])
    b, d = frames(spark, base, detail)
    for strategy in ("direct", "merged", "shared", "separate", "nested"):
        assert rows(condition_aggregate(b, d, specs_for(CASES[i]), strategy)) == want, strategy


@pytest.mark.parametrize("i", range(len(CASES)))
def test_kernels_agree(spark, i):
    rng = random.Random(100 + i)
    base, detail = random_tables(rng)
    b, d = frames(spark, base, detail)
    for s in specs_for(CASES[i]):
        found = {k: rows(condition_aggregate(b, d, [s], "merged", Options(kernel=k, tiles=3))) for k in applicable_kernels(s)}
        assert len({repr(v) for v in found.values()}) == 1, (s.func, [k for k in found])


def test_prefix_in_ranges(spark):
    b, d = frames(spark, *random_tables(random.Random(5), 200, 20))
    for op in ("<", "<=", ">", ">="):
        specs = specs_for([("k", op, "x")])
        assert rows(condition_aggregate(b, d, specs, "merged", Options(kernel="prefix", ranges=4))) == rows(condition_aggregate(b, d, specs, "merged", Options(kernel="nested")))


def test_empty_sides(spark):
    b, d = frames(spark, *random_tables(random.Random(1)))
    s = specs_for([("k", "<=", "x")])
    for strategy in ("direct", "merged", "shared", "separate"):
        out = condition_aggregate(b, d.where("false"), s, strategy).collect()
        assert len(out) == b.count() and all((r.n, r.s, r.lo) == (0, None, None) for r in out)
        assert condition_aggregate(b.where("false"), d, s, strategy).collect() == []


def test_duplicate_base_rows_and_same_table(spark):
    d = spark.createDataFrame([(1, 2), (1, 2), (3, 4)], "k int, v int")
    out = condition_aggregate(d, d, [spec("count_star", "n", None, "r.k <= b.k")]).collect()
    assert sorted(tuple(r) for r in out) == [(1, 2, 2), (1, 2, 2), (3, 4, 3)]


def test_nan_and_negative_zero(spark):
    d = spark.createDataFrame([(float("nan"),), (0.0,), (-0.0,), (1.5,)], "k double")
    b = spark.createDataFrame([(0.0,), (float("nan"),)], "x double")
    for op in ("=", "<=", "<>"):
        s = [spec("count_star", "n", None, f"r.k {op} b.x")]
        got = {st: sorted(r.n for r in condition_aggregate(b, d, s, st).collect()) for st in ("direct", "merged")}
        assert got["direct"] == got["merged"]


def test_disjunction_raw_and_one_sided(spark):
    base, detail = random_tables(random.Random(9))
    b, d = frames(spark, base, detail)
    cond = AnyOf(Condition(Comparison("k", "<=", "x")), Condition(Comparison("e", "=", "y"), DetailOnly("m > 1")))
    raw = RawCondition("r.k <= b.x OR (r.e = b.y AND r.m > 1)")
    want = sorted(sum(holds(r["k"], "<=", x["x"]) or (holds(r["e"], "=", x["y"]) and r["m"] is not None and r["m"] > 1) for r in detail) for x in base)
    for c in (cond, raw):
        for st in ("direct", "merged", "shared"):
            assert sorted(r.n for r in condition_aggregate(b, d, [AggregateSpec("count_star", "n", None, c)], st).collect()) == want
    only = Condition(Comparison("k", "<=", "x"), BaseOnly("y = 1"), DetailOnly("m = 2"))
    got = condition_aggregate(b, d, [AggregateSpec("count_star", "n", None, only)]).collect()
    assert sorted(r.n for r in got) == sorted(sum(holds(r["k"], "<=", x["x"]) and r["m"] == 2 for r in detail) if x["y"] == 1 else 0 for x in base)


def test_parse():
    c = parse_condition("b.x >= r.k AND r.e = b.y AND r.m > 3 AND b.y <> 0")
    assert [(p.detail, p.op, p.base) for p in c.comparisons] == [("k", "<=", "x"), ("e", "=", "y")] and c.detail_only == ("m > 3",) and c.base_only == ("y <> 0",)
    assert [(p.op, p.base) for p in parse_condition("r.k BETWEEN b.lo AND b.hi").comparisons] == [(">=", "lo"), ("<=", "hi")]
    assert isinstance(parse_condition("r.a = b.x OR r.c < b.y"), AnyOf) and isinstance(parse_condition("r.a + b.x < 3"), RawCondition)
    assert parse_condition("TRUE").keys == ()


def test_errors(spark):
    b, d = frames(spark, *random_tables(random.Random(1)))
    for bad in (lambda: Comparison("k", "~", "x"), lambda: Comparison("rand()", "<", "x"), lambda: Comparison("sum(k)", "<", "x")):
        with pytest.raises(ConditionError):
            bad()
    s = spec("count_star", "n", None, "r.k <= b.x")
    for specs in ([s, s], [spec("count_star", "x", None, "r.k <= b.x")], [spec("nothing", "n")], [AggregateSpec("count_star", "n", None, RawCondition("r.zzz + b.x > 1"))]):
        with pytest.raises(ConditionError):
            condition_aggregate(b, d, specs)
    with pytest.raises(ValueError):
        choose_kernel(s, "complement")
    with pytest.raises(ConditionError):
        condition_aggregate(b, d, [s, spec("count_star", "m", None, "r.e <= b.x")], "nested")


def test_analysis():
    a, c = spec("count_star", "n", None, "r.d <= b.d"), spec("sum", "s", "v", "r.d > b.d")
    assert list(partition_by_keys([a, c])) == [("d",)] and choose_kernel(a) == "prefix"
    assert applicable_kernels(spec("sum", "s", "v", "r.d <> b.d"))[0] == "complement" and applicable_kernels(spec("min", "s", "v", "r.d <> b.d"))[0] == "sides"
    assert applicable_kernels(spec("sum", "s", "v", "r.d <> b.d"), exact=False)[0] == "sides"
    assert point_condition(("d", "u")).keys == ("d", "u") and regime(10**6, 900, 1000) == "I" and regime(10**6, 5000, 5000) == "II" and regime(10**6, 100, 10**5) == "III"
    assert choose_strategy([spec("count_star", "n", None, "r.a + b.x > 1")], 1000, 1000, 10).strategy == "direct"
    assert choose_kernel(spec("count_star", "n", None, "r.a + b.x > 1"), p=10**7, g=10**7) == "tiled"


def test_missing_keys(spark):
    d = spark.createDataFrame([(1, None), (2, 1)], "k int, u int")
    assert base_covers_keys(d, d, ("k", "u")) and not base_covers_keys(d.where("u is not null"), d, ("k", "u"))
    assert [tuple(r) for r in missing_keys(d.where("u is not null"), d, ("k", "u")).collect()] == [(1, None)]


def test_fold_law_under_random_splits(spark):
    _, d = frames(spark, *random_tables(random.Random(3), 120))
    specs = [AggregateSpec(f, f, a, parse_condition("r.k <= b.x")) for f, a in (("count_star", None), ("sum", "v"), ("min", "v"), ("max", "v"), ("avg", "v"), ("var_pop", "v"), ("bit_or", "v"))]
    named = point.key_names(specs)
    mid = lambda x: point.point_aggregates(x, ("k",), specs, named)
    whole, parts = mid(d), point.merge_partials(mid(d.where("v > 0")), mid(d.where("v <= 0 or v is null")), specs, named)
    assert rows(whole.select(sorted(whole.columns))) == rows(parts.select(sorted(parts.columns)))


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_plan_shapes(spark, tmp_path):
    path = str(tmp_path / "d")
    frames(spark, *random_tables(random.Random(1)))[1].write.parquet(path)
    b, d = frames(spark, *random_tables(random.Random(1)))[0], spark.read.parquet(path)
    one = lambda text: [spec("count_star", "n", None, text)]
    direct = plan(condition_aggregate(b, d, [*one("r.k <= b.x"), spec("count_star", "m", None, "r.e <= b.y")], "direct"))
    assert direct.count("FileScan parquet") == 1 and ("NestedLoop" in direct or "CartesianProduct" in direct)
    equi = plan(condition_aggregate(b, d, one("r.k = b.x"), "merged"))
    assert "NestedLoop" not in equi and "Cartesian" not in equi and "HashAggregate" in equi
    prefix = plan(condition_aggregate(b, d, one("r.k <= b.x"), "merged"))
    assert "Window" in prefix and "NestedLoop" not in prefix
    nested = plan(condition_aggregate(b, d, one("r.k + b.x > 2"), "merged"))
    assert "NestedLoop" in nested and nested.index("NestedLoop") < nested.index("FileScan") and "HashAggregate(keys=[k" in nested
    tiled = plan(condition_aggregate(b, d, one("r.k + b.x > 2"), "merged", Options(kernel="tiled")))
    assert "explode" in tiled and "BroadcastNestedLoop" not in tiled
    assert "ReadSchema: struct<k:int>" in prefix  # columns are pruned


def test_lazy_with_counts(spark):
    b, d = frames(spark, *random_tables(random.Random(1)))
    tracker = spark.sparkContext.statusTracker()
    spark.sparkContext.setJobGroup("lazy", "lazy")
    condition_aggregate(b, d, [spec("count_star", "n", None, "r.k + b.x > 2")], "merged", Options(counts={"n": 60, "g": 12, "p": 6}))
    assert tracker.getJobIdsForGroup("lazy") == []
    spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)


def test_equal_plus_unequal_is_all_known(spark):
    base, detail = random_tables(random.Random(4))
    b, d = frames(spark, base, detail)
    out = condition_aggregate(b, d, [spec("count_star", "a", None, "r.k = b.x"), spec("count_star", "c", None, "r.k <> b.x")]).collect()
    known = sum(r["k"] is not None for r in detail)
    assert all(r.a + r.c == (known if r.x is not None else 0) for r in out)


def test_approximate_aggregates(spark):
    d = spark.range(20000).selectExpr("cast(id % 5 as int) k", "id v")
    b = spark.range(5).selectExpr("cast(id as int) x")
    out = condition_aggregate(b, d, [spec("approx_count_distinct", "u", "v", "r.k <= b.x"), spec("approx_quantile", "q", "v", "r.k <= b.x", param=0.5)]).collect()
    for r in out:
        assert math.isclose(r.u, 4000 * (r.x + 1), rel_tol=0.05) and math.isclose(r.q, 10000, rel_tol=0.05)


@pytest.mark.parametrize("op", ["r.c <> b.x", "r.c <= b.x", "r.c >= b.lo AND r.c <= b.x", "r.e = b.lo AND r.c <> b.x"])
def test_kernels_on_doubles(spark, op):
    """Sums of mixed magnitude, NaN and infinity: no kernel may subtract, so all agree with the definition."""
    values = [(0, 0, 1e17), (1, 0, 1.0), (2, 1, 2.0), (3, 1, float("nan")), (4, 0, float("inf")), (5, 0, -1e17), (6, 1, None), (6, 0, 0.5)]
    d = spark.createDataFrame(values, "c int, e int, v double")
    b = spark.createDataFrame([(lo, x) for lo in range(2) for x in range(8)], "lo int, x int")
    s = [spec("sum", "s", "v", op), spec("avg", "a", "v", op), spec("max", "m", "v", op), spec("count_star", "n", None, op)]
    able = set.intersection(*(set(applicable_kernels(x, exact=x.func in ("max", "count_star"))) for x in s))
    assert "complement" not in able and "band" not in able
    plain = {"r.c <> b.x": lambda r, q: r[0] != q[1], "r.c <= b.x": lambda r, q: r[0] <= q[1], "r.c >= b.lo AND r.c <= b.x": lambda r, q: q[0] <= r[0] <= q[1], "r.e = b.lo AND r.c <> b.x": lambda r, q: r[1] == q[0] and r[0] != q[1]}[op]

    def close(x, y):
        return x == y or (x is not None and y is not None and ((x != x and y != y) or abs(x - y) <= 1e-9 * max(abs(x), abs(y)) or abs(x - y) <= 64))

    for kernel in ("auto", *sorted(able)):
        for ranges in (0, 3):
            for r in condition_aggregate(b, d, s, "merged", Options(kernel=kernel, tiles=3, ranges=ranges)).collect():
                hit = [v for v in values if plain(v, (r.lo, r.x))]
                held = [v[2] for v in hit if v[2] is not None]
                total = sum(held) if held else None
                assert r.n == len(hit) and close(r.s, total) and close(r.a, None if total is None else total / len(held))


def test_negated_refuses_doubles(spark):
    d = spark.createDataFrame([(1, 2.0)], "c int, v double")
    s = [spec("sum", "s", "v", "r.c <= b.x")]
    named = point.key_names(s)
    with pytest.raises(ValueError):
        point.negated(point.point_aggregates(d, ("c",), s, named), s)


def test_corr_of_a_constant(spark):
    d = spark.createDataFrame([(1, 0.1, 2.0), (1, 0.1, 3.0), (2, 0.1, 5.0), (3, 0.7, 4.0)], "c int, v double, w double")
    b = spark.createDataFrame([(0,), (1,), (2,), (3,)], "x int")
    for strategy in ("direct", "merged"):
        got = {r.x: (r.p, r.q) for r in condition_aggregate(b, d, [spec("corr", "p", "v", "r.c <= b.x", arg2="w"), spec("corr", "q", "w", "r.c <= b.x", arg2="v")], strategy).collect()}
        assert [got[i] for i in (0, 1, 2)] == [(None, None)] * 3 and got[3][0] == pytest.approx(got[3][1]) and -1 <= got[3][0] <= 1


def test_equal_key_sets_share_one_scan(spark, tmp_path, monkeypatch):
    monkeypatch.setattr(point, "SHARE_FROM", 0)
    path = str(tmp_path / "d")
    spark.range(5000).selectExpr("cast(id % 20 AS int) AS a", "cast(id % 7 AS int) AS b", "cast(id % 3 AS int) AS c", "id AS v").write.parquet(path)
    d, b = spark.read.parquet(path), spark.range(20).selectExpr("cast(id AS int) AS x")
    three = [spec("count_star", "n", None, "r.a <= b.x"), spec("max", "m", "v", "r.a > b.x"), spec("sum", "s", "v", "r.a <> b.x")]
    keys = [spec("count_star", f"n{k}", None, f"r.{k} <= b.x") for k in "abc"]
    for specs in (three, keys):
        out = condition_aggregate(b, d, specs, "merged")
        assert path not in plan(out), "the detail itself is read once, before"
        assert sorted(map(str, out.collect())) == sorted(map(str, condition_aggregate(b, d, specs, "merged", Options(share_scan="groupbys")).collect()))


def test_large_orders_are_split(spark):
    d, b = spark.range(3000).selectExpr("id AS c"), spark.range(50).selectExpr("id AS x")
    o = Options(range_rows=500)
    for text in ("r.c <= b.x", "r.c <> b.x", "r.c >= b.x AND r.c <= b.x + 3"):
        s = [spec("count_star", "n", None, text), spec("min", "m", "c", text)] if "AND" not in text else [spec("count_star", "n", None, text)]
        out = condition_aggregate(b, d, s, "merged", o)
        assert sorted(map(str, out.collect())) == sorted(map(str, condition_aggregate(b, d, s, "merged", Options(kernel="nested")).collect()))
    big = plan(condition_aggregate(b, d, [spec("count_star", "n", None, "r.c <= b.x")], "merged", Options(counts={"n": 10**8, "g": 50, "p": 10**7}, kernel="prefix")))
    assert "__range" in big
    text = spark.range(500).selectExpr("cast(id AS string) AS c")
    bt = spark.range(40).selectExpr("cast(id * 11 AS string) AS x")
    s = [spec("count_star", "n", None, "r.c <= b.x")]
    assert sorted(map(str, condition_aggregate(bt, text, s, "merged", Options(kernel="prefix", ranges=5)).collect())) == sorted(map(str, condition_aggregate(bt, text, s, "merged", Options(kernel="nested")).collect()))


def test_auto_decides_from_the_data(spark):
    wide = spark.range(400).selectExpr("id AS c", "id * 7 % 400 AS e")
    b = spark.range(20).selectExpr("id AS x")
    s = [spec("count_star", "n", None, "r.c <= b.x AND r.e <= b.x")]
    counts = strategies.estimated_counts(b, wide, s)
    assert counts["n"] == 400 and counts["g"] == 20 and 350 <= counts["p"] <= 450
    assert choose_strategy(s, counts["n"], counts["p"], counts["g"]).strategy in ("direct", "merged")
    few = [spec("count_star", "n", None, "r.c % 3 <= b.x AND r.e % 2 <> b.x")]
    counts = strategies.estimated_counts(b, wide, few)
    assert counts["p"] == 6 and choose_strategy(few, counts["n"], counts["p"], counts["g"]).strategy == "merged"
    assert sorted(map(str, condition_aggregate(b, wide, s).collect())) == sorted(map(str, condition_aggregate(b, wide, s, "merged").collect()))


def test_registered_aggregate(spark):
    """The law of folding for an aggregate of one's own: the sum of squares."""
    algebra.register_aggregate("sum_sq", algebra.Decomposition({"q": lambda a, b, s: F.sum(a * a)}, {"q": F.sum}, lambda p, s: F.coalesce(p["q"], F.lit(0)), 0))
    try:
        d, b = spark.range(30).selectExpr("id % 6 AS c", "id AS v"), spark.range(6).selectExpr("id AS x")
        out = condition_aggregate(b, d, [spec("sum_sq", "q", "v", "r.c <= b.x")]).collect()
        assert {r.x: r.q for r in out} == {x: sum(i * i for i in range(30) if i % 6 <= x) for x in range(6)}
    finally:
        algebra.AGGREGATES.pop("sum_sq")
