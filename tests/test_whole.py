"""Registered queries over all rows of their tables, against plain counts that share no text with them."""

import datetime
from collections import Counter

import pytest
from tests.compare import SMALL

from rangefold import registry
from rangefold.analysis import regime


@pytest.fixture(scope="module")
def orders(spark):
    return spark.read.parquet(f"{SMALL}/orders.parquet").collect()


@pytest.mark.parametrize("strategy", ["direct", "merged"])
def test_w1_counts_all_orders(spark, orders, strategy):
    cells = Counter(int(r.o_totalprice * 500 // 500000) for r in orders)
    for name, holds in (("eq", lambda c, b: c == b), ("le", lambda c, b: c <= b), ("ne", lambda c, b: c != b)):
        got = {r.bc: r.n for r in registry.queries()[f"w1_{name}_{strategy}"](spark, SMALL).collect()}
        assert got == {b: sum(n for c, n in cells.items() if holds(c, b)) for b in range(500)}


def test_mode_of_all_lines_and_ties(spark):
    lines = [(int(r.l_quantity), int(r.l_discount * 100)) for r in spark.read.parquet(f"{SMALL}/lineitem.parquet").collect()]
    want, tied = {}, 0
    for b in {q for q, _ in lines}:
        times = Counter(x for q, x in lines if q <= b)
        top = max(times.values())
        want[b] = min(x for x, n in times.items() if n == top)
        tied += sum(n == top for n in times.values()) > 1
    assert tied and len(set(want.values())) > 1
    assert {r.bq: r.v for r in registry.queries()["agg_mode"](spark, SMALL).collect()} == want


def test_decimal_casts_of_all_orders(spark, orders):
    got = {r.o_orderkey: (r.m, r.b, r.s) for r in registry.queries()["decimal_casts"](spark, SMALL).collect()}
    assert got == {r.o_orderkey: (round(r.o_totalprice, 2), int(r.o_totalprice // 1), str(r.o_orderkey)) for r in orders}


def test_trailing_days_across_month_ends(spark, orders):
    days = Counter(r.o_orderdate.date() for r in orders)
    within = lambda d, n: sum(days[d - datetime.timedelta(k)] for k in range(n))
    got = {r.bd: (r.week, r.month, r.later) for r in registry.queries()["trailing_week_and_month"](spark, SMALL).collect()}
    assert got == {d: (within(d, 7), within(d, 30), sum(n for x, n in days.items() if x > d)) for d in days}


def test_regime_follows_the_sizes(spark):
    for sf in ("sf0.001", "sf0.01"):
        r = registry.queries()["sizes_and_regime"](spark, SMALL.replace("sf0.001", sf)).first()
        assert r.regime == regime(r.n, r.g, r.p)
    assert r.p > 8 * r.g and r.regime == "III"
