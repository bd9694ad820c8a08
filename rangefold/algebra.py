"""Aggregates as partial values, the functions that fold them, and the final expression."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, functions as F

from rangefold.model import AggregateSpec



@dataclass(frozen=True)
class Decomposition:
    """partial: name -> expression of (argument, second argument, spec); each is None-safe: rows that don't count are null.

    fold: name -> function that folds partial values (also used over windows); finish: folded columns -> result.
    exact: partials that may be subtracted again (counts and exact sums). histogram: the argument joins the keys and the
    partial value is its frequency.
    """

    partial: dict[str, Callable]
    fold: dict[str, Callable]
    finish: Callable
    neutral: object = None
    subtractable: bool = False
    windowed: bool = True
    histogram: bool = False
    exact: bool = field(default=True)


def _sum(c):
    return F.sum(c)


def _single(fn: Callable, fold: Callable, neutral=None, subtractable=False, windowed=True) -> Decomposition:
    return Decomposition({"v": fn}, {"v": fold}, lambda p, s: p["v"] if neutral is None else F.coalesce(p["v"], F.lit(neutral)), neutral, subtractable, windowed)


def _moments(finish: Callable) -> Decomposition:
    d = lambda c: c.cast("double")
    return Decomposition(
        {"n": lambda a, b, s: F.count(a), "x": lambda a, b, s: F.sum(d(a)), "xx": lambda a, b, s: F.sum(d(a) * d(a))},
        dict.fromkeys(("n", "x", "xx"), _sum), finish, windowed=True, exact=False,
    )


def _variance(sample: bool, root: bool) -> Callable:
    def finish(p, s):
        n, over = p["n"], p["n"] - 1 if sample else p["n"]
        v = F.greatest((p["xx"] - p["x"] * p["x"] / n) / over, F.lit(0.0))
        return F.when(over > 0, F.sqrt(v) if root else v)

    return finish


def _pairs(kind: str) -> Decomposition:
    both = lambda a, b, e: F.when(a.isNotNull() & b.isNotNull(), e.cast("double"))
    partial = {
        "n": lambda a, b, s: F.count(both(a, b, F.lit(1))), "x": lambda a, b, s: F.sum(both(a, b, a)), "y": lambda a, b, s: F.sum(both(a, b, b)),
        "xy": lambda a, b, s: F.sum(both(a, b, a.cast("double") * b.cast("double"))), "xx": lambda a, b, s: F.sum(both(a, b, a.cast("double") * a.cast("double"))),
        "yy": lambda a, b, s: F.sum(both(a, b, b.cast("double") * b.cast("double"))),
    }

    def finish(p, s):
        n = p["n"]
        c = p["xy"] - p["x"] * p["y"] / n
        if kind == "corr":  # none if either side is constant, which rounding must not hide
            varied = (n > 1) & (p["x0"] < p["x1"]) & (p["y0"] < p["y1"])
            spread = F.sqrt(F.greatest(p["xx"] - p["x"] * p["x"] / n, F.lit(0.0))) * F.sqrt(F.greatest(p["yy"] - p["y"] * p["y"] / n, F.lit(0.0)))
            return F.when(varied, F.when(spread != 0, c / F.nullif(spread, F.lit(0.0))))
        over = n - 1 if kind == "samp" else n
        return F.when(over > 0, c / over)

    fold = dict.fromkeys(partial, _sum)
    if kind == "corr":
        ends = {f"{v}{i}": (v, f) for v in "xy" for i, f in enumerate((F.min, F.max))}
        partial |= {k: lambda a, b, s, v=v, f=f: f(both(a, b, a if v == "x" else b)) for k, (v, f) in ends.items()}
        fold |= {k: f for k, (_, f) in ends.items()}
    return Decomposition(partial, fold, finish, exact=False)


def _average(p, s):
    return F.when(p["n"] > 0, p["x"].cast("double") / p["n"])


def _geometric(p, s):
    return F.when(p["n"] > 0, F.when(p["zero"] > 0, 0.0).when(p["neg"] == 0, F.exp(p["ln"] / p["n"])))


def _product(p, s):
    return F.when(p["n"] > 0, F.when(p["zero"] > 0, 0.0).otherwise(F.exp(F.coalesce(p["ln"], F.lit(0.0))) * F.when(p["neg"] % 2 == 1, -1.0).otherwise(1.0)))


def _logs(finish) -> Decomposition:
    partial = {
        "n": lambda a, b, s: F.count(a), "ln": lambda a, b, s: F.sum(F.when(a != 0, F.log(F.abs(a.cast("double"))))),
        "neg": lambda a, b, s: F.count(F.when(a < 0, F.lit(1))), "zero": lambda a, b, s: F.count(F.when(a == 0, F.lit(1))),
    }
    return Decomposition(partial, dict.fromkeys(partial, _sum), finish, exact=False)


def _mode(p, s):
    """The most frequent value of a folded list of (value, count); of several the smallest."""
    total = lambda v: F.aggregate(F.filter(p["h"], lambda y: y["v"] == v), F.lit(0).cast("long"), lambda acc, y: acc + y["n"])
    best = F.array_sort(F.transform(F.array_distinct(F.transform(p["h"], lambda y: y["v"])), lambda v: F.struct((-total(v)).alias("m"), v.alias("v"))))
    return F.when(F.size(p["h"]) > 0, F.element_at(best, 1)["v"])


_flat_set = lambda c: F.array_distinct(F.flatten(F.collect_list(c)))
AGGREGATES: dict[str, Decomposition] = {
    "count_star": _single(lambda a, b, s: F.count(a), _sum, 0, True),
    "count": _single(lambda a, b, s: F.count(a), _sum, 0, True),
    "sum": _single(lambda a, b, s: F.sum(a), _sum, None, True),
    "min": _single(lambda a, b, s: F.min(a), F.min),
    "max": _single(lambda a, b, s: F.max(a), F.max),
    "avg": Decomposition({"x": lambda a, b, s: F.sum(a), "n": lambda a, b, s: F.count(a)}, {"x": _sum, "n": _sum}, _average, None, True),
    "var_pop": _moments(_variance(False, False)), "var_samp": _moments(_variance(True, False)),
    "stddev_pop": _moments(_variance(False, True)), "stddev_samp": _moments(_variance(True, True)),
    "covar_pop": _pairs("pop"), "covar_samp": _pairs("samp"), "corr": _pairs("corr"),
    "bool_and": _single(lambda a, b, s: F.bool_and(a), F.bool_and), "bool_or": _single(lambda a, b, s: F.bool_or(a), F.bool_or),
    "bit_and": _single(lambda a, b, s: F.bit_and(a), F.bit_and), "bit_or": _single(lambda a, b, s: F.bit_or(a), F.bit_or), "bit_xor": _single(lambda a, b, s: F.bit_xor(a), F.bit_xor),
    "min_by": Decomposition({"v": lambda a, b, s: F.min(F.when(b.isNotNull(), F.struct(b.alias("k"), a.alias("v"))))}, {"v": F.min}, lambda p, s: p["v"]["v"]),
    "max_by": Decomposition({"v": lambda a, b, s: F.max(F.when(b.isNotNull(), F.struct(b.alias("k"), a.alias("v"))))}, {"v": F.max}, lambda p, s: p["v"]["v"]),
    "count_distinct": Decomposition({"v": lambda a, b, s: F.collect_set(a)}, {"v": _flat_set}, lambda p, s: F.coalesce(F.size(p["v"]), F.lit(0)).cast("long"), 0, windowed=False),
    "count_distinct_keyed": Decomposition({"n": lambda a, b, s: F.count(a)}, {}, lambda p, s: F.coalesce(p["h"], F.lit(0)).cast("long"), 0, windowed=False, histogram=True),
    "approx_count_distinct": Decomposition({"v": lambda a, b, s: F.hll_sketch_agg(a, F.lit(14))}, {"v": lambda c: F.hll_union_agg(c)}, lambda p, s: F.coalesce(F.hll_sketch_estimate(p["v"]), F.lit(0)), 0, windowed=False, exact=False),
    "approx_quantile": Decomposition({"v": lambda a, b, s: F.call_function("kll_sketch_agg_double", a.cast("double"))}, {"v": lambda c: F.call_function("kll_merge_agg_double", c)}, lambda p, s: F.call_function("kll_sketch_get_quantile_double", p["v"], F.lit(float(s.param if s.param is not None else 0.5))), windowed=False, exact=False),
    "percentile": Decomposition({"n": lambda a, b, s: F.count(a)}, {}, lambda p, s: p["h"], windowed=False, histogram=True),
    "mode": Decomposition({"n": lambda a, b, s: F.count(a)}, {}, _mode, windowed=False, histogram=True),
    "collect_list": Decomposition({"v": lambda a, b, s: F.collect_list(a)}, {"v": lambda c: F.flatten(F.collect_list(c))}, lambda p, s: F.array_sort(p["v"]), None, windowed=False),
    "product": _logs(_product), "geometric_mean": _logs(_geometric),
}


def register_aggregate(name: str, rule: Decomposition) -> None:
    """Add an aggregate of one's own; folding partial values of disjoint parts must give the value of the whole."""
    AGGREGATES[name] = rule


def rule(spec: AggregateSpec) -> Decomposition:
    return AGGREGATES[spec.func]


def names(spec: AggregateSpec) -> dict[str, str]:
    return {p: f"{spec.alias}__{p}" for p in rule(spec).partial}


def partials(spec: AggregateSpec, cond: Column | None = None) -> list[Column]:
    """Partial values over detail rows (those for which `cond` and the spec's own filters hold)."""
    guard = cond
    for f in spec.filters():
        guard = F.expr(f) if guard is None else guard & F.expr(f)
    arg = F.lit(1) if spec.arg is None else F.expr(spec.arg)
    arg2 = None if spec.arg2 is None else F.expr(spec.arg2)
    if guard is not None:
        arg, arg2 = F.when(guard, arg), None if arg2 is None else F.when(guard, arg2)
    return [fn(arg, arg2, spec).alias(names(spec)[p]) for p, fn in rule(spec).partial.items()]


def folds(spec: AggregateSpec) -> list[Column]:
    if rule(spec).histogram:
        n, key = F.col(names(spec)["n"]), F.col("h0")
        if spec.func == "percentile":
            p = float(0.5 if spec.param is None else spec.param)
            return [F.percentile(F.when(n > 0, key), F.lit(p), F.greatest(n, F.lit(1))).alias(f"{spec.alias}__h")]
        if spec.func == "count_distinct_keyed":
            return [F.count_distinct(F.when(n > 0, key)).alias(f"{spec.alias}__h")]
        return [F.collect_list(F.when(n > 0, F.struct(key.alias("v"), n.alias("n")))).alias(f"{spec.alias}__h")]
    return [rule(spec).fold[p](F.col(c)).alias(c) for p, c in names(spec).items()]


def folded_names(spec: AggregateSpec) -> dict[str, str]:
    return {"h": f"{spec.alias}__h"} if rule(spec).histogram else names(spec)


def finish(spec: AggregateSpec) -> Column:
    out = rule(spec).finish({p: F.col(c) for p, c in folded_names(spec).items()}, spec)
    return out.alias(spec.alias)
