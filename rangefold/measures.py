"""Costs: numbers of updates, sizes, model costs and ratios of runtimes. Counts come from DataFrames of one row."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, functions as F

from rangefold import combine, point
from rangefold.algebra import partials
from rangefold.analysis import partition_by_keys, regime, step_one_keys
from rangefold.model import AggregateSpec
from rangefold.strategies import Options, shared_mid

__all__ = ["average_updates", "direct_updates", "fold_updates", "growth", "merged_updates", "model_cost", "operator_gap", "regime", "run_noop", "selectivity", "separate_updates", "shared_updates", "sizes", "speedup", "timed", "trace"]


def run_noop(df: DataFrame) -> None:
    """Evaluate all rows and columns, and throw them away."""
    df.write.format("noop").mode("overwrite").save()


def timed(fn: Callable[[], DataFrame], repeat: int = 1) -> float:
    """Least wall-clock seconds of full evaluations."""
    best = float("inf")
    for _ in range(max(1, repeat)):
        began = time.perf_counter()
        run_noop(fn())
        best = min(best, time.perf_counter() - began)
    return best


def _pairs(base: DataFrame, rows: DataFrame, spec: AggregateSpec, weight: str | None) -> DataFrame:
    """Matches between keyed rows and base rows (duplicates of the base count)."""
    cond, named = spec.cond, {k: f"q{i}" for i, k in enumerate(spec.cond.keys)}
    names = combine.base_names(cond)
    groups = base.groupBy(*(F.expr(b).alias(n) for b, n in names.items())).agg(F.count("*").alias("__times"))
    joined = rows.alias("r").join(F.broadcast(groups).alias("b"), F.expr(cond.sql({k: f"r.{named[k]}" for k in cond.keys}, {b: f"b.{n}" for b, n in names.items()})))
    return joined.agg(F.coalesce(F.sum(F.col("__times") * (F.col(weight) if weight else F.lit(1))), F.lit(0)).cast("long").alias("updates"))


def _keyed(detail: DataFrame, spec: AggregateSpec, guard: bool = True) -> DataFrame:
    """Distinct keys of one condition with their number of rows."""
    for f in spec.filters() if guard else ():
        detail = detail.where(f)
    return detail.groupBy(*(F.expr(k).alias(f"q{i}") for i, k in enumerate(spec.cond.keys))).agg(F.count("*").alias("__w"))


def direct_updates(base: DataFrame, detail: DataFrame, specs: list[AggregateSpec]) -> DataFrame:
    """(alias, updates): result cells that the baseline updates, counted from the keys' frequencies."""
    return _each(specs, lambda s: _pairs(base, _keyed(detail, s), s, "__w"))


def fold_updates(base: DataFrame, detail: DataFrame, specs: list[AggregateSpec]) -> DataFrame:
    """(alias, updates): result cells that step two updates, one for each matching intermediate row."""
    return _each(specs, lambda s: _pairs(base, _keyed(detail, s, False), s, None))


def shared_updates(detail: DataFrame, specs: list[AggregateSpec]) -> DataFrame:
    """(alias, updates): cells of the shared intermediate that step one updates: for each detail row all rows with its own keys."""
    named = point.key_names(specs)
    every = detail.select(*(F.expr(k).alias(n) for k, n in named.items())).distinct() if named else None

    def one(s: AggregateSpec) -> DataFrame:
        keys = step_one_keys(s)
        if not keys:
            return detail.agg((F.count("*") * F.lit(every.count() if every is not None else 1)).alias("updates"))
        copies = every.groupBy(*(F.col(named[k]).alias(f"c{i}") for i, k in enumerate(keys))).agg(F.count("*").alias("__copies"))
        rows = detail.groupBy(*(F.expr(k).alias(f"r{i}") for i, k in enumerate(keys))).agg(F.count("*").alias("__w"))
        on = None
        for i in range(len(keys)):
            same = F.col(f"c{i}").eqNullSafe(F.col(f"r{i}"))
            on = same if on is None else on & same
        return rows.join(copies, on).agg(F.coalesce(F.sum(F.col("__w") * F.col("__copies")), F.lit(0)).cast("long").alias("updates"))

    return _each(specs, one)


def separate_updates(detail: DataFrame, specs: list[AggregateSpec]) -> DataFrame:
    """(alias, updates): exactly one for each detail row in each aggregate's own intermediate."""
    return _each(specs, lambda s: detail.agg(F.count("*").alias("updates")))


def merged_updates(detail: DataFrame, specs: list[AggregateSpec]) -> DataFrame:
    """(alias, updates): one row update for each detail row and key set; alias lists the aggregates that share it."""
    parts = [(",".join(s.alias for s in v), detail.agg(F.count("*").alias("updates"))) for v in partition_by_keys(specs).values()]
    return _stack(parts)


def _each(specs: list[AggregateSpec], one: Callable[[AggregateSpec], DataFrame]) -> DataFrame:
    return _stack([(s.alias, one(s)) for s in specs])


def _stack(parts: list[tuple[str, DataFrame]]) -> DataFrame:
    out = None
    for name, df in parts:
        row = df.select(F.lit(name).alias("alias"), F.col("updates").cast("long"))
        out = row if out is None else out.unionByName(row)
    return out


def sizes(base: DataFrame, detail: DataFrame, specs: list[AggregateSpec]) -> dict[str, int]:
    """n, g, p (the largest intermediate), k (key sets), m (aggregates)."""
    named, parts = point.key_names(specs), partition_by_keys(specs)
    p = max(point.point_aggregates(detail, k, v, named).count() for k, v in parts.items())
    return {"n": detail.count(), "g": base.count(), "p": p, "k": len(parts), "m": len(specs)}


def average_updates(updates: int, rows: int) -> float:
    return updates / rows if rows else 0.0


def model_cost(strategy: str, n: int, g: int, p: int, u: float, k: int = 1) -> float:
    """g + n u for the baseline; g + k n + p u for the reduction."""
    return g + n * u if strategy == "direct" else g + k * n + p * u


def selectivity(updates: int, n: int, g: int) -> float:
    return updates / (n * g) if n and g else 0.0


def speedup(direct_s: float, reduced_s: float) -> float:
    return direct_s / reduced_s


def growth(seconds_low: float, seconds_high: float) -> float:
    return seconds_high / seconds_low


def operator_gap(seconds_op: float, seconds_equal: float) -> float:
    return seconds_op / seconds_equal


def trace(base: DataFrame, detail: DataFrame, specs: list[AggregateSpec], order_by: str, j: int, what: str = "out") -> DataFrame:
    """The state after the first j detail rows: of the result (`out`), of the first intermediate (`mid`), or of the shared one."""
    first = detail.orderBy(F.expr(order_by)).limit(j)
    if what == "out":
        from rangefold.strategies import direct_update

        return direct_update(base, first, specs, Options())
    if what == "shared":
        return shared_mid(first, specs)[0]
    keys, group = next(iter(partition_by_keys(specs).items()))
    named = point.key_names(specs)
    return first.groupBy(*(F.expr(k).alias(named[k]) for k in keys)).agg(*(c for s in group for c in partials(s)))
