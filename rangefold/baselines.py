"""What the reduction is compared with: a range join for each condition, window functions, and cubes."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window, functions as F

from rangefold import combine
from rangefold.algebra import partials
from rangefold.model import AggregateSpec
from rangefold.strategies import direct_update

__all__ = ["cube_baseline", "direct_update", "prefix_sum_cube", "range_join_baseline", "window_baseline"]


def range_join_baseline(base: DataFrame, detail: DataFrame, specs: list[AggregateSpec]) -> DataFrame:
    """As plain SQL has it: one join of base and detail on each condition, grouped by the base."""
    parts = []
    for s in specs:
        keys = {k: f"__k{i}" for i, k in enumerate(s.cond.keys)}
        r = detail.select("*", *(F.expr(k).alias(n) for k, n in keys.items()))
        groups = combine.base_groups(base, s.cond)
        names = combine.base_names(s.cond)
        wide = groups.select(*(F.col(c).alias(f"__{c}") for c in groups.columns))
        on = F.expr(s.cond.sql(keys, {b: f"__{n}" for b, n in names.items()}))
        cells = r.join(wide, on).groupBy(*(F.col(f"__{c}").alias(c) for c in groups.columns)).agg(*partials(s))
        parts.append((s.cond, cells, [s]))
    return combine.attach(base, parts)


def window_baseline(detail: DataFrame, order: str, part: list[str], aggs: dict[str, Column]) -> DataFrame:
    """Running aggregates in one dimension by a range frame: one row for each (part, order) value with the folds up to it."""
    frame = Window.partitionBy(*part).orderBy("__o").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    rows = detail.withColumn("__o", F.expr(order))
    out = rows.select(*part, F.col("__o").alias("key"), *(a.over(frame).alias(n) for n, a in aggs.items()))
    return out.dropDuplicates([*part, "key"])


def cube_baseline(base: DataFrame, detail: DataFrame, keys: dict[str, str], alias: str) -> DataFrame:
    """Counts for base rows in which null stands for ALL: the whole cube of the keys is computed, and base rows are looked up.

    keys: base column -> detail expression. The grouping id tells ALL from a null key."""
    cols = [F.expr(e).alias(f"__{c}") for c, e in keys.items()]
    keyed = detail.select(*cols)
    cube = keyed.cube(*keyed.columns).agg(F.count("*").alias(alias), F.grouping_id().alias("__gid"))
    n = len(keys)
    wanted = reduce(lambda a, b: a + b, (F.when(F.col(c).isNull(), 1 << (n - 1 - i)).otherwise(0) for i, c in enumerate(keys)), F.lit(0))
    on = reduce(lambda a, b: a & b, (F.col(c).eqNullSafe(F.col(f"__{c}")) for c in keys), F.col("__want") == F.col("__gid"))
    joined = base.withColumn("__want", wanted).join(cube, on, "left")
    return joined.select(*base.columns, F.coalesce(alias, F.lit(0)).alias(alias))


def prefix_sum_cube(base: DataFrame, detail: DataFrame, specs: list[AggregateSpec]) -> DataFrame:
    """Prefix sums over a dense grid of all keys, looked up for each base row: the grid kernel, whatever it costs."""
    from rangefold.strategies import Options, merged_reduction

    return merged_reduction(base, detail, specs, Options(kernel="grid"))
