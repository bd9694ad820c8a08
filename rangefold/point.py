"""Step one: point aggregates of the detail table, one intermediate for each distinct set of keys."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, functions as F
from pyspark.sql.types import DoubleType, FloatType

from rangefold.algebra import names, partials, rule
from rangefold.analysis import partition_by_keys
from rangefold.model import AggregateSpec
from rangefold.scratch import materialised, planned_bytes

Keys = tuple[str, ...]


def key_names(specs: list[AggregateSpec]) -> dict[str, str]:
    """A column name for each key expression of all specs."""
    return {k: f"k{i}" for i, k in enumerate(dict.fromkeys(k for keys in partition_by_keys(specs) for k in keys))}


def point_aggregates(detail: DataFrame, keys: Keys, specs: list[AggregateSpec], named: dict[str, str]) -> DataFrame:
    """detail grouped by the keys, with all partial values of the specs; a null key is a group of its own."""
    cols = [F.expr(k).alias(named[k]) for k in keys]
    return detail.groupBy(*cols).agg(*(c for s in specs for c in partials(s)))


def common_filter(detail: DataFrame, specs: list[AggregateSpec]) -> DataFrame:
    """If every spec has one-sided predicates, rows that satisfy those of none are not read further."""
    if not specs or not all(s.filters() for s in specs):
        return detail
    either = reduce(lambda a, b: a | b, (F.expr(" AND ".join(f"({f})" for f in s.filters())) for s in specs))
    return detail.where(either)


def prune_envelope(detail: DataFrame, base: DataFrame, specs: list[AggregateSpec]) -> DataFrame:
    """Drop rows beyond the base's extremes in a key that every spec bounds on the same side. One row comes from the base."""
    if not all(s.cond.links for s in specs):
        return detail
    bounds = None
    for s in specs:
        own = {(c.detail, c.op[0]): c for c in s.cond.links if c.op in ("<", "<=", ">", ">=")}
        bounds = {k: v + [own[k].base] for k, v in bounds.items() if k in own} if bounds is not None else {k: [c.base] for k, c in own.items()}
    if not bounds:
        return detail
    ends = base.agg(*((F.greatest if op == "<" else F.least)(*[(F.max if op == "<" else F.min)(F.expr(b)) for b in bs] * (2 if len(bs) == 1 else 1)).alias(f"e{i}") for i, ((_, op), bs) in enumerate(bounds.items()))).first()
    for i, (key, op) in enumerate(bounds):
        detail = detail.where(F.expr(key) <= F.lit(ends[i]) if op == "<" else F.expr(key) >= F.lit(ends[i])) if ends[i] is not None else detail.where("false")
    return detail


#: With `auto` three key sets or more are rolled up from the finest one if that has at most this share of the detail's rows, and the
#: detail is at least so large by the optimiser's estimate that reading it again costs more than the jobs for this.
FINEST_SHARE, SHARE_FROM = 0.25, 64 << 20


def approximate_rows(detail: DataFrame, key_sets: list[Keys]) -> list[int]:
    """The detail's rows, then about how many groups each key set has: one scan of the keys, without a shuffle of rows."""
    groups = [F.approx_count_distinct(F.xxhash64(*(F.coalesce(F.expr(k).cast("string"), F.lit("")) for k in keys))) if keys else F.lit(1) for keys in key_sets]
    return [int(x) for x in detail.agg(F.count("*"), *groups).first()]


def share_scan(detail: DataFrame, specs: list[AggregateSpec], how: str = "auto") -> tuple[dict[Keys, DataFrame], dict[str, str]]:
    """The intermediates of all key sets. how: `groupbys` (one grouping each), `grouping_sets` (one scan, rows multiplied before
    partial aggregation), `rollup_from_finest` (group once by all keys, write that, then fold the partial values), `auto` (the last
    where an estimate says that it pays, else the first; key sets that several conditions fold are written once)."""
    named, parts = key_names(specs), partition_by_keys(specs)
    detail = common_filter(detail, specs)
    if how == "auto" and len(parts) > 2 and all(parts) and not any(rule(s).histogram for s in specs) and planned_bytes(detail) >= SHARE_FROM:
        n, finest = approximate_rows(detail, [tuple(named)])
        how = "rollup_from_finest" if finest <= FINEST_SHARE * n else "auto"
    if how == "grouping_sets" and len(parts) > 1 and all(k for k in parts):
        every = list(named)
        keyed = detail.select("*", *(F.expr(k).alias(f"__{named[k]}") for k in every))
        sets = [[F.col(f"__{named[k]}") for k in keys] for keys in parts]
        wide = keyed.groupingSets(sets, *(F.col(f"__{named[k]}") for k in every)).agg(F.grouping_id().alias("__set"), *(c for s in specs for c in partials(s)))
        out = {}
        for keys, group in parts.items():
            mask = sum(1 << (len(every) - 1 - i) for i, k in enumerate(every) if k not in keys)
            out[keys] = wide.where(F.col("__set") == mask).select(*(F.col(f"__{named[k]}").alias(named[k]) for k in keys), *(c for s in group for c in names(s).values()))
        return out, named
    if how == "rollup_from_finest" and len(parts) > 1 and not any(rule(s).histogram for s in specs):
        finest = materialised(point_aggregates(detail, tuple(named), specs, named))
        return {keys: finest.groupBy(*(named[k] for k in keys)).agg(*(rule(s).fold[p](F.col(c)).alias(c) for s in group for p, c in names(s).items())) for keys, group in parts.items()}, named
    mids = {keys: point_aggregates(detail, keys, group, named) for keys, group in parts.items()}
    several = [keys for keys, group in parts.items() if len({repr(s.cond) for s in group}) > 1]
    return mids | {keys: materialised(mids[keys]) for keys in several if how == "auto"}, named


def inexact(mid: DataFrame, spec: AggregateSpec) -> bool:
    """Whether a spec's partial values in an intermediate are floating-point numbers, which can't be subtracted again."""
    return any(isinstance(mid.schema[c].dataType, (DoubleType, FloatType)) for c in names(spec).values())


def merge_partials(old: DataFrame, new: DataFrame, specs: list[AggregateSpec], named: dict[str, str]) -> DataFrame:
    """One intermediate for two disjoint parts of the detail."""
    keys = list(dict.fromkeys(named[k] for s in specs for k in sorted(s.cond.keys)))
    return old.unionByName(new).groupBy(*keys).agg(*(rule(s).fold[p](F.col(c)).alias(c) for s in specs for p, c in names(s).items()))


def negated(mid: DataFrame, specs: list[AggregateSpec]) -> DataFrame:
    """An intermediate of deleted rows, to be merged: counts and exact sums with their sign turned."""
    if not all(rule(s).subtractable and not inexact(mid, s) for s in specs):
        raise ValueError("only counts and exact sums can be taken back")
    values = {c for s in specs for c in names(s).values()}
    return mid.select(*((-F.col(c)).alias(c) if c in values else F.col(c) for c in mid.columns))
