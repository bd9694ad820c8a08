"""The operator's front door and its evaluation strategies."""

from __future__ import annotations

import math
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, functions as F

from rangefold import combine, point
from rangefold.algebra import AGGREGATES, folded_names, partials, rule
from rangefold.analysis import EQUAL, Decision, choose_kernel, choose_strategy, partition_by_keys, regime, step_one_keys
from rangefold.model import AggregateSpec, ConditionError, validate
from rangefold.scratch import materialised, planned_bytes

STRATEGIES = ("auto", "direct", "shared", "nested", "separate", "merged", "base_keyed")


@dataclass
class Options:
    """kernel: one name, or names by alias. counts: known sizes n, g, p, so that nothing is counted. broadcast_rows: most rows of a
    side that a nested loop broadcasts; beyond, tiles are used. share_scan, tiles: see point.share_scan and combine. ranges: into how many
    parts an order without equalities is split; None: so that each has `range_rows` rows at most. grid_cells: most cells of a grid."""

    kernel: str | dict[str, str] = "auto"
    counts: dict[str, int] = field(default_factory=dict)
    fold_tasks: int | None = None
    broadcast_rows: int = 1_000_000
    share_scan: str = "auto"
    prune_detail: bool = False
    ranges: int | None = None
    range_rows: int = 1_000_000
    grid_cells: int = 1 << 24
    tiles: int = 8

    def kernel_of(self, spec: AggregateSpec) -> str:
        return self.kernel.get(spec.alias, "auto") if isinstance(self.kernel, dict) else self.kernel


def _by_condition(specs: list[AggregateSpec]) -> list[list[AggregateSpec]]:
    out: dict[tuple, list[AggregateSpec]] = {}
    for s in specs:
        out.setdefault((repr(s.cond), step_one_keys(s)), []).append(s)
    return list(out.values())


def _checked_small(groups: DataFrame, mid: DataFrame, kernel: str, o: Options) -> tuple[str, str]:
    """For a nested loop: which side to broadcast, by counts given or made; tiles if neither is small enough."""
    if kernel != "nested":
        return kernel, "groups"
    g = o.counts.get("g") if "g" in o.counts else groups.limit(o.broadcast_rows + 1).count()
    if g <= o.broadcast_rows:
        return "nested", "groups"
    p = o.counts.get("p") if "p" in o.counts else mid.limit(o.broadcast_rows + 1).count()
    return ("nested", "mid") if p <= o.broadcast_rows else ("tiled", "groups")


def folded(base: DataFrame, mid: DataFrame, specs: list[AggregateSpec], named: dict[str, str], o: Options) -> DataFrame:
    """Step two for specs of one condition: the kernel that fits its form, the values' types and the sizes."""
    cond, groups = specs[0].cond, combine.base_groups(base, specs[0].cond)
    kernels = {choose_kernel(s, o.kernel_of(s), o.counts.get("p"), o.counts.get("g"), o.broadcast_rows, not point.inexact(mid, s)) for s in specs}
    kernel = kernels.pop() if len(kernels) == 1 else "sides" if kernels == {"sides", "complement"} else "nested"
    if kernel == "grid" and _grid_cells(groups, mid, cond, named) > o.grid_cells:
        kernel = "tiled"
    kernel, small = _checked_small(groups, mid, kernel, o)
    ranges = o.ranges
    if ranges is None:
        ranges = 0
        if kernel in ("prefix", "sides", "band") and not any(c.op in EQUAL for c in cond.links):
            mid, rows = _counted(groups, mid, o)
            ranges = -(-rows // o.range_rows)
    return combine.fold(groups, mid, specs, named, kernel, tasks=o.fold_tasks, small=small, tiles=o.tiles, ranges=ranges)


def _counted(groups: DataFrame, mid: DataFrame, o: Options) -> tuple[DataFrame, int]:
    """The intermediate, and how many rows it has together with the groups: by counts given, 0 if the optimiser's estimate is too
    small to matter (or, of a base whose size it does not know, a bounded count), or counted on the intermediate once it is written."""
    if "p" in o.counts and "g" in o.counts:
        return mid, o.counts["p"] + o.counts["g"]
    few = 16 * o.range_rows
    if planned_bytes(mid) <= few and (planned_bytes(groups) <= few or groups.limit(o.range_rows + 1).count() <= o.range_rows):
        return mid, 0
    mid = materialised(mid)
    return mid, mid.count() + groups.count()


def _grid_cells(groups: DataFrame, mid: DataFrame, cond, named: dict[str, str]) -> int:
    """About how many cells the grid of a condition has: the product of the dimensions' distinct values, and equality groups."""
    links, bs = cond.links, combine.base_names(cond)
    ordered, equal = [c for c in links if c.op not in EQUAL], [c for c in links if c.op in EQUAL]
    r = mid.agg(*(F.approx_count_distinct(named[c.detail]) for c in ordered), F.approx_count_distinct(F.xxhash64(F.lit(0), *(named[c.detail] for c in equal)))).first()
    b = groups.agg(*(F.approx_count_distinct(bs[c.base]) for c in ordered), F.approx_count_distinct(F.xxhash64(F.lit(0), *(bs[c.base] for c in equal)))).first()
    return math.prod(max(x + y, 1) for x, y in zip(r, b))


def merged_reduction(base: DataFrame, detail: DataFrame, specs: list[AggregateSpec], options: Options | None = None) -> DataFrame:
    """One intermediate for each distinct key set, holding all its aggregates; each condition is folded once for all its aggregates."""
    o = options or Options()
    if o.prune_detail:
        detail = point.prune_envelope(detail, base, specs)
    mids, named = point.share_scan(detail, specs, o.share_scan)
    parts = []
    for group in _by_condition(specs):
        mid = mids[step_one_keys(group[0])]
        parts.append((group[0].cond, folded(base, mid, group, named, o), group))
    return combine.attach(base, parts)


def separate_intermediates(base: DataFrame, detail: DataFrame, specs: list[AggregateSpec], options: Options | None = None) -> DataFrame:
    """One intermediate for each aggregate."""
    o, named = options or Options(), point.key_names(specs)
    parts = []
    for s in specs:
        mid = point.point_aggregates(detail, step_one_keys(s), [s], named)
        parts.append((s.cond, folded(base, mid, [s], named, o), [s]))
    return combine.attach(base, parts)


def shared_mid(detail: DataFrame, specs: list[AggregateSpec]) -> tuple[DataFrame, dict[str, str]]:
    """One intermediate over all keys together: each of its rows repeats the partial values of every aggregate's own keys."""
    named = point.key_names(specs)
    mid = detail.select(*(F.expr(k).alias(n) for k, n in named.items())).distinct() if named else detail.sparkSession.range(1).select()
    for i, (keys, group) in enumerate(partition_by_keys(specs).items()):
        one = point.point_aggregates(detail, keys, group, {k: f"s{i}_{named[k]}" for k in keys})
        on = None
        for k in keys:
            same = F.col(named[k]).eqNullSafe(F.col(f"s{i}_{named[k]}"))
            on = same if on is None else on & same
        mid = mid.join(one, on) if on is not None else mid.crossJoin(F.broadcast(one))
        mid = mid.drop(*(f"s{i}_{named[k]}" for k in keys))
    return mid, named


def shared_intermediate(base: DataFrame, detail: DataFrame, specs: list[AggregateSpec], options: Options | None = None, project: bool = True) -> DataFrame:
    """A single intermediate over the union of all keys. Before each fold it is cut down to the condition's own keys and values and
    freed of duplicates; `project=False` leaves that out, which is wrong wherever keys differ, and is there to show it."""
    o = options or Options()
    mid, named = shared_mid(detail, specs)
    parts = []
    for group in _by_condition(specs):
        values = [c for s in group for c in (f"{s.alias}__{p}" for p in rule(s).partial)]
        own = mid.select(*(named[k] for k in step_one_keys(group[0])), *values)
        own = own.dropDuplicates([named[k] for k in step_one_keys(group[0])]) if project and step_one_keys(group[0]) else own.limit(1) if project else own
        parts.append((group[0].cond, folded(base, own, group, named, o if project else Options(kernel="nested")), group))
    return combine.attach(base, parts)


def nested_reduction(base: DataFrame, detail: DataFrame, specs: list[AggregateSpec], options: Options | None = None) -> DataFrame:
    """The operator over the operator, if all conditions read the same detail expressions: inside, point conditions with the distinct
    keys as base; outside, the original conditions over that result with the folding functions."""
    if len(partition_by_keys(specs)) != 1:
        raise ConditionError("the nested form needs conditions over the same detail expressions")
    o, named = options or Options(), point.key_names(specs)
    inner = point.point_aggregates(detail, step_one_keys(specs[0]), specs, named)
    return combine.attach(base, [(g[0].cond, folded(base, inner, g, named, o), g) for g in _by_condition(specs)])


def missing_keys(base: DataFrame, detail: DataFrame, keys: tuple[str, ...]) -> DataFrame:
    """Key combinations of the detail that no base row has (null equals null)."""
    have = {c.lower() for c in base.columns}
    cols = [F.expr(k).alias(f"k{i}") for i, k in enumerate(keys)]
    found = detail.select(*cols).distinct()
    if any(k.lower() not in have for k in keys):
        return found
    other = base.select(*(F.col(k).alias(f"q{i}") for i, k in enumerate(keys))).distinct()
    on = None
    for i in range(len(keys)):
        same = F.col(f"k{i}").eqNullSafe(F.col(f"q{i}"))
        on = same if on is None else on & same
    return found.join(other, on, "left_anti") if on is not None else found.limit(0)


def base_covers_keys(base: DataFrame, detail: DataFrame, keys: tuple[str, ...]) -> bool:
    return not missing_keys(base, detail, keys).limit(1).count()


def base_keyed(base: DataFrame, detail: DataFrame, specs: list[AggregateSpec], options: Options | None = None, guarded: bool = True) -> DataFrame:
    """Intermediates that hold only key combinations of the base: right only if the base has all of the detail's, which is checked
    first; `guarded=False` leaves the check out, to show what is then lost."""
    o, named = options or Options(), point.key_names(specs)
    parts = []
    for group in _by_condition(specs):
        keys = step_one_keys(group[0])
        if guarded and not base_covers_keys(base, detail, keys):
            raise ConditionError(f"the base lacks key combinations of the detail in {', '.join(keys)}")
        mid = point.point_aggregates(detail, keys, group, named)
        if keys and all(k in base.columns for k in keys):
            known, on = base.select(*(F.col(k).alias(f"q_{named[k]}") for k in keys)).distinct(), None
            for k in keys:
                same = F.col(named[k]).eqNullSafe(F.col(f"q_{named[k]}"))
                on = same if on is None else on & same
            mid = mid.join(known, on, "left_semi")
        parts.append((group[0].cond, folded(base, mid, group, named, o), group))
    return combine.attach(base, parts)


def direct_update(base: DataFrame, detail: DataFrame, specs: list[AggregateSpec], options: Options | None = None) -> DataFrame:
    """The baseline: every detail row is tested against every base group, and all matching cells are updated. One scan serves all
    conditions. Partial aggregation keeps the shuffle at one row for each task and group. The base is broadcast; beyond
    `broadcast_rows` groups the loop runs over tiles of both sides instead."""
    o = options or Options()
    if any(rule(s).histogram for s in specs):
        raise ConditionError("percentile, mode and keyed distinct counts are folded from histograms only")
    bases = list(dict.fromkeys(b for s in specs for b in s.cond.bases))
    named = {b: f"b{i}" for i, b in enumerate(bases)}
    groups = base.select(*(F.expr(b).alias(n) for b, n in named.items())).distinct() if bases else base.limit(1).select(F.lit(1).alias("b0"))
    cols = [F.col(f"b.{n}").alias(n) for n in (named.values() or ["b0"])]
    keys = {k: f"__k{i}" for i, k in enumerate(dict.fromkeys(k for s in specs for k in s.cond.keys))}
    keyed = detail.select("*", *(F.expr(k).alias(n) for k, n in keys.items()))
    cond = lambda s: F.expr(s.cond.sql({k: keys[k] for k in s.cond.keys}, {b: f"b.{named[b]}" for b in s.cond.bases}))
    g = o.counts.get("g") if "g" in o.counts else groups.limit(o.broadcast_rows + 1).count()
    if g <= o.broadcast_rows:
        pairs = keyed.crossJoin(F.broadcast(groups.select(F.struct("*").alias("b"))))
    else:
        numbers = F.sequence(F.lit(0), F.lit(o.tiles - 1))
        right = groups.select(F.struct("*").alias("b")).withColumn("__tile", F.pmod(F.xxhash64("b"), F.lit(o.tiles)).cast("int"))
        pairs = keyed.withColumn("__tile", F.explode(numbers)).hint("shuffle_hash").join(right, "__tile")
    values = [c for s in specs for c in partials(s, cond(s))]
    cells = pairs.groupBy(*cols).agg(*values)
    shared = _OneCondition(tuple(bases))
    return combine.attach(base, [(shared, cells, specs)])


class _OneCondition:
    """Stands for all conditions together where cells were already computed for the base expressions of all."""

    def __init__(self, bases: tuple[str, ...]):
        self.bases = bases


def condition_aggregate(base: DataFrame, detail: DataFrame, specs: list[AggregateSpec], strategy: str = "auto", options: Options | None = None) -> DataFrame:
    """Every base row once (duplicates too), with one column for each spec: the aggregate of the detail rows that satisfy the spec's
    condition with it. Nothing matched: counts are 0, collected lists and other values null.

    A null key satisfies only what SQL says it does. `auto` without `counts` estimates them first, by one scan of the keys; other
    counting jobs run for nested loops, grids, and orders whose estimated size is large.
    """
    o = options or Options()
    validate(specs, base.columns, detail.columns, set(AGGREGATES))
    if strategy not in STRATEGIES:
        raise ConditionError(f"unknown strategy {strategy}")
    if not specs:
        return base
    if strategy == "auto":
        o = replace(o, counts=estimated_counts(base, detail, specs) | o.counts)
        strategy = choose_strategy(specs, *(o.counts.get(k) for k in "npg")).strategy
    run = {"direct": direct_update, "shared": shared_intermediate, "nested": nested_reduction, "separate": separate_intermediates, "merged": merged_reduction, "base_keyed": base_keyed}[strategy]
    return run(base, detail, specs, o)


def estimated_counts(base: DataFrame, detail: DataFrame, specs: list[AggregateSpec]) -> dict[str, int]:
    """n, g, and p about, the largest number of groups of any key set: a count of the base and one scan of the detail's keys."""
    n, *p = point.approximate_rows(detail, list(partition_by_keys(specs)))
    return {"n": n, "g": base.count(), "p": max(p)}


def with_condition_aggregate(detail: DataFrame, specs: list[AggregateSpec], **how):
    """For DataFrame.transform: base.transform(with_condition_aggregate(detail, specs))."""
    return lambda base: condition_aggregate(base, detail, specs, **how)


def explain(base: DataFrame, detail: DataFrame, specs: list[AggregateSpec], options: Options | None = None) -> dict:
    """Keys, partitions, kernels and, from counts given or made, the decision and its predicted cost."""
    o = options or Options()
    named = point.key_names(specs)
    counts = dict(o.counts)
    counts.setdefault("n", detail.count())
    counts.setdefault("g", base.count())
    mids = {k: point.point_aggregates(detail, k, s, named) for k, s in partition_by_keys(specs).items()}
    counts.setdefault("p", max(m.count() for m in mids.values()))
    decision: Decision = choose_strategy(specs, counts["n"], counts["p"], counts["g"])
    return {
        "keys": {s.alias: step_one_keys(s) for s in specs}, "partitions": {k: [s.alias for s in v] for k, v in partition_by_keys(specs).items()},
        "kernels": {s.alias: choose_kernel(s, o.kernel_of(s), counts["p"], counts["g"], o.broadcast_rows, not point.inexact(mids[step_one_keys(s)], s)) for s in specs}, "counts": counts,
        "strategy": decision.strategy, "reason": decision.reason, "regime": regime(counts["n"], counts["g"], counts["p"]),
    }
