"""Step two: kernels that fold an intermediate into the base under the original condition.

Every kernel takes `groups` (the distinct base expressions of the condition, columns b0, b1, ...), `mid` (keys and partial values)
and specs that share one condition, and returns groups with folded values; groups without a match may be missing.
"""

from __future__ import annotations

from dataclasses import replace
from functools import reduce

from pyspark.sql import Column, DataFrame, Window, functions as F
from pyspark.sql.types import DateType, NumericType, TimestampNTZType, TimestampType

from rangefold.algebra import finish, folded_names, folds, names, rule
from rangefold.analysis import EQUAL, ORDERED
from rangefold.model import AggregateSpec, AnyCondition, Comparison, Condition


def base_names(cond: AnyCondition) -> dict[str, str]:
    return {b: f"b{i}" for i, b in enumerate(cond.bases)}


def base_groups(base: DataFrame, cond: AnyCondition) -> DataFrame:
    """The distinct base values that a condition reads: base rows that agree in them have equal results."""
    return base.select(*(F.expr(b).alias(n) for b, n in base_names(cond).items())).distinct() if cond.bases else base.limit(1).select(F.lit(1).alias("b0"))


def _group_cols(cond: AnyCondition) -> list[str]:
    return list(base_names(cond).values()) or ["b0"]


def _condition(cond: AnyCondition, named: dict[str, str]) -> Column:
    return F.expr(cond.sql({k: f"r.{named[k]}" for k in cond.keys}, {b: f"b.{n}" for b, n in base_names(cond).items()}))


def _folds(specs: list[AggregateSpec], named: dict[str, str]) -> list[Column]:
    return [c for s in specs for c in folds(s)]


def _with_histogram_key(mid: DataFrame, specs: list[AggregateSpec], named: dict[str, str]) -> DataFrame:
    return mid.withColumn("h0", F.col(named[specs[0].arg])) if rule(specs[0]).histogram else mid


def join_fold(groups: DataFrame, mid: DataFrame, specs: list[AggregateSpec], named: dict[str, str], kernel: str = "nested", tasks: int | None = None, small: str = "groups") -> DataFrame:
    """equi, residual, nested: a join on the condition, then the folds by group.

    Equality conjuncts make it a hash join. Without one it is a nested loop whose smaller side (`small`, checked by the caller)
    is broadcast, while the other is dealt out to `tasks` partitions, as a tiny intermediate would else meet in one task.
    """
    cond = specs[0].cond
    mid = _with_histogram_key(mid, specs, named)
    if kernel == "nested":
        n = tasks or mid.sparkSession.sparkContext.defaultParallelism
        if small == "groups":
            groups, mid = F.broadcast(groups), mid.repartition(n)
        else:
            groups, mid = groups.repartition(n), F.broadcast(mid)
    joined = mid.alias("r").join(groups.alias("b"), _condition(cond, named))
    return joined.groupBy(*(F.col(f"b.{c}").alias(c) for c in _group_cols(cond))).agg(*_folds(specs, named))


def tiled_fold(groups: DataFrame, mid: DataFrame, specs: list[AggregateSpec], named: dict[str, str], tiles: int = 8) -> DataFrame:
    """Neither side is broadcast: rows are dealt into bands of rows and of columns, and each tile is one shuffled bucket."""
    cond = specs[0].cond
    mid = _with_histogram_key(mid, specs, named)
    numbers = F.sequence(F.lit(0), F.lit(tiles - 1))
    r = mid.withColumn("__row", F.pmod(F.xxhash64(*mid.columns), F.lit(tiles)).cast("int")).withColumn("__column", F.explode(numbers))
    b = groups.withColumn("__column", F.pmod(F.xxhash64(*groups.columns), F.lit(tiles)).cast("int")).withColumn("__row", F.explode(numbers))
    on = (F.col("r.__row") == F.col("b.__row")) & (F.col("r.__column") == F.col("b.__column")) & _condition(cond, named)
    joined = r.alias("r").hint("shuffle_hash").join(b.alias("b"), on)
    return joined.groupBy(*(F.col(f"b.{c}").alias(c) for c in _group_cols(cond))).agg(*_folds(specs, named))


def _split(cond: AnyCondition) -> tuple[list[Comparison], list[Comparison]]:
    return [c for c in cond.links if c.op in EQUAL], [c for c in cond.links if c.op not in EQUAL]


def _values(specs: list[AggregateSpec]) -> list[str]:
    return [c for s in specs for c in names(s).values()]


def _equal_on(equal: list[Comparison], frame: DataFrame, columns: dict[str, str], side: str) -> DataFrame:
    """Columns e0, e1, ... for the equality conjuncts; rows with a null in a plain equality can't match."""
    for i, c in enumerate(equal):
        value = F.col(columns[c.detail if side == "r" else c.base])
        frame = frame.withColumn(f"e{i}", value)
        frame = frame.where(value.isNotNull()) if c.op == "=" else frame
    return frame


def _base_only(groups: DataFrame, cond: AnyCondition) -> DataFrame:
    named = base_names(cond)
    return groups.where(" AND ".join(f"({named[b]})" for b in cond.base_only)) if cond.base_only else groups


def _running(rows: DataFrame, values: dict[str, object], by: list[str], order: list[Column]) -> DataFrame:
    frame = Window.partitionBy(*by).orderBy(*order).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return rows.select("*", *(fold(F.col(c)).over(frame).alias(f"{c}__run") for c, fold in values.items()))


def _cuts(rows: DataFrame, ranges: int) -> list:
    """Values of `o` that split it into about equal ranges: quantiles of numbers, dates and times, else from a bounded sample."""
    if isinstance(rows.schema["o"].dataType, (NumericType, DateType, TimestampType, TimestampNTZType)):
        return sorted(set(rows.agg(F.percentile_approx("o", [i / ranges for i in range(1, ranges)], 10000)).first()[0] or []))
    few = rows.select("o").distinct().orderBy(F.xxhash64("o")).limit(64 * ranges)
    found = [r.o for r in few.orderBy("o").collect()]
    return list(dict.fromkeys(found[len(found) * i // ranges] for i in range(1, ranges))) if found else []


def _running_in_ranges(rows: DataFrame, detail: DataFrame, values: dict[str, object], order: list[Column], ranges: int, up: bool = True) -> DataFrame:
    """_running() over all rows without a task that sorts them all: ranges run on their own, and the totals of the ranges before,
    `ranges` rows, are added."""
    cuts = _cuts(detail, ranges)
    place = F.array_size(F.filter(F.array(*map(F.lit, cuts)), lambda x: x < F.col("o"))) if cuts else F.lit(0)
    rows = rows.withColumn("__range", place if up else -place)
    totals = rows.groupBy("__range").agg(*(f(F.col(c)).alias(c) for c, f in values.items()))
    earlier = Window.orderBy("__range").rowsBetween(Window.unboundedPreceding, -1)
    heads = totals.select("__range", *(f(F.col(c)).over(earlier).alias(f"{c}__head") for c, f in values.items()))
    out = _running(rows, values, ["__range"], order).join(F.broadcast(heads), "__range")
    return out.select(*rows.columns, *(_both(f, f"{c}__run", f"{c}__head").alias(f"{c}__run") for c, f in values.items()))


def prefix_fold(groups: DataFrame, mid: DataFrame, specs: list[AggregateSpec], named: dict[str, str], ranges: int = 0) -> DataFrame:
    """One ordered conjunct: intermediate and base rows in one sorted sequence, with running folds.

    Ties go by the operator. With equalities each of their groups is a window of its own. Without any, `ranges` > 1 splits the
    order, so that no single task sorts all.
    """
    cond = specs[0].cond
    equal, (ordered,) = _split(cond)
    bs = base_names(cond)
    up, strict = ordered.op[0] == "<", len(ordered.op) == 1
    values = {c: rule(s).fold[p] for s in specs for p, c in names(s).items()}
    es, gs = [f"e{i}" for i in range(len(equal))], _group_cols(cond)
    r = _equal_on(equal, mid, named, "r").withColumn("o", F.col(named[ordered.detail])).where("o is not null")
    r = r.select(*es, "o", F.lit(1 if strict else 0).alias("side"), *(F.lit(None).cast(groups.schema[g].dataType).alias(g) for g in gs), *values)
    b = _equal_on(equal, _base_only(groups, cond), bs, "b").withColumn("o", F.col(bs[ordered.base])).where("o is not null")
    b = b.select(*es, "o", F.lit(0 if strict else 1).alias("side"), *gs, *(F.lit(None).cast(mid.schema[c].dataType).alias(c) for c in values))
    is_base = F.col("side") == (0 if strict else 1)
    rows, order = r.unionByName(b), [F.col("o").asc() if up else F.col("o").desc(), F.col("side")]
    out = _running(rows, values, es, order) if es or ranges < 2 else _running_in_ranges(rows, r, values, order, ranges, up)
    return out.where(is_base).select(*gs, *(F.col(f"{c}__run").alias(c) for c in values))


def _both(fold, a: str, b: str) -> Column:
    """fold of two partial values, either of which may be null."""
    x, y = F.col(a), F.col(b)
    kind = {F.min: F.least, F.max: F.greatest}.get(fold)
    if kind is not None:
        return kind(x, y)
    joined = {F.bool_and: lambda: x & y, F.bool_or: lambda: x | y, F.bit_and: lambda: x.bitwiseAND(y), F.bit_or: lambda: x.bitwiseOR(y), F.bit_xor: lambda: x.bitwiseXOR(y)}.get(fold, lambda: x + y)()
    return F.when(x.isNull(), y).when(y.isNull(), x).otherwise(joined)


def sides_fold(groups: DataFrame, mid: DataFrame, specs: list[AggregateSpec], named: dict[str, str], ranges: int = 0) -> DataFrame:
    """One `<>`, for values that can't be subtracted again: the fold of all smaller keys and that of all larger ones."""
    cond, gs = specs[0].cond, _group_cols(specs[0].cond)
    values = {c: rule(s).fold[p] for s in specs for p, c in names(s).items()}

    def side(op: str) -> DataFrame:
        parts = [replace(x, op=op) if isinstance(x, Comparison) and x.op == "<>" else x for x in cond.parts]
        return prefix_fold(groups, mid, [replace(s, cond=Condition(*parts)) for s in specs], named, ranges)

    above = side(">").select(*(F.col(g).alias(f"{g}__a") for g in gs), *(F.col(c).alias(f"{c}__a") for c in values))
    same = reduce(lambda p, q: p & q, (F.col(g).eqNullSafe(F.col(f"{g}__a")) for g in gs))
    return side("<").join(above, same).select(*gs, *(_both(f, c, f"{c}__a").alias(c) for c, f in values.items()))


def complement_fold(groups: DataFrame, mid: DataFrame, specs: list[AggregateSpec], named: dict[str, str]) -> DataFrame:
    """One `<>`: the total of the equality group less the own key's part, for counts and exact sums.

    Intermediate rows are counted as well, so that a sum from which all rows were taken is null, not zero.
    """
    cond = specs[0].cond
    equal, (other,) = _split(cond)
    bs, gs, es = base_names(cond), _group_cols(cond), [f"e{i}" for i in range(len(equal))]
    values = _values(specs)
    r = _equal_on(equal, mid, named, "r").withColumn("o", F.col(named[other.detail])).where("o is not null")
    sums = [x for c in values for x in (F.sum(c).alias(c), F.count(c).alias(f"{c}__rows"))]
    total, own = r.groupBy(*es).agg(*sums), r.groupBy(*es, "o").agg(*(x.alias(f"{n}__own") for x, n in zip(sums, [n for c in values for n in (c, f"{c}__rows")])))
    b = _equal_on(equal, _base_only(groups, cond), bs, "b").withColumn("o", F.col(bs[other.base])).where("o is not null")
    same = lambda x: reduce(lambda p, q: p & q, (F.col(f"b.{c}").eqNullSafe(F.col(f"{x}.{c}")) for c in es), F.lit(True))
    j = b.alias("b").join(total.alias("t") if es else F.broadcast(total).alias("t"), same("t")) if es else b.alias("b").crossJoin(F.broadcast(total).alias("t"))
    j = j.join(own.alias("w"), same("w") & (F.col("b.o") == F.col("w.o")), "left")
    left = lambda c: F.when(F.col(f"t.{c}__rows") > F.coalesce(F.col(f"w.{c}__rows__own"), F.lit(0)), F.col(f"t.{c}") - F.coalesce(F.col(f"w.{c}__own"), F.lit(0)))
    return j.select(*(F.col(f"b.{g}") for g in gs), *(left(c).alias(c) for c in values))


def band_fold(groups: DataFrame, mid: DataFrame, specs: list[AggregateSpec], named: dict[str, str], ranges: int = 0) -> DataFrame:
    """A lower and an upper bound on one key: the running sum up to the upper bound less that below the lower one, from one sorted
    sequence, in `ranges` if there are no equalities. Bounds that cross select nothing."""
    cond = specs[0].cond
    equal, bounds = _split(cond)
    upper, lower = next(c for c in bounds if c.op[0] == "<"), next(c for c in bounds if c.op[0] == ">")
    bs, gs, es = base_names(cond), _group_cols(cond), [f"e{i}" for i in range(len(equal))]
    values = _values(specs)
    counted = [x for c in values for x in (c, f"{c}__rows")]
    r = _equal_on(equal, mid, named, "r").withColumn("o", F.col(named[upper.detail])).where("o is not null")
    r = r.select(*es, "o", F.lit(1).alias("side"), *(F.lit(None).cast(groups.schema[g].dataType).alias(g) for g in gs), *values, *(F.when(F.col(c).isNotNull(), 1).alias(f"{c}__rows") for c in values))
    b = _equal_on(equal, _base_only(groups, cond), bs, "b")
    crossed = F.col(bs[lower.base]) <= F.col(bs[upper.base])
    b = b.where(crossed)
    nothing = [F.lit(None).cast(r.schema[c].dataType).alias(c) for c in counted]
    # side 0 stands before detail rows of the same key, 2 after them
    top = b.select(*es, F.col(bs[upper.base]).alias("o"), F.lit(2 if upper.op == "<=" else 0).alias("side"), *gs, *nothing, F.lit(1).alias("sign"))
    low = b.select(*es, F.col(bs[lower.base]).alias("o"), F.lit(0 if lower.op == ">=" else 2).alias("side"), *gs, *nothing, F.lit(-1).alias("sign"))
    rows = r.withColumn("sign", F.lit(0)).unionByName(top).unionByName(low)
    sums, order = dict.fromkeys(counted, F.sum), [F.col("o"), F.col("side")]
    run = (_running(rows, sums, es, order) if es or ranges < 2 else _running_in_ranges(rows, r, sums, order, ranges)).where("sign <> 0")
    part = lambda c: F.sum(F.coalesce(F.col(f"{c}__run"), F.lit(0)) * F.col("sign"))
    out = run.groupBy(*gs).agg(*(part(c).alias(c) for c in counted))
    return out.select(*gs, *(F.when(F.col(f"{c}__rows") > 0, F.col(c)).alias(c) for c in values))


def grid_fold(groups: DataFrame, mid: DataFrame, specs: list[AggregateSpec], named: dict[str, str]) -> DataFrame:
    """Several ordered conjuncts: running folds along one dimension after the other over the grid of all values, then an equality
    lookup. The grid has the product of the dimensions' distinct values (of both sides) for each equality group."""
    cond = specs[0].cond
    equal, ordered = _split(cond)
    bs, gs = base_names(cond), _group_cols(cond)
    es, ds = [f"e{i}" for i in range(len(equal))], [f"d{i}" for i in range(len(ordered))]
    values = {c: rule(s).fold[p] for s in specs for p, c in names(s).items()}
    r, b = _equal_on(equal, mid, named, "r"), _equal_on(equal, _base_only(groups, cond), bs, "b")
    for d, c in zip(ds, ordered):
        r, b = r.withColumn(d, F.col(named[c.detail])).where(f"{d} is not null"), b.withColumn(d, F.col(bs[c.base])).where(f"{d} is not null")
    r = r.groupBy(*es, *ds).agg(*(f(F.col(c)).alias(c) for c, f in values.items()))
    grid = r.select(*es).unionByName(b.select(*es)).distinct() if es else None
    for d in ds:
        domain = r.select(d).unionByName(b.select(d)).distinct()
        grid = domain if grid is None else grid.crossJoin(domain)
    cells = grid.join(r, [*es, *ds], "left")
    for d, c in zip(ds, ordered):
        frame = Window.partitionBy(*es, *(x for x in ds if x != d)).orderBy(F.col(d).asc() if c.op[0] == "<" else F.col(d).desc())
        frame = frame.rowsBetween(Window.unboundedPreceding, Window.currentRow if len(c.op) == 2 else -1)
        cells = cells.select(*es, *ds, *(f(F.col(v)).over(frame).alias(v) for v, f in values.items()))
    return b.join(cells, [*es, *ds]).select(*gs, *values)


def fold(groups: DataFrame, mid: DataFrame, specs: list[AggregateSpec], named: dict[str, str], kernel: str, **options) -> DataFrame:
    """Run one kernel for specs of one condition."""
    tasks, small, tiles, ranges = options.get("tasks"), options.get("small", "groups"), options.get("tiles", 8), options.get("ranges", 0)
    if kernel in ("prefix", "sides", "band"):
        return {"prefix": prefix_fold, "sides": sides_fold, "band": band_fold}[kernel](groups, mid, specs, named, ranges)
    if kernel == "tiled":
        return tiled_fold(groups, mid, specs, named, tiles)
    if kernel in ("complement", "grid"):
        return {"complement": complement_fold, "grid": grid_fold}[kernel](groups, mid, specs, named)
    return join_fold(groups, mid, specs, named, kernel, tasks, small)


def attach(base: DataFrame, parts: list[tuple[AnyCondition, DataFrame, list[AggregateSpec]]]) -> DataFrame:
    """Every base row once, with the folded values of its groups and each aggregate's neutral value where nothing matched."""
    columns, out = base.columns, base
    finals = {}
    for i, (cond, folded, specs) in enumerate(parts):
        keys = {b: f"__g{i}_{n}" for b, n in base_names(cond).items()}
        for b, n in keys.items():
            out = out.withColumn(n, F.expr(b))
        values = [c for s in specs for c in folded_names(s).values()]
        side = folded.select(*(F.col(n).alias(f"__f{i}_{n}") for n in base_names(cond).values()), *values)
        on = reduce(lambda a, b: a & b, (F.col(k).eqNullSafe(F.col(f"__f{i}_{n}")) for k, n in zip(keys.values(), base_names(cond).values()))) if keys else None
        out = out.join(side, on, "left") if keys else out.join(F.broadcast(side), F.lit(True), "left")
        finals |= {s.alias: finish(s) for s in specs}
    return out.select(*(F.col(f"`{c}`") for c in columns), *finals.values())
