"""What can be read off conditions: keys, their partition, condition classes, kernels that apply, and the choice of a strategy."""

from __future__ import annotations

import math
from dataclasses import dataclass

from rangefold.algebra import rule
from rangefold.model import AggregateSpec, AnyCondition, Comparison, Condition

#: Pairs of intermediate and base rows that a nested loop tests sooner than a sort puts them in order.
FEW_PAIRS = 1 << 20
EQUAL, ORDERED = ("=", "<=>"), ("<", "<=", ">", ">=")


def detail_keys(cond: AnyCondition) -> tuple[str, ...]:
    """The detail expressions that a condition reads: rows that agree in them satisfy it together or not at all."""
    return cond.keys


def point_condition(keys: tuple[str, ...]) -> Condition:
    """Equality in all keys."""
    return Condition(*(Comparison(k, "=", k) for k in keys))


def step_one_keys(spec: AggregateSpec) -> tuple[str, ...]:
    """Grouping keys of a spec's point aggregates; a histogram's argument is one of them."""
    return tuple(sorted(spec.cond.keys)) + ((spec.arg,) if rule(spec).histogram else ())


def partition_by_keys(specs: list[AggregateSpec]) -> dict[tuple[str, ...], list[AggregateSpec]]:
    """Aggregates with equal key sets share one intermediate."""
    out: dict[tuple[str, ...], list[AggregateSpec]] = {}
    for s in specs:
        out.setdefault(step_one_keys(s), []).append(s)
    return out


def is_point(cond: AnyCondition) -> bool:
    return cond.links is not None and all(c.op in EQUAL for c in cond.links)


def is_single_range(cond: AnyCondition) -> bool:
    return cond.links is not None and sum(c.op in ORDERED for c in cond.links) == 1 and all(c.op in EQUAL + ORDERED for c in cond.links)


def is_band(cond: AnyCondition) -> bool:
    if cond.links is None:
        return False
    rest = [c for c in cond.links if c.op not in EQUAL]
    return len(rest) == 2 and rest[0].detail == rest[1].detail and sorted(c.op[0] for c in rest) == ["<", ">"]


def applicable_kernels(spec: AggregateSpec, exact: bool = True) -> list[str]:
    """Names of the step-two kernels that give right results for a spec, the preferred first. `exact`: whether its partial values may
    be subtracted again, which floating-point sums may not."""
    cond, r, out = spec.cond, rule(spec), []
    subtractable = r.subtractable and exact
    ops = [c.op for c in cond.links] if cond.links is not None else None
    if ops is not None and not r.histogram:
        if all(o in EQUAL for o in ops):
            out.append("equi")
        if is_single_range(cond) and r.windowed:
            out.append("prefix")
        if [o for o in ops if o not in EQUAL] == ["<>"] and subtractable:
            out.append("complement")
        if [o for o in ops if o not in EQUAL] == ["<>"] and r.windowed:
            out.append("sides")
        if is_band(cond) and subtractable:
            out.append("band")
        if sum(o in ORDERED for o in ops) >= 2 and all(o in EQUAL[:1] + ORDERED for o in ops) and r.windowed and len({c.detail for c in cond.links}) == len(ops):
            out.append("grid")
    if ops is not None and any(o in EQUAL for o in ops) and "equi" not in out:
        out.append("residual")
    return [*out, "nested", "tiled"]


def choose_kernel(spec: AggregateSpec, wanted: str = "auto", p: int | None = None, g: int | None = None, broadcast_rows: int = 1_000_000, exact: bool = True) -> str:
    """A kernel by the condition's form; if counts are known, small nested loops come before sorting and grids, and tiles before a
    broadcast of more than `broadcast_rows`."""
    able = applicable_kernels(spec, exact)
    if wanted != "auto":
        if wanted not in able:
            raise ValueError(f"kernel {wanted} does not apply to {spec.alias}: {spec.cond!r}")
        return wanted
    if able[0] in ("prefix", "complement", "sides", "band") and p is not None and g is not None and p * g <= FEW_PAIRS and not any(c.op in EQUAL for c in spec.cond.links):
        return "nested"
    if able[0] == "grid":
        able = [k for k in able if k != "grid"] if p is None or g is None or p * g <= 1 << 32 else able
    if able[0] == "nested" and p is not None and g is not None and min(p, g) > broadcast_rows:
        return "tiled"
    return able[0]


@dataclass(frozen=True)
class Decision:
    strategy: str
    reason: str


def choose_strategy(specs: list[AggregateSpec], n: int | None, p: int | None, g: int | None, ratio: float = 0.5) -> Decision:
    """`merged`, but `direct` if the intermediate is not much smaller than the detail and the base is small."""
    if None in (n, p, g):
        return Decision("merged", "no counts known; one update for each detail row and key set")
    if n and p > ratio * n and g <= 64 and not all(choose_kernel(s) in ("equi", "prefix", "complement", "sides", "band") for s in specs):
        return Decision("direct", f"the intermediate has {p} rows of {n}, so grouping first saves little, and the base has {g}")
    return Decision("merged", f"{p} intermediate rows for {n} detail rows and {g} base rows: {regime(n, g, p)}")


def regime(n: int, g: int, p: int, near: float = 8) -> str:
    """I: base at most the root of the detail and intermediate about as large; II: larger base; III: intermediate far larger."""
    if p > near * max(g, 1):
        return "III"
    return "I" if g <= math.isqrt(n) else "II"
