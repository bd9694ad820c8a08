"""What a user states: conditions between detail and base rows, and the aggregates that use them.

Expressions are Spark SQL text over the columns of one side. A condition links both sides.
"""

from __future__ import annotations

import re
from collections.abc import Mapping
from dataclasses import dataclass

OPS = ("=", "<=>", "<>", "<", "<=", ">", ">=")
FLIPPED = {"=": "=", "<=>": "<=>", "<>": "<>", "<": ">", "<=": ">=", ">": "<", ">=": "<="}
_UNSTABLE = re.compile(r"\b(rand|randn|random|uuid|shuffle|monotonically_increasing_id|input_file_name|now|current_\w+)\s*\(", re.I)
_AGGREGATE = re.compile(r"\b(sum|count|avg|min|max|stddev\w*|var\w*|collect_\w+)\s*\(", re.I)
_STRING = re.compile(r"('(?:[^'\\]|\\.|'')*')")


class ConditionError(ValueError):
    """A condition or aggregate that can't be evaluated."""


def canonical(text: str) -> str:
    """One spelling for expressions that differ in white space only; string literals stay as they are."""
    return "".join(p if i % 2 else re.sub(r"\s+", " ", p) for i, p in enumerate(_STRING.split(text.strip())))


def _checked(text: str) -> str:
    if _UNSTABLE.search(text):
        raise ConditionError(f"not deterministic: {text}")
    if _AGGREGATE.search(text):
        raise ConditionError(f"an aggregate can't stand in a condition: {text}")
    return canonical(text)


@dataclass(frozen=True)
class Comparison:
    """detail expression, operator, base expression."""

    detail: str
    op: str
    base: str

    def __post_init__(self):
        if self.op not in OPS:
            raise ConditionError(f"unknown operator {self.op}")
        object.__setattr__(self, "detail", _checked(self.detail))
        object.__setattr__(self, "base", _checked(self.base))


@dataclass(frozen=True)
class DetailOnly:
    """A predicate over the detail row alone."""

    sql: str

    def __post_init__(self):
        object.__setattr__(self, "sql", _checked(self.sql))


@dataclass(frozen=True)
class BaseOnly:
    """A predicate over the base row alone."""

    sql: str

    def __post_init__(self):
        object.__setattr__(self, "sql", _checked(self.sql))


class AnyCondition:
    """keys: detail expressions it reads; bases: base expressions; sql(): the condition over given names for both."""

    keys: tuple[str, ...]
    bases: tuple[str, ...]
    detail_only: tuple[str, ...] = ()
    base_only: tuple[str, ...] = ()

    def sql(self, k: Mapping[str, str], b: Mapping[str, str]) -> str:
        raise NotImplementedError

    @property
    def links(self) -> tuple[Comparison, ...] | None:
        """Its comparisons if it is a conjunction of nothing else (apart from one-sided predicates)."""
        return None


def _unique(xs) -> tuple[str, ...]:
    return tuple(dict.fromkeys(xs))


class Condition(AnyCondition):
    """A conjunction. Without parts it is TRUE."""

    def __init__(self, *parts: Comparison | DetailOnly | BaseOnly):
        self.parts = parts
        self.comparisons = tuple(p for p in parts if isinstance(p, Comparison))
        self.detail_only = tuple(p.sql for p in parts if isinstance(p, DetailOnly))
        self.base_only = tuple(p.sql for p in parts if isinstance(p, BaseOnly))
        self.keys = _unique(c.detail for c in self.comparisons)
        self.bases = _unique([*(c.base for c in self.comparisons), *self.base_only])

    @property
    def links(self):
        return self.comparisons

    def sql(self, k, b):
        return " AND ".join([*(f"{k[c.detail]} {c.op} {b[c.base]}" for c in self.comparisons), *(b[s] for s in self.base_only)]) or "TRUE"

    def __repr__(self):
        return " AND ".join([*(f"r:{c.detail} {c.op} b:{c.base}" for c in self.comparisons), *self.detail_only, *self.base_only]) or "TRUE"


class AnyOf(AnyCondition):
    """A disjunction of conjunctions; one-sided predicates become keys of their side."""

    def __init__(self, *options: Condition):
        self.options = options
        self.keys = _unique(x for o in options for x in (*o.keys, *o.detail_only))
        self.bases = _unique(x for o in options for x in o.bases)

    def sql(self, k, b):
        return " OR ".join("(" + " AND ".join([o.sql(k, b), *(k[d] for d in o.detail_only)]) + ")" for o in self.options) or "FALSE"

    def __repr__(self):
        return " OR ".join(f"({o})" for o in self.options)


class RawCondition(AnyCondition):
    """Any SQL predicate whose columns are written with the side's alias; the keys are the detail columns in it."""

    def __init__(self, text: str, detail_alias: str = "r", base_alias: str = "b"):
        self.text, self.aliases = _checked(text), (detail_alias, base_alias)
        self.keys = _unique(self._columns(detail_alias))
        self.bases = _unique(self._columns(base_alias))

    def _columns(self, alias: str) -> list[str]:
        outside = _STRING.split(self.text)[::2]
        return [m for part in outside for m in re.findall(rf"(?<![\w.`]){alias}\.(`[^`]+`|\w+)", part)]

    def sql(self, k, b):
        out = []
        for i, part in enumerate(_STRING.split(self.text)):
            if i % 2 == 0:
                for alias, names in zip(self.aliases, (k, b)):
                    part = re.sub(rf"(?<![\w.`]){alias}\.(`[^`]+`|\w+)", lambda m, names=names: names[m[1]], part)
            out.append(part)
        return "".join(out)

    def __repr__(self):
        return self.text


TRUE = Condition()


@dataclass(frozen=True)
class AggregateSpec:
    """One aggregate: function, name of the result column, argument, condition; `where`: a predicate over the detail row alone."""

    func: str
    alias: str
    arg: str | None = None
    cond: AnyCondition = TRUE
    where: str | None = None
    arg2: str | None = None
    param: float | None = None

    def filters(self) -> tuple[str, ...]:
        return (*self.cond.detail_only, *((self.where,) if self.where else ()))


def validate(specs: list[AggregateSpec], base_columns: list[str], detail_columns: list[str], known: set[str]) -> None:
    """Raise ConditionError for names that clash, unknown functions and columns that a raw condition can't find."""
    seen: set[str] = set()
    for s in specs:
        if s.alias.lower() in seen:
            raise ConditionError(f"two aggregates are named {s.alias}")
        if s.alias.lower() in {c.lower() for c in base_columns}:
            raise ConditionError(f"{s.alias} is a column of the base table")
        if s.func not in known:
            raise ConditionError(f"unknown aggregate {s.func}")
        seen.add(s.alias.lower())
        if isinstance(s.cond, RawCondition):
            for side, wanted, have in (("detail", s.cond.keys, detail_columns), ("base", s.cond.bases, base_columns)):
                if missing := [c for c in wanted if c.strip("`").lower() not in {h.lower() for h in have}]:
                    raise ConditionError(f"the {side} table has no column {missing[0]}")
