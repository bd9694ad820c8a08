"""Conditions from text, and SQL text of a whole evaluation."""

from __future__ import annotations

import re

from rangefold.model import FLIPPED, AggregateSpec, AnyCondition, AnyOf, BaseOnly, Comparison, Condition, DetailOnly, RawCondition

_COMPARE = re.compile(r"(<=>|<=|>=|<>|!=|==|=|<|>)")


def _split(text: str, word: str) -> list[str]:
    """Split at a keyword outside parentheses and strings."""
    out, depth, quote, last, i = [], 0, "", 0, 0
    while i < len(text):
        c = text[i]
        if quote:
            quote = "" if c == quote else quote
        elif c in "'`":
            quote = c
        elif c in "()":
            depth += 1 if c == "(" else -1
        elif not depth and (m := re.compile(rf"\b{word}\b", re.I).match(text, i)) and (i == 0 or not text[i - 1].isalnum()):
            out.append(text[last:i])
            i = last = m.end()
            continue
        i += 1
    return [*out, text[last:]]


def _sides(text: str, r: str, b: str) -> set[str]:
    bare = re.sub(r"'[^']*'", "", text)
    return {name for name, alias in (("r", r), ("b", b)) if re.search(rf"(?<![\w.`]){alias}\.", bare)}


def _bare(text: str, alias: str) -> str:
    return re.sub(rf"(?<![\w.`]){alias}\.", "", text).strip()


def parse_condition(text: str, detail_alias: str = "r", base_alias: str = "b") -> AnyCondition:
    """A condition such as "r.d <= b.d AND r.u = b.u". What is no conjunction (or disjunction of such) stays as raw SQL."""
    text = re.sub(r"((?:\w|\.|`)+)\s+between\s+((?:\w|\.|`|\+|-|\s(?!and\b))+?)\s+and\s+((?:\w|\.|`|[+-]|\s(?!(?:and|or)\b))+)", r"\1 >= \2 AND \1 <= \3", text.strip(), flags=re.I)
    while text.startswith("(") and text.endswith(")") and len(_split(text[1:-1], "zzz")) == 1 and _balanced(text[1:-1]):
        text = text[1:-1].strip()
    options = _split(text, "or")
    if len(options) > 1:
        parts = [parse_condition(o, detail_alias, base_alias) for o in options]
        return AnyOf(*parts) if all(isinstance(p, Condition) for p in parts) else RawCondition(text, detail_alias, base_alias)
    if text.upper() == "TRUE":
        return Condition()
    parts = []
    for conjunct in _split(text, "and"):
        conjunct = conjunct.strip()
        sides = _sides(conjunct, detail_alias, base_alias)
        if sides == {"r"}:
            parts.append(DetailOnly(_bare(conjunct, detail_alias)))
        elif sides == {"b"} or not sides:
            parts.append(BaseOnly(_bare(conjunct, base_alias)))
        else:
            pieces = _COMPARE.split(conjunct)
            ends = [_sides(pieces[0], detail_alias, base_alias), _sides(pieces[-1], detail_alias, base_alias)]
            if len(pieces) != 3 or ends not in ([{"r"}, {"b"}], [{"b"}, {"r"}]) or not all(map(_balanced, pieces[::2])):
                return RawCondition(text, detail_alias, base_alias)
            op = {"==": "=", "!=": "<>"}.get(pieces[1], pieces[1])
            left, right = (pieces[0], pieces[2]) if ends[0] == {"r"} else (pieces[2], pieces[0])
            parts.append(Comparison(_bare(left, detail_alias), op if ends[0] == {"r"} else FLIPPED[op], _bare(right, base_alias)))
    return Condition(*parts)


def _balanced(text: str) -> bool:
    depth = 0
    for c in text:
        depth += (c == "(") - (c == ")")
        if depth < 0:
            return False
    return depth == 0


_PLAIN = {"count_star": ("count(*)", "sum"), "count": ("count({a})", "sum"), "sum": ("sum({a})", "sum"), "min": ("min({a})", "min"), "max": ("max({a})", "max")}


def to_sql(base_view: str, detail_view: str, specs: list[AggregateSpec], strategy: str = "merged") -> str:
    """SQL over two views for COUNT, SUM, MIN and MAX aggregates: 'direct' states the definition by scalar subqueries, 'merged' groups
    the detail rows by each distinct set of keys once and folds under the original conditions. Keys are expressions over detail columns."""
    if any(s.func not in _PLAIN for s in specs):
        raise ValueError("only count, sum, min and max can be written as SQL")
    at = lambda name, xs: {x: f"{name}.`{x}`" if re.fullmatch(r"\w+", x) else f"({x})" for x in xs}
    if strategy == "direct":
        cells = []
        for s in specs:
            where = " AND ".join([f"({s.cond.sql(at('r', s.cond.keys), at('b', s.cond.bases))})", *(f"({f})" for f in s.filters())])
            cells.append(f"(SELECT {_PLAIN[s.func][0].format(a=s.arg)} FROM {detail_view} r WHERE {where}) AS `{s.alias}`")
        return f"SELECT b.*, {', '.join(cells)} FROM {base_view} b"
    parts: dict[tuple, list[AggregateSpec]] = {}
    for s in specs:
        parts.setdefault(tuple(sorted(s.cond.keys)), []).append(s)
    ctes, cells = [], []
    for i, (keys, group) in enumerate(parts.items()):
        named = {k: f"r.k{j}" for j, k in enumerate(keys)}
        values = []
        for s in group:
            guard = " AND ".join(f"({f})" for f in s.filters())
            values.append(f"{_PLAIN[s.func][0].format(a=s.arg)}{f' FILTER (WHERE {guard})' if guard else ''} AS `{s.alias}`")
            total = f"SELECT {_PLAIN[s.func][1]}(r.`{s.alias}`) FROM mid{i} r WHERE {s.cond.sql(named, at('b', s.cond.bases))}"
            cells.append(f"coalesce(({total}), 0) AS `{s.alias}`" if s.func.startswith("count") else f"({total}) AS `{s.alias}`")
        head = [f"{k} AS k{j}" for j, k in enumerate(keys)]
        group_by = f" GROUP BY {', '.join(str(j + 1) for j in range(len(keys)))}" if keys else ""
        ctes.append(f"mid{i} AS (SELECT {', '.join([*head, *values])} FROM {detail_view}{group_by})")
    return f"WITH {', '.join(ctes)} SELECT b.*, {', '.join(cells)} FROM {base_view} b"
