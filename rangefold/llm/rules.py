"""Quality rules: ordered threshold conjunctions learned by sequential covering, applied as one Spark expression."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame, functions as F

from rangefold.llm.quality import labelled_stats
from rangefold.llm.textstats import STATS, with_stats

#: name -> (count, count it is divided by, at least 1; None: the count itself).
RATIOS: dict[str, tuple[str, str | None]] = {
    "words": ("n_words", None), "word_length": ("word_chars", "n_words"), "symbols_per_word": ("n_symbols", "n_words"), "bangs_per_word": ("n_bangs", "n_words"),
    "pipes_per_word": ("n_pipes", "n_words"), "upper_per_char": ("n_upper", "word_chars"), "digits_per_char": ("n_digits", "word_chars"), "stops_per_word": ("n_stops", "n_words"),
    "other_per_word": ("n_other_ascii", "n_words"), "distinct_words": ("n_distinct_words", "n_words"), "top_word": ("n_top_word", "n_words"), "repeat_words": ("n_repeat_words", "n_words"),
    "dup_lines": ("n_dup_lines", "n_lines"), "words_per_line": ("n_words", "n_lines"), "long_words": ("n_long_words", "n_distinct_words"),
}
#: Labelled rows read at most; thresholds tried for a ratio; conditions of a rule, rules of a list at most.
SAMPLE, THRESHOLDS, CONDITIONS, RULES = 20_000, 48, 4, 16
#: A rule stays only with this share of the unwanted label among the pruning rows that it covers.
PRECISION = 0.9


@dataclass(frozen=True)
class Test:
    ratio: str
    above: bool
    threshold: float

    def holds(self, x: dict[str, np.ndarray]) -> np.ndarray:
        return x[self.ratio] > self.threshold if self.above else x[self.ratio] <= self.threshold

    def column(self) -> Column:
        a, b = RATIOS[self.ratio]
        value = F.col(a).cast("double") if b is None else F.col(a).cast("double") / F.greatest(F.col(b), F.lit(1))
        return value > F.lit(self.threshold) if self.above else value <= F.lit(self.threshold)

    def __str__(self):
        return f"{self.ratio} {'>' if self.above else '<='} {self.threshold:g}"


Rule = tuple[Test, ...]


def ratios(stats: np.ndarray) -> dict[str, np.ndarray]:
    s = {k: stats[:, i].astype(float) for i, k in enumerate(STATS)}
    return {k: s[a] if b is None else s[a] / np.maximum(s[b], 1) for k, (a, b) in RATIOS.items()}


def covers(rule: Rule, x: dict[str, np.ndarray], n: int) -> np.ndarray:
    held = np.ones(n, bool)
    for t in rule:
        held &= t.holds(x)
    return held


def grow(x: dict[str, np.ndarray], bad: np.ndarray, active: np.ndarray) -> Rule:
    """Add the condition of highest information gain until no wanted row is covered."""
    rule: Rule = ()
    held = active.copy()
    while len(rule) < CONDITIONS and (held & ~bad).any():
        p, n = (held & bad).sum(), (held & ~bad).sum()
        if not p:
            break
        before, best, most = np.log2(p / (p + n)), None, 1e-9
        for name, v in x.items():
            seen = np.unique(v[held])
            middle = (seen[1:] + seen[:-1]) / 2
            for q in middle[np.unique(np.linspace(0, len(middle) - 1, THRESHOLDS).astype(int))] if len(middle) else ():
                for above in (True, False):
                    now = held & (v > q if above else v <= q)
                    p1, n1 = (now & bad).sum(), (now & ~bad).sum()
                    gain = p1 * (np.log2(p1 / (p1 + n1)) - before) if p1 else 0.0
                    if gain > most:
                        most, best = gain, Test(name, above, float(q))
        if best is None:
            break
        rule += (best,)
        held &= best.holds(x)
    return rule


def prune(rule: Rule, x: dict[str, np.ndarray], bad: np.ndarray, active: np.ndarray) -> tuple[Rule, float]:
    """The prefix of the rule that tells the labels apart best on the pruning rows, and its precision there."""
    best, most = rule, -2.0
    for k in range(len(rule), 0, -1):
        c = covers(rule[:k], x, len(bad)) & active
        p, n = (c & bad).sum(), (c & ~bad).sum()
        worth = (p - n) / (p + n) if p + n else -1.0
        if worth >= most:
            most, best = worth, rule[:k]
    c = covers(best, x, len(bad)) & active
    return best, float((c & bad).sum() / c.sum()) if c.any() else 0.0


def learn(stats: np.ndarray, bad: np.ndarray, seed: int = 7) -> list[Rule]:
    """Ordered rules for the unwanted label. Two thirds of the rows grow rules, the others prune them."""
    x, bad = ratios(stats), bad.astype(bool)
    part = np.random.default_rng(seed).permutation(len(bad)) % 3 != 2
    active, rules = np.ones(len(bad), bool), []
    while len(rules) < RULES and (active & part & bad).sum() >= 2:
        rule = grow(x, bad, active & part)
        if not rule:
            break
        rule, precision = prune(rule, x, bad, active & ~part)
        c = covers(rule, x, len(bad)) & active
        if precision < PRECISION or (c & bad).sum() / max(c.sum(), 1) < PRECISION:
            break
        rules.append(rule)
        active &= ~c
    return rules


def expression(rules: list[Rule]) -> Column:
    """The number of the first rule that holds (from 1), or 0: one ordered conditional expression over STATS."""
    out = None
    for k, rule in enumerate(rules, 1):
        cond = rule[0].column()
        for t in rule[1:]:
            cond = cond & t.column()
        out = F.when(cond, k) if out is None else out.when(cond, k)
    return F.lit(0) if out is None else out.otherwise(0)


def base_failed() -> Column:
    return (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))


def train(docs: DataFrame, labels: DataFrame, usable, label_col: str = "quality", id_col: str = "doc_id", text_col: str = "text", limit: int = SAMPLE) -> list[Rule]:
    """Rules from labelled rows for which `usable` holds and which pass the base checks; no labelled rows: no rules."""
    stats, y = labelled_stats(docs.where(usable), labels.where(usable), label_col, id_col, text_col, limit)
    i = {k: STATS.index(k) for k in ("n_words", "n_repeat_words")}
    rest = (stats[:, i["n_words"]] >= 50) & (2 * stats[:, i["n_repeat_words"]] <= stats[:, i["n_words"]])
    return learn(stats[rest], y[rest] == 0)


def apply(docs: DataFrame, rules: list[Rule], id_col: str = "doc_id", text_col: str = "text", keep: tuple[str, ...] = ()) -> DataFrame:
    """(id, *keep, *STATS, base_failed, rule, kept) for every row; null and empty texts have no words and fail the base checks.

    `rule` is the first rule that holds, 0 if none; `kept` if no base check fails and no rule holds. Repeated rows stay.
    """
    return with_stats(docs, id_col, text_col, keep).withColumn("base_failed", base_failed()).withColumn("rule", expression(rules)).withColumn("kept", ~F.col("base_failed") & (F.col("rule") == 0))
