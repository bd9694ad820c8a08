"""Counts of whole texts, on which quality rules and the quality classifier rest."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame, functions as F

#: All are of type long. Words are runs without ASCII white space.
STATS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_chars_all", "n_lines", "n_distinct_words", "n_top_word", "n_upper", "n_lower", "n_digits", "n_pipes", "n_bangs", "n_stops", "n_other_ascii", "n_wide", "n_long_words")
SYMBOLS = b"#*$%&|<>"


def _classes() -> np.ndarray:
    """Byte value -> which of the counts below it adds to."""
    m = np.zeros((256, 11), np.int64)
    b = np.arange(256)
    upper, lower, digit = (b >= 65) & (b <= 90), (b >= 97) & (b <= 122), (b >= 48) & (b <= 57)
    space = np.isin(b, [9, 10, 11, 12, 13, 32])
    for k, x in enumerate([(b < 128) | (b >= 192), space, np.isin(b, list(SYMBOLS)), upper, lower, digit, b == 124, b == 33, np.isin(b, [44, 46]), (b < 128) & ~(upper | lower | digit | space) & ~np.isin(b, [33, 44, 46, 124]), b >= 192]):
        m[:, k] = x
    return m


CLASSES = _classes()


def repeat_words(ids: np.ndarray, n_distinct: int) -> int:
    """Words in three-word windows that occur at least twice."""
    if len(ids) < 4:
        return 0
    if n_distinct < 1 << 20:
        keys = (ids[:-2] * n_distinct + ids[1:-1]) * n_distinct + ids[2:]
    else:
        pair = np.unique(ids[:-1] * n_distinct + ids[1:], return_inverse=True)[1]
        keys = pair[:-1] * (n_distinct + 1) + ids[2:]
    order = np.argsort(keys, kind="stable")
    same = keys[order][1:] == keys[order][:-1]
    twice = np.zeros(len(keys), bool)
    twice[order[1:]] |= same
    twice[order[:-1]] |= same
    if not twice.any():
        return 0
    inside = np.zeros(len(ids), bool)
    inside[:-2] |= twice
    inside[1:-1] |= twice
    inside[2:] |= twice
    return int(inside.sum())


def stats_of(texts: list[str | None]) -> np.ndarray:
    """A row of STATS for each text; a null text counts as empty."""
    out = np.zeros((len(texts), len(STATS)), np.int64)
    for i, text in enumerate(texts):
        raw = (text or "").encode("utf-8", "replace")
        if not raw:
            continue
        chars, space, symbols, upper, lower, digits, pipes, bangs, stops, other, wide = np.bincount(np.frombuffer(raw, np.uint8), minlength=256) @ CLASSES
        words = raw.split()
        index: dict[bytes, int] = {}
        ids = np.array([index.setdefault(w, len(index)) for w in words], np.int64)
        lines = raw.split(b"\n")
        full = [x for x in lines if x.strip()]
        out[i] = (len(words), chars - space, symbols, len(full) - len(set(full)), repeat_words(ids, len(index)), chars, len(lines), len(index), np.bincount(ids).max() if words else 0, upper, lower, digits, pipes, bangs, stops, other, wide, sum(len(w) > 20 for w in index))
    return out


def with_stats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep: tuple[str, ...] = ()) -> DataFrame:
    """(id, *keep, *STATS) for every row; keep columns must not bear names of STATS."""
    rows = docs.select(F.col(id_col), *keep, F.col(text_col).alias("__text"))
    kinds = dict(rows.dtypes)

    def run(batches: Iterator):
        import pyarrow as pa

        for batch in batches:
            *front, texts = batch.columns
            got = stats_of(texts.to_pylist())
            yield pa.RecordBatch.from_arrays([*front, *(pa.array(got[:, k]) for k in range(len(STATS)))], names=[id_col, *keep, *STATS])

    return rows.mapInArrow(run, ", ".join([*(f"`{c}` {kinds[c]}" for c in (id_col, *keep)), *(f"{s} long" for s in STATS)]))
