"""Burrows-Wheeler transforms of sets of short strings, and their merging by interleave refinement."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np


@dataclass
class Shard:
    """Strings with an end mark (symbol 0) after each: symbols, order of the suffixes, and the symbol before each suffix."""

    order: np.ndarray
    last: np.ndarray


def build(symbols: np.ndarray) -> Shard:
    """Transform of one shard. `symbols`: bytes + 1, each string followed by 0. Ranks of prefixes are doubled in length until
    all suffixes, which end at their end mark, differ; end marks rank by their strings' order."""
    n = len(symbols)
    ends = symbols == 0
    rank = symbols.astype(np.int64) + int(ends.sum())
    rank[ends] = np.arange(int(ends.sum()))
    width = 1
    order = np.argsort(rank)
    while True:
        sorted_rank = rank[order]
        new = np.empty(n, np.int64)
        new[order] = np.cumsum(np.append(0, sorted_rank[1:] != sorted_rank[:-1]))
        if n == 0 or new[order[-1]] == n - 1:
            break
        after = np.zeros(n, np.int64)
        after[: n - width] = new[width:] + 1 if n > width else 0
        rank = new * (n + 1) + after
        order = np.argsort(rank)
        width *= 2
    return Shard(order, symbols[order - 1] if n else symbols)


def merge(shards: list[Shard], depth: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Merge transforms: (which, place, common) for all suffixes in the order of their first `depth` symbols.

    which: the shard; place: the suffix's start in it; common: the length of the prefix that a suffix shares with the one before it,
    `depth` at most. Each round deals the interleave of the shards out again by the symbols of the transforms, which sorts suffixes by
    one symbol more; no suffix is compared or sorted anew. Where an interval of equal prefixes splits stays where it is, so the round
    in which it splits is the length of the common prefix there.
    """
    kind = np.uint8 if len(shards) <= 256 else np.uint16 if len(shards) <= 1 << 16 else np.int64
    last = np.concatenate([s.last for s in shards])
    which = np.repeat(np.arange(len(shards), dtype=kind), [len(s.last) for s in shards])
    block, common = np.zeros(len(last), np.int32), np.full(len(last), depth, np.int32)
    common[:1] = 0
    symbol, new = np.empty_like(last), np.zeros(len(last), bool)
    found = 1
    for h in range(depth):
        symbol[np.argsort(which, kind="stable")] = last
        deal = np.argsort(symbol, kind="stable")
        which, dealt, old = which[deal], symbol[deal], block[deal]
        np.not_equal(old[1:], old[:-1], out=new[1:])
        new[1:] |= dealt[1:] != dealt[:-1]
        common[new & (common == depth)] = h
        block = np.cumsum(new, dtype=np.int32)
        before, found = found, int(block[-1]) + 1 if len(block) else 0
        if h and found == before:
            break  # nothing is told apart any more, so further rounds change nothing
    place = np.empty(len(last), np.int64)
    place[np.argsort(which, kind="stable")] = np.concatenate([s.order for s in shards])
    return which.astype(np.int64), place, common


def intervals(common: np.ndarray, depth: int) -> np.ndarray:
    """(m, 2): where suffixes that share their first `depth` symbols begin and end in the merged order; those alone are left out."""
    edge = np.diff(np.concatenate([[False], common >= depth, [False]]).astype(np.int8))
    return np.stack([np.flatnonzero(edge == 1) - 1, np.flatnonzero(edge == -1)], 1)


def repeated(strings: list[bytes], counts: np.ndarray, firsts: np.ndarray, depth: int, shard_bytes: int = 1 << 16) -> list[np.ndarray]:
    """For each string, which of its first `counts` starts begin a substring of `depth` bytes that has an earlier place.

    Read off the merged transforms' intervals of common prefixes. `firsts`: a sortable pair (document, start) for each string; a substring's place is that plus its offset.
    """
    lengths = np.array([len(s) for s in strings], np.int64)
    shards, bases, lo = [], [], 0
    while lo < len(strings):
        hi, size = lo, 0
        while hi < len(strings) and (hi == lo or size + lengths[hi] < shard_bytes):
            size += lengths[hi]
            hi += 1
        raw = np.frombuffer(b"".join(strings[lo:hi]), np.uint8).astype(np.uint16) + 1  # UTF-8 has no byte 255, so one byte is enough
        shards.append(build(np.insert(raw if len(raw) and raw.max() > 255 else raw.astype(np.uint8), np.cumsum(lengths[lo:hi]), 0)))
        bases.append(int(lengths[:lo].sum()) + lo)
        lo = hi
    which, place, common = merge(shards, depth)
    held = intervals(common, depth)
    block = np.repeat(np.arange(len(held)), held[:, 1] - held[:, 0])
    chosen = np.repeat(held[:, 0] - np.cumsum(held[:, 1] - held[:, 0]) + held[:, 1] - held[:, 0], held[:, 1] - held[:, 0]) + np.arange(len(block))
    at = place[chosen] + np.array(bases)[which[chosen]]
    begins = np.cumsum(lengths + 1) - lengths - 1
    of = np.repeat(np.arange(len(strings)), lengths + 1)
    owner = of[at]
    offset = at - begins[owner]
    real = offset < np.asarray(counts)[owner]
    owner, offset, block = owner[real], offset[real], block[real]
    firsts = np.asarray(firsts)
    order = np.lexsort((firsts[owner, 1] + offset, firsts[owner, 0], block))
    owner, offset, block = owner[order], offset[order], block[order]
    later = np.append(False, block[1:] == block[:-1]) if len(block) else np.zeros(0, bool)
    starts = np.cumsum(np.asarray(counts, np.int64)) - np.asarray(counts, np.int64)
    flags = np.zeros(int(np.sum(counts)), bool)
    flags[starts[owner[later]] + offset[later]] = True
    return np.split(flags, starts[1:])
