"""Language identification by cross-parsing against suffix automata of labelled text."""

from __future__ import annotations

import random
from collections.abc import Iterator
from functools import cache

import numpy as np
from pyspark.sql import DataFrame, functions as F

from rangefold.llm.common import tidy

#: Bounds of the training sample for each language: documents, characters of the stretch that one document gives, characters in all.
SAMPLE_DOCS, STRETCH, SAMPLE_CHARS = 400, 400, 48_000
#: Symbols of a text that are parsed side by side; characters of texts that are worked on at a time.
BLOCK, CHUNK = 1024, 1_000_000
UNKNOWN = "und"


@cache
def folding() -> tuple[np.ndarray, np.ndarray]:
    """For each code point: whether it is a letter; its lower-case code point, and a space for all that is no letter."""
    chars = [chr(i) for i in range(0x110000)]
    return np.array([c.isalpha() for c in chars]), np.array([ord(c.lower()[0]) if c.isalpha() else 32 for c in chars], np.uint32)


def automaton(text: np.ndarray) -> list[dict[int, int]]:
    """The suffix automaton of a symbol sequence: for each state its ways, symbol -> state; state 0 is the root."""
    go: list[dict] = [{}]
    link, length, last = [-1], [0], 0
    for c in text.tolist():
        new = len(go)
        go.append({})
        link.append(0)
        length.append(length[last] + 1)
        p = last
        while p >= 0 and c not in go[p]:
            go[p][c] = new
            p = link[p]
        if p >= 0:
            q = go[p][c]
            if length[q] == length[p] + 1:
                link[new] = q
            else:
                twin = len(go)
                go.append(dict(go[q]))
                link.append(link[q])
                length.append(length[p] + 1)
                link[q] = link[new] = twin
                while p >= 0 and go[p].get(c) == q:
                    go[p][c] = twin
                    p = link[p]
        last = new
    return go


def interleaved(go: list[dict[int, int]], symbols: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(base, owner, to): the way of state s with symbol c stands at base[s] + c, if owner there is s. All states share one row of
    slots, at most half full, whatever the alphabet, so that the size goes with the number of ways. A last state has no ways."""
    size = 2 * sum(map(len, go)) + 2 * symbols
    owner, to, base = [-1] * (size + 2 * symbols), [0] * (size + 2 * symbols), [0] * (len(go) + 1)
    draw = random.Random(1).randrange
    for s in sorted(range(len(go)), key=lambda s: -len(go[s])):
        ways = go[s]
        if not ways:
            break  # base 0: the first `symbols` slots belong to nobody
        at = symbols + draw(size)
        while any(owner[at + c] >= 0 for c in ways):
            at = symbols + draw(size)
        base[s] = at
        for c, t in ways.items():
            owner[at + c], to[at + c] = s, t
    return np.array(base, np.int32), np.array(owner, np.int32), np.array(to, np.int32)


class CrossParser:
    """Automata of all languages, the number of phrases that each needs for a text, and how many it needs for its own."""

    def __init__(self, samples: dict[str, str], rated: bool = True):
        self.names = sorted(samples)
        letter, low = folding()
        points = {n: low[np.frombuffer(samples[n].encode("utf-32-le", "replace"), np.uint32)] for n in self.names}
        seen = np.unique(np.concatenate([*points.values(), np.array([32], np.uint32)]))
        symbol = np.zeros(0x110000, np.int32)  # 0: a letter that no sample has
        symbol[seen] = np.arange(1, len(seen) + 1)
        self.symbol, self.letter = symbol[low], letter
        bases, owners, tos, starts = [], [], [], []
        states = slots = 0
        for n in self.names:
            go = automaton(symbol[points[n]])
            base, owner, to = interleaved(go, len(seen) + 1)
            first = np.full(len(seen) + 1, len(go), np.int32)  # the state after a phrase's first symbol; the last state if there is none
            for c, t in go[0].items():
                first[c] = t
            bases.append(base + slots)
            owners.append(np.where(owner >= 0, owner + states, -1))
            tos.append(to + states)
            starts.append(first + states)
            states, slots = states + len(base), slots + len(owner)
        join = lambda x: np.concatenate(x).astype(np.int32) if x else np.zeros(0, np.int32)
        self.base, self.owner, self.to = join(bases), join(owners), join(tos)
        self.first = np.stack(starts).astype(np.int32) if starts else np.zeros((0, 1), np.int32)
        self.dead = np.cumsum([len(b) for b in bases]) - 1
        self.rate = self._rates(samples) if rated else np.ones(len(self.names))

    def _rates(self, samples: dict[str, str]) -> np.ndarray:
        """Phrases for a symbol of a language's own text: each half of its sample parsed by the other, so that a language with a
        poorer sample is not held to need more."""
        half = {n: (s[: len(s) // 2], s[len(s) // 2 :]) for n, s in samples.items()}
        out = np.zeros(len(self.names))
        for k in (0, 1):
            p = CrossParser({n: h[k] for n, h in half.items()}, rated=False)
            texts = [half[n][1 - k] for n in self.names]
            found = p.phrases(texts)[0] if texts else np.zeros((0, 0))
            out += [found[i, i] / max(len(t), 1) / 2 for i, t in enumerate(texts)]
        return np.where(out > 0, out, 1.0)

    def _step(self, which: np.ndarray, state: np.ndarray, s: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The next states, and where a new phrase begins."""
        slot = self.base[state] + s
        new = self.owner[slot] != state
        return np.where(new, self.first[which, s], self.to[slot]), new

    def phrases(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """For each text the number of greedy phrases by language, and of letters.

        Texts are parsed in blocks side by side. A block first begins a phrase of its own; then the last phrase of the block before is
        carried on into it until a phrase begins at the same symbol in both, from where on they agree. So blocks change no count.
        """
        parts = [np.frombuffer(t.encode("utf-32-le", "replace"), np.uint32) for t in texts]
        sizes = np.array([len(p) for p in parts], np.int64)
        points = np.concatenate(parts) if parts else np.zeros(0, np.uint32)
        ends = np.append(0, np.cumsum(self.letter[points]))
        letters = ends[np.cumsum(sizes)] - ends[np.cumsum(sizes) - sizes] if len(sizes) else sizes
        symbols = self.symbol[points]
        count, k = -(-sizes // BLOCK), len(self.names)
        owner = np.repeat(np.arange(len(texts)), count)
        nth = np.arange(len(owner)) - np.repeat(np.cumsum(count) - count, count)
        start = (np.cumsum(sizes) - sizes)[owner] + nth * BLOCK
        length = np.minimum(sizes[owner] - nth * BLOCK, BLOCK)
        m = len(owner)
        order = np.argsort(-length, kind="stable")
        active = m - np.searchsorted(length[order][::-1], np.arange(BLOCK), side="right")
        begins = np.zeros((k, len(symbols)), bool)
        state = np.repeat(self.dead[:, None], m, 1) if k else np.zeros((0, m), np.int64)
        language = np.arange(k)[:, None]
        for t in range(int(length.max()) if m and k else 0):
            at = order[: active[t]]
            where = start[at] + t
            state[:, at], begins[:, where] = self._step(language, state[:, at], symbols[where][None, :])
        sums = np.zeros((k, len(symbols) + 1), np.int32)
        np.cumsum(begins, axis=1, out=sums[:, 1:])
        change = np.zeros((k, m), np.int64)
        todo = [np.tile(np.flatnonzero(nth > 0), k), np.repeat(np.arange(k), int((nth > 0).sum()))]
        while len(todo[0]):
            block, which = todo
            now, alive, more = state[which, block - 1], np.arange(len(block)), np.zeros(len(block), np.int64)
            agreed = np.full(len(block), -1)
            for t in range(BLOCK):
                alive = alive[t < length[block[alive]]]
                if not len(alive):
                    break
                where = start[block[alive]] + t
                now[alive], new = self._step(which[alive], now[alive], symbols[where])
                more[alive] += new
                both = new & begins[which[alive], where]
                agreed[alive[both]] = t
                alive = alive[~both]
            end = np.where(agreed >= 0, agreed + 1, length[block])
            change[which, block] = more - (sums[which, start[block] + end] - sums[which, start[block]])
            # a block that was carried through to its end hands its state on
            other = np.flatnonzero((agreed < 0) & (now != state[which, block]))
            state[which[other], block[other]] = now[other]
            other = other[(block[other] + 1 < m)]
            other = other[nth[block[other] + 1] > 0]
            todo = [block[other] + 1, which[other]]
        total = sums[:, start + length] - sums[:, start] + change if m else np.zeros((k, 0))
        return np.stack([np.bincount(owner, weights=f, minlength=len(texts)) for f in total], 1) if k else np.zeros((len(texts), 0)), letters

    def predict(self, texts: list[str]) -> list[tuple[str, float]]:
        n, letters = self.phrases(texts)
        out = []
        for row, m in zip(n / self.rate, letters):
            if not m or not len(row):
                out.append((UNKNOWN, 0.0))
                continue
            best = int(np.argmin(row))
            out.append((self.names[best], float(1 / np.exp(-np.minimum((row - row[best]) * self.rate[best] * 0.5, 700)).sum())))
        return out


def training_text(docs: DataFrame, id_col: str, text_col: str, label_col: str, usable) -> dict[str, str]:
    """A bounded sample of labelled text by language: stretches at hashed places of documents that a hash of the id chooses among
    all labelled rows (at most SAMPLE_DOCS about, STRETCH characters each, SAMPLE_CHARS together)."""
    rows = docs.where(usable & F.col(label_col).isNotNull() & F.col(text_col).isNotNull())
    counts = {r[0]: r[1] for r in rows.groupBy(label_col).count().collect()}
    if not counts:
        return {}
    share = F.coalesce(*[F.when(F.col(label_col) == k, F.lit(min(1.0, SAMPLE_DOCS / n))) for k, n in sorted(counts.items())])
    h = F.pmod(F.xxhash64(F.col(id_col).cast("string")), F.lit(1 << 30))
    at = F.pmod(F.xxhash64(F.col(id_col).cast("string"), F.lit("place")), F.greatest(F.length(text_col) - STRETCH + 1, F.lit(1))).cast("int") + 1
    picked = rows.where(h < share * (1 << 30)).select(h.alias("h"), label_col, F.substring(F.col(text_col), at, F.lit(STRETCH))).toLocalIterator()
    by: dict[str, list] = {k: [] for k in counts}
    for r in picked:
        if len(by[r[1]]) < 2 * SAMPLE_DOCS:  # more only if many rows share an id
            by[r[1]].append((r[0], r[2]))
    return {k: "\n".join(t for _, t in sorted(v))[:SAMPLE_CHARS] for k, v in by.items() if v}


def identify(docs: DataFrame, samples: dict[str, str], id_col: str = "doc_id", text_col: str = "text", keep: tuple[str, ...] = ()) -> DataFrame:
    """(id, *keep, lang_pred, score) for every row; the prediction reads the text alone.

    `samples`: labelled text by language, as training_text() gives it; their automata are built once, here, and sent out. Each
    language's phrases are divided by those that it needs for a symbol of its own held-out text; the fewest win, ties going to the
    first name; the score is the winner's share among all, falling off with phrases above the best. `und` with score 0 if the text is
    null, empty or has no letter, or if nothing was labelled. Repeated rows stay.
    """
    rows = docs.select(F.col(id_col), *keep, F.col(text_col).alias("__text"))
    kinds = dict(rows.dtypes)
    schema = ", ".join([f"`{c}` {kinds[c]}" for c in (id_col, *keep)]) + ", lang_pred string, score double"
    held = docs.sparkSession.sparkContext.broadcast(CrossParser(samples))

    def run(batches: Iterator):
        import pyarrow as pa
        import pyarrow.compute as pc

        model = held.value
        for batch in batches:
            column, got, lo = batch.column(batch.num_columns - 1), [], 0
            sizes = np.append(0, np.cumsum(pc.binary_length(column).fill_null(0).to_numpy(zero_copy_only=False)))
            while lo < len(column):
                hi = min(len(column), max(lo + 1, int(np.searchsorted(sizes, sizes[lo] + CHUNK, side="right")) - 1))
                got += model.predict([t or "" for t in column.slice(lo, hi - lo).to_pylist()])
                lo = hi
            cols = [*batch.columns[:-1], pa.array([g[0] for g in got], pa.string()), pa.array([g[1] for g in got], pa.float64())]
            yield pa.RecordBatch.from_arrays(cols, names=[id_col, *keep, "lang_pred", "score"])

    return rows.mapInArrow(tidy(run), schema)
