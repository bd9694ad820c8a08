"""Benchmark decontamination: shift-table search for many patterns at once over normalised words."""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterator

from pyspark.sql import DataFrame, functions as F

from rangefold.llm.common import tidy, written

#: Words of a window; bytes of benchmark text whose tables one pass holds.
WINDOW, PASS_BYTES = 13, 8 << 20
#: Blocks of the shift table have up to this many bytes; patterns at least LONG bytes long share one table.
BLOCK, LONG = 12, 32
#: Lower case for A-Z, and a space for every ASCII byte that is no digit or letter.
NORMAL = bytes(b + 32 if 65 <= b <= 90 else b if 48 <= b <= 57 or 97 <= b <= 122 or b >= 128 else 32 for b in range(256))


def normal_words(text: str | None) -> list[bytes]:
    return (text or "").encode("utf-8", "replace").translate(NORMAL).split()


def windows(words: list[bytes], size: int = WINDOW) -> set[bytes]:
    """Each window as bytes with a space on both sides, so that matches are of whole words."""
    return {b" " + b" ".join(words[i : i + size]) + b" " for i in range(max(1, len(words) - size + 1))} if words else set()


class ShiftTable:
    """Search of patterns of similar lengths: a block's shift says how far the search may jump."""

    def __init__(self, patterns: list[bytes]):
        m = self.least = min(map(len, patterns))
        b = self.block = max(1, min(BLOCK, m // 3))
        self.far = m - b + 1
        shift: dict[bytes, int] = {}
        bucket = defaultdict(list)
        for p in patterns:
            for end in range(b, m + 1):
                k = p[end - b : end]
                shift[k] = min(shift.get(k, self.far), m - end)
            bucket[p[m - b : m]].append(p)
        self.shift, self.bucket = shift, dict(bucket)

    def find(self, text: bytes) -> list[tuple[int, bytes]]:
        """All occurrences, overlapping ones too, by place."""
        out, b, m, far, shift, n, end = [], self.block, self.least, self.far, self.shift.get, len(text), self.least
        while end <= n:
            jump = shift(text[end - b : end], far)
            if jump:
                end += jump
                continue
            at = end - m
            out += [(at, p) for p in self.bucket[text[end - b : end]] if text.startswith(p, at)]
            end += 1
        return out


def tables(patterns: dict[bytes, set]) -> list[ShiftTable]:
    classes = defaultdict(list)
    for p in patterns:
        classes[min(len(p).bit_length(), LONG.bit_length())].append(p)
    return [ShiftTable(ps) for ps in classes.values()]


def covered(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """The union of word spans as disjoint spans in order."""
    out: list[tuple[int, int]] = []
    for a, z in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1] = (out[-1][0], max(z, out[-1][1]))
        else:
            out.append((a, z))
    return out


def hits(text: str | None, search: list[ShiftTable], patterns: dict[bytes, set]) -> tuple[int, list[tuple[int, int]], set]:
    """Number of words, word spans inside occurrences, and the items that these belong to."""
    words = normal_words(text)
    flat = b" " + b" ".join(words) + b" "
    spans, items = [], set()
    found = sorted(x for t in search for x in t.find(flat))
    seen = at = 0
    for place, p in found:
        seen += flat.count(b" ", at, place)
        at = place
        spans.append((seen, seen + p.count(b" ") - 1))
        items |= patterns[p]
    return len(words), covered(spans), items


def decontaminate(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep: tuple[str, ...] = (), item_col: str = "item_id", item_text_col: str = "text", window: int = WINDOW, pass_bytes: int = PASS_BYTES) -> DataFrame:
    """(id, *keep, n_words, n_hit, n_items, items, spans, contaminated) for every row of `docs`; `items` are ids as strings, sorted.

    A word is hit if it lies in an occurrence of a window of an item (`window` words; all words of a shorter item). A text is
    contaminated if at least one word, and at least a twentieth of its words, are hit. Null and empty texts have no words, so
    nothing hits them; items without words have no windows, a null item id counts as ''. Repeated rows stay; keep columns must
    not bear the names above. The benchmark is searched in passes over at most about `pass_bytes` of its text (one item is never
    split), each pass a narrow map; between passes the rows are written to the shared folder.
    """
    spark = docs.sparkSession
    items = benchmark.select(F.coalesce(F.col(item_col).cast("string"), F.lit("")).alias("i"), F.col(item_text_col).alias("t"))
    total = items.agg(F.sum(F.octet_length("t"))).first()[0] or 0
    passes = -(-total // pass_bytes) or 1
    rows = docs.select(F.col(id_col), *keep, F.col(text_col).alias("__text"), F.array().cast("array<bigint>").alias("__spans"), F.array().cast("array<string>").alias("__items"))
    kinds, names = dict(rows.dtypes), [id_col, *keep]
    head = ", ".join(f"`{c}` {kinds[c]}" for c in names)
    for k in range(passes):
        part = (items if passes == 1 else items.where(F.pmod(F.xxhash64("i", "t"), F.lit(passes)) == k)).collect()
        patterns: dict[bytes, set] = defaultdict(set)
        for r in part:
            for w in windows(normal_words(r.t), window):
                patterns[w].add(r.i)
        held, last = spark.sparkContext.broadcast(dict(patterns)), k == passes - 1

        def run(batches: Iterator, held=held, last=last):
            import pyarrow as pa

            patterns = held.value
            search = tables(patterns)
            for batch in batches:
                *front, texts, old_spans, old_items = batch.columns
                out = []
                for text, spans, named in zip(texts.to_pylist(), old_spans.to_pylist(), old_items.to_pylist()):
                    n, new, more = hits(text, search, patterns)
                    out.append((n, covered([*zip(spans[::2], spans[1::2]), *new]), sorted({*named, *more})))
                flat = pa.array([[x for s in o[1] for x in s] for o in out], pa.list_(pa.int64()))
                named = pa.array([o[2] for o in out], pa.list_(pa.string()))
                if not last:
                    yield pa.RecordBatch.from_arrays([*front, texts, flat, named], names=[*names, "__text", "__spans", "__items"])
                    continue
                hit = [sum(z - a for a, z in o[1]) for o in out]
                cols = [pa.array([o[0] for o in out], pa.int64()), pa.array(hit, pa.int64()), pa.array([len(o[2]) for o in out], pa.int64()), named, flat, pa.array([h > 0 and 20 * h >= o[0] for h, o in zip(hit, out)], pa.bool_())]
                yield pa.RecordBatch.from_arrays([*front, *cols], names=[*names, "n_words", "n_hit", "n_items", "items", "spans", "contaminated"])

        if last:
            return rows.mapInArrow(tidy(run), f"{head}, n_words long, n_hit long, n_items long, items array<string>, spans array<long>, contaminated boolean")
        rows = written(rows.mapInArrow(tidy(run), f"{head}, __text string, __spans array<long>, __items array<string>"))
    raise AssertionError
