"""Exact removal of repeated substrings: anchored segments, whose Burrows-Wheeler transforms are merged shard by shard."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame, functions as F

from rangefold.llm.bwt import repeated
from rangefold.llm.common import byte_sums, distinct, span_hashes, tidy, utf8_buffers, written
from rangefold.llm.neardup import blocks

#: Bytes of a substring; bytes of the grams among which anchors are chosen; bytes of segments that one group of tasks' rows gets.
LENGTH, GRAM, BUCKET_BYTES = 100, 24, 1 << 20
#: An anchor with more different segments than this is split by the place of the anchor in a substring, first coarsely.
CROWDED, CLASSES = 4096, (13, 1)


def runs(raw: np.ndarray, offsets: np.ndarray, length: int, gram: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(start, n, anchor's place, key): maximal runs of n substrings of one row that share their anchor and the half it lies in.

    A substring's anchor is the first of its grams with the least hash, so equal substrings have equal anchors at equal places. The key
    is a hash of what all substrings of such a run hold: the anchor with half of what surrounds it, before it or after it. By
    the short anchor alone unlike texts meet ever more often as the table grows, by the long key only those that repeat.
    """
    n, span = len(raw) - length + 1, length - gram + 1
    nothing = np.zeros(0, np.int64)
    if n <= 0:
        return nothing, nothing, nothing, nothing.astype(np.uint64)
    at = np.arange(len(raw) - gram + 1)
    sums = byte_sums(raw)
    h = span_hashes(raw, at, at + gram, sums)
    low = (h & ~np.uint64((1 << 22) - 1)) | at.astype(np.uint64)
    have = 1
    while have * 2 <= span:
        low = np.minimum(low[: len(low) - have], low[have:])
        have *= 2
    if span > have:
        low = np.minimum(low[: len(low) - (span - have)], low[span - have :])
    place = (low[:n] & np.uint64((1 << 22) - 1)).astype(np.int64)
    inside = np.zeros(len(raw) + 1, np.int8)  # substrings that end within their row
    size = np.diff(offsets)
    wide = size >= length
    inside[offsets[:-1][wide]] += 1
    inside[offsets[1:][wide] - length + 1] -= 1
    inside = np.cumsum(inside[:n], dtype=np.int8) > 0
    new = np.empty(n, bool)
    new[0] = True
    np.not_equal(place[1:], place[:-1], out=new[1:])
    new[1:] |= ~inside[:-1]
    new[offsets[:-1][wide]] = True
    begin = np.flatnonzero(new & inside)
    stop = np.append(np.flatnonzero(new | ~inside), n)
    size = stop[np.searchsorted(stop, begin, side="right")] - begin
    place, half = place[begin], span // 2
    later = place - half + 1  # from here on, less than half stands before the anchor
    both = (later > begin) & (later < begin + size)
    begin, size = np.append(begin, later[both]), np.append(np.where(both, later - begin, size), (begin + size - later)[both])
    place, later = np.append(place, place[both]), np.append(later, later[both])
    before = begin < later
    return begin, size, place, span_hashes(raw, np.where(before, place - half, place), np.where(before, place + gram, place + length - half + 1), sums)


def _cut(raw: np.ndarray, offsets: np.ndarray) -> Iterator[tuple[int, int]]:
    """Blocks of rows whose bytes can be numbered in 22 bits; a longer row is its own block."""
    return blocks(offsets, 1 << 18)


def row_runs(raw: np.ndarray, offsets: np.ndarray, length: int, gram: int) -> Iterator[tuple[np.ndarray, ...]]:
    """As runs(), with the row, over any number of rows of any length: very long rows in overlapping windows."""
    for lo, hi in _cut(raw, offsets):
        a, z = int(offsets[lo]), int(offsets[hi])
        step = (1 << 22) - length
        for s in range(a, max(z, a + 1), step):
            e = min(z, s + step + length - 1)
            start, n, place, h = runs(raw[s:e], np.clip(offsets[lo : hi + 1] - s, 0, e - s), length, gram)
            row = np.searchsorted(offsets, start + s, side="right") - 1
            yield row, start + s, n, place + s, h
            if e == z:
                break


def _id(rows: DataFrame) -> str:
    return dict(rows.dtypes)["id"]


def anchors(rows: DataFrame, length: int, gram: int, with_id: bool) -> DataFrame:
    """(anchor, n) with counts, or (anchor, id): once for each block of rows (or row)."""

    def run(batches: Iterator):
        import pyarrow as pa

        for batch in batches:
            raw, offsets = utf8_buffers(batch.column(1))
            for row, _, _, _, h in row_runs(raw, offsets, length, gram):
                if with_id:
                    order = np.lexsort((row, h))
                    row, h = row[order], h[order]
                    new = np.append(True, (h[1:] != h[:-1]) | (row[1:] != row[:-1]))[: len(h)]
                    yield pa.RecordBatch.from_arrays([pa.array(h[new].view(np.int64)), batch.column(0).take(pa.array(row[new]))], names=["anchor", "id"])
                else:
                    h, n = np.unique(h, return_counts=True)
                    yield pa.RecordBatch.from_arrays([pa.array(h.view(np.int64)), pa.array(n.astype(np.int64))], names=["anchor", "n"])

    return rows.mapInArrow(tidy(run), f"anchor long, id {_id(rows)}" if with_id else "anchor long, n long")


def unpacked(column, limit: int = 1 << 18) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """Compressed texts in blocks of rows: first row, bytes, offsets."""
    import zstandard

    unpack = zstandard.ZstdDecompressor().decompress
    lo, parts, size = 0, [], 0
    values = column.to_pylist()
    for i, z in enumerate(values, 1):
        parts.append(unpack(z) if z else b"")
        size += len(parts[-1])
        if size >= limit or i == len(values):
            yield lo, np.frombuffer(b"".join(parts), np.uint8), np.cumsum([0, *map(len, parts)])
            lo, parts, size = i, [], 0


def wanted(lists) -> np.ndarray:
    """All anchors in an Arrow column of lists, sorted. An anchor that is shared at all is shared in every text that has it."""
    return distinct(lists.flatten().to_numpy(zero_copy_only=False).astype(np.int64).view(np.uint64)) if len(lists) else np.zeros(0, np.uint64)


def among(x: np.ndarray, keys: np.ndarray) -> np.ndarray:
    if not len(keys):
        return np.zeros(len(x), bool)
    return keys[np.minimum(np.searchsorted(keys, x), len(keys) - 1)] == x


def segments(rows: DataFrame, length: int, gram: int) -> DataFrame:
    """(anchor, segment, lead, n, id, start) for the runs of (id, z, shared) whose anchor is among `shared`.

    segment: the run's bytes; n: its substrings; lead: the anchor's place in it; start: the run's place in the text.
    """

    def run(batches: Iterator):
        import pyarrow as pa

        for batch in batches:
            for lo, raw, offsets in unpacked(batch.column(1)):
                keys = wanted(batch.column(2).slice(lo, len(offsets) - 1))
                data = raw.tobytes()
                for row, start, n, place, h in row_runs(raw, offsets, length, gram):
                    k = among(h, keys)
                    row, start, n, place, h = row[k], start[k], n[k], place[k], h[k]
                    cut = [data[s:e] for s, e in zip(start.tolist(), (start + n + length - 1).tolist())]
                    ids = batch.column(0).take(pa.array(row + lo))
                    cols = [pa.array(h.view(np.int64)), pa.array(cut, pa.binary()), pa.array((place - start).astype(np.int32)), pa.array(n.astype(np.int32)), ids, pa.array(start - offsets[row])]
                    yield pa.RecordBatch.from_arrays(cols, names=["anchor", "segment", "lead", "n", "id", "start"])

    return rows.mapInArrow(tidy(run), f"anchor long, segment binary, lead int, n int, id {_id(rows)}, start long")


def split_crowded(rows: DataFrame, width: int, length: int) -> DataFrame:
    """Runs cut where the anchor's place in a substring passes a multiple of `width`: equal substrings stay under one key. Parts
    of width 1 are single substrings, so that each has a key of its own."""
    # substring j of a run has its anchor at lead - j
    parts = F.expr(f"transform(sequence((lead - n + 1) div {width}, lead div {width}), c -> named_struct('a', greatest(lead - (c + 1) * {width} + 1, 0), 'z', least(lead - c * {width} + 1, n)))")
    rows = rows.withColumn("p", F.explode(parts)).where("p.z > p.a")
    part = F.expr(f"substring(segment, p.a + 1, p.z - p.a + {length} - 1)")
    key = F.xxhash64("anchor", part) if width == 1 else F.xxhash64("anchor", F.expr(f"(lead - p.a) div {width}"))
    first = F.expr("named_struct('id', first.id, 'start', first.start + p.a)")
    return rows.select(key.alias("anchor"), part.alias("segment"), F.expr("lead - p.a").alias("lead"), F.expr("p.z - p.a").cast("int").alias("n"), first.alias("first"))


def unique_segments(rows: DataFrame) -> DataFrame:
    """Each different segment with its first place: copies are told apart from the first one here, before any grouping."""
    return rows.groupBy("anchor", "segment").agg(F.min("first").alias("first"), F.first("lead").alias("lead"), F.first("n").alias("n"))


def first_places(segs: DataFrame, length: int) -> DataFrame:
    """(id, start, n): substrings at whose place, among all places of the same bytes, is the first. `segs`: unique segments."""
    spark, alone, todo = segs.sparkSession, [], segs
    for width in (*CLASSES, 0):
        sizes = todo.groupBy("anchor").agg(F.count("*").alias("c"))
        todo = written(todo.join(sizes, "anchor"), release=True)
        alone.append(todo.where("c = 1").select("first.id", "first.start", "n"))
        normal = todo.where(f"c > 1 and c <= {CROWDED}" if width else "c > 1").drop("c")
        alone.append(_by_merging(normal, length))
        crowded = todo.where(f"c > {CROWDED}").drop("c")
        if not width or not crowded.limit(1).count():
            break
        todo = unique_segments(split_crowded(crowded, width, length))
    out = alone[0]
    for x in alone[1:]:
        out = out.union(x)
    return out


def _by_merging(segs: DataFrame, length: int) -> DataFrame:
    total = segs.agg(F.sum(F.octet_length("segment"))).first()[0] or 0
    buckets = max(1, -(-total // BUCKET_BYTES))
    kind = segs.schema["first"].dataType["id"].dataType.simpleString()

    def run(key, rows):
        import pyarrow as pa

        ids, starts = rows.column("id"), rows.column("start").to_numpy()
        strings, counts = rows.column("segment").to_pylist(), rows.column("n").to_numpy()
        rank = np.unique(ids.to_numpy(zero_copy_only=False), return_inverse=True)[1]
        flags = _flags(strings, counts, np.c_[rank, starts], length)
        who, begin, size = [], [], []
        for i, f in enumerate(flags):
            free = np.flatnonzero(np.diff(np.concatenate([[1], f.astype(np.int8), [1]])))
            for a, z in free.reshape(-1, 2):
                who.append(i)
                begin.append(int(starts[i]) + int(a))
                size.append(int(z - a))
        return pa.table({"id": ids.combine_chunks().take(pa.array(who, pa.int64())) if who else ids.slice(0, 0), "start": pa.array(begin, pa.int64()), "n": pa.array(size, pa.int32())})

    flat = segs.select(F.pmod(F.xxhash64("anchor"), F.lit(buckets)).alias("bucket"), "segment", "n", "first.id", "first.start")
    return flat.groupBy("bucket").applyInArrow(run, f"id {kind}, start long, n int")


def _flags(strings: list[bytes], counts: np.ndarray, firsts: np.ndarray, length: int) -> list[np.ndarray]:
    """repeated(), for the parts of the strings whose substrings are not alone in the bucket by their hashes."""
    lengths = np.array([len(x) for x in strings], np.int64)
    begins = np.cumsum(lengths) - lengths
    owner = np.repeat(np.arange(len(strings)), counts)
    offset = np.arange(len(owner)) - np.repeat(np.cumsum(counts) - counts, counts)
    at = begins[owner] + offset
    _, which, times = np.unique(span_hashes(np.frombuffer(b"".join(strings), np.uint8), at, at + length), return_inverse=True, return_counts=True)
    twin = times[which] > 1
    edge = np.append(True, owner[1:] != owner[:-1])
    head = np.flatnonzero(twin & (edge | ~np.append(False, twin[:-1])))
    tail = np.flatnonzero(twin & (np.append(edge[1:], True) | ~np.append(twin[1:], False)))
    out = [np.zeros(int(c), bool) for c in counts]
    if not len(head):
        return out
    who, a, n = owner[head], offset[head], tail - head + 1
    parts = [strings[w][x : x + m + length - 1] for w, x, m in zip(who.tolist(), a.tolist(), n.tolist())]
    found = repeated(parts, n, np.c_[firsts[who, 0], firsts[who, 1] + a], length)
    for w, x, m, f in zip(who.tolist(), a.tolist(), n.tolist(), found):
        out[w][x : x + m] = f
    return out


def _packed(rows: DataFrame) -> DataFrame:
    """(id, z): texts compressed, as they go through two shuffles."""

    def run(batches: Iterator):
        import pyarrow as pa
        import zstandard

        pack = zstandard.ZstdCompressor(level=3).compress
        for batch in batches:
            z = [None if t is None else pack(t.encode("utf-8", "replace")) for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(z, pa.binary())], names=["id", "z"])

    return rows.mapInArrow(tidy(run), f"id {_id(rows)}, z binary")


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", length: int = LENGTH, gram: int = GRAM, with_text: bool = False) -> DataFrame:
    """(id, n_bytes, n_removed, n_spans, kept_sha256[, kept, spans]) for every row: its text's UTF-8 bytes without those that lie
    in a string of `length` bytes which also starts earlier (smaller id, or same id and earlier start), judged on the input.

    Null and empty texts have no bytes; rows with a null id are given back whole; rows that share an id count as one text (they
    are expected to be equal). Strings that occur once are set aside by their anchors, which cannot lose a repeat: equal strings
    have equal anchors. Copies of one segment are merged before grouping; what then differs under one anchor goes, in buckets of
    bounded size, through transforms that are built by shard and merged. Anchors with very many different segments are split
    by the anchor's place in the string until each part is small.
    """
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    known = rows.where("id is not null and text is not null")
    shared = anchors(known, length, gram, False).groupBy("anchor").agg(F.sum("n").alias("n")).where("n > 1").select("anchor")
    by_id = written(anchors(known, length, gram, True).join(shared, "anchor", "left_semi").groupBy("id").agg(F.collect_set("anchor").alias("shared")), release=True)
    found = segments(_packed(known).join(by_id, "id").select("id", "z", "shared"), length, gram).select("anchor", "segment", "lead", "n", F.struct("id", "start").alias("first"))
    kept = first_places(written(unique_segments(found), release=True), length).groupBy("id").agg(F.collect_list(F.struct("start", "n")).alias("kept"))
    marks = by_id.join(kept, "id", "left")
    last = _packed(rows).join(marks.withColumnRenamed("id", "mid"), F.col("id") == F.col("mid"), "left").select("id", "z", "shared", F.expr("transform(kept, x -> x.start)").alias("a"), F.expr("transform(kept, x -> x.n)").alias("b"))

    def run(batches: Iterator):
        import pyarrow as pa

        for batch in batches:
            out: list[tuple] = []
            for lo, raw, offsets in unpacked(batch.column(1)):
                m = len(offsets) - 1
                keys = wanted(batch.column(2).slice(lo, m))
                again = np.zeros(len(raw) + 1, np.int64)
                for _, start, n, _, h in row_runs(raw, offsets, length, gram):
                    k = among(h, keys)
                    np.add.at(again, start[k], 1)
                    np.add.at(again, start[k] + n[k], -1)
                for i, (a, b) in enumerate(zip(batch.column(3).slice(lo, m).to_pylist(), batch.column(4).slice(lo, m).to_pylist())):
                    if a:
                        a, b = np.array(a, np.int64) + offsets[i], np.array(b, np.int64)
                        np.add.at(again, a, -1)
                        np.add.at(again, a + b, 1)
                begin = np.flatnonzero(np.cumsum(again)[:-1] > 0)
                gone = np.zeros(len(raw) + length + 1, np.int64)
                gone[begin] += 1
                gone[begin + length] -= 1
                dead = np.cumsum(gone)[: len(raw)] > 0
                held = raw[~dead].tobytes()
                left = np.append(0, np.cumsum(~dead))
                change = np.flatnonzero(dead[1:] != dead[:-1]) + 1
                for i in range(m):
                    s, e = int(offsets[i]), int(offsets[i + 1])
                    rest = held[left[s] : left[e]]
                    inner = change[np.searchsorted(change, s, side="right") : np.searchsorted(change, e)] - s
                    edges = [*([0] if e > s and dead[s] else []), *inner.tolist(), *([e - s] if e > s and dead[e - 1] else [])]
                    out.append((e - s, e - s - len(rest), len(edges) // 2, hashlib.sha256(rest).hexdigest(), rest, edges))
            kinds = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.binary(), pa.list_(pa.int64())][: 6 if with_text else 4]
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array([o[k] for o in out], t) for k, t in enumerate(kinds))], names=[id_col, "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept", "spans"][: len(kinds) + 1])

    return last.mapInArrow(tidy(run), f"{id_col} {_id(rows)}, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + ", kept binary, spans array<long>" * with_text)
