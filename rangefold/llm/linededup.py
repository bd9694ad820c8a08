"""Line deduplication by an exact set-similarity join over the lines' words."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, functions as F

from rangefold.llm.common import LOWER, MIX1, MIX2, distinct, mix, span_hashes, tidy, utf8_buffers, written
from rangefold.llm.neardup import INSIDE, blocks

#: Least similarity.
SIMILARITY = 0.8
#: Counters of the word-frequency sketch, a fixed number; a word is hot from this rarity on (8 times the logarithm of its count).
COUNTERS, HOT = 1 << 19, 120
#: Rows of prefixes that one bucket gets on average; a key that may have 2**SALT_FROM lines is dealt to several buckets.
BUCKET_ROWS, SALT_FROM = 1 << 18, 20
#: Candidates of a line that one group gives at first; in a group of more lines than SMALL_GROUP these are taken from the first WINDOW.
CANDIDATES, SMALL_GROUP, WINDOW = 2, 4096, 32
#: Lines whose sets a task remembers, to tell copies early; bits of the filter of lines whose words are fetched.
REMEMBERED, FILTER_BITS = 1 << 18, 1 << 24
#: Roles of a row of prefixes: it looks for earlier lines, it may be found, it stands for its set, its key has salts.
PROBE, INDEX, OWNER, SALTED = 1, 2, 4, 8
_LETTER = INSIDE[LOWER]
_H40, _H32 = np.uint64((1 << 40) - 1), np.uint64((1 << 32) - 1)
#: A row of prefixes: key, second half of the set's name, bit map of its words by parity, place, size of the set, place of the key, roles;
#: where the key has salts also the whole key without one, and their number.
FIELDS = (("key", "<u4"), ("sid", "<u4"), ("b1", "<u8"), ("b2", "<u8"), ("id", "<i8"), ("line", "<i4"), ("n", "<i4"), ("pos", "<i4"), ("role", "<u1"), ("plain", "<u8"), ("salts", "<i4"))


Columns = dict[str, np.ndarray]


@dataclass
class Lines:
    """Lines with words, of a block of texts. word: the sets of different words, as 40-bit hashes, one after the other; first, size:
    where each begins, and its words; s1: a 64-bit name of the set; sid, b1, b2: see FIELDS; row, line: text and number in it."""

    word: np.ndarray
    first: np.ndarray
    size: np.ndarray
    s1: np.ndarray
    sid: np.ndarray
    b1: np.ndarray
    b2: np.ndarray
    row: np.ndarray
    line: np.ndarray


def word_lines(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Line and 64-bit hash of each word; each line's row, and its number in the row."""
    inside = _LETTER[raw]
    padded = np.concatenate([[False], inside, [False]])
    edge = padded[1:] != padded[:-1]  # where a run of letters begins or ends
    opens = np.append(False, raw == 10)
    cut = offsets[(offsets > 0) & (offsets < len(raw))]
    cut = cut[inside[cut] & inside[cut - 1]]  # rows that meet within a run
    opens[offsets[:-1]] = True
    at = np.sort(np.concatenate([np.flatnonzero(edge), cut, cut])) if len(cut) else np.flatnonzero(edge)
    begins = np.flatnonzero(opens)
    line = np.searchsorted(begins, at[::2], side="right") - 1 if len(begins) * 16 < len(at) else np.cumsum(opens, dtype=np.int32)[at[::2]] - 1
    row = np.searchsorted(offsets, begins, side="right") - 1
    first = np.searchsorted(begins, offsets)
    return line, span_hashes(LOWER[raw], at[::2], at[1::2]), row, np.arange(len(begins)) - first[np.minimum(row, len(offsets) - 1)]


def line_sets(raw: np.ndarray, offsets: np.ndarray) -> Lines:
    line, h, row, number = word_lines(raw, offsets)
    keys = distinct(line.astype(np.uint64) << np.uint64(40) | h & _H40)
    line, h = (keys >> np.uint64(40)).astype(np.int64), keys & _H40
    first = np.flatnonzero(np.append(True, line[1:] != line[:-1])[: len(line)])
    size = np.diff(np.append(first, len(line)))
    y = mix(h * MIX2 + np.uint64(1))
    total = lambda x, f: f.reduceat(x, first) if len(first) else x[:0]
    bit = np.uint64(1) << (y & np.uint64(63))
    second = (y & np.uint64(64)) > 0
    of = line[first]
    return Lines(h, first, size, total(y, np.add), total(mix(y ^ MIX1), np.add) & _H32, total(np.where(second, 0, bit), np.bitwise_xor), total(np.where(second, bit, 0), np.bitwise_xor), row[of], number[of])


def _texts(batch, limit: int = 1 << 18) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Rows lo..hi of a batch (id, text) with their bytes and offsets."""
    raw, offsets = utf8_buffers(batch.column(1))
    for lo, hi in blocks(offsets, limit):
        yield lo, hi, raw[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]


def _rows(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    kind = dict(docs.select(F.col(id_col)).dtypes)[id_col]
    if kind not in ("tinyint", "smallint", "int", "bigint"):
        raise ValueError(f"ids of lines must be integers, not {kind}")
    return docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text")).where("id is not null and text is not null")


def rarities(rows: DataFrame) -> tuple[np.ndarray, int, int]:
    """For each counter 8 times the logarithm of its words' count, as one byte: the order of rarity, from all rows; the number of
    words, once for each line, and that of lines. Tasks send one vector each; these are summed in two levels."""
    import zstandard

    def count(batches: Iterator):
        import pyarrow as pa

        held = np.zeros(COUNTERS + 1, np.int64)
        for batch in batches:
            for _, _, raw, offsets in _texts(batch):
                x = line_sets(raw, offsets)
                held[:COUNTERS] += np.bincount((x.word % np.uint64(COUNTERS)).astype(np.int64), minlength=COUNTERS)
                held[COUNTERS] += len(x.first)
        yield pa.RecordBatch.from_arrays([pa.array([zstandard.compress(held.tobytes(), 1)], pa.binary())], names=["v"])

    def add(batches: Iterator):
        import pyarrow as pa

        held = np.zeros(COUNTERS + 1, np.int64)
        for batch in batches:
            for v in batch.column(0).to_pylist():
                held += np.frombuffer(zstandard.decompress(v), np.int64)
        yield pa.RecordBatch.from_arrays([pa.array([zstandard.compress(held.tobytes(), 1)], pa.binary())], names=["v"])

    each = rows.mapInArrow(tidy(count), "v binary")
    wide = max(1, round(rows.rdd.getNumPartitions() ** 0.5))
    found = each.repartition(wide).mapInArrow(tidy(add), "v binary").repartition(1).mapInArrow(tidy(add), "v binary").first()
    held = np.frombuffer(zstandard.decompress(found.v), np.int64) if found else np.zeros(COUNTERS + 1, np.int64)
    return np.minimum(np.round(8 * np.log2(held[:COUNTERS] + 1.0)), 255).astype(np.uint8), int(held[:COUNTERS].sum()), int(held[COUNTERS])


def place_hash(ids: np.ndarray, line: np.ndarray, sid: np.ndarray) -> np.ndarray:
    """A 64-bit name of a line and its set."""
    return mix(ids.astype(np.uint64) * MIX1 ^ mix(line.astype(np.uint64) << np.uint64(32) | sid.astype(np.uint64)))


def among(h: np.ndarray, bits: np.ndarray) -> np.ndarray:
    """Whether both bits of a hash are set in a filter."""
    a, b = h % np.uint64(FILTER_BITS), (h >> np.uint64(32)) % np.uint64(FILTER_BITS)
    return (bits[(a >> np.uint64(3)).astype(np.int64)] >> (a & np.uint64(7)).astype(np.uint8) & 1 & bits[(b >> np.uint64(3)).astype(np.int64)] >> (b & np.uint64(7)).astype(np.uint8)).astype(bool)


def filter_of(hashes: DataFrame) -> np.ndarray:
    """The filter of a column of 64-bit hashes: its size is fixed, so that a fuller one only lets more through."""
    low = (F.col("h").bitwiseAND(F.lit(FILTER_BITS - 1)), F.shiftright("h", 32).bitwiseAND(F.lit(FILTER_BITS - 1)))
    bits = hashes.select(F.explode(F.array(*low)).alias("at")).groupBy(F.expr("cast(shiftright(at, 5) as int)").alias("w")).agg(F.expr("bit_or(shiftleft(1L, cast(at & 31 as int)))").alias("v"))
    out = np.zeros(FILTER_BITS // 32, np.uint32)
    found = bits.toPandas()
    out[found["w"].to_numpy(np.int64)] = found["v"].to_numpy(np.int64)
    return out.view(np.uint8)


class Early:
    """Tells copies within a task: which lines are the first of their set here, and which are copies of an earlier one."""

    def __init__(self):
        self.seen: dict[int, tuple[int, int]] = {}

    def split(self, s1: np.ndarray, ids: np.ndarray, line: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        order = np.lexsort((line, ids, s1))
        new = np.append(True, s1[order][1:] != s1[order][:-1])[: len(order)]
        head = order[np.flatnonzero(new)[np.cumsum(new) - 1]] if len(order) else order
        copies = order[(ids[order] != ids[head]) | (line[order] != line[head])]
        first, late, seen = [], [], self.seen
        if len(seen) > REMEMBERED:
            seen.clear()
        chosen = order[new]
        for k, s, i, x in zip(chosen.tolist(), s1[chosen].tolist(), ids[chosen].tolist(), line[chosen].tolist()):
            have = seen.get(s)
            if have is None or (i, x) < have:
                seen[s] = (i, x)
                first.append(k)
            elif (i, x) > have:
                late.append(k)
        return np.array(first, np.int64), np.append(copies, np.array(late, np.int64))


def prefix_keys(x: Lines, chosen: np.ndarray, rarity: np.ndarray, similarity: float) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(64-bit key, number among the chosen, place, salts): the rarest words of each chosen line, as many as any similar line must
    share one of.

    Where such a word is hot, keys are its pairs with the other words of the prefix made longer by one, of which a similar line
    must share one too. A line whose set is so small that one word more or less already parts it from all others has its set as its
    only key. A pair of very hot words is dealt to several salts.
    """
    size, first = x.size[chosen], x.first[chosen]
    each = np.repeat(np.arange(len(chosen)), size)
    begin = np.cumsum(size) - size
    h = x.word[np.arange(len(each)) - begin[each] + first[each]]
    rare = rarity[(h % np.uint64(COUNTERS)).astype(np.int64)].astype(np.uint64)
    keys = np.sort(each.astype(np.uint64) << np.uint64(40) | rare << np.uint64(32) | h & _H32)
    pos = np.arange(len(keys)) - np.repeat(begin, size)
    name, rare = mix(keys & _H40), (keys >> np.uint64(32) & np.uint64(255)).astype(np.int64)
    wide = (size + 1) * similarity <= size + 1e-9
    length = np.where(wide, size - np.ceil(size * similarity - 1e-9).astype(np.int64) + 1, 0)
    inside = pos < length[each]
    hot = inside & (rare >= HOT)
    at = np.flatnonzero(inside & ~hot)
    out = [(name[at], each[at], pos[at], np.ones(len(at), np.int64))]
    at = np.flatnonzero(hot)
    for k in range(int(length[each[at]].max()) + 1 if len(at) else 0):
        other = begin[each[at]] + k
        ok = (k <= length[each[at]]) & (k < size[each[at]]) & (other != at)
        a, b = at[ok], other[ok]
        ok = (b > a) | ~hot[b]
        a, b = a[ok], b[ok]
        out.append((mix(name[a] + name[b]), each[a], np.minimum(pos[a], pos[b]), 1 << np.maximum(np.minimum(rare[a], rare[b]) // 8 - SALT_FROM + 1, 0)))
    small = np.flatnonzero(~wide)
    out.append((mix(x.s1[chosen[small]] ^ MIX2), small, np.zeros(len(small), np.int64), np.ones(len(small), np.int64)))
    key, of, pos, salts = (np.concatenate(v) for v in zip(*out))
    return key, of, pos, salts


def salted(plain: np.ndarray, salt: np.ndarray) -> np.ndarray:
    return mix(plain + salt.astype(np.uint64) * MIX1)


def prefix_rows(x: Lines, ids: np.ndarray, chosen: np.ndarray, rarity: np.ndarray, similarity: float) -> tuple[np.ndarray, Columns]:
    """(64-bit key, FIELDS) for the keys of the chosen lines. Each line looks and may be found, and one of its rows is the owner."""
    key, of, pos, salts = prefix_keys(x, chosen, rarity, similarity)
    several = salts > 1
    role = np.where(several, PROBE | INDEX | SALTED, PROBE | INDEX).astype(np.uint8)
    role[np.unique(of, return_index=True)[1]] |= OWNER
    k = chosen[of]
    plain = np.where(several, key, np.uint64(0))
    key = np.where(several, salted(key, x.sid[k] % salts.astype(np.uint64)), key)
    rows = {"key": key & _H32, "sid": x.sid[k], "b1": x.b1[k], "b2": x.b2[k], "id": ids[k], "line": x.line[k], "n": x.size[k], "pos": pos, "role": role, "plain": plain, "salts": np.where(several, salts, 0)}
    return key, {f: rows[f].astype(kind) for f, kind in FIELDS}


def packed(rows: Columns) -> bytes:
    """Column by column, compressed."""
    import zstandard

    return zstandard.compress(b"".join(rows[f].tobytes() for f, _ in FIELDS), 1)


def unpacked(data: bytes) -> Columns:
    import zstandard

    raw = zstandard.decompress(data)
    n, at, out = len(raw) // np.dtype(list(FIELDS)).itemsize, 0, {}
    for f, kind in FIELDS:
        out[f] = np.frombuffer(raw, kind, n, at)
        at += n * np.dtype(kind).itemsize
    return out


def take(rows: Columns, which: np.ndarray) -> Columns:
    return {f: v[which] for f, v in rows.items()}


SETS = "bucket int, id long, line int, rows binary"


def by_bucket(key: np.ndarray, rows: Columns, buckets: int):
    """A batch of SETS: packed rows for each bucket of the keys."""
    import pyarrow as pa

    bucket = (key >> np.uint64(32)) % np.uint64(buckets)
    order = np.argsort(bucket, kind="stable")
    cut = np.flatnonzero(np.append(True, np.diff(bucket[order]) > 0)[: len(order)])
    parts = np.split(order, cut[1:]) if len(order) else []
    at = pa.array([int(bucket[p[0]]) for p in parts], pa.int32())
    return pa.RecordBatch.from_arrays([at, pa.nulls(len(parts), pa.int64()), pa.nulls(len(parts), pa.int32()), pa.array([packed(take(rows, p)) for p in parts], pa.binary())], names=["bucket", "id", "line", "rows"])


def prefixes(rows: DataFrame, rarity: np.ndarray, similarity: float, buckets: int) -> DataFrame:
    """SETS: prefix rows by bucket of their keys, packed; and places of lines that are copies of an earlier one in the same task, so
    that a line which is in very many texts has a few rows for each task."""
    held = rows.sparkSession.sparkContext.broadcast(rarity)

    def run(batches: Iterator):
        import pyarrow as pa

        early, keys, found = Early(), [], []

        def flush():
            whole = {f: np.concatenate([x[f] for x in found]) for f, _ in FIELDS}
            out = by_bucket(np.concatenate(keys), whole, buckets)
            keys.clear()
            found.clear()
            return out

        for batch in batches:
            every = batch.column(0).to_numpy(zero_copy_only=False)
            for lo, hi, raw, offsets in _texts(batch):
                x = line_sets(raw, offsets)
                ids = every[lo:hi][x.row]
                first, late = early.split(x.s1, ids, x.line)
                key, more = prefix_rows(x, ids, first, held.value, similarity)
                keys.append(key)
                found.append(more)
                if len(late):
                    yield pa.RecordBatch.from_arrays([pa.array((ids[late] % buckets).astype(np.int32)), pa.array(ids[late]), pa.array(x.line[late].astype(np.int32)), pa.nulls(len(late), pa.binary())], names=["bucket", "id", "line", "rows"])
                if sum(map(len, keys)) > 1 << 18:
                    yield flush()
        if keys:
            yield flush()

    return rows.mapInArrow(tidy(run), SETS)


def _group(rows: Columns, bucket: int) -> np.ndarray:
    """One hash for all rows of a key, under whatever salt."""
    return np.where(rows["salts"] > 1, rows["plain"], mix(rows["key"].astype(np.uint64) << np.uint64(32) | np.uint64(bucket)))


def _looking(rows: Columns, look: np.ndarray) -> np.ndarray:
    return among(place_hash(rows["id"], rows["line"], rows["sid"]), look)


def open_keys(sets: DataFrame, look: np.ndarray) -> DataFrame:
    """(h): the keys of the lines that look again."""
    held = sets.sparkSession.sparkContext.broadcast(look)

    def run(batches: Iterator):
        import pyarrow as pa

        for batch in batches:
            for b, data in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                rows = unpacked(data)
                yield pa.RecordBatch.from_arrays([pa.array(distinct(_group(rows, b)[_looking(rows, held.value)]).view(np.int64))], names=["h"])

    return sets.where("rows is not null").select("bucket", "rows").mapInArrow(tidy(run), "h long")


def look_again(sets: DataFrame, look: np.ndarray, keys: np.ndarray, buckets: int) -> DataFrame:
    """SETS: all rows of the keys that matter, to be found; and those of lines that look again, under every salt."""
    held = sets.sparkSession.sparkContext.broadcast((look, keys))

    def run(batches: Iterator):
        look, keys = held.value
        for batch in batches:
            for b, data in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                rows = unpacked(data)
                rows = take(rows, among(_group(rows, b), keys))
                who = np.flatnonzero(_looking(rows, look))
                salts = np.maximum(rows["salts"][who], 1).astype(np.int64)
                again = take(rows, np.repeat(who, salts))
                salt = np.arange(len(again["id"])) - np.repeat(np.cumsum(salts) - salts, salts)
                own = np.uint64(b) << np.uint64(32)
                key = np.where(again["salts"] > 1, salted(again["plain"], salt), own | again["key"])
                again["key"], again["role"] = (key & _H32).astype(np.uint32), np.full(len(key), PROBE, np.uint8)
                rows["role"] = np.full(len(rows["role"]), INDEX, np.uint8)
                yield by_bucket(np.append(own | rows["key"], key), {f: np.append(rows[f], again[f]) for f, _ in FIELDS}, buckets)

    return sets.where("rows is not null").select("bucket", "rows").mapInArrow(tidy(run), SETS)


def first_rows(rows: Columns) -> tuple[Columns, Columns]:
    """One row for each key and set, with the set's first place; and owners' rows at other places: copies."""
    name = mix(rows["key"].astype(np.uint64) << np.uint64(32) | rows["sid"]) ^ mix(rows["b1"] * MIX1 ^ rows["b2"]) ^ (rows["role"] & np.uint8(PROBE | INDEX)).astype(np.uint64)
    order = np.argsort(name)
    same = name[order][1:] == name[order][:-1]
    again = np.append(False, same) | np.append(same, False)
    twice = order[again[: len(order)]]
    twice = twice[np.lexsort((rows["line"][twice], rows["id"][twice], name[twice]))]
    new = np.append(True, name[twice][1:] != name[twice][:-1])[: len(twice)]
    head = twice[np.flatnonzero(new)[np.cumsum(new) - 1]] if len(twice) else twice
    other = ((rows["role"][twice] & OWNER) > 0) & ((rows["id"][twice] != rows["id"][head]) | (rows["line"][twice] != rows["line"][head]))
    return take(rows, np.append(order[~again[: len(order)]], twice[new])), take(rows, twice[other])


def candidates(rows: Columns, similarity: float, most: int | None) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(row that looks, earlier row that is found, words apart at least, whether it had more): pairs of one key that pass the filters
    of length, of position and of the bit maps. `rows` are in order of key and size. `most`: candidates kept of each row, the
    nearest by their bit maps."""
    key, ids, line, b1, b2, role = (rows[f] for f in ("key", "id", "line", "b1", "b2", "role"))
    n, rest = rows["n"], rows["n"] - rows["pos"]
    m = len(key)
    starts = np.flatnonzero(np.append(True, key[1:] != key[:-1])[:m])
    times = np.diff(np.append(starts, m))
    crowded, end = np.repeat(times > SMALL_GROUP, times), np.repeat(starts + times, times)
    taken, over = np.zeros(m, np.int32), np.zeros(m, bool)
    out: list = [(np.zeros(0, np.int64),) * 3]
    least, apart_share = similarity / (1 + similarity), (1 - similarity) / (1 + similarity)
    i, d = np.flatnonzero(((n + 1) * similarity <= n + 1e-9) & (end - np.arange(m) > 1)), 0
    while len(i):
        d += 1
        j = i + d
        ok = j < end[i]
        ok[ok] = n[i[ok]] >= n[j[ok]] * similarity - 1e-9
        i = i[ok]
        j = i + d
        both = n[i] + n[j]
        ok = np.flatnonzero(np.minimum(rest[i], rest[j]) >= both * least - 1e-9)
        a, b, both = i[ok], j[ok], both[ok]
        apart = np.bitwise_count(b1[a] ^ b1[b]) + np.bitwise_count(b2[a] ^ b2[b])
        ok = np.flatnonzero(apart <= both * apart_share + 1e-9)
        if not len(ok):
            continue
        a, b, apart = a[ok], b[ok], apart[ok].astype(np.int64)
        swap = (ids[a] < ids[b]) | (ids[a] == ids[b]) & (line[a] < line[b])
        x, y = np.where(swap, b, a), np.where(swap, a, b)
        ok = ((role[x] & PROBE) > 0) & ((role[y] & INDEX) > 0) & ((ids[x] != ids[y]) | (line[x] != line[y]))
        x, y, apart = x[ok], y[ok], apart[ok]
        if most is not None:
            full = crowded[x] & (taken[x] >= WINDOW)
            over[x[full]] = True
            x, y, apart = x[~full], y[~full], apart[~full]
            np.add.at(taken, x, 1)
        out.append((x, y, apart))
    x, y, apart = (np.concatenate(v) for v in zip(*out))
    if most is not None:
        order = np.lexsort((apart, x))
        x, y, apart = x[order], y[order], apart[order]
        nth = np.arange(len(x)) - np.searchsorted(x, x)
        over[x[nth >= most]] = True
        x, y, apart = x[nth < most], y[nth < most], apart[nth < most]
    return x, y, apart, over[x] | ((role[x] & SALTED) > 0)


FOUND = ("x", "id", "line", "y", "other", "apart", "more")


def found_in(dealt: DataFrame, similarity: float, buckets: int, most: int | None) -> DataFrame:
    """(x, id, line, y, other, apart, more): names of a line and of an earlier candidate, the line's place and the candidate's id; y
    null: a copy; `more`: the line has candidates that are not listed, or may have them under another salt."""

    def work(parts: list):
        import pyarrow as pa

        rows, copies = first_rows({f: np.concatenate([p[f] for p in parts]) for f, _ in FIELDS})
        rows = take(rows, np.argsort(rows["key"].astype(np.uint64) << np.uint64(32) | rows["n"].astype(np.uint64)))
        x, y, apart, more = candidates(rows, similarity, most)
        # a line under a salted key has to look again even if nothing was found here
        salted = take(rows, np.flatnonzero((rows["role"] & SALTED) > 0) if most is not None else x[:0])
        x, y = take(rows, x), take(rows, y)
        hx, hy, hs = (place_hash(r["id"], r["line"], r["sid"]).view(np.int64) for r in (x, y, salted))
        k, s, c = len(hx), len(hs), len(copies["id"])
        place = lambda f: np.concatenate([x[f], salted[f], copies[f]])
        no = np.zeros(s + c, np.int64)
        cols = [pa.array(np.concatenate([hx, hs, no[:c]])), pa.array(place("id")), pa.array(place("line")), pa.array(np.append(hy, no), mask=np.arange(k + s + c) >= k + s), pa.array(np.append(y["id"], no)), pa.array(np.append(apart, no).astype(np.int32)), pa.array(np.concatenate([more, np.ones(s, bool), np.zeros(c, bool)]))]
        return pa.RecordBatch.from_arrays(cols, names=FOUND)

    def run(batches: Iterator):
        import pyarrow as pa

        bucket, parts = None, []
        for batch in batches:
            late = batch.filter(batch.column("id").is_valid())
            m = len(late)
            if m:
                no = np.zeros(m, np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(no), late.column("id"), late.column("line"), pa.nulls(m, pa.int64()), pa.array(no), pa.array(no.astype(np.int32)), pa.array(no > 0)], names=FOUND)
            for b, data in zip(batch.column("bucket").to_pylist(), batch.column("rows").to_pylist()):
                if data is None:
                    continue
                if b != bucket and parts:
                    yield work(parts)
                    parts = []
                bucket = b
                parts.append(unpacked(data))
        if parts:
            yield work(parts)

    return dealt.repartition(buckets, "bucket").sortWithinPartitions("bucket").mapInArrow(tidy(run), "x long, id long, line int, y long, other long, apart int, more boolean")


def words_of(rows: DataFrame, needed: np.ndarray, ids: np.ndarray) -> DataFrame:
    """(h, words): 64-bit hashes of the different words of each line that passes the filter, in texts whose ids pass the other."""
    held = rows.sparkSession.sparkContext.broadcast((needed, ids))

    def run(batches: Iterator):
        import pyarrow as pa

        needed, ids = held.value
        for batch in batches:
            batch = batch.take(pa.array(np.flatnonzero(among(batch.column(0).to_numpy(zero_copy_only=False).view(np.uint64), ids))))
            every = batch.column(0).to_numpy(zero_copy_only=False)
            for lo, hi, raw, offsets in _texts(batch):
                x = line_sets(raw, offsets)
                name = place_hash(every[lo:hi][x.row], x.line, x.sid)
                hit = among(name, needed)
                if not hit.any():
                    continue
                line, h, row, _ = word_lines(raw, offsets)
                of = np.full(len(row), -1)
                of[np.searchsorted(row, x.row[hit]) + x.line[hit]] = np.flatnonzero(hit)
                keep = of[line] >= 0
                line, h = of[line[keep]], h[keep]
                order = np.lexsort((h, line))
                line, h = line[order], h[order]
                new = np.append(True, (line[1:] != line[:-1]) | (h[1:] != h[:-1]))[: len(line)]
                line, h = line[new], h[new]
                at = np.append(np.searchsorted(line, np.flatnonzero(hit)), len(line)).astype(np.int32)
                yield pa.RecordBatch.from_arrays([pa.array(name[hit].view(np.int64)), pa.ListArray.from_arrays(pa.array(at), pa.array(h.view(np.int64)))], names=["h", "words"])

    return rows.mapInArrow(tidy(run), "h long, words array<long>").groupBy("h").agg(F.first("words").alias("words"))


def matched(pairs: DataFrame, words: DataFrame, similarity: float) -> DataFrame:
    """(x): lines of pairs (x, y) whose words' Jaccard similarity is at least `similarity`."""
    side = lambda n: words.select(F.col("h").alias(n), F.col("words").alias(f"w{n}"))
    both = pairs.select("x", "y").join(side("y"), "y").join(side("x"), "x")
    common = F.size(F.array_intersect("wx", "wy"))
    return both.where(common >= similarity * (F.size("wx") + F.size("wy") - common) - 1e-9).select("x").distinct()


def removed_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", similarity: float = SIMILARITY) -> DataFrame:
    """(id, line): lines, from 0, that match an earlier line (smaller id, or same id and smaller number).

    Lines match if the Jaccard similarity of their sets of words (A-Z in lower case; letters, digits and all that is not ASCII) is
    at least `similarity`; lines without words neither match nor are matched. Matches are judged on the input, so a removed line
    still removes later ones. Ids are integers. Null ids and null or empty texts take no part; if an id occurs more than once, its
    rows count as one.

    Candidates share a rare word (or, if it is hot, two) and pass the filters of length, position and bit maps. Of each line its
    nearest candidates are verified first; a line that matches none of them and has more looks at all of them.
    """
    rows = _rows(docs, id_col, text_col)
    rarity, n_words, n_lines = rarities(rows)
    buckets = max(1, -(-int((1 - similarity) * n_words + n_lines) // BUCKET_ROWS))
    sets = written(prefixes(rows, rarity, similarity, buckets))
    found = written(found_in(sets, similarity, buckets, CANDIDATES))
    copies, pairs = found.where("y is null").select("id", "line"), found.where("y is not null and y <> 0")
    lines = found.where("y is not null").groupBy("x").agg(F.first("id").alias("id"), F.first("line").alias("line"), F.max("more").alias("more"))
    words = written(_needed_words(rows, pairs))
    best = pairs.groupBy("x").agg(F.min(F.struct("apart", "y")).alias("b")).select("x", F.col("b.y").alias("y"))
    hit = written(matched(best, words, similarity))
    rest = pairs.join(hit, "x", "left_anti").select("x", "y").distinct()
    hit = written(hit.union(matched(rest, words, similarity)).distinct())
    left = written(lines.where("more").join(hit, "x", "left_anti").select("x", "id", "line"))
    gone = copies.union(lines.join(hit, "x").select("id", "line"))
    if left.limit(1).count():
        look = filter_of(left.select(F.col("x").alias("h")))
        again = look_again(sets, look, filter_of(open_keys(sets, look)), buckets)
        more = found_in(again, similarity, buckets, None).where("y is not null").join(left.select("x"), "x", "left_semi")
        more = written(more.join(pairs.select("x", "y").distinct(), ["x", "y"], "left_anti"))
        hit = matched(more.select("x", "y").distinct(), _needed_words(rows, more), similarity)
        gone = gone.union(left.join(hit, "x").select("id", "line"))
    kind = dict(docs.select(F.col(id_col)).dtypes)[id_col]
    return gone.distinct().select(F.col("id").cast(kind).alias(id_col), "line")


def _needed_words(rows: DataFrame, pairs: DataFrame) -> DataFrame:
    names = filter_of(pairs.select(F.col("x").alias("h")).union(pairs.select("y")))
    return words_of(rows, names, filter_of(pairs.select(F.col("id").alias("h")).union(pairs.select("other"))))


def report(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """(id, n_lines, n_removed, removed) for every row; removed: the numbers of its removed lines, in order."""
    gone = removed_lines(docs, id_col, text_col, **options).groupBy(id_col).agg(F.array_sort(F.collect_list("line")).alias("removed"))
    text = F.coalesce(F.col(text_col), F.lit(""))
    n = docs.select(F.col(id_col), F.when(text == "", 0).otherwise(F.length(text) - F.length(F.replace(text, F.lit("\n"), F.lit(""))) + 1).cast("long").alias("n_lines"))
    out = n.join(gone, id_col, "left").withColumn("removed", F.coalesce("removed", F.array().cast("array<int>")))
    return out.select(id_col, "n_lines", F.size("removed").cast("long").alias("n_removed"), "removed")


def without_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """The input with removed lines cut out of the text column; all other columns and rows as they were."""
    gone = removed_lines(docs, id_col, text_col, **options).groupBy(F.col(id_col).alias("__id")).agg(F.collect_set("line").alias("__gone"))
    joined = docs.join(gone, docs[id_col] == gone["__id"], "left")
    kept = F.expr(f"array_join(transform(filter(transform(split(`{text_col}`, '\\n', -1), (x, i) -> named_struct('x', x, 'i', i)), s -> not array_contains(__gone, s.i)), s -> s.x), '\\n')")
    return joined.select(*[F.when(F.col("__gone").isNotNull(), kept).otherwise(F.col(c)).alias(c) if c == text_col else docs[c] for c in docs.columns])
