"""Near-duplicate documents: dart-throwing weighted signatures, banded candidates, exact verification, components."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame, functions as F

from rangefold.llm.common import LOWER, MIX1, MIX2, distinct, mix, span_hashes, tidy, utf8_buffers, word_spans, written
from rangefold.llm.components import components

#: Words of a shingle, least similarity, bands and rows of the signature.
WORDS, SIMILARITY, BANDS, ROWS = 5, 0.8, 26, 5
#: Texts are worked on in blocks of about so many bytes.
BLOCK_BYTES = 1 << 21
#: Members of a bucket that one group compares with each other.
CELL = 4096
#: Ends of the first rank cells; later cells are one unit long.
FIRST_CELLS = (1 / 32, 1 / 16, 1 / 8, 1 / 4, 1 / 2, 1.0)
#: Bytes that words are made of, once A-Z is in lower case: digits, letters and all that is not ASCII.
INSIDE = np.array([48 <= b <= 57 or 97 <= b <= 122 or b >= 128 for b in range(256)])
_STEP = np.uint64(0x9E3779B97F4A7C15)


def shingles(raw: np.ndarray, offsets: np.ndarray, words: int = WORDS) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Row, hash and count of each distinct shingle, by row and hash. A row of fewer words, but some, has them all as one."""
    raw = LOWER[raw]
    starts, ends, row = word_spans(raw, offsets, INSIDE)
    h = span_hashes(raw, starts, ends)
    n = np.bincount(row, minlength=len(offsets) - 1) if len(row) else np.zeros(len(offsets) - 1, np.int64)
    first = np.cumsum(n) - n
    place = np.arange(len(h)) - first[row]
    head = place <= np.maximum(n[row] - words, 0)
    at, size = np.flatnonzero(head), np.minimum(n[row[head]], words)
    x = np.zeros(len(at), np.uint64)
    for k in range(words):
        x = np.where(size > k, mix(x * MIX1 + h[np.minimum(at + k, len(h) - 1)] + np.uint64(k)), x) if len(at) else x
    r = row[head]
    order = np.lexsort((x, r))
    r, x = r[order], x[order]
    new = np.ones(len(x), bool)
    new[1:] = (x[1:] != x[:-1]) | (r[1:] != r[:-1])
    where = np.flatnonzero(new)
    return r[where], x[where], np.diff(np.append(where, len(x)))


def _poisson(rate: float) -> np.ndarray:
    p, total, out = np.exp(-rate), 0.0, []
    for k in range(1, 16):
        total += p
        out.append(total)
        p *= rate / k
    return np.array(out)


def dart_signatures(row: np.ndarray, element: np.ndarray, weight: np.ndarray, n: int, size: int = BANDS * ROWS) -> np.ndarray:
    """For each of n rows and each coordinate the earliest dart (its hash) that hits the row's weighted elements.

    An element's darts fall into cells of one unit of weight by one of rank; cells are opened in order of rank until each
    coordinate has a dart, so a row costs about size * log(size) darts however many elements it has. Two rows agree in a
    coordinate with the probability of their weighted Jaccard similarity. Rows without elements keep zeros.
    """
    layers = np.ceil(weight).astype(np.int64)
    of = np.repeat(np.arange(len(element)), layers)
    nth = np.arange(len(of)) - np.repeat(np.cumsum(layers) - layers, layers)
    left = np.minimum(weight[of] - nth, 1.0)
    owner, seed = row[of], mix(element[of] + nth.astype(np.uint64) * _STEP)
    out = np.zeros((n, size), np.uint64)
    open_slots = np.full(n, size)
    active = np.arange(len(owner))
    cell, low = 0, 0.0
    while len(active):
        high = FIRST_CELLS[cell] if cell < len(FIRST_CELLS) else low + 1.0
        h = mix(seed[active] ^ mix(np.full(1, cell + 1, np.uint64) * MIX2))
        times = np.searchsorted(_poisson(high - low), (h >> np.uint64(11)).astype(np.float64) * 2.0**-53, side="right")
        hit = np.flatnonzero(times)
        times = times[hit]
        src = np.repeat(hit, times)
        k = np.arange(len(src)) - np.repeat(np.cumsum(times) - times, times)
        dart = mix(h[src] + (k + 1).astype(np.uint64) * _STEP) | np.uint64(1)
        rank, more = mix(dart ^ MIX1), mix(dart ^ MIX2)
        slot = (more % np.uint64(size)).astype(np.int64)
        good = (more >> np.uint64(40)).astype(np.float64) * 2.0**-24 < left[active[src]]
        place = owner[active[src]] * size + slot
        good &= out.ravel()[place] == 0
        place, rank, dart = place[good], rank[good], dart[good]
        order = np.lexsort((rank, place))
        place, dart = place[order], dart[order]
        first = np.ones(len(place), bool)
        first[1:] = place[1:] != place[:-1]
        out.ravel()[place[first]] = dart[first]
        open_slots -= np.bincount(place[first] // size, minlength=n)
        active = active[open_slots[owner[active]] > 0]
        cell, low = cell + 1, high
    return out


def band_keys(signatures: np.ndarray, bands: int = BANDS, rows: int = ROWS) -> np.ndarray:
    out = np.zeros((len(signatures), bands), np.uint64)
    for b in range(bands):
        x = np.full(len(signatures), b + 1, np.uint64)
        for r in range(rows):
            x = mix(x * MIX1 + signatures[:, b * rows + r])
        out[:, b] = x
    return out


def blocks(offsets: np.ndarray, limit: int = BLOCK_BYTES) -> Iterator[tuple[int, int]]:
    lo, n = 0, len(offsets) - 1
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(offsets, offsets[lo] + limit, side="right")) - 1)
        yield lo, min(hi, n)
        lo = min(hi, n)


def profiles(docs: DataFrame, id_col: str, text_col: str, words: int = WORDS, bands: int = BANDS, rows: int = ROWS) -> DataFrame:
    """(id, p1, p2, keys): a 128-bit hash of the weighted shingles and the band keys; rows without words are left out."""
    chosen = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).where("id is not null and text is not null")

    def run(batches: Iterator):
        import pyarrow as pa

        for batch in batches:
            raw, offsets = utf8_buffers(batch.column(1))
            for lo, hi in blocks(offsets, 1 << 18):
                part, at = raw[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]
                r, x, w = shingles(part, at, words)
                keys = band_keys(dart_signatures(r, x, w.astype(float), hi - lo, bands * rows), bands, rows)
                y = mix(x * MIX2 + w.astype(np.uint64))
                full, first = np.unique(r, return_index=True)
                p1 = np.add.reduceat(y, first) if len(first) else y[:0]
                p2 = np.add.reduceat(mix(y ^ MIX1), first) if len(first) else y[:0]
                ids = batch.column(0).slice(lo, hi - lo).take(pa.array(full))
                flat = pa.array(keys[full].ravel().view(np.int64))
                listed = pa.ListArray.from_arrays(pa.array(np.arange(len(full) + 1) * bands, pa.int32()), flat)
                yield pa.RecordBatch.from_arrays([ids, pa.array(p1.view(np.int64)), pa.array(p2.view(np.int64)), listed], names=["id", "p1", "p2", "keys"])

    return chosen.mapInArrow(tidy(run), f"id {dict(chosen.dtypes)['id']}, p1 long, p2 long, keys array<long>")


def bags(docs: DataFrame, needed: DataFrame, words: int = WORDS) -> DataFrame:
    """(id, bag) for the ids in `needed`: the sorted 64-bit hashes of a text's shingles, the n-th copy of one as an element of its own,
    so that the weighted Jaccard similarity of texts is that of these sets. One row for an id; `docs`: (id, text)."""
    kind = dict(docs.dtypes)["id"]

    def run(batches: Iterator):
        import pyarrow as pa

        for batch in batches:
            raw, offsets = utf8_buffers(batch.column(1))
            for lo, hi in blocks(offsets):
                r, x, w = shingles(raw[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo], words)
                nth = np.arange(int(w.sum())) - np.repeat(np.cumsum(w) - w, w)
                row, x = np.repeat(r, w), mix(np.repeat(x, w) + nth.astype(np.uint64) * _STEP)
                x = x[np.lexsort((x, row))]
                at = np.searchsorted(row, np.arange(hi - lo + 1))
                bag = [x[i:j].tobytes() for i, j in zip(at[:-1].tolist(), at[1:].tolist())]
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(lo, hi - lo), pa.array(bag, pa.binary())], names=["id", "bag"])

    chosen = docs.join(needed, "id", "left_semi").select("id", "text")
    return chosen.mapInArrow(tidy(run), f"id {kind}, bag binary").groupBy("id").agg(F.first("bag").alias("bag"))


def similar(x: np.ndarray, y: np.ndarray) -> float:
    """Jaccard similarity of two bags."""
    n = len(x) + len(y)
    common = n - len(distinct(np.concatenate([x, y])))
    return common / (n - common) if n else 0.0


def verified(pairs: DataFrame, bag_table: DataFrame, similarity: float) -> DataFrame:
    """The pairs (a, b) whose similarity is at least `similarity`."""
    one = pairs.join(bag_table.select(F.col("id").alias("b"), F.col("bag").alias("y")), "b")
    two = one.join(bag_table.select(F.col("id").alias("a"), F.col("bag").alias("x")), "a").select("a", "b", "x", "y")
    kind = dict(pairs.dtypes)["a"]

    def run(batches: Iterator):
        import pyarrow as pa

        for batch in batches:
            ok = [similar(np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)) >= similarity for x, y in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist())]
            yield batch.select([0, 1]).filter(pa.array(ok, pa.bool_()))

    return two.mapInArrow(tidy(run), f"a {kind}, b {kind}")


def classes(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", similarity: float = SIMILARITY, words: int = WORDS, bands: int = BANDS, rows: int = ROWS) -> DataFrame:
    """(id, class_id) for each distinct id: the smallest id of the texts linked with it, directly or through others.

    Two texts are linked if the weighted Jaccard similarity of their word shingles is at least `similarity` and a band of their
    signatures agrees (at 0.8 all but 3 in 100,000 such pairs). Copies with equal shingles are one text from the start. Each text is
    first compared with the smallest one of its buckets, that which most of them share; then the members of each bucket that still
    holds several classes are compared among each other, where only as many links come out as join classes. Texts without words and
    null ids are in no class but their own. An id that occurs more than once counts once, with one of its texts.
    """
    made = written(profiles(docs, id_col, text_col, words, bands, rows))
    reps = written(made.groupBy("p1", "p2").agg(F.min("id").alias("rep"), F.first("keys").alias("keys")))
    members = reps.select("rep", F.explode("keys").alias("key"))
    buckets = members.groupBy("key").agg(F.min("rep").alias("centre"), F.max("rep").alias("last")).where("centre <> last").select("key", "centre")
    crowd = written(members.join(buckets, "key"))
    star = crowd.where("rep <> centre").groupBy("rep", "centre").agg(F.count("*").alias("n")).groupBy(F.col("rep").alias("a")).agg(F.min(F.struct((-F.col("n")).alias("n"), "centre")).alias("m")).select("a", F.col("m.centre").alias("b"))
    texts = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).where("id is not null and text is not null")
    held = written(bags(texts, crowd.select(F.col("rep").alias("id")).distinct(), words))
    links = written(verified(star, held, similarity))
    roots = components(links)
    rows = _rooted(crowd.select("key", "rep"), roots)
    mixed = rows.groupBy("key").agg(F.min("root").alias("r1"), F.max("root").alias("r2"), F.count("*").alias("c")).where("r1 <> r2").select("key", "c")
    open_rows = written(rows.join(mixed, "key"))
    if open_rows.limit(1).count():
        more = written(links_in_buckets(open_rows, held, similarity).distinct())
        if more.limit(1).count():
            roots = components(links.unionByName(more))
    of_rep = reps.join(roots, F.col("rep") == F.col("node"), "left").select("p1", "p2", F.coalesce("root", "rep").alias("class_id"))
    found = made.select("id", "p1", "p2").join(of_rep, ["p1", "p2"]).groupBy("id").agg(F.min("class_id").alias("class_id"))
    everyone = docs.select(F.col(id_col).alias("id")).distinct()
    return everyone.join(found, "id", "left").select(F.col("id").alias(id_col), F.coalesce("class_id", "id").alias("class_id"))


def _rooted(rows: DataFrame, roots: DataFrame) -> DataFrame:
    return rows.join(roots.select(F.col("node").alias("rep"), "root"), "rep", "left").withColumn("root", F.coalesce("root", "rep"))


def links_in_buckets(rows: DataFrame, held: DataFrame, similarity: float) -> DataFrame:
    """(a, b): links that join the classes of each bucket as far as its members' similarities do. `rows`: (key, rep, root, c), c being
    the number of the bucket's members.

    A pair that several buckets share is compared in that of the smallest key alone. A bucket of more than CELL members is dealt
    into blocks, and each pair of blocks is a group of its own, so that no task holds a whole large bucket.
    """
    kind = dict(rows.dtypes)["rep"]
    every = rows.groupBy("rep").agg(F.first("root").alias("root"), F.sort_array(F.collect_list("key")).alias("keys"))
    full = every.join(held.select(F.col("id").alias("rep"), "bag"), "rep")
    parts = F.ceil(F.col("c") / CELL).cast("int")
    dealt = rows.select("key", "rep", F.pmod(F.xxhash64("rep"), parts).cast("int").alias("part"), F.explode(F.sequence(F.lit(0), parts - 1)).alias("other"))
    dealt = dealt.select("key", "rep", "part", F.least("part", "other").alias("i"), F.greatest("part", "other").alias("j"))
    cells = dealt.join(full, "rep").select("key", "i", "j", "rep", "root", "part", "keys", "bag")

    def run(group, table):
        import pyarrow as pa

        key, i, j = (x.as_py() for x in group)
        bag = [np.frombuffer(x, np.uint64) for x in table.column("bag").to_pylist()]
        size = np.array([len(x) for x in bag])
        place = lambda lists: np.append(0, np.cumsum([len(x) for x in lists]))
        elements, at = np.unique(np.concatenate(bag), return_inverse=True)[1], place(bag)
        lower = [np.array(x, np.int64) for x in table.column("keys").to_pylist()]
        lower = [x[x < key] for x in lower]
        shared, keys_at = np.unique(np.concatenate(lower), return_inverse=True)[1], place(lower)
        label = np.unique(table.column("root").to_numpy(), return_inverse=True)[1]
        part = table.column("part").to_numpy()
        mark, key_mark = np.zeros(int(elements.max()) + 1 if len(elements) else 1, bool), np.zeros(int(shared.max()) + 1 if len(shared) else 1, bool)
        a, b = [], []
        for x in range(len(bag)):
            rest = np.arange(x + 1, len(bag)) if i == j else np.flatnonzero(part == j) if part[x] == i else label[:0]
            rest = rest[(label[rest] != label[x]) & (np.minimum(size[rest], size[x]) >= similarity * np.maximum(size[rest], size[x]) - 1e-9)]
            if keys_at[x] < keys_at[x + 1]:
                rest = rest[~_hits(key_mark, shared, keys_at, x, rest).astype(bool)]
            if not len(rest):
                continue
            common = _hits(mark, elements, at, x, rest)
            for y in rest[common >= similarity * (size[rest] + size[x] - common) - 1e-9].tolist():
                if label[y] != label[x]:
                    label[label == label[y]] = label[x]
                    a.append(x)
                    b.append(y)
        reps = table.column("rep").combine_chunks()
        return pa.table({"a": reps.take(pa.array(a, pa.int64())), "b": reps.take(pa.array(b, pa.int64()))})

    return cells.groupBy("key", "i", "j").applyInArrow(run, f"a {kind}, b {kind}")


def _hits(mark: np.ndarray, values: np.ndarray, at: np.ndarray, x: int, rest: np.ndarray) -> np.ndarray:
    """How many values member x shares with each of `rest`; member m has values[at[m]:at[m + 1]]."""
    mark[values[at[x] : at[x + 1]]] = True
    n = at[rest + 1] - at[rest]
    ends = np.cumsum(n)
    where = np.arange(int(n.sum())) + np.repeat(at[rest] - ends + n, n)
    found = np.append(0, np.cumsum(mark[values[where]]))
    mark[values[at[x] : at[x + 1]]] = False
    return found[ends] - found[ends - n]
