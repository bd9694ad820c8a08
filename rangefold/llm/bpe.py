"""Byte-level BPE encoding and decoding through a table of distinct words."""

from __future__ import annotations

import hashlib
import json
import os
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, functions as F

from rangefold.llm.common import MIX1, mix, span_hashes, tidy, utf8_buffers

#: Fixed value: the public split pattern of this vocabulary.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
#: Bytes and rows of texts whose words are asked for together; bytes of text for each bucket of the table of words; words of texts
#: that are decoded at a time; bytes of words that are hashed at a time.
CHUNK_BYTES, CHUNK_ROWS, BUCKET_BYTES, STRETCH, HASH_BYTES = 6 << 20, 16384, 32 << 20, 1 << 17, 1 << 17
ENCODED = "n_tokens long, ids_sha256 string, decoded_sha256 string"


class Encoder:
    """Words to ids; a word is one unit of the split pattern."""

    def __init__(self, text: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # a task has one core, and each thread would keep memory of its own
        from tokenizers import Tokenizer, pre_tokenizers

        self.one = Tokenizer.from_str(text)
        self.one.pre_tokenizer = pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)
        self.one.encode_special_tokens = True
        self.one.no_truncation()
        self.one.no_padding()

    def words(self, raw: np.ndarray, starts: np.ndarray, ends: np.ndarray, special: dict[str, int], stretch: int = 1024) -> tuple[np.ndarray, np.ndarray]:
        """Number of ids of each word raw[start:end], and all ids; a special token's string is that token. Only a stretch of words is
        held as Python strings at a time: they take many times the words' bytes."""
        size, ids = [], []
        for lo in range(0, len(starts), stretch):
            part = [raw[a:z].tobytes().decode("utf-8", "replace") for a, z in zip(starts[lo : lo + stretch].tolist(), ends[lo : lo + stretch].tolist())]
            found = [[special[w]] if w in special else e.ids for w, e in zip(part, self.one.encode_batch(part, add_special_tokens=False))]
            size.append(np.fromiter(map(len, found), np.int64, len(found)))
            ids.append(np.fromiter((i for x in found for i in x), "<u4", int(size[-1].sum())))
        return np.concatenate([np.zeros(0, np.int64), *size]), np.concatenate([np.zeros(0, "<u4"), *ids])


class Pieces:
    """Ids to pieces (bytes), in flat arrays; and the tokens that are looked for in the raw text."""

    def __init__(self, text: str):
        spec = json.loads(text)
        if any(x.get(flag) for x in spec["added_tokens"] for flag in ("lstrip", "rstrip", "single_word")):
            raise ValueError("added tokens that take in white space or are whole words only are not supported")
        self.special = {x["content"]: x["id"] for x in spec["added_tokens"]}
        plain = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or 174 <= b <= 255]
        as_byte = {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(b for b in range(256) if b not in set(plain))}
        named = [*spec["model"]["vocab"].items(), *((x["content"], x["id"]) for x in spec["added_tokens"])]
        pieces = [b""] * (max(i for _, i in named) + 1)
        for piece, i in named:
            pieces[i] = bytes(as_byte[c] for c in piece) if all(c in as_byte for c in piece) else piece.encode()
        self.sizes = np.array([len(p) for p in pieces], np.int64)
        self.starts = np.concatenate([[0], np.cumsum(self.sizes)[:-1]])
        self.blob = np.frombuffer(b"".join(pieces), np.uint8)


def word_hashes(raw: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """span_hashes() of words that lie one after the other, some HASH_BYTES at a time: hashing takes many times the bytes it reads."""
    out, lo = np.zeros(len(ends), np.uint64), 0
    while lo < len(ends):
        at = int(ends[lo - 1]) if lo else 0
        hi = max(lo + 1, int(np.searchsorted(ends, at + HASH_BYTES, side="right")))
        own = ends[lo:hi] - at
        out[lo:hi] = span_hashes(raw[at : at + int(own[-1])], np.append(0, own[:-1]), own)
        lo = hi
    return out


def gathered(values: np.ndarray, first: np.ndarray, n: np.ndarray) -> np.ndarray:
    """values[first[0] : first[0] + n[0]], values[first[1] : ...] and so on, one after the other."""
    ends = np.cumsum(n)
    return values[np.repeat(first - ends + n, n) + np.arange(int(ends[-1]) if len(ends) else 0)]


def _quoted(tokens) -> str:
    return "|".join("".join(c if c.isalnum() else f"\\{c}" if c.isascii() else c for c in t) for t in sorted(tokens, key=len, reverse=True))


def split_words(text_col: str, special=()):
    """Spark's split of a text column into the words of the pattern. Special tokens are words of their own, and texts are cut at them
    first."""
    text, words = F.coalesce(F.col(text_col), F.lit("")), lambda t: F.regexp_extract_all(t, F.lit("(?U)" + PATTERN), F.lit(0))
    if not special:
        return words(text)
    found = F.regexp_extract_all(text, F.lit(f"({_quoted(special)})"), F.lit(1))
    parts = F.transform(F.split(text, _quoted(special), -1), lambda t, i: F.concat(words(t), F.slice(found, i + 1, F.lit(1))))
    return F.when(text.rlike(_quoted(special)), F.flatten(parts)).otherwise(words(text))


def distinct_words(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """All distinct words with their counts: (word, n). Partial counts come before the shuffle."""
    return docs.select(F.explode(split_words(text_col)).alias("word")).groupBy("word").agg(F.count("*").alias("n"))


@dataclass
class Chunk:
    """number; ids of its rows; words of each; their numbers in `words`, one after the other; its distinct words, by bucket, and their
    buckets; a digest of the distinct words."""

    number: int
    ids: object
    counts: np.ndarray
    at: np.ndarray
    words: object
    bucket: np.ndarray
    digest: int


class Chunks:
    """Cuts the words of a partition's rows into chunks: one ends after so many rows or bytes, wherever batches end, so that a second
    reading of the same rows gives the same chunks."""

    def __init__(self, buckets: int):
        self.number, self.buckets = -1, buckets
        self.bytes, self.sizes, self.words, self.ids = 0, 0, [], []

    def read(self, batches: Iterator) -> Iterator[Chunk]:
        """Of batches (bytes, words, id, partition)."""
        for batch in batches:
            lo, sizes = 0, batch.column(0).to_pylist()
            if self.number < 0 and len(sizes):
                self.number = batch.column(3)[0].as_py() << 32
            for i, n in enumerate(sizes, 1):
                self.sizes, self.bytes = self.sizes + 1, self.bytes + n
                if self.sizes >= CHUNK_ROWS or self.bytes >= CHUNK_BYTES:
                    yield self.ended(batch, lo, i)
                    lo = i
            self.add(batch, lo, len(sizes))
        if self.ids:
            yield self.ended(None, 0, 0)

    def add(self, batch, lo: int, hi: int) -> None:
        if lo < hi:
            self.words.append(batch.column(1).slice(lo, hi - lo))
            self.ids.append(batch.column(2).slice(lo, hi - lo))

    def ended(self, batch, lo: int, hi: int) -> Chunk:
        import pyarrow as pa
        import pyarrow.compute as pc

        self.add(batch, lo, hi)
        words, ids = pa.concat_arrays(self.words), pa.concat_arrays(self.ids)
        counts = pc.list_value_length(words).to_numpy(zero_copy_only=False).astype(np.int64)
        coded = words.flatten().dictionary_encode()
        raw, offsets = utf8_buffers(coded.dictionary)
        h = word_hashes(raw, offsets[1:])
        bucket = (h % np.uint64(self.buckets)).astype(np.int32)
        order = np.lexsort((h, bucket))
        place = np.empty(len(order), np.uint32)
        place[order] = np.arange(len(order))
        at = place[coded.indices.to_numpy()]
        del words
        out = Chunk(self.number, ids, counts, at, coded.dictionary.take(pa.array(order)), bucket[order], int(mix(h[order] + np.arange(len(h)).astype(np.uint64) * MIX1).sum(dtype=np.uint64).view(np.int64)) if len(h) else 0)
        self.number, self.bytes, self.sizes, self.words, self.ids = self.number + 1, 0, 0, [], []
        return out


def pack(*arrays: np.ndarray) -> bytes:
    """Arrays as bytes, compressed; unpack() gives them back."""
    import zstandard

    sizes = np.array([a.nbytes for a in arrays], np.int64)
    return zstandard.compress(b"".join([sizes, *map(np.ascontiguousarray, arrays)]), 1)


def unpack(data: bytes, *kinds: str) -> list[np.ndarray]:
    import zstandard

    raw = zstandard.decompress(data)
    ends = np.cumsum(np.append(8 * len(kinds), np.frombuffer(raw, np.int64, len(kinds)))).tolist()
    return [np.frombuffer(raw[a:z], k) for a, z, k in zip(ends, ends[1:], kinds)]


def asked_words(split: DataFrame, buckets: int) -> DataFrame:
    """(bucket, chunk, digest, words): the distinct words of each chunk, by bucket of their hash. `split`: (bytes, words, id, partition)."""

    def run(batches: Iterator):
        import pyarrow as pa

        for c in Chunks(buckets).read(batches):
            raw, offsets = utf8_buffers(c.words)
            cut = np.flatnonzero(np.append(True, c.bucket[1:] != c.bucket[:-1])[: len(c.bucket)])
            lengths, m = np.diff(offsets).astype(np.uint32), len(cut)
            packed = [pack(lengths[a:z], raw[offsets[a] : offsets[z]]) for a, z in zip(cut.tolist(), [*cut[1:].tolist(), len(lengths)])]
            yield pa.RecordBatch.from_arrays([pa.array(c.bucket[cut]), pa.array([c.number] * m, pa.int64()), pa.array([c.digest] * m, pa.int64()), pa.array(packed, pa.binary())], names=["bucket", "chunk", "digest", "words"])

    return split.mapInArrow(tidy(run), "bucket int, chunk long, digest long, words binary")


def coded_words(asked: DataFrame, held, buckets: int) -> DataFrame:
    """(chunk, bucket, digest, codes): each bucket's distinct words are encoded once, and given back to all chunks that asked."""

    def run(batches: Iterator):
        import pyarrow as pa

        vocab, pieces = held.value
        encoder = None

        def answered(bucket, rows):
            nonlocal encoder
            encoder = encoder or Encoder(vocab)
            asked = [unpack(words, "<u4", "u1") for _, _, words in rows]
            raw, sizes = np.concatenate([r for _, r in asked]), [len(n) for n, _ in asked]
            ends = np.cumsum(np.concatenate([n for n, _ in asked]), dtype=np.int64)
            del asked
            _, where, which = np.unique(word_hashes(raw, ends), return_index=True, return_inverse=True)
            last = ends[where]
            start = np.where(where > 0, ends[where - 1], 0)
            del ends
            size, ids = encoder.words(raw, start, last, pieces.special)
            del raw, where, start, last
            first = np.cumsum(size) - size
            lo = 0
            for (chunk, digest, _), n in zip(rows, sizes):
                own = which[lo : lo + n]
                lo += n
                yield pa.RecordBatch.from_arrays([pa.array([chunk], pa.int64()), pa.array([bucket], pa.int32()), pa.array([digest], pa.int64()), pa.array([pack(size[own].astype(np.uint32), gathered(ids, first[own], size[own]))], pa.binary())], names=["chunk", "bucket", "digest", "codes"])

        bucket, rows = None, []
        for batch in batches:
            for b, *row in zip(*(c.to_pylist() for c in batch.columns)):
                if b != bucket and rows:
                    yield from answered(bucket, rows)
                    rows = []
                bucket = b
                rows.append(row)
        if rows:
            yield from answered(bucket, rows)

    return asked.repartition(buckets, "bucket").sortWithinPartitions("bucket").mapInArrow(tidy(run), "chunk long, bucket int, digest long, codes binary")


def encode(docs: DataFrame, vocab_json: str, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False) -> DataFrame:
    """Encode and decode every whole text; one row (id, n_tokens, ids_sha256, decoded_sha256[, ids, decoded]) per input row.

    Texts are split in Spark. Each chunk of a partition's texts asks for its distinct words; the words meet by hash, each distinct one
    is encoded once for the whole table, and the answers join the chunk's word positions, where ids go back to their places. Ids are
    decoded by joining them to pieces. Words travel once for each chunk, not for each occurrence.
    Null and empty texts have no tokens. Repeated rows stay; only the two named columns are read, so others may have any name. A
    special token's string in a text is that token, as the library has it by default. `docs` is read twice and must deal out its rows
    alike both times, as files and written tables do; if it does not, the job fails rather than give wrong ids.
    """
    spark = docs.sparkSession
    rows = docs.select(F.col(id_col).alias("__id"), F.col(text_col).alias("__text"))
    kind = dict(rows.dtypes)["__id"]
    pieces = Pieces(vocab_json)
    held = spark.sparkContext.broadcast((vocab_json, pieces))
    total = rows.agg(F.sum(F.octet_length("__text"))).first()[0] or 0
    buckets = max(1, -(-total // BUCKET_BYTES))
    split = rows.select(F.coalesce(F.octet_length("__text"), F.lit(0)).alias("n"), split_words("__text", pieces.special).alias("words"), F.col("__id").alias("id"), F.spark_partition_id().alias("part"))

    def positions(batches: Iterator):
        import pyarrow as pa

        for c in Chunks(buckets).read(batches):
            listed = pa.ListArray.from_arrays(pa.array([0, len(c.ids)], pa.int32()), c.ids)
            yield pa.RecordBatch.from_arrays([pa.array([c.number], pa.int64()), pa.nulls(1, pa.int32()), pa.array([c.digest], pa.int64()), pa.array([pack(c.counts, c.at)], pa.binary()), listed], names=["chunk", "bucket", "digest", "codes", "ids"])

    def joined(batches: Iterator):
        import pyarrow as pa

        pieces = held.value[1]
        chunk, answers = None, []
        for batch in batches:
            for number, bucket, digest, data, ids in zip(*(batch.column(i).to_pylist() for i in range(3)), batch.column(3), batch.column(4)):
                if number != chunk:
                    chunk, answers = number, []
                if bucket is not None:
                    answers.append((digest, *unpack(data.as_buffer(), "<u4", "<u4")))
                    continue
                counts, at = unpack(data.as_buffer(), "<i8", "<u4")
                size, code = (np.concatenate([np.zeros(0, np.uint32), *x]) for x in (([a[1] for a in answers]), ([a[2] for a in answers])))
                if any(a[0] != digest for a in answers) or (len(at) and int(at.max()) >= len(size)):
                    raise RuntimeError("the rows were dealt out otherwise when they were read again; write the table first")
                first, ends = np.cumsum(size, dtype=np.int64) - size, np.cumsum(counts)
                lo = 0
                while lo < len(counts):
                    before = int(ends[lo] - counts[lo])
                    hi = min(len(counts), max(lo + 1, int(np.searchsorted(ends, before + STRETCH, side="right"))))
                    words = at[before : int(ends[hi - 1])]
                    n = size[words].astype(np.int64)
                    tokens = gathered(code, first[words], n).astype("<u4", copy=False)
                    of_text = np.append(0, np.cumsum(n))[np.append(before, ends[lo:hi]) - before]
                    raw = gathered(pieces.blob, pieces.starts[tokens], pieces.sizes[tokens]).tobytes()
                    of_raw = np.append(0, np.cumsum(pieces.sizes[tokens]))[of_text].tolist()
                    every = [tokens[a:z] for a, z in zip(of_text[:-1].tolist(), of_text[1:].tolist())]
                    decoded = [raw[a:z].decode("utf-8", "replace") for a, z in zip(of_raw, of_raw[1:])]
                    cols = [ids.values.slice(lo, hi - lo), pa.array(np.diff(of_text)), pa.array([hashlib.sha256(t.tobytes()).hexdigest() for t in every], pa.string()), pa.array([hashlib.sha256(d.encode()).hexdigest() for d in decoded], pa.string())]
                    if with_ids:
                        cols += [pa.array([t.astype(np.int32) for t in every], pa.list_(pa.int32())), pa.array(decoded, pa.string())]
                    yield pa.RecordBatch.from_arrays(cols, names=[id_col, "n_tokens", "ids_sha256", "decoded_sha256", *["ids", "decoded"][: 2 * with_ids]])
                    lo = hi

    answers = coded_words(asked_words(split, buckets), held, buckets).withColumn("ids", F.lit(None).cast(f"array<{kind}>"))
    places = split.mapInArrow(tidy(positions), f"chunk long, bucket int, digest long, codes binary, ids array<{kind}>")
    met = answers.unionByName(places).repartition(max(1, -(-total // CHUNK_BYTES)), "chunk").sortWithinPartitions("chunk", F.col("bucket").asc_nulls_last())
    return met.mapInArrow(tidy(joined), f"`{id_col}` {kind}, {ENCODED}" + (", ids array<int>, decoded string" if with_ids else ""))
