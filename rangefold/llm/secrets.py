"""Secret scans in DataFrame functions alone: fixed patterns, and random strings told from identifiers by Markov models."""

from __future__ import annotations

import json
import math
from collections import Counter

import numpy as np
from pyspark.sql import DataFrame, SparkSession, functions as F

#: Kind -> (pattern of what stands before the measured part, of that part, least characters of that part).
BASE = {
    "assign": (r"""(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?""", r"[A-Za-z0-9+/_.=-]+", 12),
    "access": ("", r"AKIA[A-Z0-9]{14,}", 18),
    "hex": ("", r"[0-9a-f]{16,}", 16),
}
#: What the Markov models judge: long tokens.
RANDOM, TOKEN = "random", r"[A-Za-z0-9+/_-]{20,}"
#: Private-use marks put around matches; where a text holds them they are replaced first, which moves no character.
EDGE, INNER, OTHER = "\ue000", "\ue001", "\ue002"
#: Code points 43 to 122 are the models' states. Strings labelled random.
LOW, STATES, SAMPLE = 43, 80, 3000
#: Log-likelihood ratio from which a token counts as random.
THRESHOLD = 12.0
#: Pieces whose places are summed one by one; the sums of earlier blocks of so many are made once.
STEP = 64


def marked(before: str, part: str):
    """The text's pieces, outside and inside a match by turns."""
    return F.split(F.regexp_replace("__t", f"({before})({part})", f"{EDGE}$1{INNER}$2{EDGE}"), EDGE, -1)


def places(pieces: str, least: int) -> str:
    """SQL for the matches in an array of pieces: array of (start, end, value) whose measured part is long enough."""
    n = f"transform({pieces}, x -> length(replace(x, '{INNER}', '')))"
    blocks = f"sequence(0, (size(n) - 1) div {STEP})"
    add = "0L, (a, x) -> a + x"
    inside = f"""filter(flatten(transform(array({n}), n -> flatten(transform(array(transform({blocks}, b -> aggregate(slice(n, b * {STEP} + 1, {STEP}), {add}))), sums ->
        flatten(transform({blocks}, b -> flatten(transform(array(aggregate(slice(sums, 1, b), {add})), base ->
            transform(sequence(b * {STEP}, least((b + 1) * {STEP}, size(n)) - 1), i -> named_struct('i', i,
                's', base + aggregate(slice(n, b * {STEP} + 1, i - b * {STEP}), {add}), 'n', n[i])))))))))),
        p -> p.i % 2 = 1 and length(substring_index({pieces}[p.i], '{INNER}', -1)) >= {least})"""
    found = f"transform({inside}, p -> named_struct('s', p.s, 'e', p.s + p.n, 'v', substring_index({pieces}[p.i], '{INNER}', -1)))"
    return f"case when size({pieces}) > 1 then {found} else cast(array() as array<struct<s:bigint,e:bigint,v:string>>) end"


def likelihood(token: str, table: str = "__scores") -> str:
    """SQL for the log-likelihood ratio of a token, from an array of STATES * STATES transition scores."""
    codes = f"transform(split({token}, ''), c -> ascii(c) - {LOW})"
    return f"""aggregate(transform(array({codes}), c -> aggregate(slice(sequence(1, size(c)), 1, size(c) - 1), 0D,
        (a, i) -> a + coalesce({table}[c[i - 1] * {STATES} + c[i]], 0D))), 0D, (a, x) -> a + x)"""


def random_strings(spark: SparkSession) -> DataFrame:
    """Strings labelled random: digests in several spellings."""
    digest = F.sha2(F.col("id").cast("string").cast("binary"), 256)
    plain = F.base64(F.unhex(digest))
    spelled = F.when(F.col("id") % 3 == 0, digest).when(F.col("id") % 3 == 1, F.translate(plain, "=", "")).otherwise(F.translate(F.upper(plain), "=+/", "AXZ"))
    return spark.range(SAMPLE).select(spelled.alias("s"))


def ordinary_words(docs: DataFrame, text_col: str) -> DataFrame:
    """(t, x, k, a, b, d0..d9): how often what stands where, from one pass over the words of all texts.

    Word i of a text with n words starts an identifier if i <= n - 4 (a), is second in one if 1 <= i <= n - 3 (b), and third if
    2 <= i <= n - 2 (d: by the first digit of the number that then follows, 7 * (i - 2)). t and x: `head` or `in` with a pair of letters,
    at a word's begin or later; `end` with a word's last letter and the next word's first one as a capital; `size` with n (k texts)."""
    sums = ["k", "a", "b", *(f"d{j}" for j in range(10))]
    words = docs.select(F.regexp_extract_all(text_col, F.lit("[A-Za-z]{2,}"), F.lit(0)).alias("w"))
    # the number of words comes last in its array, so that texts are read once
    words = words.selectExpr("size(w) AS n", "concat(w, array(cast(size(w) AS string))) AS w")
    # outer: else the whole expression is evaluated twice, the first time to leave out empty arrays
    each = words.select("n", F.posexplode_outer(F.arrays_zip("w", F.expr("slice(w, 2, n)").alias("next"))).alias("i", "p"))
    each = each.where("i <> n - 1").selectExpr(
        "p.w AS word", "upper(left(p.next, 1)) AS next", "i <= n - 4 AS a", "i BETWEEN 1 AND n - 3 AS b", "CASE WHEN i BETWEEN 2 AND n - 2 THEN cast(left(cast((i - 2) * 7L AS string), 1) AS int) END AS d")
    found = each.groupBy("word", "next").agg(F.count("*").alias("k"), F.count_if("a").alias("a"), F.count_if("b").alias("b"), *(F.count_if(F.col("d") == j).alias(f"d{j}") for j in range(10)))
    parts = """CASE WHEN next IS NULL THEN array(named_struct('t', 'size', 'x', word)) ELSE concat(
        transform(sequence(1, length(word) - 1), k -> named_struct('t', if(k = 1, 'head', 'in'), 'x', substr(word, k, 2))),
        array(named_struct('t', 'end', 'x', concat(right(word, 1), next)))) END"""
    return found.select(F.explode(F.expr(parts)).alias("p"), *sums).groupBy("p.t", "p.x").agg(*(F.sum(c).alias(c) for c in sums))


def numbers(sizes: Counter) -> Counter:
    """Transitions of the numbers i (with the dash before) and 7 * i in the identifiers of texts with so many words (n -> texts)."""
    n, top = Counter(), max(sizes, default=0) - 3
    at = np.array(sorted(sizes), np.int64)
    later = np.append(np.cumsum(np.array([sizes[x] for x in at.tolist()], np.int64)[::-1])[::-1], 0)
    for lo in range(0, top, 1 << 20):
        i = np.arange(lo, min(lo + (1 << 20), top), dtype=np.int64)
        texts = later[np.searchsorted(at, i + 4)]
        for v in (i, 7 * i):
            left, w = v, texts
            while len(left):
                if v is i:
                    for d, c in enumerate(np.bincount(left[left < 10], w[left < 10], 10).tolist()):
                        n[f"-{d}"] += int(c)
                left, w = left[left > 9], w[left > 9]
                for d, c in enumerate(np.bincount(left % 100, w, 100).tolist()):
                    n[f"{d:02}"] += int(c)
                left = left // 10
    return n


def ordinary_transitions(docs: DataFrame, text_col: str = "text") -> Counter:
    """Transitions within strings labelled ordinary: for words A, B, C in a row, the i-th of a text (from 0) and all but its last
    three starting one, A_B_C, a-b-i, ABC with B and C capitalised, A/B/C7i, A_B in capitals, and A."""
    n, sizes = Counter(), Counter()
    for r in ordinary_words(docs, text_col).collect():
        a, b, d = r.a, r.b, r[5:]
        c = sum(d)
        if r.t == "size":
            sizes[int(r.x)] += r.k
            continue
        x, y = r.x
        if r.t == "end":
            counts = [(x + "_", a + b), (x.lower() + "-", a + b), (x + y, a), (x.lower() + y, b), (x + "/", a + b), (x.upper() + "_", a), *((f"{x}{j}", m) for j, m in enumerate(d))]
        else:
            head = r.t == "head"
            counts = [(x + y, 4 * a + 2 * b + 2 * c), ((x + y).lower(), a + b), ((x + y).upper(), a + b), ((x.upper() if head else x.lower()) + y.lower(), b + c)]
            if head:
                counts += [("_" + x, b + c), ("-" + x.lower(), b), ("/" + x, b + c), ("_" + x.upper(), b)]
        for pair, m in counts:
            n[pair] += m
    return n + numbers(sizes)


def transition_scores(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> list[float]:
    """log P(next | this, random) - log P(next | this, ordinary), smoothed, for all pairs of states: a table of fixed size.

    Random: SAMPLE strings made from digests. Ordinary: identifiers made from the words of all whole texts. Without texts all ordinary
    transitions count alike; null texts are left out."""
    pairs = random_strings(docs.sparkSession).select(F.explode(F.expr("transform(sequence(1, length(s) - 1), i -> substr(s, i, 2))")).alias("x"))
    counted = [ordinary_transitions(docs, text_col), Counter({r.x: r["count"] for r in pairs.groupBy("x").count().collect()})]
    n = [[1.0 / STATES] * (STATES * STATES) for _ in range(2)]
    for label, found in enumerate(counted):
        for (x, y), m in found.items():
            if LOW <= ord(x) < LOW + STATES and LOW <= ord(y) < LOW + STATES:
                n[label][(ord(x) - LOW) * STATES + ord(y) - LOW] += m
    total = [[sum(x[i * STATES : (i + 1) * STATES]) for i in range(STATES)] for x in n]
    return [math.log(n[1][k] / total[1][k // STATES]) - math.log(n[0][k] / total[0][k // STATES]) for k in range(STATES * STATES)]


def scan(docs: DataFrame, scores: list[float], id_col: str = "doc_id", text_col: str = "text", keep: tuple[str, ...] = (), threshold: float = THRESHOLD) -> DataFrame:
    """(id, *keep, base, found): arrays of (start, kind's number, end, kind, value), by start, then kind; code points, end exclusive.

    `base`: matches of the patterns, leftmost and without overlap within a kind, whose measured part is long enough.
    `found`: base, and kind `random`: tokens that overlap no base match, and are likelier under the
    model of random strings. Null and empty texts give empty arrays; repeated rows stay; names of `keep` must not be `base` or `found`, nor begin
    with two underscores.
    """
    kinds = {**BASE, RANDOM: ("", TOKEN, 20)}
    t = F.translate(F.coalesce(F.col(text_col), F.lit("")), EDGE + INNER, OTHER * 2)
    rows = docs.select(F.col(id_col), *keep, t.alias("__t"))
    rows = rows.select(id_col, *keep, *(marked(before, part).alias(f"__p_{k}") for k, (before, part, _) in kinds.items()))
    rows = rows.select(id_col, *keep, *(F.expr(places(f"__p_{k}", least)).alias(f"__m_{k}") for k, (_, _, least) in kinds.items()))
    as_span = lambda k, i: f"transform(__m_{k}, x -> named_struct('start', x.s, 'no', {i}, 'end', x.e, 'kind', '{k}', 'value', x.v))"
    base = ", ".join(as_span(k, i) for i, k in enumerate(BASE))
    rows = rows.select(id_col, *keep, F.expr(f"array_sort(concat({base}))").alias("__base"), f"__m_{RANDOM}")
    rows = rows.withColumn("__scores", F.from_json(F.lit(json.dumps([round(x, 6) for x in scores])), "array<double>"))
    free = f"filter(__m_{RANDOM}, x -> not exists(__base, b -> b.start < x.e and x.s < b.end) and {likelihood('x.v')} >= {threshold})"
    rows = rows.withColumn(f"__m_{RANDOM}", F.expr(f"case when size(__m_{RANDOM}) > 0 then {free} else __m_{RANDOM} end"))
    return rows.select(id_col, *keep, F.col("__base").alias("base"), F.expr(f"array_sort(concat(__base, {as_span(RANDOM, len(BASE))}))").alias("found"))


def joined(spans: str) -> str:
    return f"array_join(transform({spans}, x -> concat(x.kind, ':', x.start, ':', x.end)), ',')"
