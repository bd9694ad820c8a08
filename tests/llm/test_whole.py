"""Registered queries and stages over all that their operators are defined on, without floors or samples."""

from tests.compare import SMALL
from tests.llm.test_operators import WORDS, lower

from rangefold.llm import chat, queries, secrets


# 10: lines of any number of words


def all_matching_lines(rows):
    lines = [((i, k), frozenset(WORDS.findall(lower(x)))) for i, t in sorted(rows) for k, x in enumerate((t or "").split("\n"))]
    lines = [x for x in lines if x[1]]
    return {a for n, (a, s) in enumerate(lines) if any(len(s & t) / len(s | t) >= 0.8 for _, t in lines[:n])}


def test_short_lines(spark, tmp_path):
    import corpus_pipeline

    rows = [(1, "short\n日本語の長い行\na b c d\n---"), (2, "short\nShort!\n日本語の長い行\ne d c b a\n---\na b c"), (3, "a c b\na b\nlong line of many more words"), (4, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    want = {(2, 0), (2, 1), (2, 2), (2, 3), (3, 0)}
    assert {(r.doc_id, k) for r in queries.op10_line_dedup(spark, str(tmp_path)).collect() for k in r.removed} == want == all_matching_lines(rows)
    kept = {r.doc_id: r.text for r in corpus_pipeline.line_dedup(spark, docs, str(tmp_path)).collect()}
    assert kept == {1: rows[0][1], 2: "---\na b c", 3: "a b\nlong line of many more words", 4: None}


def test_all_lines(spark):
    texts = {r.doc_id: r.text for r in spark.read.parquet(f"{SMALL}/documents.parquet").collect()}
    got = {(r.doc_id, k) for r in queries.op10_line_dedup(spark, SMALL).collect() for k in r.removed}
    assert got == all_matching_lines(texts.items())


# 3: every conversation with a reply


def pairs_of(rows):
    turns = {}
    for c, n, role, text in rows:
        turns.setdefault(c, []).append((n, role, text))
    cut = {}
    for c, x in turns.items():
        x = sorted(x)
        ends = [i for i, t in enumerate(x) if t[1] == "assistant"]
        if ends:
            cut[c] = x[: ends[-1] + 1]
    ids, out = sorted(cut), {}
    line = lambda t: f"<|{t[1]}|>\n{t[2]}<|end|>\n"
    for i, c in enumerate(ids):
        other = cut[ids[(i + 1) % len(ids)]][-1][2]
        n = len(cut[c]) - (other != cut[c][-1][2])
        tail = cut[c][n:]
        out[c] = (n, "".join(map(line, cut[c][:n])), "".join(map(line, tail)), "".join(line((0, t[1], other)) for t in tail))
    return out


def test_preferences_of_all_conversations(spark):
    rows = [tuple(r) for r in spark.read.parquet(f"{SMALL}/conversations.parquet").select("conv_id", "turn", "role", "text").collect()]
    got = {r.pair_id: (r.n_prefix, r.prompt, r.chosen, r.rejected) for r in queries.op3_preferences(spark, SMALL).collect()}
    assert got == pairs_of(rows)
    assert all(r[3] or not r[2] for r in got.values())


def test_paired_replies_alone_and_empty(spark):
    schema = "conv_id long, turn int, role string, text string"
    one = chat.paired_replies(spark.createDataFrame([(7, 0, "user", "q"), (7, 1, "assistant", "a"), (7, 2, "user", "thanks"), (8, 0, "user", "q")], schema))
    assert sorted((r.pair_id, r.side, r.turn, r.text) for r in one.collect()) == [(7, "chosen", 0, "q"), (7, "chosen", 1, "a"), (7, "rejected", 0, "q")]
    assert chat.paired_replies(spark.createDataFrame([], schema)).count() == 0


# 9: all words train, letters alone can be random


def test_secrets_of_letters_and_deep_words(spark):
    key = "xQzKvWjRbTqHgZpXwFkN"
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    scores = secrets.transition_scores(docs)
    rows = spark.createDataFrame([(1, f"a key {key} here"), (2, "an_ordinary_identifier_of_words")], "doc_id long, text string")
    assert {r.doc_id: [x.value for x in r.found] for r in secrets.scan(rows, scores).collect()} == {1: [key], 2: []}
    deep = spark.createDataFrame([(1, "plain word " * 400 + "zqzq zqzq zqzq zqzq")], "doc_id long, text string")
    z, q = ord("z") - secrets.LOW, ord("q") - secrets.LOW
    assert secrets.transition_scores(deep)[z * secrets.STATES + q] < secrets.transition_scores(deep.where("false"))[z * secrets.STATES + q]
