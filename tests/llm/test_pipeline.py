"""The pipeline's stages in order against their plain versions."""

from collections import Counter

import pytest
from tests.compare import SMALL

from tests.llm.test_operators import bag, components_of, hits, lower, matching_lines, WORDS


@pytest.fixture(scope="module")
def stages():
    import corpus_pipeline

    return corpus_pipeline


def test_pipeline(spark, stages):
    from rangefold.llm.common import written

    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    columns = docs.columns
    assert [n for n, _ in stages.STAGES] == ["language_id", "line_dedup", "near_duplicates", "benchmark_decontamination", "bpe"]
    texts = {r.doc_id: r.text for r in docs.collect()}
    for name, stage in stages.STAGES:
        docs = written(stage(spark, docs, SMALL))
        if name == "bpe":
            break
        assert docs.columns == columns
        got = {r.doc_id: r.text for r in docs.collect()}
        if name == "language_id":
            want = {i: t for i, t in texts.items() if any(c.isalpha() for c in t or "")}
        elif name == "line_dedup":
            gone = matching_lines(texts.items())
            want = {i: "\n".join(x for k, x in enumerate(t.split("\n")) if (i, k) not in gone) for i, t in texts.items()}
        elif name == "near_duplicates":
            roots = components_of({i: bag(t) for i, t in texts.items()})
            want = {i: t for i, t in texts.items() if roots[i] == i}
        else:
            patterns: dict = {}
            for r in spark.read.parquet(f"{SMALL}/benchmark.parquet").collect():
                w = WORDS.findall(lower(r.text))
                for k in range(max(1, len(w) - 12)):
                    patterns.setdefault(tuple(w[k : k + 13]), set()).add(str(r.item_id))
            judged = {i: hits(t, patterns) for i, t in texts.items()}
            want = {i: t for i, t in texts.items() if not (judged[i][1] and 20 * judged[i][1] >= judged[i][0])}
        assert got == want, name
        texts = got
    assert Counter(r.doc_id for r in docs.collect()) == Counter(texts.keys())


def test_pipeline_keeps_odd_rows(spark, stages):
    rows = [(1, None, None, "s", 0), (2, "Hello there my friend", "en", None, 21), (None, "Hello again", "en", "s", 11), (2, "Hello there my friend", "en", None, 21)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    for name, stage in stages.STAGES[:4]:
        docs = stage(spark, docs, SMALL)
        assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars"]
    assert Counter(r.doc_id for r in docs.collect()) == Counter([2, None])
