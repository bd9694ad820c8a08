"""Preference formatting: the shared turns of a chosen and a rejected conversation as prompt, and two masked completions."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window, functions as F

from rangefold.llm.common import written

#: How a turn is written, and the role whose texts are trained on.
OPEN, MIDDLE, CLOSE, TRAINED = "<|", "|>\n", "<|end|>\n", "assistant"


def rendered(turn: str) -> str:
    return f"concat('{OPEN}', coalesce({turn}.role, ''), '{MIDDLE.encode('unicode_escape').decode()}', coalesce({turn}.text, ''), '{CLOSE.encode('unicode_escape').decode()}')"


def format_pairs(turns: DataFrame) -> DataFrame:
    """(pair_id, n_prefix, prompt, chosen, rejected, chosen_spans, rejected_spans), one row for each pair.

    `turns`: (pair_id, side 'chosen' or 'rejected', turn, role, text). Turns are ordered by number, then role and text, so ties
    and repeated rows have a fixed order. The prompt holds the longest common prefix of turns (role and text equal, null equals
    null), written once; each completion holds the turns after it. Spans (start, end) in code points of prompt + completion
    cover the texts of the trained role in that completion; what lies outside is masked. Null role and text are written empty;
    a side without turns is an empty completion; rows of other sides, or with a null pair_id, are left out.
    """
    one = F.struct("turn", "role", "text")
    side = lambda s: F.array_sort(F.collect_list(F.when(F.col("side") == s, one)))
    rows = turns.where("pair_id is not null and side in ('chosen', 'rejected')").groupBy("pair_id").agg(side("chosen").alias("c"), side("rejected").alias("r"))
    same = "transform(slice(arrays_zip(c, r), 1, least(size(c), size(r))), z -> z.c.role <=> z.r.role and z.c.text <=> z.r.text)"
    rows = rows.withColumn("same", F.expr(same)).withColumn("n_prefix", F.expr("case when array_position(same, false) > 0 then array_position(same, false) - 1 else size(same) end").cast("long"))
    rows = rows.select(
        "pair_id", "n_prefix", F.expr(f"array_join(transform(slice(c, 1, int(n_prefix)), t -> {rendered('t')}), '')").alias("prompt"),
        *(F.expr(f"slice({x}, int(n_prefix) + 1, size({x}))").alias(x) for x in "cr"),
    )
    return rows.select("pair_id", "n_prefix", "prompt", *(F.expr(f"array_join(transform({x}, t -> {rendered('t')}), '')").alias(n) for x, n in (("c", "chosen"), ("r", "rejected"))), *(F.expr(_spans(x)).alias(f"{n}_spans") for x, n in (("c", "chosen"), ("r", "rejected"))))


def _spans(side: str) -> str:
    head, tail = len(OPEN) + len(MIDDLE), len(CLOSE)
    return f"""aggregate({side}, named_struct('at', length(prompt), 'out', cast(array() as array<struct<start:int,end:int>>)),
        (a, t) -> named_struct('at', a.at + {head + tail} + length(coalesce(t.role, '')) + length(coalesce(t.text, '')),
            'out', if(t.role = '{TRAINED}', concat(a.out, array(named_struct('start', a.at + {head} + length(t.role),
                'end', a.at + {head} + length(t.role) + length(coalesce(t.text, ''))))), a.out)), a -> a.out)"""


def _next_texts(last: DataFrame) -> DataFrame:
    """(conv_id, other): the text t.text of the next id, for the last id that of the first; null if there is no other id.

    Ranges of ids are put in order one by one and linked by their first rows, so that no task holds all.
    """
    dealt = written(last.repartitionByRange("conv_id").select(F.spark_partition_id().alias("part"), F.struct("conv_id", F.col("t.text").alias("text")).alias("own")))
    firsts = sorted(dealt.groupBy("part").agg(F.min("own").alias("own")).collect(), key=lambda r: r.part)
    heads = last.sparkSession.createDataFrame([(r.part, n.own) for r, n in zip(firsts, firsts[1:] + firsts[:1])], f"part int, head {dict(dealt.dtypes)['own']}")
    after = F.coalesce(F.lead("own").over(Window.partitionBy("part").orderBy("own.conv_id")), F.col("head"))
    linked = dealt.join(F.broadcast(heads), "part").select("own.conv_id", after.alias("after"))
    return linked.select("conv_id", F.when(F.col("after.conv_id") != F.col("conv_id"), F.col("after.text")).alias("other"))


def paired_replies(conversations: DataFrame) -> DataFrame:
    """Turns for format_pairs: each conversation with a reply of the trained role, cut after the last one, is chosen; rejected is
    the same with that reply's text replaced by the last reply of the next conversation (by id) that has one, and for the last
    conversation by that of the first; without it if there is no other conversation, or that reply is null."""
    turns = conversations.select("conv_id", "turn", "role", "text").where("conv_id is not null")
    one = F.struct("turn", "role", "text")
    last = written(turns.groupBy("conv_id").agg(F.max(F.when(F.col("role") == TRAINED, one)).alias("t")).where("t is not null"))
    ends = last.join(_next_texts(last), "conv_id", "left").select("conv_id", "t", "other")
    rows = turns.join(ends, "conv_id").where(one <= F.col("t"))
    at_end = "turn <=> t.turn and role <=> t.role and text <=> t.text"
    chosen = rows.select(F.col("conv_id").alias("pair_id"), F.lit("chosen").alias("side"), "turn", "role", "text")
    rejected = rows.where(f"not ({at_end}) or other is not null").select(F.col("conv_id").alias("pair_id"), F.lit("rejected").alias("side"), "turn", "role", F.expr(f"if({at_end}, other, text)").alias("text"))
    return chosen.unionByName(rejected)


SQL = """
WITH t AS (SELECT conv_id, turn, role, text FROM conversations WHERE conv_id IS NOT NULL),
last AS (SELECT conv_id, turn, text FROM t WHERE role = 'assistant' QUALIFY row_number() OVER (PARTITION BY conv_id ORDER BY turn DESC, text DESC) = 1),
after AS (SELECT *, coalesce(lead(conv_id) OVER (ORDER BY conv_id), min(conv_id) OVER ()) AS next_id FROM last),
reply AS (SELECT a.conv_id, a.turn, a.text, o.text AS other FROM after a LEFT JOIN last o ON o.conv_id = a.next_id AND o.conv_id <> a.conv_id),
cut AS (SELECT t.*, r.other, t.turn = r.turn AND t.role = 'assistant' AND t.text = r.text AS final FROM t JOIN reply r USING (conv_id)
        WHERE (t.turn, t.role, t.text) <= (r.turn, 'assistant', r.text)),
sides AS (SELECT conv_id AS pair_id, 'chosen' AS side, turn, role, text FROM cut
          UNION ALL SELECT conv_id, 'rejected', turn, role, CASE WHEN final THEN other ELSE text END FROM cut WHERE NOT final OR other IS NOT NULL),
lines AS (SELECT *, row_number() OVER w AS i, '<|' || role || '|>' || chr(10) || text || '<|end|>' || chr(10) AS line FROM sides WINDOW w AS (PARTITION BY pair_id, side ORDER BY turn, role, text)),
placed AS (SELECT *, sum(length(line)) OVER (PARTITION BY pair_id, side ORDER BY i) - length(line) + 5 + length(role) AS a FROM lines),
prefix AS (SELECT c.pair_id, coalesce(min(c.i) FILTER (WHERE r.i IS NULL OR c.role <> r.role OR c.text <> r.text), max(c.i) + 1) - 1 AS n_prefix
           FROM lines c LEFT JOIN lines r ON c.pair_id = r.pair_id AND c.i = r.i AND r.side = 'rejected' WHERE c.side = 'chosen' GROUP BY 1),
done AS (SELECT l.*, n_prefix, i > n_prefix AND side = 'chosen' AS c, i > n_prefix AND side = 'rejected' AS r, CAST(a AS BIGINT) || ':' || CAST(a + length(text) AS BIGINT) AS span FROM placed l JOIN prefix USING (pair_id))
SELECT pair_id, n_prefix,
  coalesce(string_agg(line, '' ORDER BY i) FILTER (WHERE side = 'chosen' AND i <= n_prefix), '') AS prompt,
  coalesce(string_agg(line, '' ORDER BY i) FILTER (WHERE c), '') AS chosen,
  coalesce(string_agg(line, '' ORDER BY i) FILTER (WHERE r), '') AS rejected,
  coalesce(string_agg(span, ',' ORDER BY i) FILTER (WHERE c AND role = 'assistant'), '') AS chosen_spans,
  coalesce(string_agg(span, ',' ORDER BY i) FILTER (WHERE r AND role = 'assistant'), '') AS rejected_spans,
  CAST(coalesce(sum(length(text)) FILTER (WHERE c AND role = 'assistant'), 0) AS BIGINT) AS chosen_trained,
  CAST(coalesce(sum(length(text)) FILTER (WHERE r AND role = 'assistant'), 0) AS BIGINT) AS rejected_trained
FROM done GROUP BY pair_id, n_prefix
"""
