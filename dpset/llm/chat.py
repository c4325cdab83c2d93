"""Preference formatting: render the turns that two conversations share once, as the prompt, and their rests as masked completions.

The shared part is the longest common prefix of turns (same role and same text). A completion carries the character
spans that a loss applies to: the texts of its assistant turns, without the frame around them.

Defined results: turns are ordered by turn (null last), then role and text; repeated rows are turns of their own; a null role is rendered as
``unknown`` and a null text as empty, and two nulls are equal; a conversation without turns is an empty completion; a
pair of equal conversations has two empty completions; an empty table gives an empty result; extra columns are ignored.
A conversation is one row here, as in any chat format: its turns are gathered, and nothing larger is.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

OPEN, CLOSE = "<|im_start|>", "<|im_end|>"


def turns(conversations: DataFrame) -> DataFrame:
    """conv_id and its turns as an array of (role, text), in order."""
    turn = F.struct(F.col("turn").isNull().alias("last"), "turn", F.coalesce("role", F.lit("unknown")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    ordered = F.array_sort(F.collect_list(turn))
    return conversations.where(F.col("conv_id").isNotNull()).groupBy("conv_id").agg(F.transform(ordered, lambda x: F.struct(x["role"].alias("role"), x["text"].alias("text"))).alias("turns"))


def _head(x: Column) -> Column:
    return F.concat(F.lit(OPEN), x["role"], F.lit("\n"))


def _render(x: Column) -> Column:
    return F.concat(_head(x), x["text"], F.lit(CLOSE + "\n"))


def _spans(part: Column) -> Column:
    """Character spans [start, end) of the assistant turns' texts in the rendered part."""
    step = F.aggregate(
        part,
        F.struct(F.lit(0).alias("at"), F.array().cast("array<struct<start:int,end:int>>").alias("spans")),
        lambda acc, x: F.struct(
            (acc["at"] + F.length(_render(x))).alias("at"),
            F.when(x["role"] == "assistant", F.array_append(acc["spans"], F.struct((acc["at"] + F.length(_head(x))).alias("start"), (acc["at"] + F.length(_head(x)) + F.length(x["text"])).alias("end")))).otherwise(acc["spans"]).alias("spans"),
        ),
    )
    return step["spans"]


def format_pairs(pairs: DataFrame) -> DataFrame:
    """pairs: pair_id, chosen, rejected (arrays of role and text; null: empty).

    Returns pair_id, n_common, prompt, chosen, rejected (rendered), chosen_spans, rejected_spans. The prompt ends after a
    whole turn: a header that both completions begin with stays in the completions.
    """
    none = F.array().cast("array<struct<role:string,text:string>>")
    rows = pairs.select("pair_id", F.coalesce("chosen", none).alias("c"), F.coalesce("rejected", none).alias("r"))
    common = F.aggregate(
        F.sequence(F.lit(1), F.least(F.size("c"), F.size("r"))),
        F.lit(0),
        lambda acc, i: F.when((acc == i - 1) & (i > 0) & F.get("c", i - 1).eqNullSafe(F.get("r", i - 1)), i).otherwise(acc),
    )
    n = F.when((F.size("c") == 0) | (F.size("r") == 0), 0).otherwise(common)
    rows = rows.withColumn("n_common", n)
    rest = {k: F.slice(k, F.col("n_common") + 1, F.greatest(F.size(k), F.lit(1))) for k in ("c", "r")}
    joined = lambda part: F.array_join(F.transform(part, _render), "")
    return rows.select("pair_id", "n_common", joined(F.slice("c", F.lit(1), F.col("n_common"))).alias("prompt"), joined(rest["c"]).alias("chosen"), joined(rest["r"]).alias("rejected"), _spans(rest["c"]).alias("chosen_spans"), _spans(rest["r"]).alias("rejected_spans"))


def neighbour_pairs(conversations: DataFrame) -> DataFrame:
    """Pairs for a table without preferences: conversation 2k is chosen over conversation 2k + 1; a missing one is empty. Negative ids pair the same way (-2 with -1)."""
    rows = turns(conversations).withColumn("pair_id", F.expr("(conv_id - pmod(conv_id, 2)) div 2"))
    side = lambda odd, name: F.max(F.when(F.pmod("conv_id", F.lit(2)) == odd, F.col("turns"))).alias(name)
    return rows.groupBy("pair_id").agg(side(0, "chosen"), side(1, "rejected"))


def spans_text(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws("-", s["start"].cast("string"), s["end"].cast("string"))), ",")


SQL = """
WITH t AS (SELECT conv_id, coalesce(role, 'unknown') AS role, coalesce(text, '') AS text, row_number() OVER (PARTITION BY conv_id ORDER BY turn NULLS LAST, coalesce(role, 'unknown'), coalesce(text, '')) AS i
    FROM conversations WHERE conv_id IS NOT NULL),
s AS (SELECT *, (conv_id - ((conv_id % 2) + 2) % 2) // 2 AS pair_id, ((conv_id % 2) + 2) % 2 AS side FROM t),
c AS (SELECT * FROM s WHERE side = 0), r AS (SELECT * FROM s WHERE side = 1),
bad AS (SELECT coalesce(c.pair_id, r.pair_id) AS pair_id, min(coalesce(c.i, r.i)) AS i FROM c FULL JOIN r ON c.pair_id = r.pair_id AND c.i = r.i
    WHERE c.i IS NULL OR r.i IS NULL OR c.role <> r.role OR c.text <> r.text GROUP BY 1),
m AS (SELECT pair_id, side, max(i) AS n FROM s GROUP BY 1, 2),
k AS (SELECT p.pair_id, coalesce(bad.i - 1, (SELECT max(n) FROM m WHERE m.pair_id = p.pair_id)) AS n_common FROM (SELECT DISTINCT pair_id FROM s) p LEFT JOIN bad ON bad.pair_id = p.pair_id),
x AS (SELECT s.*, k.n_common, '<|im_start|>' || role || chr(10) AS head, '<|im_start|>' || role || chr(10) || text || '<|im_end|>' || chr(10) AS body FROM s JOIN k ON k.pair_id = s.pair_id),
y AS (SELECT *, coalesce(sum(length(body)) FILTER (i > n_common) OVER (PARTITION BY pair_id, side ORDER BY i ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) + length(head) AS offs FROM x)
SELECT pair_id, max(n_common)::INTEGER AS n_common,
    coalesce(string_agg(body, '' ORDER BY i) FILTER (side = 0 AND i <= n_common), '') AS prompt,
    coalesce(string_agg(body, '' ORDER BY i) FILTER (side = 0 AND i > n_common), '') AS chosen,
    coalesce(string_agg(body, '' ORDER BY i) FILTER (side = 1 AND i > n_common), '') AS rejected,
    coalesce(string_agg(offs::BIGINT || '-' || (offs + length(text))::BIGINT, ',' ORDER BY i) FILTER (side = 0 AND i > n_common AND role = 'assistant'), '') AS chosen_spans,
    coalesce(string_agg(offs::BIGINT || '-' || (offs + length(text))::BIGINT, ',' ORDER BY i) FILTER (side = 1 AND i > n_common AND role = 'assistant'), '') AS rejected_spans
FROM y GROUP BY pair_id
"""
