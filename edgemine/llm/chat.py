"""Preference formatting of chat conversations.

Chosen and rejected turns of a pair meet in one shuffle.  Their longest common prefix of
turns is rendered once as the prompt; the rest of each side is a completion with the spans
of it that carry loss (the assistant's words and their end mark).

Defined cases: turns are ordered by number, then role, then text (nulls first), and equal
when role and text are; a null role reads ``user``, a null text is empty; turns without a
pair or side are in no pair; a side without turns has an empty completion; extra columns
are not carried; a repeated row is a repeated turn.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

OPEN, CLOSE, END = "<|", "|>\n", "<|end|>\n"
TRAINED = "assistant"


def paired(turns: DataFrame, pairs: DataFrame) -> DataFrame:
    """Turns of every conversation named in ``pairs(pair_id, chosen, rejected)``, labelled with pair and side."""
    side = lambda c: F.struct(F.lit(c == "chosen").alias("chosen"), F.col(c).alias("conv_id"))
    sides = pairs.select("pair_id", F.explode(F.array(side("chosen"), side("rejected"))).alias("s"))
    return turns.join(sides.select("pair_id", "s.chosen", "s.conv_id"), "conv_id").select("pair_id", "chosen", "turn", "role", "text")


def branches(turns: DataFrame) -> DataFrame:
    """Pairs made of one table: the rejected side of conversation c follows c for 1 + c mod 3 turns, then its neighbour (c with the last bit flipped)."""
    c, t = F.col("conv_id"), F.col("turn")
    other = c.bitwiseXOR(F.lit(1).cast("long"))
    cut = lambda x: F.lit(1) + F.pmod(x, F.lit(3))
    use = lambda pair, chosen: F.struct(pair.alias("pair_id"), F.lit(chosen).alias("chosen"))
    uses = F.array(use(c, True), F.when(t < cut(c), use(c, False)), F.when(t >= cut(other), use(other, False)))
    rows = turns.select("turn", "role", "text", F.explode(F.filter(uses, lambda u: u.isNotNull())).alias("u"))
    return rows.select("u.pair_id", "u.chosen", "turn", "role", "text")


def _rendered(turns):
    return F.array_join(F.transform(turns, lambda x: x.line), "")


def _spans(turns):
    """``begin:end`` of what carries loss, in code points of the completion, joined by semicolons."""
    start = F.struct(F.lit(0).cast("long").alias("at"), F.array().cast("array<string>").alias("spans"))

    def step(acc, x):
        begin = acc.at + x.head
        end = acc.at + x.size
        span = F.concat_ws(":", begin.cast("string"), end.cast("string"))
        return F.struct(end.alias("at"), F.when(x.role == TRAINED, F.concat(acc.spans, F.array(span))).otherwise(acc.spans).alias("spans"))

    return F.array_join(F.aggregate(turns, start, step, lambda acc: acc.spans), ";")


def preferences(turns: DataFrame) -> DataFrame:
    """``turns(pair_id, chosen, turn, role, text)`` to one row per pair:
    pair_id, n_common, prompt, chosen, chosen_spans, rejected, rejected_spans.
    """
    rows = turns.where("pair_id is not null and chosen is not null").select(
        "pair_id",
        "chosen",
        "turn",
        F.coalesce("role", F.lit("user")).alias("role"),
        F.replace(F.coalesce("text", F.lit("")), F.lit("<|"), F.lit("< |")).alias("text"),
    )
    head = F.concat(F.lit(OPEN), F.col("role"), F.lit(CLOSE))
    line = F.concat(head, F.col("text"), F.lit(END))
    one = F.struct("turn", "role", line.alias("line"), F.length(head).cast("long").alias("head"), F.length(line).cast("long").alias("size"))
    side = lambda flag: F.sort_array(F.collect_list(F.when(F.col("chosen") == flag, one)))
    both = rows.groupBy("pair_id").agg(side(True).alias("c"), side(False).alias("r"))
    least = F.least(F.size("c"), F.size("r"))
    same = F.zip_with(F.slice("c", 1, least), F.slice("r", 1, least), lambda x, y: x.line == y.line)
    both = both.withColumn("_same", same).withColumn("n_common", F.when(F.array_position("_same", False) > 0, F.array_position("_same", False) - 1).otherwise(F.size("_same")).cast("long"))
    n = F.col("n_common").cast("int")
    both = both.select("pair_id", "n_common", F.slice("c", 1, n).alias("p"), F.slice("c", n + 1, F.greatest(F.size("c"), F.lit(1))).alias("c"), F.slice("r", n + 1, F.greatest(F.size("r"), F.lit(1))).alias("r"))
    return both.select(
        "pair_id",
        "n_common",
        _rendered(F.col("p")).alias("prompt"),
        _rendered(F.col("c")).alias("chosen"),
        _spans(F.col("c")).alias("chosen_spans"),
        _rendered(F.col("r")).alias("rejected"),
        _spans(F.col("r")).alias("rejected_spans"),
    )


SQL = r"""
WITH uses AS (
  SELECT conv_id AS pair_id, true AS side, turn, role, text FROM conversations
  UNION ALL SELECT conv_id, false, turn, role, text FROM conversations WHERE turn < 1 + conv_id % 3
  UNION ALL SELECT xor(conv_id, 1), false, turn, role, text FROM conversations WHERE turn >= 1 + xor(conv_id, 1) % 3),
lines AS (
  SELECT pair_id, side, coalesce(role, 'user') AS role,
         '<|' || coalesce(role, 'user') || '|>' || chr(10) AS head,
         replace(coalesce(text, ''), '<|', '< |') || '<|end|>' || chr(10) AS tail,
         row_number() OVER (PARTITION BY pair_id, side ORDER BY turn, role, text) AS i
  FROM uses),
met AS (
  SELECT coalesce(c.pair_id, r.pair_id) AS pair_id, coalesce(c.i, r.i) AS i,
         (c.head || c.tail) IS NOT DISTINCT FROM (r.head || r.tail) AS same
  FROM (SELECT * FROM lines WHERE side) c FULL JOIN (SELECT * FROM lines WHERE NOT side) r ON c.pair_id = r.pair_id AND c.i = r.i),
common AS (SELECT pair_id, coalesce(min(CASE WHEN NOT same THEN i END) - 1, max(i)) AS n FROM met GROUP BY pair_id),
placed AS (
  SELECT l.*, n, i > n AS late,
         CAST(coalesce(sum(length(head || tail)) OVER (PARTITION BY l.pair_id, side, i > n ORDER BY i ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS begin_at
  FROM lines l JOIN common USING (pair_id))
SELECT pair_id, any_value(n) AS n_common,
       coalesce(string_agg(head || tail, '' ORDER BY i) FILTER (side AND NOT late), '') AS prompt,
       coalesce(string_agg(head || tail, '' ORDER BY i) FILTER (side AND late), '') AS chosen,
       coalesce(string_agg((begin_at + length(head)) || ':' || (begin_at + length(head || tail)), ';' ORDER BY i) FILTER (side AND late AND role = 'assistant'), '') AS chosen_spans,
       coalesce(string_agg(head || tail, '' ORDER BY i) FILTER (NOT side AND late), '') AS rejected,
       coalesce(string_agg((begin_at + length(head)) || ':' || (begin_at + length(head || tail)), ';' ORDER BY i) FILTER (NOT side AND late AND role = 'assistant'), '') AS rejected_spans
FROM placed GROUP BY pair_id
"""
