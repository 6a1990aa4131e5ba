"""Preference formatting in DataFrame functions alone.

Two conversations, chosen and rejected, share a prefix of turns (equal role and
text). The longest such prefix is rendered once as the prompt; what follows in
each becomes a completion, with the character spans that count for the loss
(the texts of assistant turns, their end mark included) as its mask.

A turn is rendered as ``<|role|>``, a line end, its text, ``<|end|>``, a line end.
The one shuffle is by pair; a row of the result holds one pair and nothing else
is gathered. ``swapped_replies`` makes pairs of conversations that have none.

Defined cases: null roles and texts are empty; turns are ordered by turn number
(null first), ties by role, then text, and repeated rows stay repeated. A pair
whose other side is missing has an empty prompt and a null on that side. A
conversation that is a prefix of the other leaves an empty completion and an
empty mask. Empty tables give no rows. Columns other than the five are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from coupled_spark.llm.common import table


def _rendered(turn: Column) -> Column:
    return F.concat(F.lit("<|"), turn["role"], F.lit("|>\n"), turn["text"], F.lit("<|end|>\n"))


def _text(turns: Column) -> Column:
    return F.array_join(F.transform(turns, _rendered), "")


def _mask(turns: Column) -> Column:
    """Loss spans ``from:to`` in characters of the completion, joined by ``;``."""

    def add(state: Column, turn: Column) -> Column:
        head = state["at"] + F.length(turn["role"]) + 5
        tail = head + F.length(turn["text"]) + 7
        span = F.concat(head.cast("string"), F.lit(":"), tail.cast("string"))
        return F.struct((tail + 1).alias("at"), F.when(turn["role"] == "assistant", F.concat(state["spans"], F.array(span))).otherwise(state["spans"]).alias("spans"))

    start = F.struct(F.lit(0).alias("at"), F.array().cast("array<string>").alias("spans"))
    return F.aggregate(turns, start, add, lambda s: F.array_join(s["spans"], ";"))


def _turns(turn_col: str, role_col: str, text_col: str) -> Column:
    return F.struct(F.col(turn_col).alias("turn"), F.coalesce(F.col(role_col), F.lit("")).alias("role"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))


def format_preferences(turns: DataFrame, pair: Column, is_chosen: Column, *, turn_col: str = "turn", role_col: str = "role", text_col: str = "text") -> DataFrame:
    """One row a pair from the turns of both sides; ``pair`` and ``is_chosen`` say which is which."""
    one = _turns(turn_col, role_col, text_col)
    return format_sides(turns.groupBy(pair.alias("pair_id")).agg(F.sort_array(F.collect_list(F.when(is_chosen, one))).alias("c"), F.sort_array(F.collect_list(F.when(~is_chosen, one))).alias("r")))


def format_sides(sides: DataFrame) -> DataFrame:
    """The pairs of ``sides``: ``pair_id`` and the ordered turns (turn, role, text) of chosen ``c`` and rejected ``r``."""
    shorter = F.least(F.size("c"), F.size("r"))
    differs = F.filter(F.sequence(F.lit(1), shorter), lambda i: (F.get("c", i - 1)["role"] != F.get("r", i - 1)["role"]) | (F.get("c", i - 1)["text"] != F.get("r", i - 1)["text"]))
    n_prompt = F.when(shorter == 0, 0).otherwise(F.coalesce(F.get(differs, F.lit(0)) - 1, shorter))
    split = sides.withColumn("n_prompt_turns", n_prompt)
    rest = lambda side: F.slice(side, F.col("n_prompt_turns") + 1, F.size(side))
    side = lambda name, made: F.when(F.size(name) > 0, made(rest(name)))
    return split.select(
        "pair_id",
        F.col("n_prompt_turns").cast("long").alias("n_prompt_turns"),
        _text(F.slice("c", 1, F.col("n_prompt_turns"))).alias("prompt"),
        side("c", _text).alias("chosen"),
        side("r", _text).alias("rejected"),
        side("c", _mask).alias("chosen_mask"),
        side("r", _mask).alias("rejected_mask"),
    )


def swapped_replies(turns: DataFrame, conv_col: str = "conv_id", *, turn_col: str = "turn", role_col: str = "role", text_col: str = "text") -> DataFrame:
    """Pairs from plain conversations, as ``format_sides`` takes them: every conversation is chosen once.

    The rejected side has the same turns, but its last assistant turn says what the last
    assistant turn of the neighbour (conversation 2k for 2k + 1, and the other way round)
    says. Without a neighbour, or where either has no assistant turn, there is no rejected
    side. Turns without a conversation take no part.
    """
    one, conv = _turns(turn_col, role_col, text_col), F.col(conv_col)
    even = F.pmod(conv, F.lit(2)) == 0
    both = turns.filter(conv.isNotNull()).groupBy((conv - F.pmod(conv, F.lit(2))).alias("first")).agg(F.sort_array(F.collect_list(F.when(even, one))).alias("a"), F.sort_array(F.collect_list(F.when(~even, one))).alias("b"))
    last = lambda side: F.array_max(F.transform(side, lambda t, i: F.when(t["role"] == "assistant", i)))
    placed = both.withColumns({"at_a": last(F.col("a")), "at_b": last(F.col("b"))}).withColumns({"says_a": F.get("a", F.col("at_a"))["text"], "says_b": F.get("b", F.col("at_b"))["text"]})
    pair = lambda k, side, at, says: F.struct((F.col("first") + k).alias("pair_id"), F.col(side).alias("c"), F.col(at).alias("at"), F.col(says).alias("says"))
    each = placed.select(F.explode(F.array(pair(0, "a", "at_a", "says_b"), pair(1, "b", "at_b", "says_a"))).alias("p")).select("p.*").filter(F.size("c") > 0)
    swapped = F.transform("c", lambda t, i: F.when(i == F.col("at"), t.withField("text", F.col("says"))).otherwise(t))
    none = F.slice("c", 1, 0)
    return each.select("pair_id", "c", F.when(F.col("at").isNotNull() & F.col("says").isNotNull(), swapped).otherwise(none).alias("r"))


def op1_preference_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The table has no preferences: a conversation is preferred to itself with its neighbour's last reply."""
    return format_sides(swapped_replies(table(spark, sf_dir, "conversations")))


ORACLE = """
WITH o AS (
  SELECT conv_id, row_number() OVER (PARTITION BY conv_id ORDER BY turn NULLS FIRST, coalesce(role, ''), coalesce(text, '')) AS pos,
         coalesce(role, '') AS role, coalesce(text, '') AS text
  FROM conversations WHERE conv_id IS NOT NULL
), z AS (
  SELECT conv_id, max(pos) AS pos FROM o WHERE role = 'assistant' GROUP BY conv_id
), reply AS (
  SELECT z.conv_id, z.pos, o.text FROM z JOIN o ON z.conv_id = o.conv_id AND z.pos = o.pos
), t AS (
  SELECT conv_id AS pair_id, true AS side, pos, role, text FROM o
  UNION ALL
  SELECT o.conv_id, false, o.pos, o.role, CASE WHEN o.pos = mine.pos THEN other.text ELSE o.text END
  FROM o JOIN reply mine ON o.conv_id = mine.conv_id JOIN reply other ON other.conv_id = o.conv_id + 1 - 2 * (o.conv_id % 2)
), m AS (
  SELECT pair_id, pos, count(*) = 2 AND count(DISTINCT role) = 1 AND count(DISTINCT text) = 1 AS same FROM t GROUP BY pair_id, pos
), p AS (
  SELECT pair_id, coalesce(min(pos) FILTER (NOT same) - 1, max(pos)) AS n FROM m GROUP BY pair_id
), s AS (
  SELECT t.*, p.n, '<|' || role || '|>' || chr(10) || text || '<|end|>' || chr(10) AS shown FROM t JOIN p USING (pair_id)
), w AS (
  SELECT *, coalesce(sum(length(shown)) FILTER (pos > n) OVER (PARTITION BY pair_id, side ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS head FROM s
), x AS (
  SELECT *, (head + length(role) + 5)::VARCHAR || ':' || (head + length(shown) - 1)::VARCHAR AS span FROM w
)
SELECT pair_id, any_value(n)::BIGINT AS n_prompt_turns,
       coalesce(string_agg(shown, '' ORDER BY pos) FILTER (side AND pos <= n), '') AS prompt,
       CASE WHEN count(*) FILTER (side) > 0 THEN coalesce(string_agg(shown, '' ORDER BY pos) FILTER (side AND pos > n), '') END AS chosen,
       CASE WHEN count(*) FILTER (NOT side) > 0 THEN coalesce(string_agg(shown, '' ORDER BY pos) FILTER (NOT side AND pos > n), '') END AS rejected,
       CASE WHEN count(*) FILTER (side) > 0 THEN coalesce(string_agg(span, ';' ORDER BY pos) FILTER (side AND pos > n AND role = 'assistant'), '') END AS chosen_mask,
       CASE WHEN count(*) FILTER (NOT side) > 0 THEN coalesce(string_agg(span, ';' ORDER BY pos) FILTER (NOT side AND pos > n AND role = 'assistant'), '') END AS rejected_mask
FROM x GROUP BY pair_id
"""
