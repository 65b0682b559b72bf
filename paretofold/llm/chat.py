"""Preference formatting (operator 3), in DataFrame functions only.

A chosen and a rejected conversation of a pair share their first turns.  The
longest common prefix is rendered once, as the prompt; what follows is rendered
for each side as its completion, with the spans that training takes loss on:
the assistant's words and the mark that ends its turn.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

END = "<|end|>"
_TURNS = "array<struct<turn:bigint,role:string,text:string>>"


def head(role: Column) -> Column:
    return F.concat(F.lit("<|"), role, F.lit("|>\n"))


def render(turn: Column) -> Column:
    return F.concat(head(turn["role"]), turn["text"], F.lit(f"{END}\n"))


def turn_lists(turns: DataFrame, key: str, name: str) -> DataFrame:
    """One row a conversation: its turns in order, repeated rows once."""
    turn = F.struct(F.col("turn").cast("long").alias("turn"), F.coalesce("role", F.lit("user")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    return turns.where(F.col(key).isNotNull()).groupBy(F.col(key).alias("pair_id")).agg(F.sort_array(F.collect_set(turn)).alias(name))


def masked(turns: Column) -> Column:
    """"start:end,..." of the trained spans of rendered turns, in code points, end exclusive."""
    start = F.struct(F.lit(0).cast("long").alias("at"), F.array().cast("array<string>").alias("spans"))

    def step(done: Column, t: Column) -> Column:
        begin = done["at"] + F.length(head(t["role"]))
        end = begin + F.length(t["text"]) + len(END)
        spans = F.when(t["role"] == "assistant", F.concat(done["spans"], F.array(F.concat_ws(":", begin, end)))).otherwise(done["spans"])
        return F.struct((end + 1).alias("at"), spans.alias("spans"))

    return F.aggregate(turns, start, step, lambda done: F.array_join(done["spans"], ","))


def format_preferences(chosen: DataFrame, rejected: DataFrame, key: str = "pair_id") -> DataFrame:
    """One row a pair: pair_id, n_prompt_turns, prompt, chosen, rejected, chosen_mask, rejected_mask.

    Both sides: ``key``, turn, role, text; other columns are ignored.  Turns are
    compared by role and text, in the order of ``turn``.  A null role is the
    user's, a null text is empty, rows without a key belong to no pair, repeated
    rows count once.  A side that is missing, or all of which is prompt, has an
    empty completion; empty tables give no rows.  A conversation is one example,
    so its turns meet in one row; nothing else is gathered.
    """
    both = turn_lists(chosen, key, "a").join(turn_lists(rejected, key, "b"), "pair_id", "full")
    empty = F.array().cast(_TURNS)
    both = both.select("pair_id", F.coalesce("a", empty).alias("a"), F.coalesce("b", empty).alias("b"))
    same = F.zip_with("a", "b", lambda x, y: (x["role"] == y["role"]) & (x["text"] == y["text"]))
    # the shorter side is padded with nulls, which differ
    first = F.array_position(F.transform(same, lambda x: F.coalesce(x, F.lit(False))), False)
    prefix = F.when(first == 0, F.size("a")).otherwise(first - 1).cast("int")
    cut = both.withColumn("n_prompt_turns", prefix)
    rest = {c: F.slice(c, F.col("n_prompt_turns") + 1, F.greatest(F.size(c) - F.col("n_prompt_turns"), F.lit(0))) for c in ("a", "b")}
    text = lambda turns: F.array_join(F.transform(turns, render), "")
    return cut.select(
        "pair_id",
        F.col("n_prompt_turns").cast("long").alias("n_prompt_turns"),
        text(F.slice("a", F.lit(1), F.col("n_prompt_turns"))).alias("prompt"),
        text(rest["a"]).alias("chosen"),
        text(rest["b"]).alias("rejected"),
        masked(rest["a"]).alias("chosen_mask"),
        masked(rest["b"]).alias("rejected_mask"),
    )


def swapped_replies(conversations: DataFrame) -> DataFrame:
    """Rejected sides for tables without preferences: each conversation with its last reply taken from its neighbour.

    Neighbours are ids 2k and 2k+1.  Without a neighbour's reply the last reply is
    empty; a conversation without a reply is its own rejected side.
    """
    turns = conversations.where("conv_id is not null").select("conv_id", F.col("turn").cast("long").alias("turn"), F.coalesce("role", F.lit("user")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    replies = turns.where("role = 'assistant'").groupBy("conv_id").agg(F.max(F.struct("turn", "text")).alias("last"))
    partner = replies.select(F.expr("conv_id ^ 1L").alias("conv_id"), F.col("last.text").alias("other"))
    ends = replies.select("conv_id", F.col("last.turn").alias("last_turn")).join(partner, "conv_id", "left")
    swapped = (F.col("role") == "assistant") & F.col("turn").eqNullSafe(F.col("last_turn"))
    return turns.join(ends, "conv_id", "left").select("conv_id", "turn", "role", F.when(swapped, F.coalesce("other", F.lit(""))).otherwise(F.col("text")).alias("text"))


ORACLE_SQL = f"""
WITH t AS (SELECT DISTINCT conv_id, turn, coalesce(role, 'user') AS role, coalesce(text, '') AS text FROM conversations WHERE conv_id IS NOT NULL),
l AS (SELECT conv_id, max(turn) AS turn FROM t WHERE role = 'assistant' GROUP BY 1),
r AS (SELECT t.conv_id, max(t.turn) AS turn, max(text) AS text FROM t JOIN l ON t.conv_id = l.conv_id AND t.turn = l.turn AND role = 'assistant' GROUP BY 1),
b AS (SELECT DISTINCT t.conv_id, t.turn, t.role, CASE WHEN t.role = 'assistant' AND t.turn IS NOT DISTINCT FROM r.turn THEN coalesce(o.text, '') ELSE t.text END AS text
      FROM t LEFT JOIN r ON r.conv_id = t.conv_id LEFT JOIN r AS o ON o.conv_id = xor(t.conv_id, 1)),
na AS (SELECT *, row_number() OVER (PARTITION BY conv_id ORDER BY turn, role, text) AS i FROM t),
nb AS (SELECT *, row_number() OVER (PARTITION BY conv_id ORDER BY turn, role, text) AS i FROM b),
m AS (SELECT coalesce(na.conv_id, nb.conv_id) AS conv_id, coalesce(na.i, nb.i) AS i, (na.role = nb.role AND na.text = nb.text) IS TRUE AS same
      FROM na FULL JOIN nb ON na.conv_id = nb.conv_id AND na.i = nb.i),
p AS (SELECT conv_id, coalesce(min(i) FILTER (NOT same) - 1, count(*))::BIGINT AS n FROM m GROUP BY 1),
sides AS (SELECT 'a' AS side, * FROM na UNION ALL SELECT 'b', * FROM nb),
w AS (SELECT side, s.conv_id, i, role, text, n, '<|' || role || '|>' || chr(10) || text || '{END}' || chr(10) AS x, length(role) + 5 AS h FROM sides s JOIN p ON p.conv_id = s.conv_id),
o AS (SELECT *, coalesce(sum(length(x)) OVER (PARTITION BY side, conv_id ORDER BY i ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS pos FROM w WHERE i > n),
c AS (SELECT side, conv_id, string_agg(x, '' ORDER BY i) AS body, string_agg((pos + h)::VARCHAR || ':' || (pos + h + length(text) + {len(END)})::VARCHAR, ',' ORDER BY i) FILTER (role = 'assistant') AS mask FROM o GROUP BY 1, 2),
q AS (SELECT conv_id, string_agg(x, '' ORDER BY i) AS prompt FROM w WHERE side = 'a' AND i <= n GROUP BY 1)
SELECT p.conv_id AS pair_id, n AS n_prompt_turns, coalesce(prompt, '') AS prompt, coalesce(ca.body, '') AS chosen, coalesce(cb.body, '') AS rejected,
       coalesce(ca.mask, '') AS chosen_mask, coalesce(cb.mask, '') AS rejected_mask
FROM p LEFT JOIN q ON q.conv_id = p.conv_id LEFT JOIN c AS ca ON ca.conv_id = p.conv_id AND ca.side = 'a' LEFT JOIN c AS cb ON cb.conv_id = p.conv_id AND cb.side = 'b'
"""
