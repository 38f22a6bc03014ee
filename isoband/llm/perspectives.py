"""Chat formatting by multi-party perspective rotation.

For every participant of a conversation (each distinct role but ``system``) the whole dialogue is rendered with
that speaker as the assistant and everybody else as a named user; the mask holds the character spans of the
assistant's words, which are what a model learns from.

A conversation is the unit of training, so one row holds one rendering; turns are gathered per conversation and
never across them. Participants are few names, turns may be many. The rendering is one projection of built-in
array functions over the gathered turns.

Defined results: a null text renders as empty; a null role is the participant ``unknown``; a null turn sorts
first; turns with equal numbers keep the order role, text; repeated rows stay repeated; rows with a null conv_id
form one conversation with null id; a conversation of system turns alone has no perspective and no row; other
columns are ignored; an empty table gives an empty result. Markers inside texts are escaped, so a text cannot
forge a turn.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# The chat markers.
OPEN, CLOSE = "<|im_start|>", "<|im_end|>"


def _escaped(text: Column) -> Column:
    return F.replace(F.coalesce(text, F.lit("")), F.lit("<|"), F.lit("<​|"))


def rotate(conversations: DataFrame) -> DataFrame:
    """conv_id, speaker, n_turns, n_target_turns, rendered, mask (array of [start, end) code points)."""
    t = conversations.select(
        F.col("conv_id"), F.col("turn"), F.coalesce(F.col("role"), F.lit("unknown")).alias("role"), _escaped(F.col("text")).alias("text")
    )
    gathered = t.groupBy("conv_id").agg(F.sort_array(F.collect_list(F.struct("turn", "role", "text"))).alias("turns"))
    people = F.array_sort(F.array_distinct(F.filter(F.transform("turns", lambda x: x["role"]), lambda r: r != "system")))
    each = gathered.select("conv_id", "turns", F.explode(people).alias("speaker"))
    speaker = F.col("speaker")

    def heading(x: Column) -> Column:
        name = (
            F.when(x["role"] == speaker, F.lit("assistant"))
            .when(x["role"] == "system", F.lit("system"))
            .otherwise(F.concat(F.lit("user name="), F.replace(x["role"], F.lit("<|"), F.lit("<​|"))))
        )
        return F.concat(F.lit(OPEN), name, F.lit("\n"))

    pieces = each.withColumn("heads", F.transform("turns", heading)).withColumn(
        "sizes", F.transform("turns", lambda x, i: F.length(F.get("heads", i)) + F.length(x["text"]) + len(CLOSE) + 1)
    )
    start = F.struct(F.lit(0).cast("long").alias("at"), F.array().cast("array<array<bigint>>").alias("spans"))

    def step(acc: Column, i: Column) -> Column:
        turn = F.get("turns", i)
        begin = acc["at"] + F.length(F.get("heads", i))
        span = F.array(F.array(begin, begin + F.length(turn["text"])))
        return F.struct(
            (acc["at"] + F.get("sizes", i)).alias("at"),
            F.when(turn["role"] == speaker, F.concat(acc["spans"], span)).otherwise(acc["spans"]).alias("spans"),
        )

    mask = F.aggregate(F.sequence(F.lit(0), F.size("turns") - 1), start, step, lambda acc: acc["spans"])
    body = F.array_join(F.transform("turns", lambda x, i: F.concat(F.get("heads", i), x["text"], F.lit(CLOSE + "\n"))), "")
    return pieces.select(
        "conv_id", "speaker", F.size("turns").cast("long").alias("n_turns"),
        F.size(F.filter("turns", lambda x: x["role"] == speaker)).cast("long").alias("n_target_turns"),
        body.alias("rendered"), mask.alias("mask"),
    )


def oracle_sql() -> str:
    """DuckDB SQL for the digest of :func:`rotate` over ``conversations``: the mask is written start-end, comma-joined."""
    return f"""
WITH t AS (SELECT conv_id, turn, coalesce(role, 'unknown') AS role, replace(coalesce(text, ''), '<|', '<' || chr(8203) || '|') AS text FROM conversations),
s AS (SELECT DISTINCT conv_id, role AS speaker FROM t WHERE role <> 'system'),
h AS (SELECT t.conv_id, speaker, turn, role, text, role = speaker AS mine,
  '{OPEN}' || CASE WHEN role = speaker THEN 'assistant' WHEN role = 'system' THEN 'system' ELSE 'user name=' || replace(role, '<|', '<' || chr(8203) || '|') END || chr(10) AS head
  FROM t JOIN s ON t.conv_id IS NOT DISTINCT FROM s.conv_id),
o AS (SELECT *, coalesce(sum(length(head) + length(text) + {len(CLOSE) + 1}) OVER (PARTITION BY conv_id, speaker ORDER BY turn NULLS FIRST, role, text ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS pos FROM h)
SELECT conv_id, speaker, count(*)::BIGINT AS n_turns, (count(*) FILTER (mine))::BIGINT AS n_target_turns,
  string_agg(head || text || '{CLOSE}' || chr(10), '' ORDER BY turn NULLS FIRST, role, text) AS rendered,
  coalesce(string_agg((pos + length(head))::VARCHAR || '-' || (pos + length(head) + length(text))::VARCHAR, ',' ORDER BY pos) FILTER (mine), '') AS mask
FROM o GROUP BY conv_id, speaker"""
