"""Preference formatting: the longest common turn prefix of two conversations is rendered once, the rest as completions.

DataFrame functions only. A conversation is an array of turns in order; the pair is split at the first turn that differs
in role or text. The prompt is never trained on; in a completion only assistant turns are. A completion's mask lists its
turns as ``role:characters:flag``. A pair is usable if both completions hold an assistant turn.

Null roles read ``unknown`` and null texts are empty; repeated turns stay, in order of turn, role and text; a conversation
with a null id is a conversation; pairs of equal conversations and of prefixes have empty completions and are not usable;
empty tables give empty results; other columns are ignored. One conversation must fit a row, as its rendering does.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def turn_arrays(turns: DataFrame, id: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text") -> DataFrame:
    """``(conv_id, turns)`` with ``turns`` an array of (role, text) in order."""
    one = F.struct(F.col(turn).alias("turn"), F.coalesce(role, F.lit("unknown")).alias("role"), F.coalesce(text, F.lit("")).alias("text"))
    ordered = turns.groupBy(F.col(id).alias("conv_id")).agg(F.array_sort(F.collect_list(one)).alias("all"))
    return ordered.select("conv_id", F.transform("all", lambda t: F.struct(t["role"].alias("role"), t["text"].alias("text"))).alias("turns"))


def rendered(t: Column) -> Column:
    """One turn with its markers; marker openings inside a text are disarmed."""
    return F.concat(F.lit("<|"), t["role"], F.lit("|>\n"), F.replace(t["text"], F.lit("<|"), F.lit("<\\|")), F.lit("<|end|>\n"))


def _joined(turns: Column) -> Column:
    return F.array_join(F.transform(turns, rendered), "")


def _mask(turns: Column) -> Column:
    flag = lambda t: F.when(t["role"] == "assistant", "1").otherwise("0")
    return F.array_join(F.transform(turns, lambda t: F.concat_ws(":", t["role"], F.length(rendered(t)).cast("string"), flag(t))), ",")


def format_pairs(pairs: DataFrame) -> DataFrame:
    """``pairs(pair_id, chosen, rejected)`` with turn arrays; returns prompt, completions, masks and the prompt's turns."""
    same = F.zip_with("chosen", "rejected", lambda a, b: a.eqNullSafe(b))
    short = F.least(F.size("chosen"), F.size("rejected"))
    split = F.coalesce(F.nullif(F.array_position(same, False), F.lit(0)) - 1, short).cast("int")
    cut = pairs.select("pair_id", "chosen", "rejected", split.alias("n"))
    rest = lambda c: F.slice(F.col(c), F.col("n") + 1, F.greatest(F.size(c) - F.col("n"), F.lit(0)))
    cut = cut.select("pair_id", "n", F.slice("chosen", F.lit(1), F.col("n")).alias("p"), rest("chosen").alias("c"), rest("rejected").alias("r"))
    speaks = lambda c: F.exists(c, lambda t: t["role"] == "assistant")
    return cut.select(
        "pair_id",
        F.col("n").cast("bigint").alias("prompt_turns"),
        _joined(F.col("p")).alias("prompt"),
        _joined(F.col("c")).alias("chosen"),
        _joined(F.col("r")).alias("rejected"),
        _mask(F.col("c")).alias("chosen_mask"),
        _mask(F.col("r")).alias("rejected_mask"),
        (speaks("c") & speaks("r")).alias("usable"),
    )


def branch_pairs(conversations: DataFrame) -> DataFrame:
    """Pairs for tables without rankings: a conversation, and its first half continued by the next conversation's turns."""
    here = turn_arrays(conversations)
    other = here.select((F.col("conv_id") - 1).alias("conv_id"), F.col("turns").alias("next"))
    half = F.greatest(F.floor(F.size("turns") / 2), F.lit(1)).cast("int")
    tail = F.when(F.size("next") > half, F.slice("next", half + 1, F.size("next"))).otherwise(F.slice("next", 1, 0))
    joined = here.join(other, "conv_id", "left")
    rejected = F.concat(F.slice("turns", F.lit(1), half), F.coalesce(tail, F.slice("turns", 1, 0)))
    return joined.select(F.col("conv_id").alias("pair_id"), F.col("turns").alias("chosen"), rejected.alias("rejected"))


OP4_SQL = r"""
WITH a AS (
  SELECT conv_id, list(struct_pack(t := turn, role := coalesce(role, 'unknown'), text := coalesce(text, ''))
                       ORDER BY turn, coalesce(role, 'unknown'), coalesce(text, '')) AS x
  FROM conversations GROUP BY conv_id),
k AS (SELECT conv_id, list_transform(x, lambda t: struct_pack(role := t.role, text := t.text)) AS c FROM a),
p AS (
  SELECT k.conv_id AS pair_id, k.c, greatest(len(k.c) // 2, 1) AS half,
         list_concat(k.c[1:greatest(len(k.c) // 2, 1)], coalesce(o.c[greatest(len(k.c) // 2, 1) + 1:], [])) AS r
  FROM k LEFT JOIN k o ON o.conv_id = k.conv_id + 1),
s AS (
  SELECT *, coalesce(list_min(list_filter(range(1, least(len(c), len(r)) + 1), lambda i: c[i] IS DISTINCT FROM r[i])) - 1, least(len(c), len(r))) AS n FROM p),
q AS (SELECT pair_id, n, c[1:n] AS p, c[n + 1:] AS c, r[n + 1:] AS r FROM s)
SELECT pair_id, n::BIGINT AS prompt_turns,
  coalesce(array_to_string(list_transform(p, lambda t: '<|' || t.role || '|>' || chr(10) || replace(t.text, '<|', '<\|') || '<|end|>' || chr(10)), ''), '') AS prompt,
  coalesce(array_to_string(list_transform(c, lambda t: '<|' || t.role || '|>' || chr(10) || replace(t.text, '<|', '<\|') || '<|end|>' || chr(10)), ''), '') AS chosen,
  coalesce(array_to_string(list_transform(r, lambda t: '<|' || t.role || '|>' || chr(10) || replace(t.text, '<|', '<\|') || '<|end|>' || chr(10)), ''), '') AS rejected,
  coalesce(array_to_string(list_transform(c, lambda t: t.role || ':' || (length(t.role) + length(replace(t.text, '<|', '<\|')) + 13) || ':' || CASE WHEN t.role = 'assistant' THEN '1' ELSE '0' END), ','), '') AS chosen_mask,
  coalesce(array_to_string(list_transform(r, lambda t: t.role || ':' || (length(t.role) + length(replace(t.text, '<|', '<\|')) + 13) || ':' || CASE WHEN t.role = 'assistant' THEN '1' ELSE '0' END), ','), '') AS rejected_mask,
  len(list_filter(c, lambda t: t.role = 'assistant')) > 0 AND len(list_filter(r, lambda t: t.role = 'assistant')) > 0 AS usable
FROM q
"""
