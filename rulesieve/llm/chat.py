"""Chat formatting with cumulative-snapshot collapse, in DataFrame functions only.

A logged conversation is often a prefix of a longer log of itself. Every turn gets the rolling hash of the turns
up to it; a conversation whose last hash is the inner hash of another one is a snapshot and is dropped by an
anti join, equal conversations keep the smallest conv_id, and what remains is rendered.

Defined cases: turns are ordered by turn, role, text with nulls first; equal rows count as turns of their own; a
null role or text is its own value, apart from the empty one, and renders as the empty text; rows with a null
conv_id are not part of a conversation and are dropped; other columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

OPEN, CLOSE = "<|im_start|>", "<|im_end|>"


def turn_text(role: Column, text: Column) -> Column:
    """One turn in chat markup; markers inside a text are broken up so that they do not count as markup."""
    safe = F.replace(F.replace(F.coalesce(text, F.lit("")), F.lit(OPEN), F.lit("<| im_start |>")), F.lit(CLOSE), F.lit("<| im_end |>"))
    return F.concat(F.lit(OPEN), F.coalesce(role, F.lit("")), F.lit("\n"), safe, F.lit(CLOSE), F.lit("\n"))


def conversations_of(turns: DataFrame) -> DataFrame:
    """conv_id and its turns in order: the one shuffle of the texts, which hashing and rendering share."""
    lines = turns.filter("conv_id is not null").select("conv_id", F.struct("turn", "role", "text").alias("t"))
    return lines.groupBy("conv_id").agg(F.sort_array(F.collect_list("t")).alias("ts"))


def _turn_hashes(t: Column, at: Column) -> Column:
    mark = (at, t.role.isNull(), t.text.isNull(), F.coalesce(t.role, F.lit("")), F.coalesce(t.text, F.lit("")))
    first = F.xxhash64(*mark)
    return F.struct(first.alias("a"), F.xxhash64(F.lit("second"), first, F.hash(*mark), F.octet_length(mark[-1])).alias("b"))


def prefix_hashes(convs: DataFrame) -> DataFrame:
    """conv_id, n (turns), at (1, 2, ...), h1, h2: two 64-bit rolling hashes of the turns up to each turn.

    A turn's hash covers its position, so the exclusive or of them depends on their order.
    """
    each = convs.select("conv_id", F.size("ts").alias("n"), F.posexplode(F.transform("ts", _turn_hashes)).alias("at", "h"))
    upto = Window.partitionBy("conv_id").orderBy("at").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return each.select("conv_id", "n", (F.col("at") + 1).alias("at"), F.bit_xor("h.a").over(upto).alias("h1"), F.bit_xor("h.b").over(upto).alias("h2"))


def maximal_conversations(convs: DataFrame) -> DataFrame:
    """conv_id, n_turns and copies of the conversations that are no proper prefix of another; equal ones meet in the smallest conv_id."""
    marked = prefix_hashes(convs)
    ends = marked.filter("at = n").groupBy("n", "h1", "h2").agg(F.min("conv_id").alias("conv_id"), F.count("*").alias("copies"))
    inner = marked.filter("at < n").select("at", "h1", "h2").distinct()
    same = (ends.n == inner["at"]) & (ends.h1 == inner.h1) & (ends.h2 == inner.h2)
    return ends.join(inner, same, "left_anti").select("conv_id", F.col("n").cast("long").alias("n_turns"), "copies")


def chat_format(turns: DataFrame) -> DataFrame:
    """conv_id, n_turns, copies and the rendered text of every maximal conversation of ``turns`` (conv_id, turn, role, text)."""
    convs = conversations_of(turns)
    out = maximal_conversations(convs).join(convs, "conv_id")
    return out.select("conv_id", "n_turns", "copies", F.array_join(F.transform("ts", lambda t: turn_text(t.role, t.text)), "").alias("chat"))


#: The same rows by comparing whole prefixes as text.
ORACLE_SQL = """
WITH t AS (
  SELECT conv_id, role, text,
         row_number() OVER (PARTITION BY conv_id ORDER BY turn NULLS FIRST, role NULLS FIRST, text NULLS FIRST) AS n
  FROM conversations WHERE conv_id IS NOT NULL),
p AS (
  SELECT conv_id, n, role, text,
         string_agg(coalesce('r' || role, 'n') || chr(31) || coalesce('t' || text, 'n') || chr(30), '')
           OVER (PARTITION BY conv_id ORDER BY n ROWS UNBOUNDED PRECEDING) AS pre,
         max(n) OVER (PARTITION BY conv_id) AS n_turns
  FROM t),
ends AS (SELECT pre, n_turns, min(conv_id) AS conv_id, count(*) AS copies FROM p WHERE n = n_turns GROUP BY pre, n_turns),
kept AS (SELECT * FROM ends WHERE NOT EXISTS (SELECT 1 FROM p WHERE p.pre = ends.pre AND p.n = ends.n_turns AND p.n < p.n_turns))
SELECT kept.conv_id, kept.n_turns, kept.copies,
       string_agg('<|im_start|>' || coalesce(role, '') || chr(10)
         || replace(replace(coalesce(text, ''), '<|im_start|>', '<| im_start |>'), '<|im_end|>', '<| im_end |>')
         || '<|im_end|>' || chr(10), '' ORDER BY t.n) AS chat
FROM kept JOIN t ON t.conv_id = kept.conv_id
GROUP BY kept.conv_id, kept.n_turns, kept.copies
"""
