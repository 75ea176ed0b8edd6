"""Preference formatting: one prompt, two masked completions.

Of a chosen and a rejected conversation the longest common prefix of turns is
rendered once as prompt; what follows in each is rendered as its completion,
with the spans that a loss may count (the assistant's contents and their end
marks) beside it.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

BEGIN, END = "<|im_start|>", "<|im_end|>"


def conversations(turns: DataFrame) -> DataFrame:
    """(conv_id, talk): the turns of each conversation, ordered by turn, role, text.

    Rows without conv_id or turn are dropped, since they have no place; a turn
    that is repeated word for word counts once; a null role is ``user``, a null text empty.
    """
    known = turns.where("conv_id is not null and turn is not null")
    each = F.struct(F.col("turn").cast("long").alias("turn"), F.coalesce("role", F.lit("user")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    return known.groupBy("conv_id").agg(F.array_sort(F.collect_set(each)).alias("talk"))


def adjacent_pairs(turns: DataFrame) -> DataFrame:
    """(pair_id, chosen, rejected): conversation 2i is the chosen one, 2i + 1 the rejected one of pair i."""
    talks = conversations(turns).withColumn("pair_id", F.expr("conv_id div 2"))
    side = F.expr("conv_id % 2 = 0")
    return talks.groupBy("pair_id").agg(F.max(F.when(side, F.col("talk"))).alias("chosen"), F.max(F.when(~side, F.col("talk"))).alias("rejected"))


def _turn(x: Column) -> Column:
    return F.concat(F.lit(BEGIN), x["role"], F.lit("\n"), x["text"], F.lit(END + "\n"))


def _rendered(talk: Column) -> Column:
    return F.array_join(F.transform(talk, _turn), "")


def _loss_spans(talk: Column) -> Column:
    """[begin, end) in characters of the completion: contents of the assistant with their end mark."""
    start = F.struct(F.lit(0).alias("at"), F.array().cast("array<struct<begin:int,end:int>>").alias("spans"))

    def step(state: Column, x: Column) -> Column:
        head = state["at"] + F.length(x["role"]) + len(BEGIN) + 1
        tail = head + F.length(x["text"]) + len(END)
        span = F.array(F.struct(head.alias("begin"), tail.alias("end")))
        return F.struct((tail + 1).alias("at"), F.when(x["role"] == "assistant", F.concat(state["spans"], span)).otherwise(state["spans"]).alias("spans"))

    return F.aggregate(talk, start, step)["spans"]


def preference_pairs(pairs: DataFrame) -> DataFrame:
    """pair_id, n_common, prompt, chosen, chosen_spans, rejected, rejected_spans, complete.

    Turns are equal if role and text are.  Where one side is missing or has no
    turn after the prefix, its completion is empty and ``complete`` is false.
    """
    nothing = F.array().cast("array<struct<turn:bigint,role:string,text:string>>")
    pairs = pairs.select("pair_id", F.coalesce("chosen", nothing).alias("a"), F.coalesce("rejected", nothing).alias("b"))
    differs = F.filter(F.sequence(F.lit(1), F.least(F.size("a"), F.size("b")) + 1), lambda i: F.coalesce(F.get("a", i - 1)["role"] != F.get("b", i - 1)["role"], F.lit(True)) | F.coalesce(F.get("a", i - 1)["text"] != F.get("b", i - 1)["text"], F.lit(True)))
    pairs = pairs.withColumn("n_common", F.array_min(differs) - 1)
    rest = lambda c: F.slice(c, F.col("n_common") + 1, F.size(c))
    pairs = pairs.withColumn("x", F.when(F.size("a") > 0, rest("a")).otherwise(nothing)).withColumn("y", F.when(F.size("b") > 0, rest("b")).otherwise(nothing))
    return pairs.select(
        "pair_id",
        "n_common",
        _rendered(F.slice("a", F.lit(1), F.col("n_common"))).alias("prompt"),
        _rendered(F.col("x")).alias("chosen"),
        _loss_spans(F.col("x")).alias("chosen_spans"),
        _rendered(F.col("y")).alias("rejected"),
        _loss_spans(F.col("y")).alias("rejected_spans"),
        ((F.size("x") > 0) & (F.size("y") > 0)).alias("complete"),
    )


def digest(formatted: DataFrame) -> DataFrame:
    """Spans as counted characters, texts whole."""
    counted = lambda c: F.aggregate(c, F.lit(0), lambda n, s: n + s["end"] - s["begin"])
    return formatted.select("pair_id", "n_common", "prompt", "chosen", counted("chosen_spans").alias("chosen_counted"), "rejected", counted("rejected_spans").alias("rejected_counted"), "complete")


ORACLE = """
WITH t AS (SELECT DISTINCT conv_id, turn, coalesce(role, 'user') AS role, coalesce(text, '') AS text FROM conversations WHERE conv_id IS NOT NULL AND turn IS NOT NULL),
r AS (SELECT *, conv_id // 2 AS pair_id, conv_id % 2 AS side, row_number() OVER (PARTITION BY conv_id ORDER BY turn, role, text) AS k FROM t),
p AS (SELECT pair_id, max(CASE WHEN side = 0 THEN k ELSE 0 END) AS na, max(CASE WHEN side = 1 THEN k ELSE 0 END) AS nb FROM r GROUP BY pair_id),
m AS (SELECT a.pair_id, a.k FROM r a JOIN r b ON a.pair_id = b.pair_id AND a.side = 0 AND b.side = 1 AND a.k = b.k AND a.role = b.role AND a.text = b.text),
c AS (SELECT p.pair_id, na, nb, (SELECT min(i) - 1 FROM range(1, least(na, nb) + 2) g(i) WHERE NOT EXISTS (SELECT 1 FROM m WHERE m.pair_id = p.pair_id AND m.k = i)) AS n_common FROM p),
s AS (SELECT r.*, n_common, '<|im_start|>' || role || chr(10) || text || '<|im_end|>' || chr(10) AS line, CASE WHEN role = 'assistant' THEN length(text) + 10 ELSE 0 END AS counted FROM r JOIN c USING (pair_id))
SELECT c.pair_id, n_common::INT AS n_common,
  coalesce((SELECT string_agg(line, '' ORDER BY k) FROM s WHERE s.pair_id = c.pair_id AND side = 0 AND k <= s.n_common), '') AS prompt,
  coalesce((SELECT string_agg(line, '' ORDER BY k) FROM s WHERE s.pair_id = c.pair_id AND side = 0 AND k > s.n_common), '') AS chosen,
  coalesce((SELECT sum(counted) FROM s WHERE s.pair_id = c.pair_id AND side = 0 AND k > s.n_common), 0)::INT AS chosen_counted,
  coalesce((SELECT string_agg(line, '' ORDER BY k) FROM s WHERE s.pair_id = c.pair_id AND side = 1 AND k > s.n_common), '') AS rejected,
  coalesce((SELECT sum(counted) FROM s WHERE s.pair_id = c.pair_id AND side = 1 AND k > s.n_common), 0)::INT AS rejected_counted,
  (na > n_common AND nb > n_common) AS complete
FROM c
"""
