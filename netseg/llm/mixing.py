"""Mixing sources to target weights by hierarchical budgeting.

Weights live on a tree domain > language > source.  A token budget flows from
the root: siblings share their parent's budget by weight, but no node gets more
than its leaves can give (their tokens times the allowed epochs).  What a node
can't take goes to its siblings, by their weights; only when all of them are
full does the parent take less, and its own siblings get the rest.  With x for
a node's capacity over its weight, this is a water level, found by one sort of
the siblings, without iteration.

A leaf fills its budget from seeded epochs: whole epochs, then the prefix of the
next one, whose order is a hash of seed, epoch and doc_id.  The prefix is found
without sorting the leaf: tokens are summed in 4096 ranges of the hash, and only
the range in which the budget ends is looked at row by row.

Native: DataFrame expressions only.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .storage import Scratch

LEAF = ("_domain", "_lang", "_source")
NONE = "(none)"
BROADCAST_LEAVES = 100_000


@dataclass(frozen=True)
class Mixing:
    """Weights by name; names that are missing weigh ``other``.  budget: share of all tokens to draw."""

    domains: dict[str, float] = field(default_factory=lambda: {"dom0": 4.0, "dom1": 3.0, "dom2": 2.0, "dom3": 1.0})
    languages: dict[str, float] = field(default_factory=lambda: {"en": 5.0, "de": 2.0, "fr": 2.0, "es": 1.0})
    sources: dict[str, float] = field(default_factory=dict)
    other: float = 1.0
    budget: float = 0.5
    epochs: int = 2
    seed: int = 42


def tokens_of() -> Column:
    """A record's tokens: a quarter of its UTF-8 bytes, 1 at least.  Null: 1."""
    return F.greatest(F.lit(1), F.ceil(F.coalesce(F.octet_length("text"), F.lit(0)) / F.lit(4.0))).cast("long")


def domain_of() -> Column:
    """Sources fall into four domains by the number in their name; others into ``(none)``."""
    number = F.regexp_extract(F.coalesce(F.col("source"), F.lit("")), "([0-9]+)$", 1)
    return F.when(number == "", F.lit(NONE)).otherwise(F.concat(F.lit("dom"), (F.right(number, F.lit(9)).cast("long") % 4).cast("string")))


def _weight(name: str, table: dict[str, float], other: float) -> Column:
    if not table:
        return F.lit(float(other))
    pairs = [x for k, v in table.items() for x in (F.lit(k), F.lit(float(v)))]
    return F.coalesce(F.element_at(F.create_map(*pairs), F.col(name)), F.lit(float(other)))


def _shared_out(nodes: DataFrame, parent: list[str]) -> DataFrame:
    """``nodes`` (w, cap, have: the parent's budget) with ``give``: the water level of each group of siblings, in floats."""
    by = Window.partitionBy(*parent) if parent else Window.partitionBy(F.lit(0))
    up = by.orderBy(F.col("cap") / F.col("w"), F.col("name")).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    nodes = nodes.withColumn("full", F.sum("cap").over(up) - F.col("cap")).withColumn("weight_left", F.sum("w").over(by) - F.sum("w").over(up) + F.col("w"))
    open_level = (F.col("have") - F.col("full")) / F.col("weight_left")
    nodes = nodes.withColumn("level", F.when(F.col("cap") / F.col("w") >= open_level, open_level))
    nodes = nodes.withColumn("level", F.coalesce(F.max("level").over(by), F.lit(float("inf"))))
    return nodes.withColumn("give", F.least(F.col("cap"), F.col("level") * F.col("w")))


def leaf_budgets(leaves: DataFrame, opts: Mixing) -> DataFrame:
    """(_domain, _lang, _source, tokens, records, budget): whole tokens for each leaf; leaves of weight 0 get none."""
    leaves = leaves.withColumn("cap", F.col("tokens").cast("double") * opts.epochs)
    w3 = leaves.withColumn("w", _weight("_source", opts.sources, opts.other)).where("w > 0")
    w2 = w3.groupBy("_domain", "_lang").agg(F.sum("cap").alias("cap")).withColumn("w", _weight("_lang", opts.languages, opts.other)).where("w > 0")
    w1 = w2.groupBy("_domain").agg(F.sum("cap").alias("cap")).withColumn("w", _weight("_domain", opts.domains, opts.other)).where("w > 0")
    total = leaves.agg((F.sum("tokens") * F.lit(opts.budget)).alias("have"))
    top = _shared_out(w1.crossJoin(F.broadcast(total)).withColumn("name", F.col("_domain")), []).select("_domain", F.col("give").alias("have"))
    middle = _shared_out(w2.join(top, "_domain").withColumn("name", F.col("_lang")), ["_domain"]).select("_domain", "_lang", F.col("give").alias("have"))
    low = _shared_out(w3.join(middle, ["_domain", "_lang"]).withColumn("name", F.col("_source")), ["_domain", "_lang"])
    return low.select("_domain", "_lang", "_source", "tokens", "records", F.floor(F.round("give", 3)).cast("long").alias("budget"))


def _order(seed: int) -> Column:
    key = F.concat_ws("|", F.lit(str(seed)), F.col("epoch").cast("string"), F.coalesce(F.col("doc_id").cast("string"), F.lit("")))
    return F.md5(key)


def _cuts(narrow: DataFrame, budgets: DataFrame, opts: Mixing, hint: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """``budgets`` with end_range and cut: which range of the hash the prefix ends in, and the last hash in it."""
    leaf = list(LEAF)
    hashed = narrow.join(hint(budgets.select(*leaf, "epoch", "rest")), leaf).withColumn("order", _order(opts.seed)).withColumn("range", F.substring("order", 1, 3))
    ranges = hashed.groupBy(*leaf, "range").agg(F.sum("tokens").alias("inside"), F.first("rest").alias("rest"))
    up = Window.partitionBy(*leaf).orderBy("range").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    ranges = ranges.withColumn("upto", F.sum("inside").over(up))
    # a last range cannot be missing: rest < tokens, so some range passes it
    last = ranges.where("upto > rest").groupBy(*leaf).agg(F.min_by(F.struct("range", (F.col("rest") - F.col("upto") + F.col("inside")).alias("room")), "range").alias("end"))
    last = last.select(*leaf, F.col("end.range").alias("end_range"), F.col("end.room").alias("room"))
    edge = hashed.join(hint(last), leaf).where("range = end_range").groupBy(*leaf, "order").agg(F.sum("tokens").alias("inside"), F.first("room").alias("room"))
    step = Window.partitionBy(*leaf).orderBy("order").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    cut = edge.withColumn("upto", F.sum("inside").over(step)).where("upto <= room").groupBy(*leaf).agg(F.max("order").alias("cut"))
    return budgets.select(*leaf, "epoch").join(last.drop("room"), leaf, "left").join(cut, leaf, "left")


def mixed(docs: DataFrame, opts: Mixing = Mixing(), domain: Column | None = None) -> DataFrame:
    """The columns of ``docs``, then domain, tokens, epoch (from 0): one row for each draw of a record.

    Null languages and sources form the leaf ``(none)``; rows with one doc_id in
    a leaf are drawn together.  The prefix takes records while their sum stays
    within the budget.  Without rows the result is empty.  Columns of ``docs``
    named like a result are replaced, all others are passed through, whatever
    their names.

    The texts are read twice: for their sizes, which go into a narrow table, and
    for the result.  Budgets and cuts are tables of one row a leaf.
    """
    leaf = list(LEAF)
    names = [c for c in docs.columns if c not in ("domain", "tokens", "epoch")]
    lang, source = F.coalesce("lang", F.lit(NONE)), F.coalesce("source", F.lit(NONE))
    row = F.struct(*[F.col(f"`{c}`") for c in names]).alias("row")
    rows = docs.select(row, "doc_id", (domain_of() if domain is None else domain).alias("_domain"), lang.alias("_lang"), source.alias("_source"), tokens_of().alias("tokens"))
    tables = Scratch(docs.sparkSession, "mixing")
    narrow = tables.write(rows.select(*leaf, "doc_id", "tokens"), "sizes")
    leaves = tables.write(narrow.groupBy(*leaf).agg(F.sum("tokens").alias("tokens"), F.count(F.lit(1)).alias("records")), "leaves")
    small = leaves.limit(BROADCAST_LEAVES + 1).count() <= BROADCAST_LEAVES
    hint = F.broadcast if small else (lambda x: x)
    budgets = leaf_budgets(leaves, opts).withColumn("epoch", F.expr("budget div tokens")).withColumn("rest", F.col("budget") % F.col("tokens"))
    budgets = tables.write(budgets, "budgets")
    cuts = tables.write(_cuts(narrow, budgets, opts, hint), "cuts")
    tables.drop("sizes", "leaves", "budgets")
    drawn = rows.join(hint(cuts), leaf).withColumn("order", _order(opts.seed))
    in_prefix = F.when(F.substring("order", 1, 3) < F.col("end_range"), True).otherwise(F.coalesce(F.col("order") <= F.col("cut"), F.lit(False)))
    copies = F.col("epoch").cast("int") + F.when(in_prefix, 1).otherwise(0)
    drawn = drawn.withColumn("copies", copies).where("copies > 0")
    return drawn.select(*[F.col(f"row.`{c}`") for c in names], F.col("_domain").alias("domain"), "tokens", F.explode(F.sequence(F.lit(0), F.col("copies") - 1)).alias("epoch"))


ORACLE = """
WITH d AS (SELECT doc_id, coalesce(lang, '(none)') AS lang, coalesce(source, '(none)') AS source,
    CASE WHEN regexp_extract(coalesce(source, ''), '([0-9]+)$', 1) = '' THEN '(none)' ELSE 'dom' || (CAST(right(regexp_extract(source, '([0-9]+)$', 1), 9) AS BIGINT) % 4) END AS domain,
    greatest(1, CAST(ceil(strlen(coalesce(text, '')) / 4.0) AS BIGINT)) AS tokens FROM documents),
w3 AS (SELECT domain, lang, source, sum(tokens)::BIGINT AS tokens, sum(tokens)::DOUBLE * 2 AS cap, 1.0::DOUBLE AS w FROM d GROUP BY ALL),
w2 AS (SELECT domain, lang, sum(cap) AS cap, CASE lang WHEN 'en' THEN 5.0 WHEN 'de' THEN 2.0 WHEN 'fr' THEN 2.0 ELSE 1.0 END::DOUBLE AS w FROM w3 GROUP BY ALL),
w1 AS (SELECT domain, sum(cap) AS cap, CASE domain WHEN 'dom0' THEN 4.0 WHEN 'dom1' THEN 3.0 WHEN 'dom2' THEN 2.0 ELSE 1.0 END::DOUBLE AS w FROM w2 GROUP BY ALL),
a1 AS (SELECT *, (SELECT sum(tokens) * 0.5 FROM w3)::DOUBLE AS have, sum(cap) OVER u - cap AS f, sum(w) OVER (PARTITION BY 0) - sum(w) OVER u + w AS l FROM w1 WINDOW u AS (PARTITION BY 0 ORDER BY cap / w, domain ROWS UNBOUNDED PRECEDING)),
b1 AS (SELECT *, coalesce(max(CASE WHEN cap / w >= (have - f) / l THEN (have - f) / l END) OVER (PARTITION BY 0), 1e300) AS level FROM a1),
c1 AS (SELECT domain, least(cap, level * w) AS have FROM b1),
a2 AS (SELECT w2.*, have, sum(cap) OVER u - cap AS f, sum(w) OVER (PARTITION BY domain) - sum(w) OVER u + w AS l FROM w2 JOIN c1 USING (domain) WINDOW u AS (PARTITION BY domain ORDER BY cap / w, lang ROWS UNBOUNDED PRECEDING)),
b2 AS (SELECT *, coalesce(max(CASE WHEN cap / w >= (have - f) / l THEN (have - f) / l END) OVER (PARTITION BY domain), 1e300) AS level FROM a2),
c2 AS (SELECT domain, lang, least(cap, level * w) AS have FROM b2),
a3 AS (SELECT w3.*, have, sum(cap) OVER u - cap AS f, sum(w) OVER (PARTITION BY domain, lang) - sum(w) OVER u + w AS l FROM w3 JOIN c2 USING (domain, lang) WINDOW u AS (PARTITION BY domain, lang ORDER BY cap / w, source ROWS UNBOUNDED PRECEDING)),
b3 AS (SELECT *, coalesce(max(CASE WHEN cap / w >= (have - f) / l THEN (have - f) / l END) OVER (PARTITION BY domain, lang), 1e300) AS level FROM a3),
c3 AS (SELECT domain, lang, source, tokens, floor(round(least(cap, level * w), 3))::BIGINT AS budget FROM b3),
o AS (SELECT d.*, c3.budget // c3.tokens AS e, c3.budget % c3.tokens AS rest, md5('42|' || (c3.budget // c3.tokens) || '|' || coalesce(doc_id::VARCHAR, '')) AS ord FROM d JOIN c3 USING (domain, lang, source)),
s AS (SELECT *, sum(tokens) OVER (PARTITION BY domain, lang, source ORDER BY ord RANGE UNBOUNDED PRECEDING) AS upto FROM o),
k AS (SELECT *, e + CASE WHEN upto <= rest THEN 1 ELSE 0 END AS copies FROM s)
SELECT doc_id, lang, source, domain, tokens, unnest(range(copies))::INT AS epoch FROM k WHERE copies > 0
"""
