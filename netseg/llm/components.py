"""Connected components by repeated contraction, on DataFrames only."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .storage import Scratch


def components(edges: DataFrame, at_most: int | None = None) -> DataFrame:
    """(node, component): the smallest node that can be reached, for every node of ``edges`` (u, v long).

    Each round gives every node the smallest of itself and its neighbours,
    jumps once along these pointers and contracts the edges, so at most half
    of the nodes stay.  A hub meets others only in a ``min`` (combined before
    the shuffle) and in joins with one row a node on the other side.  The jumps
    of all rounds are followed at the end.  Loops and nulls are dropped; without
    edges the result is empty.  ``at_most`` bounds the edges, if that is known.
    """
    def tidy(df: DataFrame) -> DataFrame:
        pairs = df.select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v"), F.isnull("u").alias("nu"), F.isnull("v").alias("nv"))
        return pairs.where("not nu and not nv and u < v").select("u", "v").distinct()

    tables = Scratch(edges.sparkSession, "components")
    left, jumps = tables.write(tidy(edges), "edges0", at_most), []
    many = left.count()
    while many:
        low = left.unionByName(left.select(F.col("v").alias("u"), F.col("u").alias("v"))).groupBy("u").agg(F.min("v").alias("v"))
        low = low.select(F.col("u").alias("node"), F.least("u", "v").alias("to"))
        onward = low.select(F.col("node").alias("to"), F.col("to").alias("onward"))
        jumped = tables.write(low.join(onward, "to").select("node", F.col("onward").alias("to")), "jumps", 2 * many)
        u = jumped.select(F.col("node").alias("u"), F.col("to").alias("u2"))
        v = jumped.select(F.col("node").alias("v"), F.col("to").alias("v2"))
        jumps.append(jumped)
        left = tables.write(tidy(left.join(u, "u").join(v, "v").select(F.col("u2").alias("u"), F.col("v2").alias("v"))), f"edges{len(jumps)}", many)
        tables.drop(f"edges{len(jumps) - 1}")
        many = left.count()
    if not jumps:
        return left.select(F.col("u").alias("node"), F.col("v").alias("component"))
    labels = jumps[0].select("node", F.col("to").alias("component"))
    for later in jumps[1:]:
        labels = _followed(labels, later.select("node", F.col("to").alias("component")))
    if len(jumps) > 1:
        labels = tables.write(labels, "labels", jumps[0].count())
        tables.drop("jumps")
    tables.drop(f"edges{len(jumps)}")
    return labels


def _followed(labels: DataFrame, onward: DataFrame) -> DataFrame:
    """``labels`` with each component replaced by that of ``onward`` (node, component), where it has one."""
    moved = onward.select(F.col("node").alias("component"), F.col("component").alias("to"))
    return labels.join(moved, "component", "left").select("node", F.coalesce("to", "component").alias("component"))


def joined(labels: DataFrame, links: DataFrame, at_most: int | None = None) -> DataFrame:
    """The components of older links, as ``labels`` (node, component), and of new ``links`` (u, v): only these are worked on."""
    for side in ("u", "v"):
        at = labels.select(F.col("node").alias(side), F.col("component").alias("to"))
        links = links.join(at, side, "left").withColumn(side, F.coalesce("to", side)).drop("to")
    fresh = components(links, at_most)
    return _followed(labels, fresh).unionByName(fresh.join(labels, "node", "left_anti").select("node", "component"))
