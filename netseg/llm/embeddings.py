"""Near-duplicate vectors by sorted projection passes, and an exact check of the rest.

Equal vectors of a label fall into one class.  In each pass the classes are
ordered by label and by the concatenated signs of random projections (a new set
for each pass), so near vectors tend to stand near each other; each compares
with its ``window`` followers.  Verified pairs join components across passes.

A pass ranks all rows by a range-partitioned sort and cuts the order into
blocks of equal size; a block also gets the first ``window`` rows after it.
So no label, however frequent, meets in one task.  A block emits a spanning
forest of its links, not all of them.

Bounded windows can lose links where a label is crowded.  So classes that the
passes have left in different components are held against each other as well: a
label's classes are dealt to blocks, every pair of blocks is one bounded task,
and a pair emits a spanning forest of the components that it joins.  No link is
lost; the work of this check grows with the square of a label's classes, n
vectors are sent to n / ``block`` tasks each.

``n_links`` counts all links: within each component, blocks of classes meet in
pairs, and each pair of blocks gives counts only.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .components import components, joined
from .storage import Scratch


@dataclass(frozen=True)
class VectorDedup:
    cosine: float = 0.98
    passes: int = 3
    window: int = 64
    block: int = 2048
    seed: int = 11
    count_block: int = 1024


def _matrix(column: pa.Array) -> np.ndarray:
    """Unit rows in double precision."""
    flat = np.asarray(column.flatten(), dtype=np.float64)
    x = flat.reshape(len(column), -1)
    return x / np.linalg.norm(x, axis=1, keepdims=True)


def _classes(vectors: DataFrame) -> DataFrame:
    """(cid, label, dim, x, copies) of the vectors that can link: cid is the smallest vec_id of equal vectors of a label."""
    usable = F.forall("embedding", lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < float("inf"))) & F.exists("embedding", lambda v: v != 0)
    real = vectors.where("vec_id is not null and label is not null and embedding is not null").where(usable)
    grouped = real.groupBy("label", "embedding").agg(F.min("vec_id").alias("cid"), F.countDistinct("vec_id").alias("copies"))
    return grouped.select("cid", "label", F.size("embedding").alias("dim"), F.col("embedding").alias("x"), "copies")


def _ranked(classes: DataFrame, number: int, opts: VectorDedup, tables: Scratch) -> DataFrame:
    """(cid, label, x, rank): the order of this pass, by a range-partitioned sort and counts per partition."""
    seed = opts.seed * 1000 + number

    def keyed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        planes: dict[int, np.ndarray] = {}
        for batch in batches:
            dims = batch.column("dim").to_numpy()
            key = np.zeros(len(dims), dtype=np.int64)
            for dim in np.unique(dims):
                at = np.flatnonzero(dims == dim)
                if dim not in planes:
                    planes[dim] = np.random.default_rng((seed, int(dim))).normal(size=(int(dim), 62))
                signs = _matrix(batch.column("x").take(pa.array(at))) @ planes[dim] > 0
                key[at] = signs @ (1 << np.arange(61, -1, -1, dtype=np.int64))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(key)], [*batch.schema.names, "key"])

    types = dict(classes.dtypes)
    schema = f"cid {types['cid']}, label {types['label']}, dim int, x {types['x']}, key long"
    keys = classes.select("cid", "label", "dim", "x").mapInArrow(keyed, schema)
    parts = int(keys.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    sorted_rows = keys.repartitionByRange(parts, "label", "dim", "key", "cid").sortWithinPartitions("label", "dim", "key", "cid")
    placed = tables.write(sorted_rows.withColumn("part", F.spark_partition_id()).withColumn("nth", F.monotonically_increasing_id() - F.shiftleft(F.spark_partition_id().cast("long"), 33)), f"order{number}")
    up = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    sizes = placed.groupBy("part").agg(F.count(F.lit(1)).alias("n")).withColumn("before", F.coalesce(F.sum("n").over(up), F.lit(0)))
    return placed.join(F.broadcast(sizes), "part").select("cid", "label", "dim", "x", (F.col("before") + F.col("nth")).alias("rank"))  # one row a partition


def _pass_links(classes: DataFrame, number: int, opts: VectorDedup, tables: Scratch) -> DataFrame:
    """(u, v): a spanning forest of each block's verified links."""
    ranked = _ranked(classes, number, opts, tables)
    own = F.expr(f"rank div {opts.block}")
    blocks = F.when((F.col("rank") % opts.block < opts.window) & (own > 0), F.array(own - 1, own)).otherwise(F.array(own))
    dealt = ranked.withColumn("block", F.explode(blocks))
    least, window = opts.cosine, opts.window

    def run(table: pa.Table) -> pa.Table:
        table = table.combine_chunks().sort_by("rank")
        label, dim, ids = (table.column(c).to_numpy() for c in ("label", "dim", "cid"))
        parent = np.arange(len(ids))

        def root(i: int) -> int:
            while parent[i] != i:
                parent[i] = parent[parent[i]]
                i = parent[i]
            return i

        cuts = [0, *(np.flatnonzero((np.diff(label) != 0) | (np.diff(dim) != 0)) + 1), len(ids)]
        for a, b in zip(cuts, cuts[1:]):
            x = _matrix(table.column("x").chunk(0).slice(a, b - a) if table.num_rows else table.column("x"))
            for lag in range(1, min(window, b - a - 1) + 1):
                for i in np.flatnonzero(np.einsum("ij,ij->i", x[:-lag], x[lag:]) >= least):
                    p, q = root(a + i), root(a + i + lag)
                    parent[max(p, q)] = min(p, q)
        roots = np.array([root(i) for i in range(len(ids))], dtype=np.int64)
        moved = roots != np.arange(len(ids))
        return pa.table({"u": pa.array(ids[roots[moved]], pa.int64()), "v": pa.array(ids[moved], pa.int64())})

    return dealt.groupBy("block").applyInArrow(run, "u long, v long")


def _cross_links(classes: DataFrame, placed: DataFrame, opts: VectorDedup) -> DataFrame:
    """(u, v): components of ``placed`` that a link joins, as a spanning forest for each pair of blocks of a label and dimension."""
    sizes = classes.groupBy("label", "dim").agg(F.ceil(F.count(F.lit(1)) / opts.block).cast("int").alias("many"))
    rows = classes.join(placed.withColumnRenamed("node", "cid"), "cid", "left").withColumn("component", F.coalesce("component", "cid"))
    rows = rows.join(sizes, ["label", "dim"]).withColumn("own", F.pmod(F.xxhash64("cid"), F.col("many")).cast("int"))
    rows = rows.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("many") - 1)))
    rows = rows.select("label", "dim", "component", "x", "own", F.least("own", "other").alias("p"), F.greatest("own", "other").alias("q"))
    least, window = opts.cosine, opts.window

    def run(table: pa.Table) -> pa.Table:
        table = table.combine_chunks()
        own, p, q, component = (table.column(c).to_numpy() for c in ("own", "p", "q", "component"))
        ids, tree = np.unique(component, return_inverse=True)
        begin, parent = tree, np.arange(len(ids))
        x = _matrix(table.column("x").chunk(0))
        left, right = np.flatnonzero(own == p), np.flatnonzero(own == q)
        y = x[right]
        for at in range(0, len(left), window):
            rows = left[at : at + window]
            row, column = np.nonzero(x[rows] @ y.T >= least)
            other = begin[rows[row]] != begin[right[column]]
            for a, b in set(zip(begin[rows[row[other]]].tolist(), begin[right[column[other]]].tolist())):
                while parent[a] != a:
                    a = parent[a]
                while parent[b] != b:
                    b = parent[b]
                parent[max(a, b)] = min(a, b)
        moved = np.flatnonzero(parent != np.arange(len(ids)))
        return pa.table({"u": pa.array(ids[parent[moved]], pa.int64()), "v": pa.array(ids[moved], pa.int64())})

    return rows.groupBy("label", "dim", "p", "q").applyInArrow(run, "u long, v long")


def _link_counts(classes: DataFrame, placed: DataFrame, opts: VectorDedup) -> DataFrame:
    """(cid, far): the number of other vectors linked with each class of several-class components, without its own copies."""
    sizes = placed.groupBy("component").agg(F.count(F.lit(1)).alias("size"))
    rows = classes.join(placed.withColumnRenamed("node", "cid"), "cid").join(sizes, "component")
    rows = rows.withColumn("many", F.ceil(F.col("size") / opts.count_block).cast("int")).withColumn("own", F.pmod(F.xxhash64("cid"), F.col("many")).cast("int"))
    rows = rows.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("many") - 1)))
    rows = rows.select("component", "cid", "x", "copies", "own", F.least("own", "other").alias("p"), F.greatest("own", "other").alias("q"))
    least = opts.cosine

    def run(table: pa.Table) -> pa.Table:
        table = table.combine_chunks()
        own, p, q = (table.column(c).to_numpy() for c in ("own", "p", "q"))
        x, copies, ids = _matrix(table.column("x").chunk(0)), table.column("copies").to_numpy(), table.column("cid").to_numpy()
        left, right = np.flatnonzero(own == p), np.flatnonzero(own == q)
        far = np.zeros(len(ids), dtype=np.int64)
        for at in range(0, len(left), 512):
            rows = left[at : at + 512]
            linked = x[rows] @ x[right].T >= least
            linked &= rows[:, None] != right[None, :]
            far[rows] += linked @ copies[right]
            if p[0] != q[0]:
                far[right] += copies[rows] @ linked
        return pa.table({"cid": pa.array(ids, pa.int64()), "far": pa.array(far)})

    counts = rows.groupBy("component", "p", "q").applyInArrow(run, "cid long, far long")
    return counts.groupBy("cid").agg(F.sum("far").alias("far"))


def near_duplicates(vectors: DataFrame, opts: VectorDedup = VectorDedup()) -> DataFrame:
    """vec_id, n_links, component_id, kept for every row of ``vectors`` (vec_id, embedding, label).

    Only vectors of one label and one dimension are compared.  Vectors that are
    null, zero or hold null or non-finite components, and rows without label or
    vec_id, link with nothing; a row without vec_id has no component and is kept.
    """
    vectors = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding"), F.col("label"))
    tables = Scratch(vectors.sparkSession, "vectors")
    classes = tables.write(_classes(vectors), "classes")
    for number in range(opts.passes):
        tables.write(_pass_links(classes, number, opts, tables), "links")
        tables.drop(f"order{number}")
    found = vectors.sparkSession.read.schema("u long, v long").parquet(*tables.paths["links"])
    placed = components(found)
    placed = tables.write(joined(placed, _cross_links(classes, placed, opts)), "placed")
    tables.drop("links")
    counts = _link_counts(classes, placed, opts)
    whole = classes.join(placed.withColumnRenamed("node", "cid"), "cid", "left").join(counts, "cid", "left")
    whole = whole.select("label", F.col("x").alias("embedding"), F.coalesce("component", "cid").alias("component"), (F.col("copies") - 1 + F.coalesce("far", F.lit(0))).alias("links"))
    out = vectors.join(whole, ["label", "embedding"], "left")
    component = F.when(F.col("vec_id").isNotNull(), F.coalesce("component", "vec_id"))
    links_here = F.when(F.col("vec_id").isNotNull(), F.coalesce("links", F.lit(0))).otherwise(F.lit(0)).cast("long")
    return out.select("vec_id", links_here.alias("n_links"), component.alias("component_id"), F.coalesce(F.col("vec_id") == component, F.lit(True)).alias("kept"))


ORACLE = """
WITH RECURSIVE v AS (SELECT vec_id, label, embedding::DOUBLE[] AS x FROM embeddings WHERE vec_id IS NOT NULL AND label IS NOT NULL AND embedding IS NOT NULL),
e AS (SELECT a.vec_id AS u, b.vec_id AS w FROM v a JOIN v b ON a.label = b.label AND a.vec_id <> b.vec_id WHERE list_cosine_similarity(a.x, b.x) >= 0.98),
r(node, reach) AS (SELECT vec_id, vec_id FROM embeddings UNION SELECT r.node, e.w FROM r JOIN e ON r.reach = e.u),
c AS (SELECT node, min(reach) AS component_id FROM r GROUP BY node),
n AS (SELECT u, count(*) AS n_links FROM e GROUP BY u)
SELECT vec_id, coalesce(n_links, 0)::BIGINT AS n_links, component_id, vec_id = component_id AS kept FROM embeddings JOIN c ON vec_id = node LEFT JOIN n ON u = vec_id
"""
