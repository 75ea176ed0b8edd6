"""Additive second moments: the only thing later stages need of the raw rows."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.expressions import outer_products, pairs
from ..packed import width

NATIVE_DIMS = 40


def segment_moments(bundles: DataFrame, p: int, every: int = 5, origin: int = 0, segment: Column | None = None) -> DataFrame:
    """MOMENT rows of the initial segments: t // every, or any other integer ``segment`` expression.

    One aggregation, combined before its shuffle.  Up to 40 dimensions the
    products are columns in generated code; beyond, each task sums blocks of
    outer products with NumPy before the exchange.
    """
    seg = F.floor((F.col("t") - origin) / every).cast("long") if segment is None else segment.cast("long")
    rows = bundles.withColumn("seg_id", seg)
    if p <= NATIVE_DIMS:
        sums = [F.sum(c).alias(f"q{i}") for i, c in enumerate(outer_products("x", p))] + [F.sum(F.col("x")[i]).alias(f"m{i}") for i in range(p)]
        found = rows.groupBy("series_id", "seg_id").agg(F.min("t").alias("t_start"), (F.max("t") + 1).alias("t_end"), F.count(F.lit(1)).alias("n"), *sums)
        return found.select("series_id", "seg_id", "t_start", "t_end", "n", F.array(*[f"m{i}" for i in range(p)]).alias("sx"), F.array(*[f"q{i}" for i in range(width(p))]).alias("sxx"))
    upper = np.triu_indices(p)

    def partial(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x = np.asarray(batch.column("x").flatten(), dtype=np.float64).reshape(-1, p)
            label, first = _codes(batch.column("series_id"), batch.column("seg_id").to_numpy())
            t = batch.column("t").to_numpy()
            out = {k: [] for k in ("series_id", "seg_id", "t_start", "t_end", "n", "sx", "sxx")}
            for g in range(len(first)):
                at = label == g
                y = x[at]
                values = (batch.column("series_id")[first[g]].as_py(), batch.column("seg_id")[first[g]].as_py(), int(t[at].min()), int(t[at].max()) + 1, len(y), y.sum(0).tolist(), (y.T @ y)[upper].tolist())
                for k, v in zip(out, values):
                    out[k].append(v)
            yield pa.RecordBatch.from_pydict(out)

    parts = rows.select("series_id", "seg_id", "t", "x").mapInArrow(partial, "series_id string, seg_id long, t_start long, t_end long, n long, sx array<double>, sxx array<double>")
    return summed(parts, ["series_id", "seg_id"], p)


def _codes(series: pa.Array, seg: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    names = series.dictionary_encode()
    both = np.stack([np.asarray(names.indices.fill_null(-1)), seg], axis=1)
    _, first, label = np.unique(both, axis=0, return_index=True, return_inverse=True)
    return label.ravel(), first


def summed(moments: DataFrame, by: list[str], p: int) -> DataFrame:
    """Moments summed over a coarser key; never a second scan of the raw rows."""
    q = [F.sum(F.col("sxx")[i]).alias(f"q{i}") for i in range(width(p))]
    m = [F.sum(F.col("sx")[i]).alias(f"m{i}") for i in range(p)]
    found = moments.groupBy(*by).agg(F.min("t_start").alias("t_start"), F.max("t_end").alias("t_end"), F.sum("n").alias("n"), *m, *q)
    return found.select(*by, "t_start", "t_end", "n", F.array(*[f"m{i}" for i in range(p)]).alias("sx"), F.array(*[f"q{i}" for i in range(width(p))]).alias("sxx"))


def chains(moments: DataFrame, p: int) -> DataFrame:
    """The three chains of a round: all segments, pairs from the first segment on, pairs from the second on."""
    name = lambda c: F.lit(c).alias("chain")
    single = moments.select(name("all"), "series_id", "seg_id", "t_start", "t_end", "n", "sx", "sxx")
    even = summed(moments.withColumn("seg_id", F.floor(F.col("seg_id") / 2).cast("long")), ["series_id", "seg_id"], p).select(name("even"), "*")
    odd = summed(moments.withColumn("seg_id", F.floor((F.col("seg_id") + 1) / 2).cast("long")), ["series_id", "seg_id"], p).select(name("odd"), "*")
    return single.unionByName(even).unionByName(odd)


def covariance(moments: DataFrame, p: int, center: bool = False) -> DataFrame:
    """S of each segment, packed: the mean of outer products, about zero or about the mean."""
    if not center:
        return moments.withColumn("s", F.transform("sxx", lambda v: v / F.col("n")))
    terms = [F.col("sxx")[k] / F.col("n") - F.col("sx")[i] * F.col("sx")[j] / (F.col("n") * F.col("n")) for k, (i, j) in enumerate(pairs(p))]
    return moments.withColumn("s", F.array(*terms))
