"""Planted network regimes: random sparse precisions, and noise that SQL can regenerate.

Noise is Box-Muller on the first two 32-bit words of
``md5(ordinal:repetition:dimension:seed)``, so Spark and DuckDB agree.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

SEQUENCES = {"121": (1, 2, 1), "12321": (1, 2, 3, 2, 1), "12341234": (1, 2, 3, 4, 1, 2, 3, 4), "12213331": (1, 2, 2, 1, 3, 3, 3, 1)}


def precision(seed: int, k: int, p: int = 5, edge_chance: float = 0.2, low: float = 0.3, high: float = 0.6, shift: float = 0.1) -> np.ndarray:
    """Cluster k's network: a directed random graph with weights of either sign, made symmetric, shifted to be positive definite."""
    rng = np.random.default_rng((seed, k, p))
    a = np.zeros((p, p))
    for i in range(p):
        for j in range(p):
            if i != j and rng.random() < edge_chance:
                a[i, j] = a[j, i] = rng.uniform(low, high) * rng.choice([-1.0, 1.0])
    return a + (shift + abs(np.linalg.eigvalsh(a)[0])) * np.eye(p)


def mixing(theta: np.ndarray) -> np.ndarray:
    """B with B z ~ N(0, inverse of theta) for standard normal z."""
    return np.linalg.inv(np.linalg.cholesky(theta)).T


def numpy_noise(t: np.ndarray, rep: int, p: int, seed: int) -> np.ndarray:
    """The same noise as ``normal``, for tests and calibration on the driver."""
    import hashlib

    out = np.empty((len(t), p))
    for i, x in enumerate(t):
        for d in range(p):
            h = hashlib.md5(f"{x}:{rep}:{d}:{seed}".encode()).hexdigest()
            u, v = (int(h[:8], 16) + 0.5) / 2**32, (int(h[8:16], 16) + 0.5) / 2**32
            out[i, d] = np.sqrt(-2 * np.log(u)) * np.cos(2 * np.pi * v)
    return out


def numpy_planted(sequence: tuple[int, ...], seg_len: int, rep: int, seed: int, p: int = 5) -> tuple[np.ndarray, np.ndarray]:
    t = np.arange(len(sequence) * seg_len)
    labels = np.array(sequence)[t // seg_len]
    z = numpy_noise(t, rep, p, seed)
    x = np.empty_like(z)
    for k in set(sequence):
        at = labels == k
        x[at] = z[at] @ mixing(precision(seed * 1000 + rep, k, p)).T
    return x, labels


def normal(t: Column, rep: Column, d: int, seed: int) -> Column:
    h = F.md5(F.concat_ws(":", t.cast("string"), rep.cast("string"), F.lit(str(d)), F.lit(str(seed))))
    word = lambda at: (F.conv(F.substring(h, at, 8), 16, 10).cast("double") + 0.5) / float(2**32)
    return F.sqrt(-2.0 * F.ln(word(1))) * F.cos(word(9) * (2 * np.pi))


def planted(ordinals: DataFrame, sequence: tuple[int, ...], *, seg_len: int = 100, reps: int = 10, seed: int = 42, p: int = 5, name: str | None = None) -> DataFrame:
    """(series_id, t, label, x): one series a repetition over the ordinals t below the sequence's length."""
    name = name or "".join(map(str, sequence))
    rows = ordinals.select(F.col("t").cast("long").alias("t")).where(F.col("t") < len(sequence) * seg_len)
    rows = rows.withColumn("rep", F.explode(F.sequence(F.lit(0), F.lit(reps - 1))))
    rows = rows.withColumn("label", F.element_at(F.array(*map(F.lit, sequence)), (F.floor(F.col("t") / seg_len) + 1).cast("int")))
    for d in range(p):
        rows = rows.withColumn(f"z{d}", normal(F.col("t"), F.col("rep"), d, seed))
    key = F.concat(F.col("rep").cast("string"), F.lit(":"), F.col("label").cast("string"))
    table = {f"{rep}:{k}": mixing(precision(seed * 1000 + rep, k, p)).ravel().tolist() for rep in range(reps) for k in set(sequence)}
    lookup = F.create_map(*[c for k, v in table.items() for c in (F.lit(k), F.array(*map(F.lit, v)))])
    rows = rows.withColumn("b", lookup[key])
    x = F.array(*[sum((F.col("b")[i * p + j] * F.col(f"z{j}") for j in range(p)), F.lit(0.0)) for i in range(p)])
    return rows.select(F.concat(F.lit(f"{name}/"), F.col("rep").cast("string")).alias("series_id"), "t", "label", x.alias("x"))


def event_ordinals(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/events.parquet").select(F.col("event_id").alias("t"))
