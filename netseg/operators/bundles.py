"""From tables to bundles: one row per observation, with a series, an integer time and a vector."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def from_table(df: DataFrame, time: Column, dims: list[str], series: Column | None = None, missing: str = "error") -> DataFrame:
    """(series_id, t, x).  Several rows may share a time; their order means nothing.

    missing: ``error`` fails on a null or NaN value when it is read, ``drop``
    leaves the row out, ``zero`` puts 0, ``ffill`` the last known value of the series.
    """
    key = F.lit("all") if series is None else series.cast("string")
    rows = df.select(key.alias("series_id"), time.cast("long").alias("t"), *[F.nanvl(F.col(d).cast("double"), F.lit(None).cast("double")).alias(d) for d in dims]).where("t is not null")
    whole = F.lit(True)
    for d in dims:
        whole = whole & F.col(d).isNotNull()
    if missing == "drop":
        rows = rows.where(whole)
    elif missing == "zero":
        rows = rows.fillna(0.0, dims)
    elif missing == "ffill":
        past = Window.partitionBy("series_id").orderBy("t").rowsBetween(Window.unboundedPreceding, 0)
        rows = rows.select("series_id", "t", *[F.last(d, ignorenulls=True).over(past).alias(d) for d in dims]).where(whole)
    elif missing == "error":
        rows = rows.withColumn(dims[0], F.when(whole, F.col(dims[0])).otherwise(F.raise_error(F.lit("missing value in a bundle")).cast("double")))
    else:
        raise ValueError(f"unknown treatment of missing values: {missing!r}")
    return rows.select("series_id", "t", F.array(*dims).alias("x"))


def normalised(rows: DataFrame, dims: list[str], by: list[str], kind: str = "zscore") -> DataFrame:
    """Each dimension centred and scaled within its window; constant windows become 0.

    Two-stage: moments of a window are summed before the shuffle and joined
    back, so a long window never meets in one task as a window function would have it.
    """
    stats = rows.groupBy(*by).agg(*[f(d).alias(f"{d}_{n}") for d in dims for n, f in (("m", F.avg), ("s", F.stddev_pop))])
    joined = rows.join(stats, by)
    scale = (lambda d: F.col(f"{d}_s")) if kind == "zscore" else (lambda d: F.lit(1.0))
    centred = {d: F.coalesce(F.when(scale(d) > 1e-12, (F.col(d) - F.col(f"{d}_m")) / scale(d)), F.lit(0.0)) for d in dims}
    return joined.select(*[centred[c].alias(c) if c in centred else F.col(c) for c in rows.columns])
