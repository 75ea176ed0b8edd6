"""The clusterer on Spark: moments once, cut search in parallel tasks, clusters by hard EM.

Many series: each is a group of moment rows (not raw rows) and is fitted in one
task.  One huge series (mode ``blocked``): blocks of bounded size are searched
in parallel, again and again with moved borders, until nothing merges; EM then
runs on the segments as a DataFrame, with only the k matrices on the driver.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .. import cuts, em
from ..config import NetsegConfig
from ..packed import pack, unpack
from ..schema import FITTED, MOMENT
from .frames_em import select_k as select_k_frames
from .moments import segment_moments


@dataclass(frozen=True)
class NetsegResult:
    segments: DataFrame
    """FITTED rows: a segment with its cluster and the cluster's network."""

    @property
    def assignments(self) -> DataFrame:
        return self.segments.select("series_id", "seg_id", "t_start", "t_end", "cluster")

    @property
    def cuts(self) -> DataFrame:
        return self.segments.where("seg_id > 0").select("series_id", F.col("seg_id").alias("cut_idx"), F.col("t_start").alias("t"))

    @property
    def models(self) -> DataFrame:
        return self.segments.groupBy("series_id", "cluster").agg(F.sum("n").alias("n"), F.first("theta").alias("theta"))

    @property
    def costs(self) -> DataFrame:
        return self.segments.groupBy("series_id").agg(F.first("k").alias("k"), F.first("model_cost").alias("model_cost"), F.first("data_cost").alias("data_cost")).withColumn("total_cost", F.col("model_cost") + F.col("data_cost"))


def _arrays(pdf: pd.DataFrame) -> tuple[np.ndarray, np.ndarray]:
    return pdf["n"].to_numpy(dtype=np.float64), unpack(np.array(pdf["sxx"].tolist()))


def _fit_series(cfg: NetsegConfig):
    def fit(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("t_start", ignore_index=True)
        n, sxx = _arrays(pdf)
        by = cuts.search_blocked if cfg.mode == "blocked" else cuts.search
        first, rounds = by(n, sxx, cfg) if cfg.cut_search else (np.arange(len(n)), 0)
        size, total = np.add.reduceat(n, first), np.add.reduceat(sxx, first, axis=0)
        best, _ = em.select_k(size, total, cfg)
        last = np.append(first[1:], len(n)) - 1
        return pd.DataFrame(
            {
                "series_id": pdf["series_id"].iloc[0],
                "seg_id": np.arange(len(first)),
                "t_start": pdf["t_start"].to_numpy()[first],
                "t_end": pdf["t_end"].to_numpy()[last],
                "n": size.astype(np.int64),
                "cluster": best.labels.astype(np.int32),
                "theta": [pack(best.theta[c]).tolist() for c in best.labels],
                "k": len(best.sizes),
                "model_cost": best.model_cost,
                "data_cost": best.data_cost,
                "rounds": rounds,
            }
        )

    return fit


def fit_moments(moments: DataFrame, cfg: NetsegConfig) -> NetsegResult:
    """One model set for each series, all series in parallel."""
    return NetsegResult(moments.groupBy("series_id").applyInPandas(_fit_series(cfg), FITTED))


def fit(bundles: DataFrame, p: int, cfg: NetsegConfig) -> NetsegResult:
    return fit_moments(segment_moments(bundles, p, cfg.init_interval), cfg)


def _blocks(moments: DataFrame, size: int, shift: int) -> DataFrame:
    """``moments`` with block: runs of ``size`` segments of a series, by their order in time, moved by ``shift``.

    Segments are counted in ranges of their number first, so that no task sorts a whole series.
    """
    rows = moments.withColumn("range", F.floor(F.col("seg_id") / size).cast("long"))
    before = Window.partitionBy("series_id").orderBy("range").rowsBetween(Window.unboundedPreceding, -1)
    ranges = rows.groupBy("series_id", "range").agg(F.count(F.lit(1)).alias("many")).withColumn("before", F.coalesce(F.sum("many").over(before), F.lit(0)))
    nth = F.row_number().over(Window.partitionBy("series_id", "range").orderBy("seg_id"))
    rows = rows.join(ranges.drop("many"), ["series_id", "range"]).withColumn("rank", F.col("before") + nth - 1)
    return rows.withColumn("block", F.floor((F.col("rank") + shift) / size).cast("long")).drop("range", "before", "rank")


def search_frames(moments: DataFrame, p: int, cfg: NetsegConfig) -> DataFrame:
    """MOMENT rows of the final segments of each series.

    Mode ``exact`` searches a series in one task.  Mode ``blocked`` is for
    series of any length: tasks search blocks of ``block_segments`` segments,
    which move by half a block each time, until neither position merges
    anything, and so no cut of the result owes itself to the border of a block.
    """
    def search_block(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("t_start", ignore_index=True)
        n, sxx = _arrays(pdf)
        first, _ = cuts.search(n, sxx, cfg)
        last = np.append(first[1:], len(n)) - 1
        sx = np.add.reduceat(np.array(pdf["sx"].tolist()), first, axis=0)
        return pd.DataFrame(
            {
                "series_id": pdf["series_id"].iloc[0],
                "seg_id": pdf["seg_id"].to_numpy()[first],
                "t_start": pdf["t_start"].to_numpy()[first],
                "t_end": pdf["t_end"].to_numpy()[last],
                "n": np.add.reduceat(n, first).astype(np.int64),
                "sx": sx.tolist(),
                "sxx": pack(np.add.reduceat(sxx, first, axis=0)).tolist(),
            }
        )

    if cfg.mode != "blocked":
        return moments.groupBy("series_id").applyInPandas(search_block, MOMENT)
    have, still, shift = moments.count(), 0, 0
    held = None
    while still < 2:
        found = _blocks(moments, cfg.block_segments, shift).groupBy("series_id", "block").applyInPandas(search_block, MOMENT).persist()
        left = found.count()
        if held is not None:
            held.unpersist()
        still = still + 1 if left == have else 0
        moments, held, have, shift = found, found, left, cfg.block_segments // 2 - shift
    return moments


def fit_shared(moments: DataFrame, p: int, cfg: NetsegConfig) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(assignments, models, costs) of one model set over all series: blocked cut search, then EM on DataFrames."""
    segments = search_frames(moments, p, cfg) if cfg.cut_search else moments
    return select_k_frames(segments, p, cfg)

