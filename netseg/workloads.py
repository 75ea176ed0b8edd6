"""The experiments on the given tables."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import baselines, metrics
from .config import NetsegConfig
from .operators import bundles, clusterer, moments
from .sources.tables import table
from .synth import SEQUENCES, event_ordinals, planted

SEGMENTS = ("AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY")
METHODS = ("clusterer", "hmm_gaussian", "toeplitz_mrf", "multilevel_hmm", "no_cut_search", "single_cluster")


def planted_grid(spark: SparkSession, sf_dir: str, sequences: tuple[str, ...] = tuple(SEQUENCES), *, seg_len: int = 100, reps: int = 10, seed: int = 42) -> DataFrame:
    """Planted series of several sequences, (series_id, t, label, x)."""
    out = None
    for s in sequences:
        one = planted(event_ordinals(spark, sf_dir), SEQUENCES[s], seg_len=seg_len, reps=reps, seed=seed, name=s)
        out = one if out is None else out.unionByName(one)
    return out


def label_series(x: np.ndarray, truth: np.ndarray, method: str, cfg: NetsegConfig) -> np.ndarray:
    """Labels of one series by one method; the true number of clusters goes to the two methods that need it."""
    k = len(np.unique(truth))
    if method == "clusterer":
        return baselines.clusterer(x, cfg)
    if method == "no_cut_search":
        return baselines.no_cut_search(x, cfg)
    if method == "hmm_gaussian":
        return baselines.hmm_gaussian(x, k, lam=cfg.lam, seed=cfg.seed)
    if method == "toeplitz_mrf":
        return baselines.toeplitz_mrf(x, k, lam=cfg.lam, seed=cfg.seed)
    if method == "multilevel_hmm":
        return baselines.multilevel_hmm(x, seed=cfg.seed)
    return baselines.single_cluster(x)


def accuracy_grid(planted_rows: DataFrame, methods: tuple[str, ...], cfg: NetsegConfig) -> DataFrame:
    """(series_id, method, macro_f1, accuracy, found, truth): every method on every series, all in parallel.

    A group is one planted series, whose length the experiment fixes.
    """
    def score(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("t")
        x, truth, method = np.array(pdf["x"].tolist()), pdf["label"].to_numpy(), pdf["method"].iloc[0]
        found = label_series(x, truth, method, cfg)
        return pd.DataFrame({"series_id": [pdf["series_id"].iloc[0]], "method": [method], "macro_f1": [metrics.macro_f1(truth, found)], "accuracy": [metrics.accuracy(truth, found)], "found": [len(np.unique(found))], "truth": [len(np.unique(truth))]})

    rows = planted_rows.withColumn("method", F.explode(F.array(*map(F.lit, methods))))
    spread = rows.repartition(64, "series_id", "method")
    return spread.groupBy("series_id", "method").applyInPandas(score, "series_id string, method string, macro_f1 double, accuracy double, found int, truth int")


def summary(grid: DataFrame) -> DataFrame:
    """Mean and standard deviation over repetitions, by sequence and method."""
    g = grid.groupBy(F.substring_index("series_id", "/", 1).alias("sequence"), "method")
    return g.agg(F.count(F.lit(1)).alias("datasets"), F.avg("macro_f1").alias("f1_mean"), F.stddev_pop("macro_f1").alias("f1_sd"), F.stddev_samp("macro_f1").alias("f1_sd_samp"), F.avg("accuracy").alias("accuracy_mean"), F.avg("found").alias("clusters"))


def weekly_market(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(t, week, one column a market segment): daily order values, each normalised within its week; empty cells are 0."""
    o, c = table(spark, sf_dir, "orders"), table(spark, sf_dir, "customer")
    day = F.datediff(F.col("o_orderdate").cast("date"), F.lit("1992-01-06").cast("date")).cast("long")
    daily = o.join(c, o["o_custkey"] == c["c_custkey"]).groupBy(day.alias("t")).pivot("c_mktsegment", list(SEGMENTS)).agg(F.sum("o_totalprice")).fillna(0.0)
    return bundles.normalised(daily.withColumn("week", F.floor(F.col("t") / 7).cast("long")), list(SEGMENTS), ["week"])


def planted_change(wide: DataFrame, first_week: int, last_week: int, strength: float = 0.9) -> DataFrame:
    """Within the weeks the second and third dimension follow the first: a planted change of the network."""
    inside = F.col("week").between(first_week, last_week)
    a = F.col(SEGMENTS[0])
    rest = float(np.sqrt(1 - strength**2))
    for name, sign in ((SEGMENTS[1], 1.0), (SEGMENTS[2], -1.0)):
        wide = wide.withColumn(name, F.when(inside, sign * strength * a + rest * F.col(name)).otherwise(F.col(name)))
    return wide


def weekly_bundles(wide: DataFrame) -> DataFrame:
    return bundles.from_table(wide, F.col("t"), list(SEGMENTS))


def fit_weekly(wide: DataFrame, cfg: NetsegConfig) -> clusterer.NetsegResult:
    return clusterer.fit_moments(moments.segment_moments(weekly_bundles(wide), len(SEGMENTS), every=7), cfg)


def null_control(spark: SparkSession, sf_dir: str, cfg: NetsegConfig) -> clusterer.NetsegResult:
    """Uncorrelated line-item measures: few clusters and nearly no edges are right."""
    dims = ["l_quantity", "l_extendedprice", "l_discount", "l_tax"]
    day = F.datediff(F.col("l_shipdate").cast("date"), F.lit("1992-01-01").cast("date"))
    rows = table(spark, sf_dir, "lineitem").select(day.alias("t"), F.lit("all").alias("w"), *dims)
    b = bundles.from_table(bundles.normalised(rows, dims, ["w"]), F.col("t"), dims)
    return clusterer.fit_moments(moments.segment_moments(b, 4, every=28), cfg)


def embedding_stress(spark: SparkSession, sf_dir: str, cfg: NetsegConfig) -> clusterer.NetsegResult:
    """64 dimensions in order of label: a load on the solver, not a claim of accuracy."""
    e = table(spark, sf_dir, "embeddings").select(F.lit("all").alias("series_id"), (F.col("label") * 1000000 + F.col("vec_id")).cast("long").alias("t"), "label", F.transform("embedding", lambda v: v.cast("double") * 8).alias("x"))
    m = moments.segment_moments(e.drop("label"), 64, segment=F.floor(F.col("t") / 1000000))
    return clusterer.fit_moments(m, cfg)


def many_series(spark: SparkSession, sf_dir: str, cfg: NetsegConfig) -> clusterer.NetsegResult:
    """One fit for each region of suppliers, over line-item measures by month."""
    dims = ["l_quantity", "l_discount", "l_tax"]
    geo = table(spark, sf_dir, "supplier").join(table(spark, sf_dir, "nation"), F.col("s_nationkey") == F.col("n_nationkey")).join(table(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey")).select("s_suppkey", "r_name")
    rows = table(spark, sf_dir, "lineitem").join(geo, F.col("l_suppkey") == F.col("s_suppkey"))
    day = F.datediff(F.col("l_shipdate").cast("date"), F.lit("1992-01-01").cast("date"))
    scaled = bundles.normalised(rows.select("r_name", day.alias("t"), *dims), dims, ["r_name"])
    b = bundles.from_table(scaled, F.col("t"), dims, series=F.col("r_name"))
    return clusterer.fit_moments(moments.segment_moments(b, 3, every=56), cfg)
