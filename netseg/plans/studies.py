"""The experiments' further measures: what was found, how it was found, and why methods differ."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .. import baselines, cuts, em, metrics, network, workloads
from ..config import NetsegConfig
from ..mdl import log_star
from ..operators import bundles, clusterer, moments
from ..packed import unpack
from ..solvers import screened_glasso, tv_chain
from ..sources.tables import table
from ..synth import SEQUENCES, event_ordinals, planted, precision
from . import methods
from .methods import CFG, two_dim_candidates, two_dim_moments

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None):
    def keep(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return keep


@query(methods.ORACLES["p2_merge_round"])
def recursive_merge_scan(spark, d):
    """One scan as recursive SQL in Spark: each step looks up one window, so the state is a position."""
    m = two_dim_moments(spark, d)
    steps = two_dim_candidates(m).join(m.groupBy("series_id").agg(F.count(F.lit(1)).alias("m")), "series_id")
    nxt = F.lead("cost").over(Window.partitionBy("series_id").orderBy("seg_id"))
    last = F.when(F.col("pair").isNotNull() & (log_star(1) + F.col("pair") < log_star(2) + F.col("cost") + nxt - 1e-9), 2).otherwise(1)
    full = F.when((F.col("solo") <= F.col("left")) & (F.col("solo") <= F.col("right")), 1).when(F.col("left") <= F.col("right"), 2).otherwise(3)
    steps = steps.select("seg_id", "m", F.when(F.col("solo").isNull(), last).otherwise(full).alias("step"))
    steps.persist().createOrReplaceTempView("netseg_steps")  # each level of the recursion reads it again
    return spark.sql("""
        WITH RECURSIVE scan(pos) MAX RECURSION LEVEL 100000 AS (
            SELECT CAST(0 AS BIGINT)
            UNION ALL
            SELECT s.pos + v.step FROM scan s JOIN netseg_steps v ON v.seg_id = s.pos WHERE s.pos + v.step < v.m)
        SELECT pos AS seg_id FROM scan
        UNION ALL
        SELECT s.pos + 1 FROM scan s JOIN netseg_steps v ON v.seg_id = s.pos WHERE v.step = 3""")


def _by_series(rows: DataFrame, score, schema: str) -> DataFrame:
    return rows.repartition(64, "series_id").groupBy("series_id").applyInPandas(score, schema)


@query()
def recovery(spark, d):
    """For each planted series what was found: cuts within one interval, clusters, and edges of each matched network."""
    def score(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("t")
        x, truth = np.array(pdf["x"].tolist()), pdf["label"].to_numpy()
        name, rep = pdf["series_id"].iloc[0].split("/")
        n, sxx, _ = baselines._moments(x, CFG.init_interval)
        first, rounds = cuts.search(n, sxx, CFG)
        size, total = np.add.reduceat(n, first), np.add.reduceat(sxx, first, axis=0)
        best, _ = em.select_k(size, total, CFG)
        labels = np.repeat(best.labels, size.astype(int))
        true_cuts = (np.flatnonzero(np.diff(truth)) + 1).tolist()
        # the clusters' cuts: where the label changes
        found = (np.flatnonzero(np.diff(labels)) + 1).tolist()
        precise, recall = metrics.cut_scores(true_cuts, found, CFG.init_interval)
        classes = np.unique(truth)
        pairs = metrics.matched(metrics.confusion(truth, labels))
        kept = np.unique(labels)
        f1 = [metrics.edge_f1(precision(42 * 1000 + int(rep), int(classes[k])), best.theta[kept[c]]) for k, c in pairs.items()]
        row = {"series_id": name + "/" + rep, "true_cuts": len(true_cuts), "segments": len(first), "rounds": rounds, "cut_precision": precise, "cut_recall": recall}
        return pd.DataFrame([row | {"true_k": len(classes), "k": len(best.sizes), "edge_f1": float(np.mean(f1)), "model_cost": best.model_cost, "data_cost": best.data_cost, "em_iterations": len(best.objective)}])

    return _by_series(workloads.planted_grid(spark, d), score, "series_id string, true_cuts int, segments int, rounds int, cut_precision double, cut_recall double, true_k int, k int, edge_f1 double, model_cost double, data_cost double, em_iterations int")


@query()
def solver_measures(spark, d):
    """Iterations and residuals of the chain on each planted series, for each change penalty."""
    def score(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("t_start")
        n, sxx = pdf["n"].to_numpy(dtype=float), unpack(np.array(pdf["sxx"].tolist()))
        out = []
        for psi in ("l1", "l2", "laplacian", "linf", "node"):
            c = tv_chain(sxx / n[:, None, None], n, CFG.lam, CFG.beta, psi)
            out.append((pdf["series_id"].iloc[0], psi, len(n), c.iterations, c.primal, c.dual, c.converged))
        return pd.DataFrame(out, columns=["series_id", "psi", "segments", "iterations", "primal", "dual", "converged"])

    b = planted(event_ordinals(spark, d), SEQUENCES["121"], reps=4, name="121").drop("label")
    return _by_series(moments.segment_moments(b, 5, CFG.init_interval), score, "series_id string, psi string, segments int, iterations int, primal double, dual double, converged boolean")


ABLATION = {
    "printed": NetsegConfig.printed(),
    "calibrated": CFG,
    "calibrated_one_start": replace(CFG, n_init=1),
    "calibrated_mean_charged": replace(CFG, mean_term=True),
    "calibrated_weak_penalty": replace(CFG, lam=0.5),
    "calibrated_short_segments": replace(CFG, init_interval=2),
}


@query()
def ablation_grid(spark, d):
    """With and without cut search under one setting changed at a time, on held-out seed 7: what the gap between them hangs on."""
    def score(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("t")
        x, truth, setting, search = np.array(pdf["x"].tolist()), pdf["label"].to_numpy(), pdf["setting"].iloc[0], bool(pdf["search"].iloc[0])
        found = baselines.clusterer(x, replace(ABLATION[setting], cut_search=search))
        return pd.DataFrame({"setting": [setting], "search": [search], "f1": [metrics.macro_f1(truth, found)], "k": [len(np.unique(found))]})

    rows = workloads.planted_grid(spark, d, ("121", "12321"), reps=3, seed=7)
    rows = rows.withColumn("setting", F.explode(F.array(*map(F.lit, ABLATION)))).withColumn("search", F.explode(F.array(F.lit(True), F.lit(False))))
    grid = rows.repartition(64, "series_id", "setting", "search").groupBy("series_id", "setting", "search").applyInPandas(score, "setting string, search boolean, f1 double, k int")
    return grid.groupBy("setting", "search").agg(F.avg("f1").alias("f1"), F.stddev_pop("f1").alias("f1_sd"), F.avg("k").alias("clusters"), F.count(F.lit(1)).alias("datasets"))


@query()
def calibration_grid(spark, d):
    """Macro-F1 and clusters for each price of a parameter, on seed 7, which no experiment scores."""
    def score(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("t")
        x, truth, bits = np.array(pdf["x"].tolist()), pdf["label"].to_numpy(), float(pdf["bits"].iloc[0])
        found = baselines.clusterer(x, replace(CFG, float_bits=bits))
        return pd.DataFrame({"bits": [bits], "f1": [metrics.macro_f1(truth, found)], "k": [len(np.unique(found))]})

    rows = workloads.planted_grid(spark, d, ("121", "12321"), reps=3, seed=7).withColumn("bits", F.explode(F.array(*map(F.lit, (1.0, 2.0, 4.0, 8.0, 16.0, 32.0)))))
    grid = rows.repartition(64, "series_id", "bits").groupBy("series_id", "bits").applyInPandas(score, "bits double, f1 double, k int")
    return grid.groupBy("bits").agg(F.avg("f1").alias("f1"), F.avg("k").alias("clusters"))


@query()
def screened_network(spark, d):
    """Blocks of the 64 embedding dimensions that the penalty leaves independent, and the network solved block by block."""
    e = table(spark, d, "embeddings").where("embedding is not null").select(F.lit("all").alias("series_id"), F.col("vec_id").cast("long").alias("t"), F.transform("embedding", lambda v: v.cast("double") * 8).alias("x"))
    m = moments.segment_moments(e, 64, segment=F.lit(0))

    def solve(pdf: pd.DataFrame) -> pd.DataFrame:
        n = float(pdf["n"].iloc[0])
        s = unpack(np.array(pdf["sxx"].tolist()))[0] / n
        high = np.sort(np.abs(s[np.triu_indices(64, 1)]))[-40]  # a penalty that leaves about 40 pairs joined
        theta, label = screened_glasso(s, n, high * n)
        return pd.DataFrame({"dim": np.arange(64), "block": label, "block_size": np.bincount(label)[label], "edges": (np.abs(theta) > 1e-8).sum(1) - 1})

    return m.groupBy("series_id").applyInPandas(solve, "dim int, block int, block_size int, edges int")


def _weeks_by_cluster(fit: clusterer.NetsegResult) -> DataFrame:
    s = fit.segments
    return s.select("cluster", F.explode(F.sequence(F.floor(F.col("t_start") / 7), F.floor((F.col("t_end") - 1) / 7))).alias("week"), "theta")


@query()
def long_regime_found(spark, d):
    """The cluster that holds most of the planted weeks 210 to 287: how many of them, and how many others."""
    fit = workloads.fit_weekly(workloads.planted_change(workloads.weekly_market(spark, d), 210, 287), CFG)
    weeks = _weeks_by_cluster(fit).select("cluster", "week").distinct()
    planted_weeks = F.col("week").between(210, 287)
    by = weeks.groupBy("cluster").agg(F.sum(planted_weeks.cast("int")).alias("inside"), F.sum((~planted_weeks).cast("int")).alias("outside"))
    return by.select("cluster", "inside", "outside", (F.col("inside") / F.greatest(F.lit(1), F.col("inside") + F.col("outside"))).alias("precision"), (F.col("inside") / F.lit(78.0)).alias("recall"))


@query()
def short_change_found(spark, d):
    """A planted three-week change as the clusterer finds it: the edges that its cluster has and the weeks before have not, and the reverse."""
    fit = workloads.fit_weekly(workloads.planted_change(workloads.weekly_market(spark, d), 300, 302), NetsegConfig.calibrated(float_bits=1.0, beta=1.0))
    nets = _weeks_by_cluster(fit)
    inside = nets.where("week between 300 and 302").groupBy("cluster").agg(F.count(F.lit(1)).alias("weeks"), F.first("theta").alias("theta")).orderBy(F.desc("weeks"), "cluster").limit(1)
    before = nets.where("week < 300").groupBy("cluster").agg(F.count(F.lit(1)).alias("weeks"), F.first("theta").alias("theta")).orderBy(F.desc("weeks"), "cluster").limit(1)
    return network.difference(network.edges(before, 5), network.edges(inside, 5))


@query()
def hourly_fit(spark, d):
    """The hourly form of the market: sums of value by hour and type of event, normalised within each day, with daily cuts."""
    kinds = [r[0] for r in table(spark, d, "events").select("event_type").distinct().orderBy("event_type").limit(64).collect()]  # a pivot's columns
    hour = F.floor(F.unix_timestamp(F.col("ts").cast("timestamp")) / 3600).cast("long")
    wide = table(spark, d, "events").groupBy(hour.alias("t")).pivot("event_type", kinds).agg(F.sum("value")).fillna(0.0)
    wide = bundles.normalised(wide.withColumn("day", F.floor(F.col("t") / 24)), kinds, ["day"])
    return clusterer.fit_moments(moments.segment_moments(bundles.from_table(wide, F.col("t"), kinds), len(kinds), every=24), CFG).segments


@query()
def many_users_fit(spark, d):
    """One fit for each user over their events in order, two dimensions, ten events a segment."""
    nth = F.row_number().over(Window.partitionBy("user_id").orderBy("event_id")) - 1
    rows = table(spark, d, "events").select("user_id", nth.cast("long").alias("t"), ((F.col("value") - 50) / 29).alias("x"), F.coalesce((F.col("value") - F.lag("value").over(Window.partitionBy("user_id").orderBy("event_id"))) / 41, F.lit(0.0)).alias("y"))
    b = bundles.from_table(rows, F.col("t"), ["x", "y"], series=F.col("user_id").cast("string"))
    return clusterer.fit_moments(moments.segment_moments(b, 2, every=10), NetsegConfig.calibrated(solver="static")).segments


@query()
def chain_change_points(spark, d):
    """Change points of each planted series by the chain alone: moves over two deviations above the mean."""
    def score(pdf: pd.DataFrame) -> pd.DataFrame:
        x = np.array(pdf.sort_values("t")["x"].tolist())
        return pd.DataFrame({"series_id": pdf["series_id"].iloc[0], "t": baselines.tv_change_points(x, CFG)})

    return _by_series(workloads.planted_grid(spark, d, ("121", "12321"), reps=2).drop("label"), score, "series_id string, t long")


@query()
def penalty_scaling(spark, d):
    """Segments found with penalties on the whole likelihood and on that of one observation."""
    def score(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("t_start")
        n, sxx = pdf["n"].to_numpy(dtype=float), unpack(np.array(pdf["sxx"].tolist()))
        out = []
        for scaling, lam in (("total", 4.0), ("per_sample", 0.04)):
            first, rounds = cuts.search(n, sxx, replace(CFG, lambda_scaling=scaling, lam=lam, beta=lam))
            out.append((pdf["series_id"].iloc[0], scaling, len(first), rounds))
        return pd.DataFrame(out, columns=["series_id", "scaling", "segments", "rounds"])

    b = planted(event_ordinals(spark, d), SEQUENCES["121"], reps=2, name="121").drop("label")
    return _by_series(moments.segment_moments(b, 5, CFG.init_interval), score, "series_id string, scaling string, segments int, rounds int")


@query("""WITH v AS (SELECT n, sx[1] AS m1, sx[2] AS m2, q1, q12, q2, seg FROM (SELECT event_id // 500 AS seg, count(*) AS n, [sum(value), sum(user_id % 7)] AS sx, sum(value * value) AS q1, sum(value * (user_id % 7)) AS q12, sum((user_id % 7) * (user_id % 7)) AS q2 FROM events GROUP BY 1))
SELECT seg AS seg_id, round(q1 / n - m1 * m1 / (n * n), 4) AS s11, round(q12 / n - m1 * m2 / (n * n), 4) AS s12, round(q2 / n - m2 * m2 / (n * n), 4) AS s22 FROM v""")
def centred_covariance(spark, d):
    """Covariance about the mean of each segment, from the same moments."""
    e = table(spark, d, "events").select("event_id", "value", (F.col("user_id") % 7).cast("double").alias("y"))
    m = moments.segment_moments(bundles.from_table(e, F.col("event_id"), ["value", "y"]), 2, every=500)
    s = moments.covariance(m, 2, center=True)
    return s.select("seg_id", *[F.round(F.col("s")[i], 4).alias(c) for i, c in enumerate(("s11", "s12", "s22"))])


@query("""WITH i AS (SELECT event_id // 100 AS s, count(*) AS n, sum(value * value) AS q FROM events GROUP BY 1),
c AS (SELECT 'all' AS chain, s, n, q FROM i UNION ALL SELECT 'even', s // 2, n, q FROM i UNION ALL SELECT 'odd', (s + 1) // 2, n, q FROM i)
SELECT chain, s AS seg_id, sum(n)::BIGINT AS n, round(sum(q), 3) AS q FROM c GROUP BY 1, 2""")
def three_chains(spark, d):
    """Moments of the three chains of a round: all segments, pairs from the first, pairs from the second."""
    e = table(spark, d, "events").select("event_id", "value", F.lit(1.0).alias("y"))
    m = moments.segment_moments(bundles.from_table(e, F.col("event_id"), ["value", "y"]), 2, every=100)
    return moments.chains(m, 2).select("chain", "seg_id", F.col("n").cast("long").alias("n"), F.round(F.col("sxx")[0], 3).alias("q"))


@query()
def total_cost_modes(spark, d):
    """Model and data cost of one fixed clustering, the true labels, under each variant of the cost."""
    variants = {"full": {}, "upper": {"nnz_mode": "upper"}, "no_mean": {"mean_term": False}, "no_constant": {"log_star_constant": False}, "bits": {"data_unit": "bits"}}

    def price(pdf: pd.DataFrame) -> pd.DataFrame:
        from ..mdl import total_cost

        n, sxx = pdf["n"].to_numpy(dtype=float), unpack(np.array(pdf["sxx"].tolist()))
        out = []
        for name, change in variants.items():
            cfg = NetsegConfig.printed(**change)
            theta, size = em._refit(n, sxx, np.arange(len(n)), len(n), cfg)
            ll = np.diag(em.scores(n, sxx, theta))
            out.append((pdf["series_id"].iloc[0], name, *total_cost(theta, size, ll, cfg)))
        return pd.DataFrame(out, columns=["series_id", "variant", "model_cost", "data_cost"])

    b = planted(event_ordinals(spark, d), SEQUENCES["12321"], reps=2, name="12321")
    m = moments.segment_moments(b, 5, segment=F.col("label"))
    return _by_series(m, price, "series_id string, variant string, model_cost double, data_cost double")
