"""Hard EM over segments as DataFrames: any number of segments, k matrices on the driver."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .. import mdl
from ..config import NetsegConfig
from ..functions.expressions import log_likelihood
from ..packed import pack, unpack, width
from ..schema import MODEL
from ..solvers import glasso


RUNS = "run int, cluster int, n long, theta array<double>, logdet double, nnz int"


def model_rows(df: DataFrame, theta: np.ndarray, n: np.ndarray, cfg: NetsegConfig) -> DataFrame:
    """MODEL rows of k matrices: a constant-sized local relation."""
    logdet, nnz = np.linalg.slogdet(theta)[1], mdl.non_zeros(theta, cfg)
    rows = [(k, int(n[k]), pack(theta[k]).tolist(), float(logdet[k]), int(nnz[k])) for k in range(len(theta))]
    return df.sparkSession.createDataFrame(rows, MODEL)


def _run_rows(df: DataFrame, runs: dict[int, np.ndarray]) -> DataFrame:
    """The matrices of several runs: n_init * k rows at most."""
    rows = [(r, c, 1, pack(t).tolist(), float(np.linalg.slogdet(t)[1]), 0) for r, theta in runs.items() for c, t in enumerate(theta)]
    return df.sparkSession.createDataFrame(rows, RUNS)


def scored(segments: DataFrame, models: DataFrame, p: int) -> DataFrame:
    """Each segment with each cluster's log-likelihood; the k models (of each run) are broadcast."""
    m = F.broadcast(models.select(*[c for c in ("run", "cluster") if c in models.columns], "theta", "logdet"))
    return segments.crossJoin(m).withColumn("loglik", log_likelihood(F.col("n"), "sxx", "theta", F.col("logdet"), p))


def assigned(segments: DataFrame, models: DataFrame, p: int) -> DataFrame:
    """E-step: the most likely cluster of each segment, the lowest on ties; for each run if there are several."""
    run = [c for c in ("run",) if c in models.columns]
    best = F.max_by(F.struct("cluster", "loglik"), F.struct("loglik", -F.col("cluster")))
    by = scored(segments, models, p).groupBy("series_id", "seg_id", *run).agg(best.alias("best"), *[F.first(c).alias(c) for c in ("t_start", "t_end", "n", "sxx")])
    return by.select(*run, "series_id", "seg_id", "t_start", "t_end", "n", "sxx", "best.cluster", "best.loglik")


def refitted(assignment: DataFrame, p: int, k: int, cfg: NetsegConfig) -> dict[int, tuple[np.ndarray, np.ndarray, tuple, float]]:
    """M-step of each run: networks, sizes, a hash of the assignment and the likelihood before, from one aggregation to k rows a run."""
    sums = [F.sum(F.col("sxx")[i]).alias(f"q{i}") for i in range(width(p))]
    check = F.sum(F.xxhash64("series_id", "seg_id", "cluster").cast("decimal(38,0)")).alias("check")
    out = {}
    rows = assignment.groupBy("run", "cluster").agg(F.sum("n").alias("n"), F.sum("loglik").alias("ll"), check, *sums).collect()
    for run in {r.run for r in rows}:
        found = {r.cluster: r for r in rows if r.run == run}
        n = np.array([found[c].n if c in found else 0 for c in range(k)], dtype=np.float64)
        total = np.zeros((k, width(p)))
        for c, r in found.items():
            total[c] = [r[f"q{i}"] for i in range(width(p))]
        s = unpack(total) / np.maximum(n, 1)[:, None, None]
        s[n == 0] = np.eye(p)
        stamp = tuple(int(found[c].check) if c in found else 0 for c in range(k))
        out[run] = glasso(s, n, cfg.lam, scaling=cfg.lambda_scaling, abs_tol=cfg.abs_tol, rel_tol=cfg.rel_tol), n, stamp, sum(r.ll for r in found.values())
    return out


def with_best(segments: DataFrame, p: int, cfg: NetsegConfig) -> DataFrame:
    """The segments with best: the likelihood of each under its own network, against which starts measure regret."""
    def own(frames):
        for pdf in frames:
            n = pdf["n"].to_numpy(dtype=np.float64)
            s = unpack(np.array(pdf["sxx"].tolist()).reshape(len(pdf), -1)) / np.maximum(n, 1)[:, None, None]
            theta = glasso(s, n, cfg.lam, scaling=cfg.lambda_scaling, abs_tol=1e-3, rel_tol=1e-2, max_iter=100)
            yield pdf.assign(best=mdl.log_likelihood(n, s, theta))

    return segments.mapInPandas(own, T.StructType([*segments.schema, T.StructField("best", T.DoubleType())]))


def _race(run: Column, step: int, seed: int, weight: Column) -> Column:
    """The largest wins: draws a row in proportion to its weight, by a seeded hash, without an order of rows.  Run 0 takes the largest weight."""
    bits = F.xxhash64("series_id", "seg_id", run, F.lit(step), F.lit(seed)).bitwiseAND(F.lit((1 << 52) - 1))
    uniform = (bits.cast("double") + 0.5) / F.lit(float(1 << 52))
    return F.when(run == 0, weight).otherwise(F.when(weight > 0, F.log(uniform) / weight).otherwise(F.lit(float("-inf"))))


def starts(segments: DataFrame, p: int, k: int, runs: int, cfg: NetsegConfig) -> dict[int, np.ndarray]:
    """Farthest-first on likelihood regret for each run, as on the NumPy side: run 0 takes the largest, the others draw in proportion."""
    def network(row) -> np.ndarray:
        return glasso(unpack(np.array(row.sxx))[None] / row.n, np.array([row.n]), cfg.lam, scaling=cfg.lambda_scaling, abs_tol=1e-3, rel_tol=1e-2, max_iter=100)[0]

    run = F.explode(F.sequence(F.lit(0), F.lit(runs - 1))).alias("run")
    lead = F.max_by(F.struct("sxx", "n"), F.struct("score", -F.col("n"), "series_id", "seg_id")).alias("x")
    first = segments.select("*", run).withColumn("score", _race(F.col("run"), 0, cfg.seed, F.col("n").cast("double")))
    theta = {r.run: [network(r.x)] for r in first.groupBy("run").agg(lead).collect()}
    for step in range(1, k):
        by = scored(segments, _run_rows(segments, {r: np.array(t) for r, t in theta.items()}), p)
        regret = by.groupBy("run", "series_id", "seg_id").agg(F.min(F.greatest(F.col("best") - F.col("loglik"), F.lit(0.0))).alias("regret"), F.first("n").alias("n"), F.first("sxx").alias("sxx"))
        drawn = regret.withColumn("score", _race(F.col("run"), step, cfg.seed, F.col("regret"))).groupBy("run").agg(lead).collect()
        for r in drawn:
            theta[r.run].append(network(r.x))
    return {r: np.array(t) for r, t in theta.items()}


def _worst(found: DataFrame, runs: dict[int, int]) -> dict[int, list]:
    """For each run so many segments that their clusters explain worst."""
    out: dict[int, list] = {}
    for run, many in runs.items():
        rows = found.where(F.col("run") == run).withColumn("fit", F.col("loglik") / F.col("n")).orderBy("fit", "series_id", "seg_id").limit(many)
        out[run] = rows.collect()  # fewer than k rows
    return out


def fit_k(segments: DataFrame, p: int, k: int, cfg: NetsegConfig) -> tuple[np.ndarray, np.ndarray, float, float] | None:
    """(theta, n, model cost, data cost) at a fixed k, of the cheapest of ``n_init`` starts; None if k can't be filled.

    All starts run in the same jobs, until the assignment of each repeats.  An
    emptied cluster is reseeded once with the segment that is explained worst.
    """
    open_runs = starts(segments, p, k, cfg.n_init if k > 1 else 1, cfg)
    stamps: dict[int, tuple] = {}
    reseeded: set[int] = set()
    ended: list[tuple[np.ndarray, np.ndarray, float, float]] = []
    for turn in range(cfg.em_max_iter + 1):
        found = assigned(segments, _run_rows(segments, open_runs), p)
        now = refitted(found, p, k, cfg)
        empty = {r: int((n == 0).sum()) for r, (_, n, _, _) in now.items() if (n == 0).any()}
        again = _worst(found, {r: m for r, m in empty.items() if r not in reseeded}) if empty else {}
        going = {}
        for r, (theta, n, stamp, _) in now.items():
            if r in empty:
                if r in again:
                    reseeded.add(r)
                    for c, row in zip(np.flatnonzero(n == 0), again[r]):
                        theta[c] = glasso(unpack(np.array(row.sxx))[None] / row.n, np.array([row.n]), cfg.lam, scaling=cfg.lambda_scaling)[0]
                    going[r] = theta
            elif stamps.get(r) == stamp or turn == cfg.em_max_iter:
                ended.append((open_runs[r], n))
            else:
                stamps[r], going[r] = stamp, theta
        open_runs = going
        if not open_runs:
            break
    if not ended:
        return None
    final = assigned(segments, _run_rows(segments, {r: theta for r, (theta, _) in enumerate(ended)}), p)
    ll = {(r.run, r.cluster): r.ll for r in final.groupBy("run", "cluster").agg(F.sum("loglik").alias("ll")).collect()}
    priced = [(theta, n, *mdl.total_cost(theta, n, np.array([ll.get((r, c), 0.0) for c in range(k)]), cfg)) for r, (theta, n) in enumerate(ended)]
    return min(priced, key=lambda x: x[2] + x[3])


def select_k(segments: DataFrame, p: int, cfg: NetsegConfig) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(assignments, models, costs by k) for the k of least total cost; stops after ``patience`` rises."""
    base = segments.select("series_id", "seg_id", "t_start", "t_end", "n", "sxx")
    segments = with_best(base, p, cfg).persist()
    best, tried, rises = None, [], 0
    for k in range(1, min(cfg.k_max, segments.count()) + 1):
        found = fit_k(segments, p, k, cfg)
        if found is None:
            break
        theta, n, model, data = found
        tried.append((k, model, data, model + data))
        if best is None or model + data < best[2] - 1e-9:
            best, rises = (theta, n, model + data), 0
        else:
            rises += 1
            if rises >= cfg.patience:
                break
    segments.unpersist()
    models = model_rows(base, best[0], best[1], cfg)
    costs = base.sparkSession.createDataFrame(tried, "k int, model_cost double, data_cost double, total_cost double")
    return assigned(base, models, p).drop("sxx"), models, costs
