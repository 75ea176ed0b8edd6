"""Queries of the methods, variants, baselines, measures and workloads, with SQL where it can say them."""

from __future__ import annotations

import math
import uuid
from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .. import cuts, mdl, network, workloads
from ..config import NetsegConfig
from ..functions.expressions import network_2d, parameter_bits
from ..operators import bundles, clusterer, moments
from ..operators.frames_em import assigned, model_rows, scored
from ..packed import pack
from ..solvers import glasso
from ..sources.planted import PlantedSource
from ..sources.tables import table
from ..streaming import online
from ..synth import SEQUENCES, event_ordinals, mixing, planted, precision
from .surface import DAY, RUNS_SQL, day

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
LAM = 4.0
CFG = NetsegConfig.calibrated()


def query(sql: str | None = None):
    def keep(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return keep


# two dimensions: the whole pipeline in closed form, natively and in SQL

BASE_SQL = f"""m AS (SELECT {DAY} // 28 AS seg, count(*) AS n, sum(x * x) AS s11, sum(x * y) AS s12, sum(y * y) AS s22
  FROM (SELECT *, (l_quantity - 25.5) / 14.4 AS x, (l_discount - 0.05) / 0.0316 AS y FROM lineitem) GROUP BY 1),
i AS (SELECT row_number() OVER (ORDER BY seg) - 1 AS seg_id, n, s11, s12, s22 FROM m)"""


def _net_sql(source: str, name: str) -> str:
    c = math.log2(2.865064)
    star = lambda x: f"({c!r} + log2({x}) + CASE WHEN log2({x}) > 1 THEN log2(log2({x})) ELSE 0 END + CASE WHEN log2({x}) > 2 THEN log2(log2(log2({x}))) ELSE 0 END + CASE WHEN log2({x}) > 4 THEN log2(log2(log2(log2({x})))) ELSE 0 END)"
    return f"""{name}a AS (SELECT *, s11 / n AS a, s22 / n AS b, sign(s12 / n) * greatest(abs(s12 / n) - {LAM} / n, 0) AS w FROM {source}),
{name}b AS (SELECT *, a * b - w * w AS det, CASE WHEN w <> 0 THEN 4 ELSE 2 END AS nnz FROM {name}a),
{name}c AS (SELECT *, b / det AS t11, -w / det AS t12, a / det AS t22, -ln(det) AS logdet FROM {name}b),
{name} AS (SELECT *, n * logdet - (s11 * t11 + s22 * t22 + 2 * s12 * t12) AS ll,
  {star('n')} + {star('nnz')} + nnz * (2 + 32.0) + 64.0 - (n * logdet - (s11 * t11 + s22 * t22 + 2 * s12 * t12)) AS cost FROM {name}c)"""


def _pairs_sql() -> str:
    return "p AS (SELECT seg_id, n + lead(n) OVER w AS n, s11 + lead(s11) OVER w AS s11, s12 + lead(s12) OVER w AS s12, s22 + lead(s22) OVER w AS s22 FROM i WINDOW w AS (ORDER BY seg_id)),\nq AS (SELECT * FROM p WHERE n IS NOT NULL)"


def two_dim_moments(spark: SparkSession, d: str) -> DataFrame:
    """Moments of 28-day segments of two scaled line-item measures; numbered by segment."""
    rows = table(spark, d, "lineitem").select(day("l_shipdate").alias("t"), ((F.col("l_quantity") - 25.5) / 14.4).alias("x"), ((F.col("l_discount") - 0.05) / 0.0316).alias("y"))
    m = moments.segment_moments(bundles.from_table(rows, F.col("t"), ["x", "y"]), 2, every=28)
    w = Window.partitionBy("series_id").orderBy("seg_id")
    m = m.withColumn("seg_id", F.row_number().over(w).cast("long") - 1)
    return m.select("series_id", "seg_id", "n", *[F.col("sxx")[i].alias(c) for i, c in enumerate(("s11", "s12", "s22"))])


def two_dim_costs(m: DataFrame) -> DataFrame:
    """Each row's own network and its description length as a cluster, natively."""
    for c, v in network_2d(F.col("n"), F.col("s11"), F.col("s12"), F.col("s22"), LAM).items():
        m = m.withColumn(c, v)
    return m.withColumn("cost", parameter_bits(F.col("n"), F.col("nnz"), 2, NetsegConfig()) - F.col("ll"))


def two_dim_pairs(m: DataFrame) -> DataFrame:
    w = Window.partitionBy("series_id").orderBy("seg_id")
    return m.select("series_id", "seg_id", *[(F.col(c) + F.lead(c).over(w)).alias(c) for c in ("n", "s11", "s12", "s22")]).where("n is not null")


def two_dim_candidates(m: DataFrame) -> DataFrame:
    """Solo, Left and Right of the window that starts at each segment."""
    w = Window.partitionBy("series_id").orderBy("seg_id")
    own, pair = two_dim_costs(m).select("series_id", "seg_id", "cost"), two_dim_costs(two_dim_pairs(m)).select("series_id", "seg_id", F.col("cost").alias("pair"))
    j = own.join(pair, ["series_id", "seg_id"], "left")
    c1, c2, pair1 = F.lead("cost", 1).over(w), F.lead("cost", 2).over(w), F.lead("pair", 1).over(w)
    k3, k2 = mdl.log_star(3), mdl.log_star(2)
    return j.select("series_id", "seg_id", "cost", "pair", (k3 + F.col("cost") + c1 + c2).alias("solo"), (k2 + F.col("pair") + c2).alias("left"), (k2 + F.col("cost") + pair1).alias("right"))


@query(f"WITH {BASE_SQL}, {_net_sql('i', 'c')} SELECT seg_id, n, round(t11, 6) AS t11, round(t12, 6) AS t12, round(t22, 6) AS t22, nnz, round(ll, 4) AS ll FROM c")
def p2_glasso(spark, d):
    c = two_dim_costs(two_dim_moments(spark, d))
    return c.select("seg_id", "n", *[F.round(x, 6).alias(x) for x in ("t11", "t12", "t22")], "nnz", F.round("ll", 4).alias("ll"))


@query(f"WITH {BASE_SQL}, {_net_sql('i', 'c')} SELECT seg_id, round(cost, 4) AS cost FROM c")
def p2_segment_costs(spark, d):
    return two_dim_costs(two_dim_moments(spark, d)).select("seg_id", F.round("cost", 4).alias("cost"))


CANDIDATES_SQL = f"""{BASE_SQL}, {_pairs_sql()}, {_net_sql('i', 'c')}, {_net_sql('q', 'e')},
k AS (SELECT c.seg_id, c.cost, e.cost AS pair, {mdl.log_star(3)!r} + c.cost + lead(c.cost) OVER w + lead(c.cost, 2) OVER w AS solo,
  {mdl.log_star(2)!r} + e.cost + lead(c.cost, 2) OVER w AS l, {mdl.log_star(2)!r} + c.cost + lead(e.cost) OVER w AS r
  FROM c LEFT JOIN e USING (seg_id) WINDOW w AS (ORDER BY c.seg_id))"""


@query(f'WITH {CANDIDATES_SQL} SELECT seg_id, round(solo, 4) AS solo, round(l, 4) AS "left", round(r, 4) AS "right" FROM k WHERE solo IS NOT NULL')
def p2_merge_candidates(spark, d):
    k = two_dim_candidates(two_dim_moments(spark, d))
    return k.where("solo is not null").select("seg_id", *[F.round(c, 4).alias(c) for c in ("solo", "left", "right")])


@query(f"""WITH RECURSIVE {CANDIDATES_SQL},
v AS (SELECT *, CASE WHEN solo IS NULL THEN CASE WHEN pair IS NOT NULL AND {mdl.log_star(1)!r} + pair < {mdl.log_star(2)!r} + cost + (SELECT z.cost FROM k z WHERE z.seg_id = k.seg_id + 1) - 1e-9 THEN 2 ELSE 1 END
  WHEN solo <= l AND solo <= r THEN 1 WHEN l <= r THEN 2 ELSE 3 END AS step, solo IS NOT NULL AND NOT (solo <= l AND solo <= r) AND r < l AS is_right FROM k),
s(pos) AS (SELECT 0::BIGINT UNION ALL SELECT pos + step FROM s JOIN v ON v.seg_id = pos WHERE pos + step < (SELECT count(*) FROM k))
SELECT pos AS seg_id FROM s UNION ALL SELECT pos + 1 FROM s JOIN v ON v.seg_id = pos WHERE is_right""")
def p2_merge_round(spark, d):
    """One scan: first segments of the new ones.  The scan runs over scalars, one group a series."""
    def scan(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("seg_id")
        starts = cuts.scan(pdf["cost"].to_numpy(), pdf["pair"].to_numpy()[:-1], NetsegConfig())
        return pd.DataFrame({"seg_id": starts})

    return two_dim_candidates(two_dim_moments(spark, d)).groupBy("series_id").applyInPandas(scan, "seg_id long")


@query()
def p2_cut_search(spark, d):
    """All rounds on the two-dimensional data, without coupling."""
    m = two_dim_moments(spark, d).select("series_id", "seg_id", F.col("seg_id").alias("t_start"), (F.col("seg_id") + 1).alias("t_end"), "n", F.array("s11", "s22").alias("sx"), F.array("s11", "s12", "s22").alias("sxx"))
    return clusterer.search_frames(m, 2, NetsegConfig(solver="static", lam=LAM)).select("series_id", "seg_id", "t_start", "t_end", "n")


MODELS = [np.array([[1.2, 0.3], [0.3, 0.9]]), np.array([[0.8, -0.2], [-0.2, 1.5]])]
MODEL_SQL = "(VALUES " + ", ".join(f"({k}, {float(t[0, 0])!r}::DOUBLE, {float(t[0, 1])!r}::DOUBLE, {float(t[1, 1])!r}::DOUBLE)" for k, t in enumerate(MODELS)) + ") h(cluster, t11, t12, t22)"
SCORE_SQL = f"z AS (SELECT seg_id, n, cluster, n * ln(t11 * t22 - t12 * t12) - (s11 * t11 + 2 * s12 * t12 + s22 * t22) AS ll FROM i, {MODEL_SQL})"


def _two_models(spark, d):
    m = two_dim_moments(spark, d).withColumn("sxx", F.array("s11", "s12", "s22")).withColumn("t_start", F.col("seg_id")).withColumn("t_end", F.col("seg_id") + 1)
    return m, model_rows(m, np.array(MODELS), np.ones(2), NetsegConfig())


@query(f"WITH {BASE_SQL}, {SCORE_SQL} SELECT seg_id, cluster, round(ll, 4) AS loglik FROM z")
def estep_scores(spark, d):
    m, models = _two_models(spark, d)
    return scored(m, models, 2).select("seg_id", "cluster", F.round("loglik", 4).alias("loglik"))


@query(f"WITH {BASE_SQL}, {SCORE_SQL} SELECT seg_id, arg_max(cluster, ll) AS cluster, round(max(ll), 4) AS loglik FROM z GROUP BY seg_id")
def estep_assign(spark, d):
    m, models = _two_models(spark, d)
    return assigned(m, models, 2).select("seg_id", "cluster", F.round("loglik", 4).alias("loglik"))


@query(f"WITH {BASE_SQL}, {SCORE_SQL}, b AS (SELECT seg_id, max(ll) AS ll FROM z GROUP BY seg_id) SELECT round(-sum(ll) + {LAM} * {sum(2 * abs(float(t[0, 1])) for t in MODELS)!r}, 3) AS objective FROM b")
def em_objective(spark, d):
    m, models = _two_models(spark, d)
    penalty = LAM * sum(2 * abs(float(t[0, 1])) for t in MODELS)
    return assigned(m, models, 2).agg(F.round(-F.sum("loglik") + penalty, 3).alias("objective"))


_star_sql = lambda x: f"(log2(2.865064) + CASE WHEN {x} > 1 THEN log2({x}) ELSE 0 END + CASE WHEN {x} > 2 THEN log2(log2({x})) ELSE 0 END + CASE WHEN {x} > 4 THEN log2(log2(log2({x}))) ELSE 0 END + CASE WHEN {x} > 16 THEN log2(log2(log2(log2({x})))) ELSE 0 END + CASE WHEN {x} > 65536 THEN log2(log2(log2(log2(log2({x}))))) ELSE 0 END)"


@query(f"WITH m AS (SELECT l_suppkey AS k, count(*) AS n, sum((l_quantity - 25.5) / 14.4 * ((l_discount - 0.05) / 0.0316)) AS s12 FROM lineitem GROUP BY 1), z AS (SELECT k, n, CASE WHEN abs(s12) > {LAM} THEN 4 ELSE 2 END AS nnz FROM m) SELECT k, n, nnz, round({_star_sql('n')} + {_star_sql('nnz')} + nnz * (2 * log2(2) + 32) + 64, 6) AS bits FROM z")
def model_cost_table(spark, d):
    """Bits of the two-dimensional model of each supplier's line items."""
    x, y = (F.col("l_quantity") - 25.5) / 14.4, (F.col("l_discount") - 0.05) / 0.0316
    m = table(spark, d, "lineitem").groupBy(F.col("l_suppkey").alias("k")).agg(F.count(F.lit(1)).alias("n"), F.sum(x * x).alias("s11"), F.sum(x * y).alias("s12"), F.sum(y * y).alias("s22"))
    rows = m.select("k", "n", network_2d(F.col("n"), F.col("s11"), F.col("s12"), F.col("s22"), LAM)["nnz"].alias("nnz"))
    return rows.select("k", "n", "nnz", F.round(parameter_bits(F.col("n"), F.col("nnz"), 2, NetsegConfig()), 6).alias("bits"))


@query()
def total_cost_by_k(spark, d):
    """Model, data and total cost of each number of clusters on one planted series, one model set by DataFrame EM."""
    b = planted(event_ordinals(spark, d), SEQUENCES["121"], reps=1).drop("label")
    m = clusterer.search_frames(moments.segment_moments(b, 5, 5), 5, CFG)
    return clusterer.select_k_frames(m, 5, CFG)[2]


def _planted_sql(name: str, reps: int = 2, seed: int = 42) -> str:
    seq = SEQUENCES[name]
    word = lambda dim, at: f"((('0x' || substr(md5(t || ':' || rep || ':{dim}:{seed}'), {at}, 8))::BIGINT)::DOUBLE + 0.5) / 4294967296.0"
    z = ", ".join(f"sqrt(-2 * ln({word(i, 1)})) * cos({word(i, 9)} * {2 * math.pi!r}) AS z{i}" for i in range(5))
    rows = ", ".join(f"({r}, {k}, [" + ", ".join(f"{float(v)!r}::DOUBLE" for v in mixing(precision(seed * 1000 + r, k)).ravel()) + "])" for r in range(reps) for k in sorted(set(seq)))
    label = f"[{', '.join(map(str, seq))}][t // 100 + 1]"
    xs = ", ".join(f"round({' + '.join(f'b[{i * 5 + j + 1}] * z{j}' for j in range(5))}, 6) AS x{i}" for i in range(5))
    return f"WITH p AS (SELECT event_id AS t, rep, {label} AS label FROM events, (SELECT unnest(range({reps})) AS rep) WHERE event_id < {len(seq) * 100}), n AS (SELECT *, {z} FROM p), b(rep, label, b) AS (VALUES {rows}) SELECT '{name}/' || rep AS series_id, t, label, {xs} FROM n JOIN b USING (rep, label)"


def _planted_query(name: str):
    def run(spark, d):
        p = planted(event_ordinals(spark, d), SEQUENCES[name], reps=2, name=name)
        return p.select("series_id", "t", "label", *[F.round(F.col("x")[i], 6).alias(f"x{i}") for i in range(5)])

    run.__name__ = f"planted_{name}"
    return run


for _name in SEQUENCES:
    query(_planted_sql(_name))(_planted_query(_name))


@query(_planted_sql("121"))
def planted_source(spark, d):
    """The same sequences from a data source of our own, at the ordinals that events has."""
    spark.dataSource.register(PlantedSource)
    rows = spark.read.format("planted").option("sequence", "121").option("reps", "2").load()
    rows = event_ordinals(spark, d).join(F.broadcast(rows), "t")  # 300 rows a repetition
    return rows.select("series_id", "t", "label", *[F.round(F.col("x")[i], 6).alias(f"x{i}") for i in range(5)])


@query("WITH s AS (SELECT '121' AS sequence, [1,2,1] AS l UNION ALL SELECT '12321', [1,2,3,2,1] UNION ALL SELECT '12341234', [1,2,3,4,1,2,3,4] UNION ALL SELECT '12213331', [1,2,2,1,3,3,3,1]), u AS (SELECT sequence, len(l) AS m, unnest(l) AS k FROM s), c AS (SELECT sequence, k, m, count(*) AS n FROM u GROUP BY ALL) SELECT sequence, round(max(n) / max(m), 6) AS accuracy, round(2 * max(n) / (max(n) + max(m)) / count(*), 6) AS macro_f1 FROM c GROUP BY sequence")
def one_cluster_control(spark, d):
    """Accuracy and macro-F1 of putting everything in one cluster."""
    grid = workloads.accuracy_grid(workloads.planted_grid(spark, d, reps=1), ("single_cluster",), CFG)
    return grid.select(F.substring_index("series_id", "/", 1).alias("sequence"), F.round("accuracy", 6).alias("accuracy"), F.round("macro_f1", 6).alias("macro_f1"))


@query(f"""WITH RECURSIVE {RUNS_SQL}, x AS (SELECT t.cluster AS label, p.cluster AS cluster, sum(least(p.t_end, t.t_end) - greatest(p.t_start, t.t_start))::BIGINT AS n FROM p JOIN t ON p.user_id = t.user_id AND p.t_start < t.t_end AND t.t_start < p.t_end GROUP BY ALL),
a AS (SELECT label, sum(n) AS na, row_number() OVER (ORDER BY label) AS i FROM x GROUP BY 1), b AS (SELECT cluster, sum(n) AS nb FROM x GROUP BY 1),
c AS (SELECT i, label, cluster, coalesce(n, 0)::BIGINT AS n, na, nb FROM a CROSS JOIN b LEFT JOIN x USING (label, cluster)),
r(i, used, score) AS (SELECT 0::BIGINT, []::INT[], 0::BIGINT UNION ALL SELECT r.i + 1, list_append(used, o.cluster), score + o.gain FROM r JOIN (SELECT i, cluster, n * 33554432 + (1 << (label * 6 + cluster + 1)) AS gain FROM c UNION ALL SELECT i, NULL, 0 FROM a) o ON o.i = r.i + 1 WHERE o.cluster IS NULL OR NOT list_contains(used, o.cluster)),
best AS (SELECT arg_max(used, score) AS used FROM r WHERE i = (SELECT max(i) FROM a))
SELECT label, cluster, n AS hits, round(2 * n / (na + nb), 6) AS f1 FROM c, best WHERE used[i] = cluster""")
def macro_f1_table(spark, d):
    """F1 of each class with its matched cluster, from overlaps of true and found segments."""
    from ..metrics import matched

    found = QUERIES_SURFACE["segment_overlap"](spark, d).collect()  # clusters x classes
    classes, clusters = sorted({r.truth for r in found}), sorted({r.found for r in found})
    m = np.zeros((len(classes), len(clusters)), dtype=np.int64)
    for r in found:
        m[classes.index(r.truth), clusters.index(r.found)] = r.ticks
    ties = np.array([[1 << (k * 6 + c + 1) for c in clusters] for k in classes], dtype=np.int64).reshape(m.shape)  # of equal matchings always the same
    rows = [(classes[k], clusters[c], int(m[k, c]), round(2 * int(m[k, c]) / int(m[k].sum() + m[:, c].sum()), 6)) for k, c in matched(m * (1 << 25) + ties).items()]
    return spark.createDataFrame(rows, "label int, cluster int, hits long, f1 double")


def switch_labels(events: DataFrame, penalty: float = 3.0) -> DataFrame:
    """(series_id, t, label) of every row of ``events`` (series_id, t, value): the path of least cost of each series.

    A series meets in one task; null values cost the same under both labels.
    """
    from ..baselines import switch_path

    def path(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("t")
        v = pdf["value"].fillna(50.0).to_numpy() / 50
        return pd.DataFrame({"series_id": pdf["series_id"], "t": pdf["t"], "label": switch_path(np.stack([v, 2 - v], axis=1), penalty).astype(np.int32)})

    return events.groupBy("series_id").applyInPandas(path, f"series_id {dict(events.dtypes)['series_id']}, t long, label int")


@query("""WITH RECURSIVE e AS (SELECT user_id, event_id, row_number() OVER (PARTITION BY user_id ORDER BY event_id) AS i, coalesce(value, 50) / 50 AS s0, 2 - coalesce(value, 50) / 50 AS s1 FROM events),
r(user_id, i, c0, c1, b0, b1) AS (SELECT user_id, i, s0, s1, [0], [1] FROM e WHERE i = 1
 UNION ALL SELECT e.user_id, e.i, least(c0, c1 + 3) + s0, least(c1, c0 + 3) + s1,
 CASE WHEN c1 + 3 < c0 THEN list_append(b1, 0) ELSE list_append(b0, 0) END, CASE WHEN c0 + 3 < c1 THEN list_append(b0, 1) ELSE list_append(b1, 1) END FROM r JOIN e ON e.user_id = r.user_id AND e.i = r.i + 1),
f AS (SELECT user_id, arg_max(CASE WHEN c1 < c0 THEN b1 ELSE b0 END, i) AS path FROM r GROUP BY 1),
l AS (SELECT user_id, unnest(path) AS label, unnest(range(1, len(path) + 1)) AS i FROM f)
SELECT user_id AS series_id, event_id AS t, label FROM l JOIN e USING (user_id, i)""")
def viterbi_switch_all(spark, d):
    """Labels of least cost with a price on each switch over all events, one series for each user."""
    return switch_labels(table(spark, d, "events").select(F.col("user_id").alias("series_id"), F.col("event_id").alias("t"), "value"))


# fits: iterative, beyond SQL


def _fit_query(name: str, cfg: NetsegConfig, label: str, reps: int = 4):
    def run(spark, d):
        b = planted(event_ordinals(spark, d), SEQUENCES[name], reps=reps, name=name).drop("label")
        return clusterer.fit(b, 5, cfg).segments

    run.__name__ = label
    query()(run)


for _name in SEQUENCES:
    _fit_query(_name, CFG, f"fit_{_name}")
_fit_query("121", NetsegConfig.printed(), "fit_121_printed_cost")
_fit_query("121", NetsegConfig.calibrated(solver="static"), "fit_121_uncoupled")
_fit_query("121", NetsegConfig.calibrated(psi="laplacian"), "fit_121_smooth_change")
_fit_query("121", NetsegConfig.calibrated(psi="l2"), "fit_121_node_change")
_fit_query("121", NetsegConfig.calibrated(psi="linf"), "fit_121_block_change")
_fit_query("121", NetsegConfig.calibrated(psi="node", max_admm=60), "fit_121_rewired_node", reps=1)
_fit_query("121", NetsegConfig.calibrated(cut_search=False), "no_cut_search_fit")
_fit_query("121", NetsegConfig.calibrated(allow=("solo", "left")), "fit_121_left_only")


def _baseline_query(method: str, label: str):
    def run(spark, d):
        return workloads.accuracy_grid(workloads.planted_grid(spark, d), (method,), CFG)

    run.__name__ = label
    query()(run)


for _method, _label in (("toeplitz_mrf", "toeplitz_fit"), ("hmm_gaussian", "hmm_fit"), ("multilevel_hmm", "multilevel_fit")):
    _baseline_query(_method, _label)


@query()
def accuracy_table(spark, d):
    """Mean and deviation of macro-F1 and accuracy over ten data sets: four sequences, six methods."""
    return workloads.summary(workloads.accuracy_grid(workloads.planted_grid(spark, d), workloads.METHODS, CFG))


@query()
def length_curve(spark, d):
    """Accuracy against observations per segment: every length for which the table has ordinals, ten data sets."""
    out, rows = None, event_ordinals(spark, d).count()
    for n in (25, 50, 100, 200, 300, 500, 1000):
        if n * len(SEQUENCES["12341234"]) > rows:
            break
        g = workloads.summary(workloads.accuracy_grid(workloads.planted_grid(spark, d, ("12341234",), seg_len=n), ("clusterer", "hmm_gaussian", "toeplitz_mrf"), CFG)).withColumn("seg_len", F.lit(n))
        out = g if out is None else out.unionByName(g)
    return out


@query()
def static_network(spark, d):
    """One network over all line items, as edges."""
    m = moments.summed(moments.segment_moments(QUERIES_SURFACE_BUNDLES(spark, d), 4, every=28).withColumn("all", F.lit(0)), ["all"], 4)

    def solve(pdf: pd.DataFrame) -> pd.DataFrame:
        from ..packed import unpack

        n = pdf["n"].to_numpy(dtype=float)
        s = unpack(np.array(pdf["sxx"].tolist())) / n[:, None, None]
        scale = 1 / np.sqrt(np.einsum("mii->mi", s))
        theta = glasso(s * scale[:, :, None] * scale[:, None, :], n, LAM)
        return pd.DataFrame({"cluster": np.zeros(len(n), dtype=np.int32), "theta": pack(theta).tolist()})

    return network.edges(m.groupBy("all").applyInPandas(solve, "cluster int, theta array<double>"), 4)


@query()
def tv_change_points(spark, d):
    """How far the network moves at each initial cut, by the chain alone."""
    b = planted(event_ordinals(spark, d), SEQUENCES["121"], reps=2, name="121").drop("label")

    def score(pdf: pd.DataFrame) -> pd.DataFrame:
        from ..packed import unpack

        pdf = pdf.sort_values("t_start")
        s = cuts.change_scores(pdf["n"].to_numpy(), unpack(np.array(pdf["sxx"].tolist())), CFG)
        return pd.DataFrame({"series_id": pdf["series_id"], "t": pdf["t_start"], "score": s})

    return moments.segment_moments(b, 5, 10).groupBy("series_id").applyInPandas(score, "series_id string, t long, score double")


@query()
def currency_like_fit(spark, d):
    return workloads.fit_weekly(workloads.weekly_market(spark, d), CFG).segments


@query()
def long_regime_fit(spark, d):
    return workloads.fit_weekly(workloads.planted_change(workloads.weekly_market(spark, d), 210, 287), CFG).segments


@query()
def short_change_edges(spark, d):
    """Edges before, in and after a planted three-week change."""
    wide = workloads.planted_change(workloads.weekly_market(spark, d), 300, 302)
    span = F.when(F.col("week") < 300, 0).when(F.col("week") <= 302, 1).otherwise(2)
    b = bundles.from_table(wide.withColumn("span", span), F.col("t"), list(workloads.SEGMENTS), series=F.col("span"))
    m = moments.segment_moments(b, 5, segment=F.lit(0))

    def solve(pdf: pd.DataFrame) -> pd.DataFrame:
        from ..packed import unpack

        n = pdf["n"].to_numpy(dtype=float)
        theta = glasso(unpack(np.array(pdf["sxx"].tolist())) / n[:, None, None], n, LAM)
        return pd.DataFrame({"cluster": pdf["series_id"].astype(int), "theta": pack(theta).tolist()})

    return network.edges(m.groupBy("series_id").applyInPandas(solve, "cluster int, theta array<double>"), 5)


@query()
def null_control(spark, d):
    return workloads.null_control(spark, d, CFG).segments


@query()
def embedding_stress(spark, d):
    return workloads.embedding_stress(spark, d, NetsegConfig.calibrated(lam=20.0, k_max=3, n_init=1, max_admm=60, em_max_iter=5)).segments.drop("theta")


@query()
def many_series(spark, d):
    return workloads.many_series(spark, d, CFG).segments


@query()
def shared_models_fit(spark, d):
    """One model set over several series, blocked search and EM on DataFrames."""
    b = planted(event_ordinals(spark, d), SEQUENCES["121"], reps=2, name="121").drop("label")
    return clusterer.fit_shared(moments.segment_moments(b, 5, 5), 5, NetsegConfig.calibrated(mode="blocked", block_segments=32))[0]


# streams


def _stream(spark: SparkSession, d: str) -> DataFrame:
    schema = table(spark, d, "events").schema
    s = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(d)
    return online.watermarked(s).withColumn("series_id", F.col("event_type")).withColumn("x", F.array("value", F.lit(1.0)))


def _folder(spark: SparkSession) -> str:
    """A folder for what a stream writes: beside the checkpoints that all executors share, or in the warehouse."""
    shared = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir() or spark.conf.get("spark.sql.warehouse.dir")
    return f"{shared.rstrip('/')}/netseg-stream-{uuid.uuid4().hex}"


def _drained(out: DataFrame, mode: str, **options: str) -> DataFrame:
    """What a stream has written when its input is used up: a table of files, which does not pass through the driver."""
    folder, spark = _folder(out.sparkSession), out.sparkSession
    path = f"{folder}/out"

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite" if mode == "complete" else "append").parquet(path)

    writer = out.writeStream.outputMode(mode).option("checkpointLocation", f"{folder}/state")
    if mode == "complete":
        writer = writer.foreachBatch(keep)
    else:
        writer = writer.format("parquet").option("path", path)
    writer.trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(out.schema).parquet(path)


@query("SELECT event_type AS series_id, CAST(date_trunc('day', ts) AS VARCHAR) AS w_start, count(*) AS n, round(sum(value * value), 3) AS q FROM events GROUP BY ALL")
def stream_tumbling(spark, d):
    s = _drained(online.windowed_moments(_stream(spark, d), 2), "complete")
    return s.select("series_id", F.date_format("w_start", "yyyy-MM-dd HH:mm:ss").alias("w_start"), "n", F.round(F.col("sxx")[0], 3).alias("q"))


@query("SELECT event_type AS series_id, CAST(date_trunc('day', ts) - INTERVAL 1 DAY * k AS VARCHAR) AS w_start, count(*) AS n, round(sum(value * value), 3) AS q FROM events, (SELECT unnest([0, 1]) AS k) GROUP BY ALL")
def stream_sliding(spark, d):
    s = _drained(online.windowed_moments(_stream(spark, d), 2, "2 days", "1 day"), "complete")
    return s.select("series_id", F.date_format("w_start", "yyyy-MM-dd HH:mm:ss").alias("w_start"), "n", F.round(F.col("sxx")[0], 3).alias("q"))


@query("WITH a AS (SELECT *, CASE WHEN lag(ts) OVER w IS NULL OR ts - lag(ts) OVER w >= INTERVAL 6 HOUR THEN 1 ELSE 0 END AS fresh FROM events WINDOW w AS (PARTITION BY event_type ORDER BY ts)), b AS (SELECT *, sum(fresh) OVER (PARTITION BY event_type ORDER BY ts ROWS UNBOUNDED PRECEDING) AS g FROM a) SELECT event_type AS series_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS w_start, count(*) AS n FROM b GROUP BY event_type, g")
def stream_session(spark, d):
    s = _drained(online.session_counts(_stream(spark, d), "6 hours"), "complete")
    return s.select("series_id", F.date_format("w_start", "yyyy-MM-dd HH:mm:ss").alias("w_start"), "n")


@query("SELECT event_type, count(*) AS n, count(DISTINCT event_id) AS ids, round(sum(value), 3) AS total FROM events GROUP BY 1")
def stream_dedup(spark, d):
    """Each event is delivered three times within the watermark; every one counts once."""
    s = _stream(spark, d).withColumn("delivery", F.explode(F.array(F.lit(0), F.lit(1), F.lit(2))))
    s = _drained(online.first_of_each(s, ["event_id"]).select("event_id", "event_type", "value"), "append")
    return s.groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.countDistinct("event_id").alias("ids"), F.round(F.sum("value"), 3).alias("total"))


@query("SELECT event_type, count(*) AS n FROM events GROUP BY 1")
def stream_late(spark, d):
    """A second delivery brings events again under new ids, hours behind the watermark: all of it is late and dropped."""
    folder = _folder(spark)
    rows = table(spark, d, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "event_type")
    high = rows.agg(F.max("ts")).first()[0]
    again = rows.where((F.col("event_id") % 10 == 0) & (F.col("ts") < F.lit(high) - F.expr("INTERVAL 6 HOURS"))).withColumn("event_id", F.col("event_id") + 10**12)
    even = F.col("event_id") % 2 == 0
    for part in (rows.where(even), rows.where(~even), again):  # one file a batch, in the order they were written; a watermark counts from the second batch after
        part.coalesce(1).write.mode("append").parquet(f"{folder}/in")
    stream = spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(f"{folder}/in")
    kept = _drained(online.first_of_each(online.watermarked(stream), ["event_id"]), "append")
    return kept.groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))


@query()
def stream_segments(spark, d):
    """Segments of planted series as a stream of initial segments; with a buffer that holds a series they equal the batch result."""
    from ..streaming.online import ROCKSDB, STATE_STORE, settled

    b = planted(event_ordinals(spark, d), SEQUENCES["121"], reps=2, name="121").drop("label")
    folder = _folder(spark)
    m = moments.segment_moments(b, 5, 5).select("series_id", "t_start", "t_end", F.col("n").cast("long").alias("n"), "sxx")
    m.write.parquet(f"{folder}/in")
    before = spark.conf.get(STATE_STORE, None)
    spark.conf.set(STATE_STORE, ROCKSDB)
    try:
        out = _drained(online.online_segments(spark.readStream.schema(m.schema).parquet(f"{folder}/in"), CFG, buffer=256), "append")
    finally:
        spark.conf.set(STATE_STORE, before) if before else spark.conf.unset(STATE_STORE)
    return settled(out).select("series_id", "t_start", "t_end", "n")


del _name, _method, _label
from .surface import QUERIES as QUERIES_SURFACE  # noqa: E402
from .surface import line_bundles as QUERIES_SURFACE_BUNDLES  # noqa: E402,N812
