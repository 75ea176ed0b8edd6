import os

import duckdb
import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from netseg import cuts, em, registry
from netseg.config import NetsegConfig
from netseg.functions.expressions import network_2d
from netseg.operators import bundles, clusterer, frames_em, moments
from netseg.packed import unpack
from netseg.solvers import glasso
from netseg.sources import tables
from netseg.synth import SEQUENCES, event_ordinals, numpy_planted, planted

SLOW = ("fit_", "accuracy", "length", "toeplitz", "hmm", "multilevel", "embedding_stress", "shared", "total_cost", "currency", "long_regime", "no_cut", "one_cluster", "many", "null")


def norm(v):
    if isinstance(v, float):
        return round(v, 7) + 0.0
    return v if isinstance(v, (int, bool, str, type(None))) else str(v)


@pytest.mark.parametrize("name", [q for q in registry.ORACLES if not q.startswith(SLOW)])
def test_query_equals_its_sql(spark, sf_dir, name):
    con = duckdb.connect()
    for f in os.listdir(sf_dir):
        con.execute(f"CREATE VIEW {f[:-8]} AS SELECT * FROM '{sf_dir}/{f}'")
    df = registry.QUERIES[name](spark, sf_dir)
    rel = con.sql(registry.ORACLES[name])
    columns = sorted(df.columns)
    assert columns == sorted(rel.columns)
    names = rel.columns
    ours = sorted(repr([norm(r[c]) for c in columns]) for r in df.collect())
    theirs = sorted(repr([norm(r[names.index(c)]) for c in columns]) for r in rel.fetchall())
    assert ours == theirs


def test_entry(spark):
    rows = entry.entry(spark).collect()
    assert rows and {r.series_id for r in rows} == {"121/0", "121/1"}


def test_planted_rows_equal_numpy(spark, sf_dir):
    rows = planted(event_ordinals(spark, sf_dir), SEQUENCES["121"], reps=1, name="121").orderBy("t").collect()
    x, labels = numpy_planted(SEQUENCES["121"], 100, 0, 42)
    assert np.allclose([r.x for r in rows], x) and [r.label for r in rows] == labels.tolist()


def test_wide_vectors_sum_like_narrow_ones(spark):
    rng = np.random.default_rng(0)
    rows = [("s", i, rng.normal(size=42).tolist()) for i in range(60)]
    df = spark.createDataFrame(rows, "series_id string, t long, x array<double>").repartition(3)
    got = moments.segment_moments(df, 42, every=20).orderBy("seg_id").collect()
    x = np.array([r[2] for r in rows])
    assert [r.n for r in got] == [20, 20, 20]
    assert np.allclose(unpack(np.array(got[1].sxx)), x[20:40].T @ x[20:40])


def test_chains_are_sums(spark):
    rows = [("s", i, [float(i), 1.0]) for i in range(40)]
    df = spark.createDataFrame(rows, "series_id string, t long, x array<double>")
    m = moments.segment_moments(df, 2, every=10)
    c = moments.chains(m, 2).groupBy("chain").agg(F.count(F.lit(1)).alias("m"), F.sum("n").alias("n"), F.sum(F.col("sxx")[0]).alias("q")).collect()
    assert {(r.chain, r.m, r.n) for r in c} == {("all", 4, 40), ("even", 2, 40), ("odd", 3, 40)}
    assert len({r.q for r in c}) == 1


@pytest.mark.parametrize("missing,left", [("drop", 2), ("zero", 3), ("ffill", 3)])
def test_missing_values(spark, missing, left):
    df = spark.createDataFrame([(1, 1.0), (2, None), (3, float("nan"))][:3] + [(4, 2.0)], "t long, a double").where("t <> 3")
    rows = bundles.from_table(df, F.col("t"), ["a"], missing=missing).collect()
    assert len(rows) == left
    with pytest.raises(Exception, match="missing value"):
        bundles.from_table(df, F.col("t"), ["a"]).collect()


def test_constant_windows_become_zero(spark):
    df = spark.createDataFrame([(1, 5.0), (1, 5.0), (2, 1.0), (2, 3.0)], "w int, a double")
    assert sorted(r.a for r in bundles.normalised(df, ["a"], ["w"]).collect()) == [-1.0, 0.0, 0.0, 1.0]


def test_partitioning_does_not_matter(spark, sf_dir):
    rows = planted(event_ordinals(spark, sf_dir), SEQUENCES["121"], reps=1).drop("label")
    cfg = NetsegConfig.calibrated()
    a = clusterer.fit(rows, 5, cfg).segments.select("t_start", "t_end", "cluster").collect()
    b = clusterer.fit(rows.repartition(7), 5, cfg).segments.select("t_start", "t_end", "cluster").collect()
    assert sorted(a) == sorted(b)


def test_frames_agree_with_numpy(spark, sf_dir):
    rows = planted(event_ordinals(spark, sf_dir), SEQUENCES["121"], reps=1).drop("label")
    m = moments.segment_moments(rows, 5, 25)
    cfg = NetsegConfig.calibrated(n_init=1)
    pdf = m.orderBy("t_start").toPandas()
    n, sxx = pdf["n"].to_numpy(float), unpack(np.array(pdf["sxx"].tolist()))
    theta = em.initialise(n, sxx, 2, cfg, None)
    models = frames_em.model_rows(m, theta, np.ones(2), cfg)
    got = frames_em.assigned(m, models, 5).orderBy("t_start").collect()
    assert [r.cluster for r in got] == em.scores(n, sxx, theta).argmax(1).tolist()


def test_blocked_search_in_one_block_is_the_search(spark, sf_dir):
    rows = planted(event_ordinals(spark, sf_dir), SEQUENCES["121"], reps=1).drop("label")
    m = moments.segment_moments(rows, 5, 10)
    cfg = NetsegConfig.calibrated()
    pdf = m.orderBy("t_start").toPandas()
    first, _ = cuts.search(pdf["n"].to_numpy(float), unpack(np.array(pdf["sxx"].tolist())), cfg)
    got = clusterer.search_frames(m, 5, cfg).orderBy("t_start").collect()
    assert [r.t_start for r in got] == pdf["t_start"].to_numpy()[first].tolist()
    small = clusterer.search_frames(m, 5, NetsegConfig.calibrated(block_segments=8))
    assert small.agg(F.sum("n")).first()[0] == pdf["n"].sum()


@pytest.mark.parametrize("kind", ["csv", "json", "orc", "parquet"])
def test_round_trips(spark, tmp_path, kind):
    df = spark.createDataFrame([("a", 1, [1.5, 2.5])], "s string, n long, x array<double>")
    tables.save_rows(df, str(tmp_path / kind), kind)
    assert tables.load_rows(spark, str(tmp_path / kind), kind, df).collect() == df.collect()


def test_online_segments_close_in_order():
    from netseg.streaming.online import SegmentProcessor

    class State:
        rows = []

        def exists(self):
            return bool(self.rows)

        def get(self):
            return iter(self.rows)

        def put(self, rows):
            self.rows = list(rows)

        def clear(self):
            self.rows = []

    class Version:
        value = None

        def exists(self):
            return self.value is not None

        def get(self):
            return self.value

        def update(self, value):
            self.value = value

    p = SegmentProcessor(NetsegConfig.calibrated(), buffer=12, hold=3)
    p.open, p.version = State(), Version()
    x, _ = numpy_planted(SEQUENCES["121"], 100, 0, 42)
    y = x.reshape(30, 10, 5)
    from netseg.packed import pack

    rows = pd.DataFrame({"t_start": np.arange(30) * 10, "t_end": np.arange(30) * 10 + 10, "n": 10, "sxx": pack(np.einsum("mti,mtj->mij", y, y)).tolist()})
    out = [r for at in range(0, 30, 5) for pdf in p.handleInputRows(("s",), iter([rows[at : at + 5]]), None) for r in pdf.itertuples()]
    assert p.version.value == (6,)
    spans = [(r.t_start, r.t_end) for r in out if r.closed or r.version == 6]
    assert spans[0][0] == 0 and spans[-1][1] == 300
    assert all(a[1] == b[0] for a, b in zip(spans, spans[1:]))


def test_switch_labels_cover_all_events(spark, sf_dir):
    got = registry.QUERIES["viterbi_switch_all"](spark, sf_dir)
    events = tables.table(spark, sf_dir, "events")
    assert sorted(r.t for r in got.select("t").collect()) == sorted(r.event_id for r in events.select("event_id").collect())


def test_switch_labels_equal_brute_force(spark):
    from itertools import product

    from netseg.plans.methods import switch_labels

    rng = np.random.default_rng(3)
    rows = [(s, t, float(rng.uniform(0, 40) if t // 4 % 2 else rng.uniform(60, 100))) for s in ("a", "b") for t in range(11)]
    got = {(r.series_id, r.t): r.label for r in switch_labels(spark.createDataFrame(rows, "series_id string, t long, value double"), 1.5).collect()}
    for s in ("a", "b"):
        v = [x / 50 for name, _, x in rows if name == s]
        cost = lambda path: sum(x if k == 0 else 2 - x for x, k in zip(v, path)) + 1.5 * sum(a != b for a, b in zip(path, path[1:]))
        best = min(product((0, 1), repeat=11), key=cost)
        assert [got[s, t] for t in range(11)] == list(best)
        assert len(set(best)) == 2


@pytest.mark.parametrize("name,table,series", [("accuracy_table", "sf0.001", 40), ("hmm_fit", "sf0.001", 40), ("length_curve", "sf0.001", 30), ("length_curve", "sf0.01", 70)])
def test_experiments_take_all_data_sets(spark, monkeypatch, name, table, series):
    from netseg import workloads

    fake = lambda rows, methods, cfg: rows.select("series_id").distinct().select("series_id", F.lit(methods[0]).alias("method"), F.lit(1.0).alias("macro_f1"), F.lit(1.0).alias("accuracy"), F.lit(1).alias("found"), F.lit(1).alias("truth"))
    monkeypatch.setattr(workloads, "accuracy_grid", fake)
    rows = registry.QUERIES[name](spark, f"/root/testdata/{table}").collect()
    assert sum(r.datasets if "datasets" in r else 1 for r in rows) == series


def test_a_constant_column_has_a_network(spark):
    df = spark.createDataFrame([(10, 0.0, 0.0, 12.0), (10, 5.0, 1.0, 12.0)], "n int, s11 double, s12 double, s22 double")
    got = df.select(*[c.alias(k) for k, c in network_2d(F.col("n"), F.col("s11"), F.col("s12"), F.col("s22"), 4.0).items()]).collect()
    theta = glasso(np.array([[[0.0, 0.0], [0.0, 1.2]], [[0.5, 0.1], [0.1, 1.2]]]), np.array([10.0, 10.0]), 4.0)
    for r, t in zip(got, theta):
        assert np.allclose([r.t11, r.t12, r.t22], [t[0, 0], t[0, 1], t[1, 1]])


def test_both_em_back_ends_agree(spark, sf_dir):
    """The same clusters, number of clusters and cost from NumPy and from DataFrames."""
    b = planted(event_ordinals(spark, sf_dir), SEQUENCES["121"], reps=1).drop("label")
    m = moments.segment_moments(b, 5, 20).orderBy("t_start").toPandas()
    cfg = NetsegConfig.calibrated()
    best, tried = em.select_k(m["n"].to_numpy(dtype=float), unpack(np.array(m["sxx"].tolist())), cfg)
    found, models, costs = frames_em.select_k(spark.createDataFrame(m), 5, cfg)
    costs = {r.k: r.total_cost for r in costs.collect()}
    assert models.count() == len(best.sizes)
    k = len(best.sizes)
    assert abs(costs[k] - best.cost) < 0.02 * abs(best.cost)
    labels = [r.cluster for r in found.orderBy("t_start").collect()]
    assert len(set(zip(labels, best.labels.tolist()))) == k


def test_streamed_segments_equal_the_batch_result(spark, sf_dir):
    got = sorted((r.series_id, r.t_start, r.t_end, r.n) for r in registry.QUERIES["stream_segments"](spark, sf_dir).collect())
    expected = []
    for rep in range(2):
        x, _ = numpy_planted(SEQUENCES["121"], 100, rep, 42)
        y = x.reshape(60, 5, 5)
        first, _ = cuts.search(np.full(60, 5.0), np.einsum("mti,mtj->mij", y, y), NetsegConfig.calibrated())
        borders = [*(first * 5).tolist(), 300]
        expected += [(f"121/{rep}", a, b, b - a) for a, b in zip(borders, borders[1:])]
    assert got == expected


FROM_TABLES = ("segment_overlap", "cuts_union", "macro_f1_table", "edge_diff", "edge_intersect", "edge_except", "edge_map", "log_star_values", "model_cost_table")


@pytest.mark.parametrize("name", FROM_TABLES)
def test_results_come_from_the_given_tables(spark, name):
    """Other tables give other rows."""
    small, large = (sorted(map(repr, registry.QUERIES[name](spark, f"/root/testdata/{sf}").collect())) for sf in ("sf0.001", "sf0.01"))
    assert small and small != large


def test_planted_source_follows_the_ordinals(spark, sf_dir, tmp_path):
    """Ordinals that events lacks are left out, repeated ones come again."""
    e = spark.read.parquet(f"{sf_dir}/events.parquet")
    e.where("event_id % 3 <> 0").unionByName(e.where("event_id = 7")).write.parquet(f"{tmp_path}/events.parquet")
    got = sorted((r.series_id, r.t) for r in registry.QUERIES["planted_source"](spark, str(tmp_path)).collect())
    assert got == sorted((f"121/{rep}", t) for rep in range(2) for t in [*[t for t in range(300) if t % 3], 7])
