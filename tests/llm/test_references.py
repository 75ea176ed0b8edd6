"""The learned operators against plain references on one machine, and the pipeline's stages on odd rows."""

import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from netseg.llm import kernels, lines, minhash, mixing, quality, sharding, suffixes, toxicity

SYLLABLES = ["th", "er", "on", "an", "re", "he", "in", "ed", "nd", "ha", "é", "ß"]


def words(n, rng):
    return " ".join("".join(rng.choice(SYLLABLES, rng.integers(1, 5))) for _ in range(n))


def documents(spark, rows):
    return spark.createDataFrame([(d, t, "en", f"src{i % 7}", len(t or "")) for i, (d, t) in enumerate(rows)], "doc_id long, text string, lang string, source string, n_chars long")


def hashed(values, data):
    with np.errstate(over="ignore"):
        d = np.frombuffer(data, dtype=np.uint8)
        return int(kernels.PrefixHash(d, values).of(np.array([0]), np.array([len(d)]))[0])


def test_toxicity_is_the_noisy_or_of_its_sentences(spark):
    rng = np.random.default_rng(16)
    opts = toxicity.ToxicityOptions(least_documents=3, least_lift=3.0)
    rows = [(d, ". ".join(words(6, rng) + (" grumble" if d % 4 == 0 and i == 1 else "") for i in range(4)) + ("?" if d % 3 else "\n")) for d in range(300)] + [(300, ""), (301, None), (302, "!!")]
    labels = spark.createDataFrame([(d, 1, int(d % 4 == 0)) for d in range(300)], "doc_id long, quality int, toxic int")
    model = toxicity.train(documents(spark, rows), labels, opts)
    assert np.count_nonzero(model.weights) > 0
    mask = (1 << opts.bits) - 1

    def chance(sentence: bytes) -> float:
        found = re.findall(rb"[0-9A-Za-z\x80-\xff]+", sentence)
        buckets = {hashed(kernels.LOWER_VALUE, w) & mask for w in found}
        for n in opts.beginnings:
            for w in found:
                if len(w) > n:
                    with np.errstate(over="ignore"):
                        buckets.add(int(kernels.mix(np.array([hashed(kernels.LOWER_VALUE, w[:n]) + n], dtype=np.uint64))[0]) & mask)
        z = model.bias + sum(float(model.weights[b]) for b in buckets)
        return 1 / (1 + np.exp(-np.clip(z, -30, 30))) if found else 0.0

    got = {r.doc_id: r for r in toxicity.scored(documents(spark, rows), labels, opts, model).collect()}
    for d, t in rows:
        clean = 1 - model.leak
        for s in re.split(rb"[.!?\n]", (t or "").encode()):
            clean *= 1 - chance(s)
        assert got[d].score == pytest.approx(1 - clean, abs=1e-9)
        assert got[d].held_out == (zlib.crc32(str(d).encode()) % 5 == 0)


def test_toxicity_bags_equal_whole_sentences():
    """Sentences without telling words, counted, weigh as much as written out."""
    short = toxicity.Bags.of([(np.array([5, 7, -1, 5, -1], dtype=np.int32).tobytes(), 3, 1), (b"", 4, 0)])
    long = toxicity.Bags.of([(np.array([5, 7, -1, 5, -1, -1, -1, -1], dtype=np.int32).tobytes(), 0, 1), (np.array([-1] * 4, dtype=np.int32).tobytes(), 0, 0)])
    opts = toxicity.ToxicityOptions(bits=4, steps=40)
    a, b = toxicity.fit(short, -5.0, opts), toxicity.fit(long, -5.0, opts)
    assert np.allclose(a.weights, b.weights) and a.bias == pytest.approx(b.bias)


def test_quality_equals_dense_normal_equations(spark):
    rng = np.random.default_rng(17)
    rows = [(d, words(40, rng) if d % 3 else " ".join(w + "%%" for w in words(40, rng).upper().split())) for d in range(240)]
    labels = spark.createDataFrame([(d, int(d % 3 > 0), 0) for d in range(240)], "doc_id long, quality int, toxic int")
    opts = quality.QualityOptions(features=24)
    model = quality.train(documents(spark, rows), labels, opts)
    with np.errstate(over="ignore"):
        import pyarrow as pa

        x = quality.statistics_of(kernels.Texts.of(pa.array([t for _, t in rows])))
    used = [d for d, _ in rows if zlib.crc32(str(d).encode()) % 3 != 1]
    fold = {r.doc_id: r.f for r in spark.createDataFrame([(d,) for d in used], "doc_id long").select("doc_id", F.pmod(F.xxhash64("doc_id", F.lit(1)), F.lit(3)).alias("f")).collect()}
    own = x[used]
    assert np.allclose(model.mean, own.mean(0)) and np.allclose(model.scale, np.where(own.std(0) < 1e-9, 1.0, own.std(0)))
    fit = [d for d in used if fold[d] > 0]
    z = np.cos(np.clip((x - model.mean) / model.scale, -8, 8) @ model.omega + model.phase) * np.sqrt(2 / opts.features)
    z = np.hstack([z, np.ones((len(z), 1))])
    y = np.array([float(d % 3 > 0) for d in range(240)])
    dense = np.linalg.solve(z[fit].T @ z[fit] + opts.ridge * len(used) * np.eye(opts.features + 1), z[fit].T @ y[fit])
    assert np.allclose(model.weights, dense)
    rest = sorted(d for d in used if fold[d] == 0)
    order = np.argsort(z[rest] @ dense)
    raw, truth = (z[rest] @ dense)[order], y[rest][order]
    # isotonic regression by its max-min formula
    level = [max(min(truth[a : b + 1].mean() for b in range(i, len(truth))) for a in range(i + 1)) for i in range(len(truth))]
    got = {r.doc_id: r.score for r in quality.scored(documents(spark, rows), labels, opts, model).collect()}
    for d, s in zip(np.array(rest)[order], level):
        assert got[int(d)] == pytest.approx(s, abs=1e-9)


ODD = [(None, "a null id here"), (1, None), (2, ""), (3, "  \n\t"), (4, "one two three four five six"), (5, "One two three four five six"), (6, "tie " * 30), (6, "tie " * 30), (7, "x" * 2_200_000), (8, "é" * 300 + " ß")]


def test_results_on_odd_rows(spark):
    """What each docstring states, row by row; a text longer than a piece, and columns named as the operators' own."""
    docs = documents(spark, ODD).withColumns({c: F.lit(9) for c in ("gone", "rest", "cut", "room", "_e", "d", "x", "p", "h", "lines", "row", "vslot", "order")})
    cut = {(r.doc_id, (r.text or "")[:9]): r for r in lines.deduplicated(docs).collect()}
    assert cut[(1, "")].n_lines == 0 and cut[(1, "")].text is None and cut[(2, "")].n_lines == 1
    assert all(r.n_removed == 0 and r.gone == 9 and r.row == 9 for r in cut.values())
    near = {(r.doc_id, r.n_shingles): r for r in minhash.near_duplicates(docs).collect()}
    assert near[(None, 1)].component_id is None and near[(None, 1)].kept
    assert near[(5, 2)].component_id == 4 and not near[(5, 2)].kept and near[(4, 2)].kept
    assert near[(1, 0)].component_id == 1 and near[(2, 0)].component_id == 2 and near[(7, 1)].component_id == 7
    bare = {(r.doc_id, r.n_bytes): r for r in suffixes.deduplicated(docs).collect()}
    assert bare[(7, 2_200_000)].n_removed == 2_199_999 and bare[(7, 2_200_000)].n_spans == 1
    assert bare[(1, 0)].n_removed == 0 and bare[(6, 120)].n_removed == 116
    mixed = mixing.mixed(docs, mixing.Mixing(domains={}, languages={}, budget=1.0, epochs=1)).collect()
    assert len(mixed) == len(ODD) and all(r.rest == 9 and r.cut == 9 and r.room == 9 for r in mixed)
    placed = {(r.doc_id, r.size): r for r in sharding.sharded(docs).collect()}
    assert placed[(1, 16)].text_crc32 == 0 and placed[(7, 2_200_016)].law == "bytes"


@pytest.fixture(scope="module")
def small_dir(spark, tmp_path_factory):
    folder = str(tmp_path_factory.mktemp("tables"))
    spark.createDataFrame([(4, 1, 0), (5, 1, 0), (8, 0, 1), (None, 1, 1), (1, None, None)], "doc_id long, quality int, toxic int").write.parquet(f"{folder}/labels.parquet")
    spark.createDataFrame([(1, "three four five six seven eight nine ten eleven twelve"), (2, None), (None, "")], "item_id long, text string").write.parquet(f"{folder}/benchmark.parquet")
    return folder


@pytest.mark.parametrize("name, stage", corpus_pipeline.STAGES)
def test_stages_on_odd_and_empty_rows(spark, small_dir, name, stage):
    docs = documents(spark, [r for r in ODD if r[0] != 7] + [(9, "one two three four five six seven eight nine ten eleven twelve thirteen")])
    docs = docs.withColumns({c: F.lit(9) for c in ("gone", "rest", "cut", "kept", "score", "hit", "label")})
    out = stage(spark, docs, small_dir)
    ids = [r.doc_id for r in out.collect()]
    if name != "sharding":
        assert out.columns == docs.columns
    expected = {
        "toxicity": {None, 1, 2, 3, 4, 5, 6, 8, 9},
        "near_duplicates": {None, 1, 2, 3, 4, 6, 8, 9},
        "decontamination": {None, 1, 2, 3, 4, 5, 6, 8},
        "sharding": {None, 1, 2, 3, 4, 5, 6, 8, 9},
    }
    if name in expected and name != "toxicity":
        assert set(ids) == expected[name]
    else:
        assert set(ids) <= expected["toxicity"]
    assert stage(spark, docs.limit(0), small_dir).collect() == []


def test_near_duplicates_keep_whole_sketches_no_longer_than_needed(spark, monkeypatch):
    """Whole sketches go before the lists are made, and the lists are made from flat rows that are stored first."""
    alive, steps = {}, []
    write, drop = minhash.Scratch.write, minhash.Scratch.drop

    def written(self, df, name, at_most=None):
        out = write(self, df, name, at_most)
        if self.folder.rpartition("/")[2].startswith("near-duplicates"):
            alive[name] = out
            steps.append((name, set(alive)))
        return out

    def dropped(self, *names):
        drop(self, *names)
        for name in names:
            alive.pop(name, None)

    monkeypatch.setattr(minhash.Scratch, "write", written)
    monkeypatch.setattr(minhash.Scratch, "drop", dropped)
    rng = np.random.default_rng(5)
    base = [words(200, rng) for _ in range(20)]
    rows = [(d, base[d % 20] + (" extra" if d >= 20 else "")) for d in range(40)]
    opts = minhash.NearDedup(shingle=2)
    found = {r.doc_id: r.component_id for r in minhash.near_duplicates(documents(spark, rows), opts).collect()}
    assert found == {d: d % 20 for d in range(40)}
    at = dict(steps)
    assert "shared" in at["lists"] and not at["lists"] & {"profiles", "classes"}
    sketches = alive["leading"].select(F.size("sketch").alias("s")).collect()
    assert {r.s for r in sketches} == {opts.estimate_k}
