"""Links of the given vectors and of a crowded label, and what the projection passes alone find, against brute force."""

import numpy as np

from netseg.llm import embeddings


def test_links_of_the_given_vectors(spark, sf_dir):
    df = spark.read.parquet(f"{sf_dir}/embeddings.parquet")
    rows = df.collect()
    ids = np.array([r.vec_id for r in rows])
    x = np.array([r.embedding for r in rows], dtype=np.float64)
    # near copies of some given vectors, so that there are links to find
    near = [(int(ids.max()) + 1 + i, (x[i] + 0.01 * np.roll(x[i], 1)).tolist(), rows[i].label) for i in range(0, 60)]
    both = df.selectExpr("vec_id", "transform(embedding, v -> cast(v as double)) as embedding", "label").unionByName(spark.createDataFrame(near, "vec_id long, embedding array<double>, label int"))
    got = {r.vec_id: r.n_links for r in embeddings.near_duplicates(both).collect()}
    ids = np.concatenate([ids, [n[0] for n in near]])
    x = np.concatenate([x, [n[1] for n in near]])
    label = np.array([r.label for r in rows] + [n[2] for n in near])
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    linked = (x @ x.T >= 0.98) & (label[:, None] == label[None, :])
    np.fill_diagonal(linked, False)
    assert got == {int(i): int(n) for i, n in zip(ids, linked.sum(1))}


def test_links_in_a_crowded_label(spark):
    rng = np.random.default_rng(21)
    centre = rng.normal(size=64)
    cloud = centre / np.linalg.norm(centre) + rng.normal(size=(2000, 64)) * np.sqrt(0.0526 / 64)
    near = cloud[:300] + rng.normal(size=(300, 64)) * np.sqrt(0.034 / 64)
    x = np.concatenate([cloud, near])
    df = spark.createDataFrame([(i, v.tolist(), 0) for i, v in enumerate(x)], "vec_id long, embedding array<double>, label int")
    got = {r.vec_id: r.n_links for r in embeddings.near_duplicates(df, embeddings.VectorDedup(block=600)).collect()}
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    linked = x @ x.T >= 0.98
    np.fill_diagonal(linked, False)
    assert np.diag(linked[:300, 2000:]).sum() > 200
    assert got == {i: int(n) for i, n in enumerate(linked.sum(1))}
