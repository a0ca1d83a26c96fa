import numpy as np

from hashsample.llm.embeddings import SmallWorld, embedding_duplicates


def unit(x):
    return x / np.linalg.norm(x, axis=1, keepdims=True)


def near(r, v, cos):
    n = r.standard_normal(v.shape)
    n -= (n * v).sum(-1, keepdims=True) * v
    n /= np.linalg.norm(n, axis=-1, keepdims=True)
    return cos * v + np.sqrt(1 - cos**2) * n


def test_search_recall():
    r = np.random.default_rng(0)
    v = unit(r.standard_normal((4000, 64)))
    w = SmallWorld(v)
    beam, recall = w.audited_beam(0.9, 0.98)
    assert recall >= 0.98
    q = near(r, v[:500], 0.93)
    a, b = w.within(q.astype(np.float32), 0.9, beam)
    assert len(set(zip(a, b)) & {(i, i) for i in range(500)}) >= 485


def test_against_all_pairs(spark):
    r = np.random.default_rng(3)
    v = unit(r.standard_normal((1500, 64)))
    rows = [v]
    rows.append(near(r, v[:200], 0.95))
    rows.append(near(r, np.repeat(v[500:501], 150, 0), 0.97))
    rows.append(np.repeat(v[700:701], 40, 0))
    rows.append(v[10:20] * 3)
    v = np.concatenate(rows).astype(np.float32).astype(float)
    data = [(x.tolist(), i, 1) for i, x in enumerate(v)]
    bad = [(None, 5000, 1), ([0.0] * 64, 5001, 1), ([None] + [1.0] * 63, 5002, 1), ([float("nan")] * 64, 5003, 1), ([float("inf")] + [0.0] * 63, 5004, 1), ([], 5005, 1), ([1.0, 0.0], 5006, 1), ([1.0, 0.01], 5007, 1), (v[0].tolist(), None, 1)]
    d = spark.createDataFrame(data + bad, "embedding array<float>, vec_id long, n int")
    got = {x.vec_id: x for x in embedding_duplicates(d).collect()}
    assert len(got) == len(data) + len(bad)
    c = unit(v) @ unit(v).T
    np.fill_diagonal(c, 0)
    want = (c >= 0.9).sum(1)
    have = np.array([got[i].n_links for i in range(len(v))])
    assert (have <= want).all() and have.sum() >= 0.97 * want.sum()
    assert got[710].component_id == 710 and got[1850 + 5].component_id == 700
    assert len({got[i].component_id for i in range(1700, 1850)}) == 1
    assert all(got[i].n_links == 0 and got[i].component_id == i and got[i].kept for i in range(5000, 5006))
    assert got[5007].component_id == 5006 and got[5006].n_links == 1
    assert got[None].kept and got[None].n_links == 0


def test_empty(spark):
    assert embedding_duplicates(spark.createDataFrame([], "vec_id long, embedding array<float>")).count() == 0


def test_one_tight_cone(spark):
    """Thousands of vectors that all link: counted exactly, without a list of pairs."""
    r = np.random.default_rng(5)
    v = near(r, np.repeat(unit(r.standard_normal((1, 64))), 6000, 0), 0.99)
    d = spark.createDataFrame([(i, x.tolist()) for i, x in enumerate(v)], "vec_id long, embedding array<double>")
    got = embedding_duplicates(d).collect()
    c = unit(v) @ unit(v).T
    np.fill_diagonal(c, 0)
    want = (c >= 0.9).sum(1)
    assert {x.vec_id: x.n_links for x in got} == dict(enumerate(want.tolist()))
    assert {x.component_id for x in got} == {0}


def test_one_id_with_two_vectors(spark):
    a, b, c = [1.0] + [0.0] * 7, [0.0, 1.0] + [0.0] * 6, [0.99, 0.05] + [0.0] * 6
    d = spark.createDataFrame([(1, a), (1, b), (2, c), (3, b)], "vec_id long, embedding array<double>")
    got = sorted((x.vec_id, x.n_links, x.component_id) for x in embedding_duplicates(d).collect())
    assert got == [(1, 1, 1), (1, 1, 1), (2, 1, 1), (3, 1, 1)]


def test_recall_on_given_vectors(spark, sf):
    d = spark.read.parquet(f"{sf}/embeddings.parquet")
    got = {x.vec_id: x.n_links for x in embedding_duplicates(d).collect()}
    rows = d.collect()
    v = unit(np.array([x.embedding for x in rows], float))
    c = v @ v.T
    np.fill_diagonal(c, 0)
    want = {x.vec_id: int(n) for x, n in zip(rows, (c >= 0.9).sum(1))}
    assert all(got[i] <= want[i] for i in want) and sum(got.values()) >= 0.98 * sum(want.values())
