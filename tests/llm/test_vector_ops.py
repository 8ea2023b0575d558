"""Vector operators against all pairs."""

import os

import numpy as np
import pytest

from tributary.llm import additive, multi_index, vectors

SCHEMA = "vec_id bigint, embedding array<float>, label int"


def planted(n=400, d=16, seed=2):
    rng = np.random.default_rng(seed)
    x = rng.normal(size=(n, d))
    for i in range(0, n, 5):
        x[i + 1] = x[i] + rng.normal(size=d) * 0.03
        x[i + 2] = x[i]
    return x.astype(np.float32)


ODD = [(9001, None, 1), (9002, [0.0] * 16, 1), (9003, [float("nan")] * 16, 1), (9004, [1.0] * 16, None), (9005, [float("inf")] + [1.0] * 15, 1), (9006, [1.0, None] + [1.0] * 14, 1), (9007, [], 1), (9008, [1.0, 2.0], 1), (9009, [2.0, 4.0], 1)]


def test_multi_index_equals_all_pairs(spark):
    x = planted()
    rows = [(i, v.tolist(), i % 10 // 5) for i, v in enumerate(x)] + ODD
    got = {r["vec_id"]: r for r in multi_index.near_vectors(spark.createDataFrame(rows, SCHEMA)).collect()}
    u = x.astype(float) / np.linalg.norm(x.astype(float), axis=1, keepdims=True)
    near = (u @ u.T >= 0.98) & (np.array([i % 10 // 5 for i in range(len(x))])[:, None] == np.array([i % 10 // 5 for i in range(len(x))]))
    np.fill_diagonal(near, False)
    assert near.sum() > 200
    assert [got[i]["n_links"] for i in range(len(x))] == near.sum(1).tolist()
    label = np.arange(len(x))
    for _ in range(20):
        label = np.minimum(label, np.where(near, label[None, :], len(x)).min(1))
    assert [got[i]["component_id"] for i in range(len(x))] == label.tolist()
    assert (got[9008]["n_links"], got[9009]["component_id"]) == (1, 9008)
    for odd in (9001, 9002, 9003, 9004, 9005, 9006, 9007):
        assert (got[odd]["n_links"], got[odd]["component_id"], got[odd]["kept"]) == (0, odd, True)
    assert len(got) == len(rows)


def shapes(n=900, d=64):
    """Vectors whose near copies differ in a random direction, inside two dimensions, or in one shared coordinate."""
    rng = np.random.default_rng(5)
    a = rng.normal(size=(n // 3, d))
    yield np.concatenate([a, a + 0.02 * rng.normal(size=a.shape), a + 0.03 * rng.normal(size=a.shape)])
    plane = rng.normal(size=(2, d))
    b = rng.normal(size=(n // 3, 2)) @ plane
    yield np.concatenate([b, b, b + 0.05 * rng.normal(size=(n // 3, 2)) @ plane])
    c, up, down = a.copy(), a.copy(), a.copy()
    up[:, 7], down[:, 7] = up[:, 7] + 1.4, down[:, 7] - 1.2
    yield np.concatenate([c, up, down])


@pytest.mark.parametrize("which", [0, 1, 2])
def test_a_real_grid_loses_no_link(spark, which):
    """At least eight codes a half; links counted alike at both ends."""
    x = list(shapes())[which].astype(np.float32)
    u = x.astype(float) / np.linalg.norm(x.astype(float), axis=1, keepdims=True)
    near = u @ u.T >= 0.98
    np.fill_diagonal(near, False)
    rows = spark.createDataFrame([(i, v.tolist(), 1) for i, v in enumerate(x)], SCHEMA)
    got = multi_index.near_vectors(rows, cell=len(x) // 72).toPandas().set_index("vec_id").sort_index()
    assert got.n_links.tolist() == near.sum(1).tolist() and near.sum() > 500
    label = np.arange(len(x))
    for _ in range(60):
        label = np.minimum(label, np.where(near, label[None, :], len(x)).min(1))
    assert got.component_id.tolist() == label.tolist()
    some = multi_index.near_vectors(rows, cell=len(x) // 72, recall=0.95).agg({"n_links": "sum"}).first()[0]
    assert 0.9 * near.sum() <= some <= near.sum()


def test_different_vectors_of_one_id(spark):
    x = planted(60)
    rows = [(5 if i < 30 else i, v.tolist(), 1) for i, v in enumerate(x)] + [(None, x[0].tolist(), 1)]
    got = multi_index.near_vectors(spark.createDataFrame(rows, SCHEMA)).toPandas()
    u = x.astype(float) / np.linalg.norm(x.astype(float), axis=1, keepdims=True)
    near = u @ u.T >= 0.98
    np.fill_diagonal(near, False)
    assert len(got) == 61 and sorted(got.n_links[got.vec_id.notna()].tolist()) == sorted(near.sum(1).tolist())
    assert set(got.component_id[got.vec_id == 5]) == {5}


def test_code_gaps_bound_distances():
    rng = np.random.default_rng(3)
    x, codes = rng.normal(size=(300, 6)), rng.normal(size=(9, 6))
    codes[4] = codes[2]
    near, h = multi_index.border_distances(x, codes)
    d = np.linalg.norm(x[:, None, :] - x[None, :, :], axis=2)
    for i in range(len(x)):
        assert (d[i] >= h[i][near] - 1e-9).all()


def test_traversal_is_ordered_and_whole():
    h1, h2 = np.array([0.0, 0.3, 0.1]), np.array([0.2, 0.0])
    cells = multi_index.traverse(h1, h2, 0.25)
    cost = [h1[c // 2] ** 2 + h2[c % 2] ** 2 for c in cells]
    assert set(cells) == {1, 0, 5, 4} and max(cost) <= 0.25**2


@pytest.mark.parametrize("fn", [multi_index.near_vectors, additive.search])
def test_empty(spark, fn):
    assert fn(spark.createDataFrame([], SCHEMA)).count() == 0
    assert fn(spark.createDataFrame(ODD[:3], SCHEMA)).count() in (0, 3)


def test_search_recall_and_scores(spark):
    x = planted(1200, 24)
    rows = [(i, v.tolist(), 0) for i, v in enumerate(x)] + ODD[:3]
    got = additive.search(spark.createDataFrame(rows, SCHEMA), k=10).toPandas()
    scores = x.astype(float) @ x.astype(float).T
    hits = 0
    for q, part in got.groupby("query_id"):
        s = scores[q].copy()
        s[q] = -np.inf
        want = np.lexsort((np.arange(len(x)), -s))[:10]
        hits += len(set(want) & set(part.vec_id))
        part = part.sort_values("rank")
        assert list(part["rank"]) == list(range(1, 11)) and np.allclose(part.score, s[part.vec_id]) and part.score.is_monotonic_decreasing
    assert got.query_id.nunique() == 60 and hits / 600 >= 0.9


def test_search_with_many_equal_vectors(spark):
    rng = np.random.default_rng(8)
    x = rng.normal(size=(1500, 16)).astype(np.float32)
    x[rng.permutation(1500)[:600]] = x[0] * 2
    rows = [(i, v.tolist(), 0) for i, v in enumerate(x)] + [(0, x[0].tolist(), 0)] * 3 + [(7, x[7].tolist(), 0)]
    got = additive.search(spark.createDataFrame(rows, SCHEMA), every=50, k=10).toPandas()
    ids, full = np.array([r[0] for r in rows]), np.array([r[1] for r in rows])
    for q, part in got.groupby("query_id"):
        s = np.round(np.where(ids == q, -np.inf, (full * full[q]).sum(1)), 9)
        best = np.lexsort((ids, -s))[:10]
        part = part.sort_values("rank")
        assert list(part.vec_id) == ids[best].tolist() and np.allclose(part.score, s[best])
    assert got.query_id.nunique() == 30


def test_search_of_few(spark):
    got = additive.search(spark.createDataFrame([(0, [1.0, 0.0], 0), (1, [1.0, 1.0], 0), (2, [1.0, 1.0], 0)], SCHEMA)).orderBy("rank").collect()
    assert [(r["query_id"], r["rank"], r["vec_id"], r["score"]) for r in got] == [(0, 1, 1, 1.0), (0, 2, 2, 1.0)]


def test_beam_is_no_worse_than_greedy():
    x = planted(300, 16).astype(float)
    book = additive.train_books(x, books=4, codes=16)
    err = lambda z: ((x - book[np.arange(4), z.astype(int)].sum(1)) ** 2).sum()
    assert err(additive.encode(x, book, beam=4)) <= err(additive.encode(x, book, beam=1)) * 1.001


def test_a_sample_is_not_merged_by_the_driver(spark):
    """Sixteen tasks with as many rows as the sample each: the driver is sent the sample, not all of them."""
    from pyspark.sql import functions as F

    conf = spark.sparkContext._jsc.sc().conf()
    most = conf.get("spark.driver.maxResultSize", "1g")
    rows = spark.range(0, 16_000, 1, 16).select(F.col("id").alias("vec_id"), F.array_repeat(F.col("id").cast("float"), 64).alias("embedding"))
    skewed = rows.withColumn("vec_id", F.when(F.col("vec_id") < 15_500, 1).otherwise(F.col("vec_id")))
    want = [r["vec_id"] for r in rows.select("vec_id").orderBy(F.xxhash64("vec_id"), "vec_id").limit(1000).collect()]
    conf.set("spark.driver.maxResultSize", "2m")
    try:
        got = vectors.bounded_sample(rows, "vec_id", "embedding", 1000)
        few = vectors.bounded_sample(skewed, "vec_id", "embedding", 1000)
    finally:
        conf.set("spark.driver.maxResultSize", most)
    assert got.shape == (1000, 64) and got[:, 0].tolist() == want and few.shape == (1000, 64)
    assert len(vectors.bounded_sample(rows, "vec_id", "embedding", 20_000)) == 16_000


def test_search_trains_and_meets_away_from_the_driver(spark, monkeypatch):
    """The driver trains nothing, the product of parties and blocks is not shuffled, and a task hands on its nearest of all blocks, once a query."""
    x = planted(600, 16)
    x[300:330] = x[5]
    rows = spark.createDataFrame([(i, v.tolist(), 0) for i, v in enumerate(x)], SCHEMA).repartition(4)

    driver, train = os.getpid(), additive.train_books

    def away(sample):
        assert os.getpid() != driver, "trained on the driver"
        return train(sample)

    monkeypatch.setattr(additive, "train_books", away)
    monkeypatch.setattr(additive, "BLOCK", 64)
    monkeypatch.setattr(additive, "PARTY", 16)
    found = additive.search(rows, every=5, k=10)
    plan = found._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" in plan and "Generate" not in plan and "hashpartitioning(block" not in plan
    got = found.toPandas()
    full = x.astype(float) @ x.astype(float).T
    for q, part in got.groupby("query_id"):
        s = np.round(full[q], 9)
        s[q] = -np.inf
        best = np.lexsort((np.arange(len(x)), -s))[:10]
        assert part.sort_values("rank").vec_id.tolist() == best.tolist()
    assert got.query_id.nunique() == 120
