import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from cohortfrag.llm import embeddings as e


def brute(ids, x, least=0.9):
    x = np.asarray(x, dtype=np.float64)
    x = x / np.linalg.norm(x, axis=1, keepdims=True)
    close = x @ x.T >= least
    np.fill_diagonal(close, False)
    label = np.array(ids)
    for _ in range(len(ids)):
        new = np.minimum(label, np.where(close, label[None, :], label.max()).min(axis=1))
        if (new == label).all():
            break
        label = new
    return {i: (int(n), int(c)) for i, n, c in zip(ids, close.sum(axis=1), label, strict=True)}


def planted(rng, n, dim=64):
    base = rng.normal(size=(n, dim))
    near = [base[k] + rng.normal(size=dim) * np.linalg.norm(base[k]) / math.sqrt(dim) * rng.uniform(0.02, 0.4) for k in rng.integers(0, n // 4, n)]
    return np.concatenate([base, near, base[:5]]).astype(np.float32)


def test_list_decoding_is_complete():
    rng = np.random.default_rng(1)
    x = e.unit(rng.normal(size=(30, 64)))
    p = e.plan(3000)
    one, two = e.codes(64, p.codewords)
    score = (x[:, :32] @ one.T)[:, :, None] + (x[:, 32:] @ two.T)[:, None, :]
    for got, s in zip(e.decode(x, p), score, strict=True):
        assert got.tolist() == np.flatnonzero(s.ravel() >= p.height / 8 * math.sqrt(2)).tolist()


@pytest.mark.parametrize("chunk", [8, 512])
def test_recall_and_no_wrong_links(spark, monkeypatch, chunk):
    monkeypatch.setattr(e, "CHUNK", chunk)
    x = planted(np.random.default_rng(2), 700)
    ids = list(range(len(x)))
    want = brute(ids, x)
    df = spark.createDataFrame([(i, v.tolist()) for i, v in zip(ids, x, strict=True)], "vec_id long, embedding array<float>")
    got = {r.vec_id: r for r in e.near_duplicates(df).collect()}
    total = sum(n for n, _ in want.values())
    assert total > 500 and all(got[i].n_links <= want[i][0] for i in ids)
    assert sum(r.n_links for r in got.values()) >= 0.98 * total
    assert sum(got[i].component_id == want[i][1] for i in ids) >= 0.99 * len(ids)
    assert all(r.kept == (r.vec_id == r.component_id) for r in got.values())


def test_exact_with_filters_to_spare(spark):
    x = planted(np.random.default_rng(3), 200)
    want = brute(list(range(len(x))), x)
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<float>")
    got = {r.vec_id: (r.n_links, r.component_id) for r in e.near_duplicates(df, shared=80).collect()}
    assert got == want


def test_corner_cases(spark):
    v, w = [1.0, 2.0, 3.0, -1.0], [3.0, -1.0, 0.0, 1.0]
    rows = [(5, v, 1), (3, v, 1), (9, [2 * a for a in v], 1), (7, w, 1), (8, None, 1), (10, [0.0] * 4, 1), (11, [1.0, None, 0.0, 0.0], 1), (12, [float("nan"), 1.0, 1.0, 1.0], 1), (13, [float("inf"), 1.0, 1.0, 1.0], 1), (None, v, 1), (14, v[:3], 1), (15, [], 1), (16, w, 1), (16, w, 1)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, n_links int")
    got = sorted(((r.vec_id, r.n_links, r.component_id, r.kept) for r in e.near_duplicates(df, shared=60).collect()), key=str)
    want = [(3, 2, 3, True), (5, 2, 3, False), (9, 2, 3, False), (7, 2, 7, True), (16, 2, 7, False), (16, 2, 7, False), (None, 0, None, True)] + [(i, 0, i, True) for i in (8, 10, 11, 12, 13, 14, 15)]
    assert got == sorted(want, key=str)
    assert e.near_duplicates(df.limit(0)).count() == 0


def test_query_against_brute_force(spark):
    d = "/root/testdata/sf0.1"
    rows = spark.read.parquet(f"{d}/embeddings.parquet").collect()
    want = brute([r.vec_id for r in rows], [r.embedding for r in rows])
    got = {r.vec_id: (r.n_links, r.component_id) for r in e.op9_embedding_cap_filters(spark, d).collect()}
    assert set(got) == set(want) and all(got[i][0] <= want[i][0] for i in got)
    assert sum(n for n, _ in got.values()) >= 0.9 * sum(n for n, _ in want.values())


def threshold_pairs(rng, n, dim=64, energy=None, cosine=0.901):
    """n pairs at just the least cosine; with ``energy`` all of it is in the first that many components."""
    u, w = rng.normal(size=(n, dim)), rng.normal(size=(n, dim))
    if energy:
        u[:, energy:] = w[:, energy:] = 0
    u = e.unit(u)
    w = e.unit(w - (w * u).sum(axis=1, keepdims=True) * u)
    return np.concatenate([u, cosine * u + math.sqrt(1 - cosine**2) * w]).astype(np.float32)


@pytest.mark.parametrize("energy", [None, 32])
def test_recall_at_the_least_cosine_with_small_caps(spark, energy):
    x = threshold_pairs(np.random.default_rng(5), 1500, energy=energy)
    want = brute(list(range(len(x))), x)
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<float>")
    got = {r.vec_id: r.n_links for r in e.near_duplicates(df, cap=1).collect()}  # caps as narrow as among many more vectors
    assert all(got[i] <= want[i][0] for i in got)
    assert sum(got.values()) >= 0.999 * sum(n for n, _ in want.values())


def test_recall_does_not_fall_with_the_number_of_vectors():
    x = threshold_pairs(np.random.default_rng(6), 1000).astype(np.float64)
    for n in (10_000, 200_000, 1_000_000):
        f = e.filters(e.unit(x), e.plan(n))
        assert sum(len(np.intersect1d(f[i], f[1000 + i])) > 0 for i in range(1000)) >= 998


@pytest.mark.parametrize("height", [2.6, 9.0])
def test_vectors_in_no_filter_are_compared_with_all(spark, monkeypatch, height):
    monkeypatch.setattr(e, "CHUNK", 32)
    monkeypatch.setattr(e, "plan", lambda *args, **names: e.Plan(height, 12))
    x = planted(np.random.default_rng(7), 100)
    x = np.concatenate([x, x[:60] * 1.5])
    ids, p, want = list(range(len(x))), e.Plan(height, 12), brute(list(range(len(x))), x)
    bare = [i for i, f in enumerate(e.filters(e.unit(x), p)) if f[0] == e.NONE]
    assert bare and (height == 9.0) == (len(bare) == len(x))
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<float>")
    got = {r.vec_id: r.n_links for r in e.near_duplicates(df).collect()}
    assert all(got[i] <= want[i][0] for i in ids) and all(got[i] == want[i][0] for i in bare)


def test_doubles_and_single_components(spark):
    rows = [(1, [1e200, 1.0]), (2, [2e200, 1.0]), (3, [1e-60, 0.0]), (4, [1e-60, 0.0]), (5, [1.0]), (6, [2.0]), (7, [-3.0]), (8, [0.0]), (9, [-1e-300])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = {r.vec_id: (r.n_links, r.component_id) for r in e.near_duplicates(df).collect()}
    assert got == {1: (3, 1), 2: (3, 1), 3: (3, 1), 4: (3, 1), 5: (1, 5), 6: (1, 5), 7: (1, 7), 8: (0, 8), 9: (1, 7)}
    many = spark.range(2000).select(F.col("id").alias("vec_id"), F.array((F.col("id") - 700).cast("double")).alias("embedding"))
    got = e.near_duplicates(many).groupBy("component_id", "n_links").count().collect()
    assert {(r.component_id, r.n_links, r["count"]) for r in got} == {(0, 699, 700), (700, 0, 1), (701, 1298, 1299)}
    near = 0.9 + 1e-12
    pair = spark.createDataFrame([(1, [1.0, 0.0]), (2, [near, math.sqrt(1 - near**2)]), (3, [0.9 - 1e-9, -math.sqrt(1 - (0.9 - 1e-9) ** 2)])], "vec_id long, embedding array<double>")
    assert {r.vec_id: r.n_links for r in e.near_duplicates(pair).collect()} == {1: 1, 2: 1, 3: 0}


@pytest.mark.parametrize("chunk", [32, 512])
def test_dense_balls_are_counted_and_not_compared(spark, monkeypatch, chunk):
    """A third of the vectors in two tight balls and a loose one: the links of brute force, and groups that grow with the balls' size."""
    monkeypatch.setattr(e, "CHUNK", chunk)
    rng = np.random.default_rng(8)
    center = rng.normal(size=(3, 64))
    noise = lambda c, n, s: c + rng.normal(size=(n, 64)) * np.linalg.norm(c) / 8 * s
    x = np.concatenate([rng.normal(size=(900, 64)), noise(center[0], 700, 0.08), noise(center[1], 80, 0.15), noise(center[2], 80, 0.35), noise(center[0], 60, 0.3)])
    x = np.concatenate([x, x[895:905]]).astype(np.float32)
    ids = list(range(len(x)))
    want = brute(ids, x)
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<float>")
    got = {r.vec_id: (r.n_links, r.component_id) for r in e.near_duplicates(df).collect()}
    assert all(got[i][0] <= want[i][0] for i in ids) and sum(n for n, _ in got.values()) >= 0.999 * sum(n for n, _ in want.values())
    assert sum(got[i][1] == want[i][1] for i in ids) >= 0.999 * len(ids)


def test_balls_hold_linked_vectors_only(spark, monkeypatch):
    monkeypatch.setattr(e, "CHUNK", 16)
    rng = np.random.default_rng(9)
    c = rng.normal(size=64)
    x = np.concatenate([c + rng.normal(size=(400, 64)) * np.linalg.norm(c) / 8 * s for s in (0.05, 0.2, 0.4)]).astype(np.float32)
    df = spark.createDataFrame([(i, v.tolist(), 1, 64) for i, v in enumerate(x)], "node long, embedding array<float>, weight long, dim int")
    rows = e._with_balls(e._filters(df, {64: e.plan(1200)}), 0.9).select("node", "ball").collect()
    balls = {}
    for r in rows:
        balls.setdefault(r.ball, []).append(r.node)
    balls.pop(-1, None)
    assert sum(map(len, balls.values())) > 300
    u = e.unit(x)
    assert all((u[m] @ u[m].T >= 0.9).all() for m in balls.values())
