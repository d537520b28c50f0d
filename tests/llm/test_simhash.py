import random

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from cohortfrag.llm import simhash
from cohortfrag.llm.components import connected_components


def slow_fingerprint(text):
    import re

    text = "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "")
    words = re.findall("[^\x20\x09-\x0d]+", text)
    shingles = [" ".join(words[i : i + 3]) for i in range(len(words) - 2)] or ([" ".join(words)] if words else [])
    hs = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if hs and 2 * sum(h >> b & 1 for h in hs) > len(hs))


def brute(rows):
    fps = [(d, slow_fingerprint(t)) for d, t in rows]
    ids = [d for d, _ in fps]
    a = np.array([f for _, f in fps], dtype=np.uint64)
    best = dict(zip(ids, ids, strict=True))
    parent = list(range(len(ids)))

    def find(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i in range(len(ids)):
        for j in np.flatnonzero(np.bitwise_count(a ^ a[i]) <= 2):
            parent[find(i)] = find(int(j))
    for i in range(len(ids)):
        r = find(i)
        best[ids[r]] = min(best[ids[r]], ids[i])
    return {ids[i]: (f"{fps[i][1]:016x}", best[ids[find(i)]]) for i in range(len(ids))}


def test_fingerprint_matches_definition():
    rng = random.Random(1)
    for n in (0, 1, 2, 3, 4, 50, 400):
        text = " ".join(rng.choice(["Über", "A", "b\tc", "d\x85e", "ÉX", "ÀB"]) for _ in range(n))
        assert simhash.fingerprint(text.encode()) == slow_fingerprint(text)
    assert simhash.fingerprint(None) == 0


def test_linked_parts_large_and_small_agree():
    rng = np.random.default_rng(3)
    for n in (5, 40, 300, 4000):
        rest = np.unique(rng.integers(0, 1 << (16 if n > 50 else 8), n))
        got = simhash._linked_parts(rest)
        label = np.arange(len(rest))
        near = np.bitwise_count(rest[:, None] ^ rest[None, :]) <= 2
        while True:
            new = np.where(near, label[None, :], len(rest)).min(axis=1)
            if (new == label).all():
                break
            label = new
        assert (got == label).all()


def test_first_shared_positions_are_covered():
    from itertools import combinations

    for shared in combinations(range(8), 6):
        for w, choices in simhash.POSITIONS.items():
            assert shared[:w] in choices
    assert [len(simhash.POSITIONS[w]) for w in range(1, 7)] == [3, 6, 10, 15, 21, 28]
    assert [simhash.depth(n) for n in (0, 8192, 8193, 2_000_000, 10**9, 10**16)] == [1, 1, 2, 2, 4, 6]


@pytest.mark.parametrize("usual, long", [(32, 512), (1, 512), (32, 6), (10**9, 40)])
def test_links_find_all_planted_neighbours(spark, monkeypatch, usual, long):
    monkeypatch.setattr(simhash, "USUAL", usual)
    monkeypatch.setattr(simhash, "LONG", long)
    monkeypatch.setattr(simhash, "TOGETHER", 50)
    rng = random.Random(9)
    base = [rng.getrandbits(64) for _ in range(60)]
    fps = {f ^ sum(1 << b for b in rng.sample(range(64), k)) for f in base for k in (0, 1, 2, 2, 3)}
    fps |= {rng.getrandbits(20) for _ in range(300)}  # many share six bytes
    fps = sorted(fps)
    signed = [f - (1 << 64) if f >= 1 << 63 else f for f in fps]
    df = spark.createDataFrame(list(zip(signed, range(len(fps)), strict=True)), "fp long, node long")
    got = {r.node: r.component for r in connected_components(simhash.links(df)).collect()}
    a = np.array(fps, dtype=np.uint64)
    label = np.arange(len(a))
    near = np.bitwise_count(a[:, None] ^ a[None, :]) <= 2
    for _ in range(400):
        label = np.where(near, label[None, :], len(a)).min(axis=1)
    assert all(got.get(i, i) == label[i] for i in range(len(a)))


def test_components_chain_and_hub(spark):
    edges = [(i, i + 1) for i in range(40)] + [(100, k) for k in range(101, 160)] + [(7, 7), (None, 3), (5, 4)]
    got = {r.node: r.component for r in connected_components(spark.createDataFrame(edges, "u long, v long")).collect()}
    assert got == {i: 0 for i in range(41)} | {k: 100 for k in range(100, 160)}
    assert connected_components(spark.createDataFrame([], "u long, v long")).count() == 0


def test_corner_cases(spark):
    rows = [(3, "a b c d", "k"), (1, "A B  C d", "k"), (None, "a b c d", "k"), (5, None, "k"), (4, "", "k"), (6, "zz", "k"), (9, "word " * 30000, "k"), (9, "word " * 30000, "k")]
    df = spark.createDataFrame(rows, "doc_id long, text string, component_id string")
    got = sorted(((r.doc_id, r.component_id, r.fingerprint) for r in simhash.near_duplicates(df).collect()), key=str)
    assert {(d, c) for d, c, _ in got} == {(3, 1), (1, 1), (None, None), (5, 4), (4, 4), (6, 6), (9, 9)} and len(got) == 8
    assert next(f for d, _, f in got if d == 4) == "0" * 16
    assert sorted(str(r.doc_id) for r in simhash.keep_one(df).collect()) == ["1", "4", "6", "9", "None"]
    assert simhash.near_duplicates(df.limit(0)).count() == 0 and simhash.keep_one(df.limit(0)).count() == 0


def test_rows_that_repeat_an_id_stay_if_their_texts_differ(spark):
    rng = random.Random(3)
    texts = [" ".join(rng.choice("abcdefghij") * rng.randint(1, 4) for _ in range(40)) for _ in range(30)]
    rows = [(7, x, "a") for x in texts] + [(1000 + i, x, "a") for i, x in enumerate(texts)] + [(7, texts[0], "b")]
    df = spark.createDataFrame(rows, "doc_id long, text string, _fp string")
    got = simhash.keep_one(df)
    assert got.columns == df.columns
    assert sorted((r.doc_id, r.text) for r in got.collect()) == sorted((7, x) for x in set(texts))
    again = simhash.keep_one(df.orderBy(F.desc("text")).repartition(5)).collect()
    assert sorted(map(tuple, again)) == sorted(map(tuple, got.collect()))


def test_query_against_brute_force(spark):
    d = "/root/testdata/sf0.01"
    want = brute([(r.doc_id, r.text) for r in spark.read.parquet(f"{d}/documents.parquet").collect()])
    got = {r.doc_id: (r.fingerprint, r.component_id) for r in simhash.op5_simhash_positional_index(spark, d).collect()}
    assert got == want
    assert sum(k != v[1] for k, v in got.items()) > 20
