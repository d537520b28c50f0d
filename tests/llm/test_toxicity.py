import zlib

import numpy as np
import pytest

from cohortfrag.llm import toxicity as t


def slow_segments(s):
    """Maximal scoring runs straight from their definition: take the best run, then go on left and right of it."""
    best = (0.0, 0, None)
    for a in range(len(s)):
        for b in range(a + 1, len(s) + 1):
            x = sum(s[a:b])
            if x > best[0] + 1e-9 or abs(x - best[0]) <= 1e-9 and x > 0 and b - a < best[1]:
                best = (x, b - a, (a, b))
    if best[2] is None:
        return []
    a, b = best[2]
    return slow_segments(s[:a]) + [(a, b)] + [(x + b, y + b) for x, y in slow_segments(s[b:])]


def test_segments_against_definition():
    rng = np.random.default_rng(4)
    for _ in range(200):
        s = np.round(rng.normal(-0.2, 1, rng.integers(0, 14)), 3)
        assert [(x.start, x.end) for x in t.maximal_segments(s)] == slow_segments(list(s))


def test_rate_is_a_root():
    w, p = np.array([2.0, -1.0]), np.array([0.05, 0.5])
    r = t._rate(w, p, 0.45)
    assert abs(p @ np.exp(r * w) + 0.45 * np.exp(-r * t.DRIFT) - 1) < 1e-6 and r > 0


@pytest.mark.parametrize("sf, least", [("sf0.01", 0.6), ("sf0.1", 0.94)])
def test_held_out_accuracy(spark, sf, least):
    d = f"/root/testdata/{sf}"
    got = {r.doc_id: r for r in t.op8_toxicity_max_segments(spark, d).collect()}
    truth = {r.doc_id: r.toxic for r in spark.read.parquet(f"{d}/labels.parquet").collect()}
    held = [i for i in truth if zlib.crc32(str(i).encode()) % 5 == 0]
    assert all(got[i].held_out for i in held)
    tp = sum(truth[i] and got[i].predicted for i in held)
    fp = sum(not truth[i] and got[i].predicted for i in held)
    fn = sum(truth[i] and not got[i].predicted for i in held)
    f1 = 2 * tp / (2 * tp + fp + fn)
    print(sf, tp, fp, fn)
    assert f1 >= least, (tp, fp, fn)
    assert all(0 <= r.score <= 1 and r.predicted == (r.score >= 0.5) for r in got.values())


def test_corner_cases(spark):
    docs = [(i, "vile vile trash here" if i % 3 == 0 else "a calm day here", "s") for i in range(90)] + [(None, None, "s"), (500, "", "s"), (501, "fine " * 40000 + "vile trash", "s"), (501, "vile trash", "s")]
    df = spark.createDataFrame(docs, "doc_id long, text string, score string")
    labels = spark.createDataFrame([(i, int(i % 3 == 0)) for i in range(90)] + [(3, 1), (None, 1), (500, None)], "doc_id long, toxic int")
    model = t.fit(df, labels)
    got = [(r.doc_id, r.score >= 0.5, len(r.segments)) for r in t.score_documents(df, model).collect()]
    assert all(hit == (i % 3 == 0) for i, hit, _ in got if i is not None and i < 90)
    assert [x[1] for x in got if x[0] in (None, 500)] == [False, False]
    assert [x[1] for x in got if x[0] == 501] == [True, True]
    assert t.clean_rows(df, model).count() == 62 and t.clean_rows(df, model).columns == df.columns
    none = t.fit(df, labels.limit(0))
    assert {r.score for r in t.score_documents(df, none).collect()} == {0.0}
    assert t.score_documents(df.limit(0), model).count() == 0


def test_repeats_and_beginnings():
    m = t.Model({"bad": 2.0, "^awful": 1.0}, 1.0, 0.01, 1.0, -1.0, 0.1)
    assert m.scores(["bad", "awfully", "bad", "awful", "awfulest", "awfully"]).tolist() == [2.0, 1.0, -t.DRIFT, -t.DRIFT, 1.0, -t.DRIFT]


def test_a_passage_of_words_met_before_is_found():
    m = t.Model({"bad": 2.0, "vile": 2.0, "awful": 2.0}, 1.0, 0.01, 1.0, -3.0, 0.1)
    gap, passage = ["day"] * 100, ["bad", "vile", "awful"]
    twice = gap + passage + gap + passage + gap
    assert [(x.start, x.end) for x, _ in m.evidence(" ".join(twice))[1]] == [(100, 103), (203, 206)]
    scattered = gap + ["bad"] + gap + ["vile"] + gap + ["awful"] + gap
    evidence, found, _ = m.evidence(" ".join(scattered))
    assert not found and m.probability(evidence) < 0.5
    evidence, found, _ = m.evidence(" ".join(scattered + passage + gap))
    assert [(x.start, x.end) for x, _ in found] == [(403, 406)] and m.probability(evidence) >= 0.5
    assert m.evidence(" ".join(["bad"] * 9))[0] <= m.evidence("bad bad")[0] + 2  # a repeat in one candidate only drifts


def test_query_against_its_parts(spark):
    """The query's scores again from plain functions on the driver: weights from counted documents, segments from their definition."""
    import math

    d = "/root/testdata/sf0.001"
    docs = {r.doc_id: r.text for r in spark.read.parquet(f"{d}/documents.parquet").collect()}
    labels = {r.doc_id: r.toxic for r in spark.read.parquet(f"{d}/labels.parquet").collect()}
    train = {i: y for i, y in labels.items() if i in docs and zlib.crc32(str(i).encode()) % 5}
    tokens = {i: {x for w in t.WORD.findall(docs[i].lower()) for x in ({w, "^" + w[: t.PREFIX]} if len(w) > t.PREFIX else {w})} for i in train}
    count = {}
    for i, y in train.items():
        for w in tokens[i]:
            count.setdefault(w, [0, 0])[y] += 1
    nc, nt = (sum(c[k] for c in count.values()) for k in (0, 1))
    want = {}
    for w, (c, y) in count.items():
        p = t.PRIOR * (c + y)
        odds = math.log((y + p) / (nt + t.PRIOR * (nt + nc) - y - p)) - math.log((c + p) / (nc + t.PRIOR * (nt + nc) - c - p))
        sure = abs(odds) - t.Z * math.sqrt(1 / (y + p) + 1 / (c + p))
        if sure > 0:
            want[w] = math.copysign(sure, odds) - t.DRIFT
    table = spark.read.parquet(f"{d}/documents.parquet")
    model = t.fit(table, spark.read.parquet(f"{d}/labels.parquet"))
    assert model.weights.keys() == want.keys() and all(abs(model.weights[w] - want[w]) < 1e-9 for w in want)
    got = {r.doc_id: r for r in t.op8_toxicity_max_segments(spark, d).collect()}
    for i, text in docs.items():
        words = t.WORD.findall(text.lower())
        if len(words) > 60:
            continue
        s = model.scores(words)
        found = [(a, b, float(s[a:b].sum())) for a, b in slow_segments([round(v, 9) for v in s.tolist()])]
        kept = [x for x in found if model.p_value(x[2], len(words)) < t.SIGNIFICANT]
        assert got[i].n_segments == len(kept)
        if len(found) == 1:
            p = model.probability(-math.log(max(model.p_value(found[0][2], len(words)), 1e-300)))
            assert abs(got[i].score - p) < 1e-6
