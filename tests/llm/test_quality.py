import numpy as np
import pytest

from cohortfrag.llm import quality as q


def test_em_recovers_planted_accuracies():
    rng = np.random.default_rng(1)
    n, k = 40_000, len(q.LABELLERS)
    truth = rng.random(n) < 0.8
    right = np.linspace(0.6, 0.95, k)
    speaks = rng.random((n, k)) < 0.6
    ok = rng.random((n, k)) < right
    vote = np.where(speaks, np.where(ok == truth[:, None], q.GOOD, q.BAD), q.NONE)
    pattern, count = np.unique((vote * q._POWERS).sum(axis=1), return_counts=True)
    m = q.expectation_maximisation(pattern, count)
    got = m.table[:, 1, q.GOOD] / (m.table[:, 1, q.GOOD] + m.table[:, 1, q.BAD])
    assert np.abs(got - right).max() < 0.03 and abs(m.prior - 0.8) < 0.03
    assert (q.unpack(pattern)[0] == vote[np.flatnonzero((vote * q._POWERS).sum(axis=1) == pattern[0])[0]]).all()


def test_features_do_not_depend_on_neighbours():
    texts = ["One two, three!", "", "ABC ### 12", "ß é"]
    every = q.features(texts)
    for i, x in enumerate(texts):
        assert np.allclose(every[i], q.features([x])[0])
        assert (q._votes(texts)[i] == q._votes([x])[0]).all()


@pytest.mark.parametrize("sf", ["sf0.01", "sf0.1"])
def test_agrees_with_given_labels(spark, sf):
    d = f"/root/testdata/{sf}"
    truth = {r.doc_id: r.quality for r in spark.read.parquet(f"{d}/labels.parquet").collect()}
    got = {r.doc_id: r for r in q.op10_quality_weak_labels(spark, d).collect()}
    bad = [i for i in truth if not truth[i]]
    good = [i for i in truth if truth[i]]
    caught = sum(not got[i].predicted for i in bad) / len(bad)
    kept = sum(got[i].predicted for i in good) / len(good)
    print(sf, caught, kept, sum(got[i].posterior < 0.5 for i in bad) / len(bad), sum(got[i].posterior >= 0.5 for i in good) / len(good))
    assert kept > 0.98 and caught > 0.93


def test_corner_cases(spark):
    rows = [(i, "A calm text with many words, in order. It goes on and says some more things here today. " * 2 if i % 4 else "### $$$ %%% &&& " * 9, 1) for i in range(60)]
    rows += [(None, None, 1), (99, "", 1), (100, "Plain words follow here. " * 50000, 1), (100, "x", 1)]
    df = spark.createDataFrame(rows, "doc_id long, text string, score int")
    got = q.score_documents(df, *q.fit(df)).collect()
    assert len(got) == 64 and all(0 <= r.score <= 1 and 0 <= r.posterior <= 1 for r in got)
    assert all((r.score >= 0.5) == bool(r.doc_id % 4) for r in got if r.doc_id is not None and r.doc_id < 60)
    none = q.fit(df.limit(0))
    assert q.score_documents(df.limit(0), *none).count() == 0
    assert {r.score for r in q.score_documents(df, *none).collect()} == {0.5}


def slow_votes(text):
    """The labellers one text at a time, character by character."""
    raw = text.encode("utf-8", "replace")
    kinds = ["small" if 97 <= b <= 122 or b >= 128 else "capital" if 65 <= b <= 90 else "digit" if 48 <= b <= 57 else "blank" if b in (32, 9) else "line" if b in (10, 13) else "end" if b in (46, 63, 33) else "mark" if b in (44, 59, 58, 39, 34, 45, 40, 41) else "symbol" for b in raw]
    n = {k: kinds.count(k) for k in ("small", "capital", "digit", "blank", "line", "end", "mark", "symbol")}
    words = text.split()
    per, total, letters = max(1, len(words)), max(1, len(raw)), max(1, n["small"] + n["capital"])
    odd = [k == "symbol" or b == 33 for k, b in zip(kinds, raw)]
    marked = sum(odd[i] and i > 0 and (kinds[i - 1] in ("small", "capital") or odd[i - 1]) for i in range(len(raw)))
    plain = (n["small"] + n["digit"] + min(n["capital"], len(words)) + n["blank"] + n["line"] + n["mark"] + min(n["end"], len(words) / 2)) / total
    distinct = len(set(words)) / per
    chain = len(set(words)) < 0.6 * len(words) and any(len(set(words[i : i + 5])) == 1 for i in range(len(words) - 4))
    sentence = len(words) / max(1, n["end"])
    bad = [plain < 0.9, n["symbol"] / total > 0.05, marked / per > 0.5, n["capital"] / letters > 0.4, raw.count(b"!") / per > 0.2, raw.count(b"|") / per > 0.1, distinct < 0.3 and len(words) >= 20, chain, sentence > 60, n["digit"] / total > 0.2]
    good = [plain > 0.96, False, False, False, False, False, distinct > 0.4 and len(words) >= 20, False, 2 <= sentence <= 30, False]
    return [q.BAD if b else q.GOOD if g else q.NONE for b, g in zip(bad, good, strict=True)]


def test_query_against_plain_version(spark):
    """Votes by hand, their posteriors, and the scorer fitted again on the driver, against the query's rows."""
    d = "/root/testdata/sf0.001"
    texts = {r.doc_id: r.text or "" for r in spark.read.parquet(f"{d}/documents.parquet").collect()}
    votes = np.array([slow_votes(x) for x in texts.values()])
    pattern, count = np.unique((votes * q._POWERS).sum(axis=1), return_counts=True)
    model = q.expectation_maximisation(pattern, count)
    want = dict(zip(texts, model.posterior(votes), strict=True))
    got = {r.doc_id: r for r in q.op10_quality_weak_labels(spark, d).collect()}
    assert got.keys() == texts.keys() and all(abs(got[i].posterior - p) < 1e-6 for i, p in want.items())
    held = sorted((q.features([x]).astype(np.float16).tobytes(), p) for x, p in zip(texts.values(), (votes * q._POWERS).sum(axis=1).tolist(), strict=True))
    x = np.frombuffer(b"".join(a for a, _ in held), dtype=np.float16).reshape(-1, q.DIMS).astype(np.float32)
    scorer = q.fit_scorer(x, model.posterior(q.unpack(np.array([k for _, k in held]))))
    scores = scorer.score(list(texts.values()))
    assert np.abs(scores - [got[i].score for i in texts]).max() < 1e-3
