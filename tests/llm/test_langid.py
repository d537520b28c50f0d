import zlib

import numpy as np
import pytest

from cohortfrag.llm import langid as g


def test_filter_answers_all_languages_and_has_no_false_no():
    grams, _ = g.gram_hashes(["alpha beta"])
    a = np.unique(np.concatenate(grams))
    a = a[a != 0]
    half = a[::2]
    f = g.build([("x", int(v)) for v in a.view(np.int64)] + [("y", int(v)) for v in half.view(np.int64)], {"x": 1, "y": 1})
    (m,) = f.masks(a)
    assert (m & 1).all() and (f.masks(half)[0] & 2).all()
    assert ((m & 2) > 0).mean() < 0.75


def test_grams_by_hand():
    texts = ["ab cd", "", "Éa9ß"]
    grams, lengths = g.gram_hashes(texts)
    assert lengths.tolist() == [7, 1, 6]
    counts = [sum(int(x) for x in g.segment_sums(h != 0, lengths)[[0]]) for h in grams]
    # " ab cd ": pairs _a ab b_ _c cd d_, triples _ab ab_ _cd cd_, fours _ab_ _cd_
    assert counts == [6, 4, 2]
    again, _ = g.gram_hashes(["zz", "ab cd"])
    for one, two in zip(grams, again, strict=True):
        assert set(one[:7][one[:7] != 0].tolist()) <= set(two.tolist())


@pytest.mark.parametrize("sf, least", [("sf0.01", 0.97), ("sf0.1", 0.98)])
def test_held_out_accuracy(spark, sf, least):
    d = f"/root/testdata/{sf}"
    truth = {r.doc_id: r.lang for r in spark.read.parquet(f"{d}/documents.parquet").select("doc_id", "lang").collect()}
    got = g.op6_language_bitmask(spark, d).collect()
    held = [r for r in got if r.held_out]
    assert {r.doc_id for r in held} == {i for i in truth if zlib.crc32(str(i).encode()) % 5 == 0}
    right = sum(r.lang_pred == truth[r.doc_id] for r in held) / len(held)
    print(sf, right, [(r.doc_id, truth[r.doc_id], r.lang_pred, round(r.score, 2)) for r in held if r.lang_pred != truth[r.doc_id]][:8])
    assert right >= least
    assert all(0 <= r.score <= 1 for r in got) and len(got) == len(truth)


def test_corner_cases(spark):
    rows = [(i, ["the cat sat on the mat", "der hund und die katze"][i % 2], ["en", "de"][i % 2], 1) for i in range(40)]
    rows += [(None, None, "en", 1), (100, "", "de", 1), (101, "12 !? 34", None, 1), (102, "и", None, 1), (103, "und die katze " * 50000, None, 1), (103, "the mat", None, 1)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, score int")
    f = g.fit(df)
    got = [(r.doc_id, r.lang_pred, r.score) for r in g.identify(df, f).collect()]
    assert all(p == ["en", "de"][i % 2] for i, p, _ in got if i is not None and i < 40)
    rest = [(i, p) for i, p, _ in got if i is None or i >= 100]
    assert rest[0] == (None, "und") and rest[1] == (100, "und") and rest[2] == (101, "und")
    assert rest[3][1] in ("en", "de") and sorted(p for i, p in rest if i == 103) == ["de", "en"]
    assert g.identify(df.limit(0), f).count() == 0
    assert {r.lang_pred for r in g.identify(df, g.fit(df.limit(0))).collect()} == {"und"}


def test_no_letters_no_language(spark):
    df = spark.createDataFrame([(i, "the cat sat on the mat", "en") for i in range(20)], "doc_id long, text string, lang string")
    f = g.fit(df)
    for text in ("½ ² ³¼", "Ⅷ", "12 ٣", "_ - !", "\u0301"):
        assert f.predict([text, "Ⅷ cat½"]) == [("und", 0.0), ("en", 1.0)], text
    counts = [int((h != 0).sum()) for h in g.gram_hashes(["a²b"])[0]]
    assert counts == [4, 2, 0]  # two words of one letter each


def test_more_languages_than_bits():
    texts = {f"l{i:03}": "".join(chr(0x4E00 + 7 * i + k) for k in range(6)) for i in range(150)}
    top = []
    for lang, text in texts.items():
        grams = np.unique(np.concatenate(g.gram_hashes([text])[0]))
        top += [(lang, int(v)) for v in grams[grams != 0].view(np.int64)]
    f = g.build(top, {x: 1 for x in texts})
    assert len(f.tables) == 3
    assert [p for p, _ in f.predict(list(texts.values()))] == list(texts)


def test_rare_language_is_learnt(spark):
    rows = [(i, f"the cat sat on mat {i % 7}", "en") for i in range(3000)] + [(10_000 + i, "und der hund die katze", "de") for i in range(12)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    f = g.fit(df, bound=100)
    assert f.languages == ["de", "en"] and f.predict(["der hund"])[0][0] == "de"


def test_query_against_brute_force(spark):
    """The prediction again from sets in place of filters: corrected counts differ from exact ones by chance only."""
    d = "/root/testdata/sf0.01"
    docs = spark.read.parquet(f"{d}/documents.parquet")
    train = [r for r in docs.collect() if r.lang is not None and r.text is not None and zlib.crc32(str(r.doc_id).encode()) % 5]
    share, total = {}, {}
    for r in train:
        for h in g.gram_hashes([r.text])[0]:
            for v, n in zip(*np.unique(h[h != 0], return_counts=True), strict=True):
                share[r.lang, int(v)] = share.get((r.lang, int(v)), 0) + int(n)
                total[r.lang] = total.get(r.lang, 0) + int(n)
    every = {}
    for (lang, v), n in share.items():
        every[v] = every.get(v, 0.0) + n / total[lang]
    sets = {lang: {v for (x, v), n in share.items() if x == lang and (n / total[lang]) ** 2 / every[v] >= g.TYPICAL} for lang in total}
    got = {r.doc_id: r for r in g.op6_language_bitmask(spark, d).collect()}
    same = 0
    for r in docs.collect():
        grams = [int(v) for h in g.gram_hashes([r.text or ""])[0] for v in h[h != 0]]
        hits = {lang: sum(v in s for v in grams) for lang, s in sets.items()}
        want = max(sorted(hits), key=hits.get) if g.has_letter(r.text) else "und"
        same += want == got[r.doc_id].lang_pred
    assert same >= 0.995 * len(got)
