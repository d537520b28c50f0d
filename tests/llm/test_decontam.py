import random

import numpy as np

from cohortfrag.llm import decontam as d


def least_edits(pattern: bytes, text: bytes) -> int:
    """Least edit distance of the pattern to any stretch of the text, without bands."""
    row = np.zeros(len(text) + 1, dtype=np.int64)
    t = np.frombuffer(text, dtype=np.uint8)
    column = np.arange(len(row))
    for i, b in enumerate(pattern):
        new = np.empty_like(row)
        new[0] = i + 1
        new[1:] = np.minimum(row[:-1] + (t != b), row[1:] + 1)
        row = np.minimum.accumulate(new - column) + column
    return int(row.min())


def brute(docs, items):
    parts = d.segments(items)
    return {(i, j) for i, text in docs for s in parts if least_edits(s.data, b" " + d.fold(text) + b" ") <= s.edits for j in s.items}


WORDS = "the of and tion ing over then rest shall brown fox jumps lazy dog quiet river stone bridge lantern window".split()


def text(rng, n):
    return " ".join(rng.choice(WORDS) + rng.choice(["", "", "", "er", "ly", ",", "."]) for _ in range(n))


def edited(rng, s, n):
    s = list(s)
    for _ in range(n):
        i = rng.randrange(len(s))
        rng.choice([lambda: s.__setitem__(i, rng.choice("abcxyz")), lambda: s.insert(i, rng.choice("abcxyz")), lambda: s.__delitem__(i)])()
    return "".join(s)


def test_same_as_brute_force():
    rng = random.Random(11)
    items = [(i, text(rng, rng.randrange(6, 60))) for i in range(12)]
    docs = []
    for i in range(60):
        item = rng.choice(items)[1]
        inner = edited(rng, item, rng.randrange(0, 18))
        docs.append((i, text(rng, rng.randrange(0, 80)) + rng.choice([" ", ""]) + inner + " " + text(rng, rng.randrange(0, 80)) if i % 3 else text(rng, 150)))
    index = d.Index(d.segments(items))
    got = {(i, m.item) for i, x in docs for m in index.search(d.fold(x))}
    want = brute(docs, items)
    assert got == want and len(want) > 10 and len({i for i, _ in want}) < len(docs)


def test_reported_ranges_have_the_reported_edits():
    rng = random.Random(12)
    items = [(0, text(rng, 40))]
    x = d.fold(text(rng, 50) + " " + edited(rng, items[0][1], 6) + " " + text(rng, 50))
    index = d.Index(d.segments(items))
    found = index.search(x)
    assert found
    for m in found:
        assert min(least_edits(s.data, x[m.start : m.end]) for s in index.segments) <= m.edits


def test_pieces_of_long_texts(monkeypatch):
    rng = random.Random(13)
    items = [(7, text(rng, 30))]
    x = d.fold(text(rng, 3000) + " " + items[0][1] + " " + text(rng, 800))
    whole = d.Index(d.segments(items)).search(x)
    for piece in (1500, 2311, 5000):
        monkeypatch.setattr(d, "PIECE", piece)
        got = d.Index(d.segments(items)).search(x)
        assert {(m.item, m.start, m.end, m.edits) for m in got} >= {(m.item, m.start, m.end, m.edits) for m in whole}


def test_blocks_and_corner_cases(spark, monkeypatch):
    rng = random.Random(14)
    a, b = text(rng, 30), text(rng, 40)
    bench = spark.createDataFrame([(1, a), (2, b), (2, b), (3, None), (4, "short"), (None, a)], "item_id long, text string")
    docs = spark.createDataFrame([(1, "x " + a.upper().replace(" ", " ** "), 5), (2, text(rng, 60), 5), (None, None, 5), (4, "", 5), (5, (text(rng, 50) + " ") * 300 + b, 5), (5, b, 5)], "doc_id long, text string, matches int")
    one = sorted(((r.doc_id or 0), tuple(sorted({m.item_id for m in r.matches}))) for r in d.find(docs, bench).collect())
    assert one == [(0, ()), (1, (1,)), (2, ()), (4, ()), (5, (2,)), (5, (2,))]
    monkeypatch.setattr(d, "BLOCK_BYTES", 10)
    assert sorted(((r.doc_id or 0), tuple(sorted({m.item_id for m in r.matches}))) for r in d.find(docs, bench).collect()) == one
    assert sorted(str(r.doc_id) for r in d.clean_rows(docs, bench).collect()) == ["2", "4", "None"]
    assert d.find(docs, bench.limit(0)).where("size(matches) > 0").count() == 0 and d.clean_rows(docs, bench.limit(0)).count() == 6
    assert d.find(docs.limit(0), bench).count() == 0


def test_query_against_containment(spark):
    sf = "/root/testdata/sf0.01"
    docs = {r.doc_id: d.fold(r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    items = {r.item_id: d.fold(r.text) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()}
    got = {r.doc_id: set(r.item_ids) for r in d.op1_decontamination_qgram(spark, sf).collect()}
    assert set(got) == set(docs)
    whole = {(i, j) for i, x in docs.items() for j, y in items.items() if y in x}
    assert whole and all(j in got[i] for i, j in whole)
    assert sum(map(bool, got.values())) < 0.1 * len(docs)


def test_repetitive_texts_and_common_stems():
    rng = random.Random(15)
    stem = "which of the following answers best describes the history of this river " * 2
    items = [(0, "a" * 400), (1, "b" * 333)] + [(10 + i, stem + text(rng, 12)) for i in range(20)]
    docs = [(0, "a" * 5000), (1, "a" * 50), (2, stem * 9), (3, "x " * 40 + stem[5:120] + "a" * 90), (4, text(rng, 60)), (5, "ab" * 300)]
    index = d.Index(d.segments(items))
    found = index.search_many([d.fold(x) for _, x in docs])
    assert {(i, m.item) for (i, _), ms in zip(docs, found, strict=True) for m in ms} == brute(docs, items)
    assert [(m.item, m.start, m.end, m.edits) for m in found[0]] == [(0, 0, 5000, 0)]  # overlapping stretches are one region
    assert len(index.segments) < 6 + 20 * 6  # the stem's segments are there once


def test_memory_is_bounded_for_repeated_letters():
    import tracemalloc

    index = d.Index(d.segments([(i, chr(97 + i % 3) * (400 + i)) for i in range(50)]))
    tracemalloc.start()
    found = index.search(b"a" * 200_000)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert len(found) == 17 and peak < 300e6


def test_short_items():
    items = [(1, "river bank"), (2, "Paris"), (3, "the capital city of X"), (4, "the quick brown fox jumps over a dog"), (5, "..."), (6, "yes")]
    docs = ["On the River, bank!", "riverbank", "driver banks", "Paris", "paris.", "in paris now", "it is the capitol city of x then", "the capital city of xy", "the quick brown fux jumps over a dog", "the quick brwn fux jumps over a dog", "yes", "oh yes", "", "..."]
    index = d.Index(d.segments(items), d.whole_texts(items))
    got = [sorted({m.item for m in ms}) for ms in index.search_many([d.fold(x) for x in docs])]
    assert got == [[1], [], [], [2], [2], [], [3], [3], [4], [], [6], [], [], []]
    assert [index.search(d.fold(docs[0]))[0].start, index.search(d.fold(docs[0]))[0].end] == [7, 17]


def test_short_items_against_brute_force():
    rng = random.Random(16)
    items = [(i, text(rng, rng.randrange(2, 8))) for i in range(30)]
    docs = [(i, text(rng, 12) + " " + edited(rng, rng.choice(items)[1], rng.randrange(0, 3)) + " " + text(rng, 12)) for i in range(80)]
    index = d.Index(d.segments(items), d.whole_texts(items))
    got = {(i, m.item) for (i, _), ms in zip(docs, index.search_many([d.fold(x) for _, x in docs]), strict=True) for m in ms}
    assert got == brute(docs, items) and len(got) > 30


def test_results_do_not_depend_on_the_texts_searched_together():
    rng = random.Random(17)
    items = [(i, text(rng, rng.randrange(3, 50))) for i in range(30)]
    docs = [d.fold(text(rng, rng.randrange(0, 60)) + " " + edited(rng, rng.choice(items)[1], 5)) for _ in range(60)] + [b"", d.fold(items[3][1])]
    index = d.Index(d.segments(items), d.whole_texts(items))
    every = index.search_many(docs)
    assert every == [index.search(x) for x in docs] == index.search_many(docs[::-1])[::-1]
    assert all(0 <= m.start <= m.end <= len(x) for x, ms in zip(docs, every, strict=True) for m in ms)
