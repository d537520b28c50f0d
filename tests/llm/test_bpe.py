import hashlib
import random

import numpy as np
import pytest
from tokenizers import Tokenizer

from cohortfrag.llm import bpe


@pytest.fixture(scope="module")
def both():
    return bpe.Bpe(bpe.load_spec()), Tokenizer.from_file(bpe.vocabulary_path())


CASES = [
    "", " ", "Hello wörld's 12 <|endoftext|> foo bar", "ΣΑΣ ΟΔΟΣ İstanbul ß ẞ", "é café Å ﬁ", "x²½Ⅷ٣ 3.14",
    "a\x1cb\x1fc\x85d　e​f﻿f", "日本語テキスト 한국어 ไทย हिन्दी", "😀👩‍👩‍👧 ok'S don't I'LL 'tis", "a_b__c ---- !!! $$$",
    "<|startoftext|><|endoftext|>x<|end", "a" * 5000, "ab" * 3000 + "!" * 999, "\x00\x01 nul", "ǅ ǆ Ǆ ʰ ª º",
]


@pytest.mark.parametrize("text", CASES)
def test_same_as_library(both, text):
    own, lib = both
    want = lib.encode(text, add_special_tokens=False).ids
    assert own.encode(text) == want
    assert own.decode(want) == lib.decode(want, skip_special_tokens=False)


def test_random_texts(both):
    own, lib = both
    rng = random.Random(5)
    alphabet = "abcdeéèßñ ïÀ  '\n\t.,!?0123456789<|>_́ͅΣσςЖж中  ²"
    for _ in range(400):
        text = "".join(rng.choice(alphabet) for _ in range(rng.randrange(60)))
        assert own.encode(text) == lib.encode(text, add_special_tokens=False).ids, repr(text)


def test_tree_is_leftmost_lowest():
    rng = random.Random(2)
    keys = [rng.randrange(1000) for _ in range(9000)]
    tree = bpe.PairTree(list(keys))
    for _ in range(3000):
        i = rng.randrange(len(keys))
        keys[i] = rng.randrange(1000)
        tree.put(i, keys[i])
    assert tree.root() == min(keys)
    for n in range(1, 20):
        assert bpe.PairTree(list(range(n, 0, -1))).root() == 1


def plain_merge(own, ids):
    """The least rank, leftmost first, found by looking at all pairs each time."""
    while True:
        best = min(((own.merges[pair] >> 32, i) for i, pair in enumerate(zip(ids, ids[1:])) if pair in own.merges), default=None)
        if best is None:
            return ids
        i = best[1]
        ids = [*ids[:i], own.merges[ids[i], ids[i + 1]] & 0xFFFFFFFF, *ids[i + 2 :]]


def test_tree_against_scan(both):
    own, _ = both
    rng = random.Random(3)
    for n in [*range(0, 12)] * 30 + [63, 64, 65, 128, 300]:
        ids = [own.inner[rng.choice(b"etaonishr")] for _ in range(n)]
        assert own.merge(list(ids)) == plain_merge(own, ids)


def test_documents(spark, both):
    own, lib = both
    rows = [(1, "One two", "x"), (1, "One two", "y"), (None, None, "z"), (3, "", "z"), (4, "word " * 20000, "z")]
    df = spark.createDataFrame(rows, "doc_id long, text string, ids string")
    got = sorted(bpe.encode_documents(df, digests=True).collect(), key=lambda r: (r.doc_id or 0, r.n_tokens))
    assert [r.doc_id for r in got] == [None, 1, 1, 3, 4]
    assert got[0].n_tokens == 0 and got[0].ids_sha256 == hashlib.sha256(b"").hexdigest()
    ids = lib.encode("One two", add_special_tokens=False).ids
    assert got[1].ids_sha256 == hashlib.sha256(np.array(ids, dtype="<u4").tobytes()).hexdigest() == got[2].ids_sha256
    assert got[4].n_tokens == 20000
    full = bpe.encode_documents(df.limit(1)).first()
    assert full.ids == ids and full.decoded == lib.decode(ids, skip_special_tokens=False)
    assert bpe.encode_documents(df.limit(0), digests=True).count() == 0


def test_query_on_given_table(spark, both):
    _, lib = both
    d = "/root/testdata/sf0.001"
    texts = {r.doc_id: r.text for r in spark.read.parquet(f"{d}/documents.parquet").collect()}
    for r in bpe.op4_bpe_segment_tree(spark, d).collect():
        ids = lib.encode(texts[r.doc_id] or "", add_special_tokens=False).ids
        assert r.n_tokens == len(ids)
        assert r.ids_sha256 == hashlib.sha256(np.array(ids, dtype="<u4").tobytes()).hexdigest()
        assert r.decoded_sha256 == hashlib.sha256(lib.decode(ids, skip_special_tokens=False).encode()).hexdigest()
