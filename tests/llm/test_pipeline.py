import hashlib
import re

import numpy as np
from tokenizers import Tokenizer

import corpus_pipeline
from cohortfrag.llm import bpe, common, decontam, pii, simhash, toxicity


def test_stages_against_plain_versions(spark):
    d = "/root/testdata/sf0.01"
    docs = common.read(spark, d, "documents")
    every = {r.doc_id: r for r in docs.collect()}
    columns = docs.columns
    model = toxicity.fit(docs, common.read(spark, d, "labels"))
    want = {i for i, r in every.items() if model.probability(model.evidence(r.text)[0]) < 0.5}
    rows = docs
    kept = {}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        rows = common.materialize(stage(spark, rows, d), name)
        assert rows.columns == columns
        kept[name] = {r.doc_id: r for r in rows.collect()}
    assert set(kept["toxicity"]) == want and len(want) < len(every)

    fps = {i: simhash.fingerprint(every[i].text.encode()) for i in want}
    ids = sorted(want)
    a = np.array([fps[i] for i in ids], dtype=np.uint64)
    label = np.arange(len(ids))
    near = np.bitwise_count(a[:, None] ^ a[None, :]) <= 2
    for _ in range(len(ids)):
        new = np.where(near, label[None, :], len(ids)).min(axis=1)
        if (new == label).all():
            break
        label = new
    want = {ids[k] for k in np.unique(label)}
    assert set(kept["simhash"]) == want

    index = decontam.Index(decontam.segments([(r.item_id, r.text) for r in common.read(spark, d, "benchmark").collect()]))
    want = {i for i in want if not index.search(decontam.fold(every[i].text))}
    assert set(kept["decontamination"]) == want and len(want) < len(kept["simhash"])

    assert set(kept["pii"]) == want
    for i, r in kept["pii"].items():
        assert r.n_chars == len(r.text)
        assert (r.text != every[i].text) == bool(re.search(r"@mail|\d{16}|\+1 \(|[0-9a-fA-F]{40}|\d+\.\d+\.\d+\.\d+", every[i].text)), i
    lib = Tokenizer.from_file(bpe.vocabulary_path())
    got = {r.doc_id: r for r in corpus_pipeline.run(spark, d).collect()}
    assert set(got) == want
    for i, r in got.items():
        ids = lib.encode(kept["pii"][i].text, add_special_tokens=False).ids
        assert r.n_tokens == len(ids) and r.ids_sha256 == hashlib.sha256(np.array(ids, dtype="<u4").tobytes()).hexdigest()


def test_empty_table(spark):
    d = "/root/testdata/sf0.001"
    rows = common.read(spark, d, "documents").limit(0)
    for name, stage in corpus_pipeline.STAGES:
        rows = common.materialize(stage(spark, rows, d), name)
        assert rows.count() == 0


def test_nulls_and_repeats(spark):
    d = "/root/testdata/sf0.001"
    docs = common.read(spark, d, "documents")
    odd = spark.createDataFrame([(None, None, None, None, None), (-1, "", "en", "s", 0), (-2, None, None, None, None), (-1, "", "en", "s", 0)], docs.schema)
    rows = docs.limit(50).unionByName(odd)
    for name, stage in corpus_pipeline.STAGES:
        rows = common.materialize(stage(spark, rows, d), name)
    got = {r.doc_id for r in rows.collect()}
    assert None in got and -2 in got and -1 not in got


def test_stage_names():
    assert len(corpus_pipeline.STAGES) == 5 and pii.KEY and corpus_pipeline.ORACLE_SQL is None
