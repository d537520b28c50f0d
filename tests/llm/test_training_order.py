import base64

import numpy as np
import pytest
import tiktoken
from pyspark.sql import functions as F

from cohortfrag.llm import training_order as t


@pytest.fixture(scope="module")
def encoding():
    from cohortfrag import _tokenizer_assets as P

    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(P.path("byte_bpe_50k.tiktoken"), "rb"))}
    return tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})


@pytest.mark.parametrize("n", [1, 2, 3, 5, 64, 1000, 4097, 100_003])
def test_permutation(n):
    p = t.Permutation(n, 99)
    s = p.slot(np.arange(n))
    assert sorted(s.tolist()) == list(range(n)) and (p.number(s) == np.arange(n)).all()
    if n > 1000:
        assert (t.Permutation(n, 100).slot(np.arange(n)) != s).mean() > 0.99
        assert abs(np.corrcoef(np.arange(n), s)[0, 1]) < 0.05


def test_spans_do_not_change_tokens(encoding, monkeypatch):
    monkeypatch.setattr(t, "SPAN", 7)
    for text in ["one two  three   four\nfive six", "a" * 30, "x y z w v u t s r q", " lead and trail ", ""]:
        assert [i for s in t._spans(text) for i in encoding.encode_ordinary(s)] == encoding.encode_ordinary(text)


def texts_back(rows, encoding, length):
    by = {}
    for r in sorted(rows, key=lambda r: (str(r.doc_id), r.part)):
        ids = np.frombuffer(bytes(r.record), dtype="<u2").tolist()
        assert len(ids) == length and all(i == 50256 for i in ids[r.n_tokens :])
        by.setdefault(r.doc_id, []).extend(ids[: r.n_tokens])
    return {k: (encoding.decode(v[:-1]), v[-1]) for k, v in by.items()}


def test_shards_and_corner_cases(spark, encoding, tmp_path):
    rows = [(i, f"text {i} " * (i % 40), 0) for i in range(150)] + [(None, None, 0), (200, "", 0), (201, "long words " * 60_000, 0)]
    df = spark.createDataFrame(rows, "doc_id long, text string, slot int")
    out = t.ordered(t.sequences(df, length=16), per_shard=1000)
    got = out.collect()
    n = len(got)
    assert sorted(r.slot for r in got) == list(range(n)) and all((r.shard, r.place) == divmod(r.slot, 1000) for r in got)
    assert {k: v[0] for k, v in texts_back(got, encoding, 16).items()} == {i: x or "" for i, x, _ in rows}
    t.write_shards(out, str(tmp_path / "shards"))
    files = sorted((tmp_path / "shards").glob("part-*"))
    assert len(files) == -(-n // 1000) and all(f.stat().st_size == 33 * min(1000, n - 1000 * k) for k, f in enumerate(files))
    by_slot = {r.slot: bytes(r.record) for r in got}
    for k, f in enumerate(files):
        data = f.read_bytes()
        assert all(data[33 * p : 33 * p + 33] == by_slot[1000 * k + p] + b"\n" for p in range(len(data) // 33))
    again = t.read_shard(spark, str(tmp_path / "shards"), 1, 990, length=16).collect()
    assert [r.place for r in again] == list(range(990, 1000))
    assert all(r.ids == np.frombuffer(by_slot[1000 + r.place], dtype="<u2").tolist() for r in again)
    assert t.ordered(t.sequences(df.limit(0))).count() == 0
    assert [(r.shard, r.records) for r in t.manifest(spark, str(tmp_path / "shards"), length=16).collect()] == [(k, min(1000, n - 1000 * k)) for k in range(len(files))]
    tail = t.read_records(str(files[0]), 995, 3, length=16)
    assert tail.shape == (3, 16) and (tail[0] == np.frombuffer(by_slot[995], dtype="<u2")).all()
    assert t.read_records(str(files[0]), 10**6, length=16).shape == (0, 16)


def test_same_slots_however_the_rows_lie(spark, tmp_path):
    rows = [(i % 90, f"text {i % 70} " * (i % 40)) for i in range(150)] + [(None, None), (None, "x"), (7, "same"), (7, "same")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    take = lambda d: [tuple(r) for r in t.ordered(t.sequences(t.by_content(d), length=16), per_shard=100).collect()]
    want = take(df)
    assert want and want == take(df.repartition(7)) == take(df.orderBy(F.rand(3)).coalesce(2))
    spark.conf.set("spark.sql.shuffle.partitions", 3)
    assert want == take(df.orderBy(F.desc("text")))
    spark.conf.set("spark.sql.shuffle.partitions", 8)
    found = t.materialise(df.repartition(4), str(tmp_path / "out"), length=16, per_shard=100).collect()
    assert sum(r.records for r in found) == len(want) and [r.shard for r in found] == list(range(len(found)))
    got = [bytes(x.tobytes()) for r in found for x in t.read_records(r.file, length=16)]
    assert got == [bytes(r[-1]) for r in want]


def test_repeated_rows(spark):
    df = spark.createDataFrame([(1, "same"), (1, "same")], "doc_id long, text string")
    assert [r.slot for r in t.ordered(t.sequences(df)).collect()] == [0, 1]


def test_query_round_trip(spark, encoding):
    d = "/root/testdata/sf0.001"
    want = {r.doc_id: r.text for r in spark.read.parquet(f"{d}/documents.parquet").collect()}
    got = t.op3_training_order(spark, d).collect()
    assert sorted(r.slot for r in got) == list(range(len(got)))
    assert {k: v[0] for k, v in texts_back(got, encoding, t.LENGTH).items()} == want


def test_the_shuffle_before_the_table_is_gone(spark, monkeypatch):
    """Once the sequences are written the documents' shuffle takes no disk, collected or not; the session's setting is as before."""
    import time

    from cohortfrag.llm import common

    def shuffled() -> int:
        files = spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().getAllFiles()
        return sum(f.length() for f in (files.apply(i) for i in range(files.size())) if f.getName().startswith("shuffle_"))

    docs = spark.range(2000).select(F.col("id").alias("doc_id"), F.concat_ws(" ", F.transform(F.sequence(F.lit(1), F.lit(60)), lambda k: F.md5(F.concat("id", k)))).alias("text"))
    held, kept = shuffled(), [spark.conf.get(common.CLEANUP, None)]

    class NoCollection:
        def __init__(self, jvm):
            self.jvm, self.System = jvm, self

        def gc(self):
            pass

        def __getattr__(self, name):
            return getattr(self.jvm, name)

    monkeypatch.setattr(spark, "_jvm", NoCollection(spark._jvm))
    rows = t.ordered(t.sequences(t.by_content(docs)))
    time.sleep(0.5)
    assert shuffled() - held < 500_000  # the texts take 4 MB
    assert rows.count() >= 2000 and rows.select("slot").distinct().count() == rows.count()
    assert kept == [spark.conf.get(common.CLEANUP, None)]
