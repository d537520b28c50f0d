"""Training-order materialisation: a keyed permutation gives every sequence a global slot, shards hold slots in order.

Documents become token ids and an end token, cut into sequences of ``LENGTH``; the last one is padded with the end token. The
sequences are numbered from 0 without gaps in an order that is theirs alone: by a hash of their document's id and text, then id, text, and
place in it. So the same rows get the same numbers however the table is stored, split or shuffled. For that the documents are dealt out by
ranges of the hash and their sequences written once; a number is a place in that table. A Feistel network on the smallest
power of two that holds all numbers permutes them; a result that is too large goes through it again until it is in
range (cycle walking), which keeps it a permutation of exactly 0 .. N-1. A
slot is a function of the number, the key and N, its inverse says which sequence stands in a slot, and slot s has its place in shard
s // ``PER_SHARD`` at byte (s % ``PER_SHARD``) * stride. Each shard is one partition, ordered by slot.

Records have a fixed stride of 2 * LENGTH + 1 bytes: little-endian unsigned 16-bit ids and a line end, so the text
writer of any file system that Spark knows can write them and its commit protocol covers lost tasks. A reader goes on
after any slot with one seek (:func:`read_records`).

Defined results: a null text is an empty one, which is one sequence of end tokens; repeated rows make sequences each; an empty
table makes no shards; texts are encoded whole.
"""

from __future__ import annotations

import base64
import math
from collections.abc import Iterator
from pathlib import Path

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.fs
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import materialize_alone, read, text_columns

LENGTH = 512
PER_SHARD = 32_768
KEY = 7_305_120_611_094_913
ROUNDS = 8
#: characters that are encoded at a time; cuts fall before a blank, where the split pattern cuts as well
SPAN = 1_000_000

#: Records that are read at a time.
READ = 1024

_MASK = (1 << 64) - 1


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


class Permutation:
    """Keyed permutation of 0 .. n-1 and its inverse."""

    def __init__(self, n: int, key: int = KEY):
        self.n = n
        bits = max(2, math.ceil(math.log2(max(n, 2))))
        while 1 << bits < n:
            bits += 1
        self.low, self.high = bits // 2, bits - bits // 2
        self.keys = [np.uint64((key * 0x9E3779B97F4A7C15 + r * 0xD1B54A32D192ED03) & _MASK) for r in range(ROUNDS)]

    def _amount(self, half: np.ndarray, r: int, bits: int) -> np.ndarray:
        return _mix(half ^ self.keys[r]) & np.uint64((1 << bits) - 1)

    def _once(self, x: np.ndarray, order: range) -> np.ndarray:
        left, right = x >> np.uint64(self.low), x & np.uint64((1 << self.low) - 1)
        for r in order:
            if r % 2:
                left = left ^ self._amount(right, r, self.high)
            else:
                right = right ^ self._amount(left, r, self.low)
        return (left << np.uint64(self.low)) | right

    def _walk(self, x: np.ndarray, order: range) -> np.ndarray:
        x = self._once(np.asarray(x).astype(np.uint64), order)
        while (out := x >= np.uint64(self.n)).any():
            x[out] = self._once(x[out], order)
        return x.astype(np.int64)

    def slot(self, number: np.ndarray) -> np.ndarray:
        return self._walk(number, range(ROUNDS))

    def number(self, slot: np.ndarray) -> np.ndarray:
        return self._walk(slot, range(ROUNDS - 1, -1, -1))


def slot_column(number: Column, n: int, key: int = KEY) -> Column:
    @F.pandas_udf("long")
    def slots(x: pd.Series) -> pd.Series:
        return pd.Series(Permutation(n, key).slot(x.to_numpy()))

    return slots(number)


def _spans(text: str) -> Iterator[str]:
    while len(text) > SPAN:
        # a single blank between two other characters other than white space is a cut of the split pattern too
        cut = next((i for i in range(SPAN, len(text) - 1) if text[i] == " " and not text[i - 1].isspace() and not text[i + 1].isspace()), len(text))
        yield text[:cut]
        text = text[cut:]
    if text:
        yield text


_ENCODERS: dict = {}


def sequences(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", length: int = LENGTH, path: str | None = None) -> DataFrame:
    """(doc_id, part, n_tokens, record): the sequences of every text in order; n_tokens does not count the padding."""
    from cohortfrag import _tokenizer_assets

    raw = Path(path or _tokenizer_assets.path("byte_bpe_50k.tiktoken")).read_text()
    shared = docs.sparkSession.sparkContext.broadcast((raw, _tokenizer_assets.PATTERN))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import tiktoken

        if raw_key not in _ENCODERS:
            lines, pattern = shared.value
            ranks = {base64.b64decode(a): int(b) for a, b in (x.split() for x in lines.splitlines() if x)}
            _ENCODERS.clear()
            _ENCODERS[raw_key] = tiktoken.Encoding("bytes", pat_str=pattern, mergeable_ranks=ranks, special_tokens={}), len(ranks)
        encoding, end = _ENCODERS[raw_key]
        for batch in batches:
            doc, part, count, record = [], [], [], []
            for i, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                ids = [t for span in _spans(text.as_py() or "") for t in encoding.encode_ordinary(span)]
                n = len(ids) + 1
                padded = np.full(-(-n // length) * length, end, dtype="<u2")
                padded[: n - 1] = ids
                data = padded.tobytes()
                for k in range(len(padded) // length):
                    doc.append(i)
                    part.append(k)
                    count.append(min(length, n - k * length))
                    record.append(data[2 * k * length : 2 * (k + 1) * length])
            yield pa.RecordBatch.from_arrays([pa.array(doc, pa.int64()), pa.array(part, pa.int32()), pa.array(count, pa.int32()), pa.array(record, pa.binary())], ["doc_id", "part", "n_tokens", "record"])

    raw_key = len(raw), hash(raw)
    return text_columns(docs, id_col, text_col).mapInArrow(run, "doc_id long, part int, n_tokens int, record binary")


def by_content(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, text) in an order of their own: partitions by ranges of a hash of both, sorted in each."""
    rows = text_columns(docs, id_col, text_col).withColumn("_h", F.xxhash64("doc_id", "text"))
    bits = max(1, (int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")) - 1).bit_length())
    part = F.shiftrightunsigned("_h", 64 - bits).cast("int")
    # the hash in its unsigned order, as the ranges are
    return rows.repartitionById(1 << bits, part).sortWithinPartitions(F.shiftrightunsigned("_h", 1), F.col("_h").bitwiseAND(F.lit(1)), "doc_id", "text").drop("_h")


def ordered(rows: DataFrame, *, key: int = KEY, per_shard: int = PER_SHARD) -> DataFrame:
    """``rows`` with slot, shard and place in the shard, partitioned by shard and in order of the slot.

    ``rows`` is written once: a row's number is its place in that table, counted from the sizes of its partitions.
    """
    spark = rows.sparkSession
    # nothing reads the shuffle before that table any more: the disk holds one of both besides it
    table = materialize_alone(rows.withColumn("_at", F.monotonically_increasing_id()), "sequences")
    file = F.shiftright("_at", 33)
    # one row for each partition that was written
    sizes = sorted((r["file"], r["n"]) for r in table.groupBy(file.alias("file")).agg(F.count("*").alias("n")).collect())
    total = sum(n for _, n in sizes)
    begin = np.concatenate([[0], np.cumsum([n for _, n in sizes])]).astype(int).tolist()
    offsets = spark.createDataFrame([(f, b) for (f, _), b in zip(sizes, begin, strict=False)], "file long, begin long")
    numbered = table.withColumn("file", file).join(F.broadcast(offsets), "file").withColumn("_number", F.col("begin") + F.col("_at").bitwiseAND(F.lit((1 << 33) - 1)))
    slots = numbered.withColumn("slot", slot_column(F.col("_number"), max(total, 1), key)).withColumn("shard", F.expr(f"cast(slot div {per_shard} as int)"))
    shards = max(1, -(-total // per_shard))
    return slots.repartitionById(shards, F.col("shard")).sortWithinPartitions("slot").select("slot", "shard", (F.col("slot") % per_shard).alias("place"), *rows.columns)


def write_shards(rows: DataFrame, path: str) -> None:
    """Write the records of :func:`ordered` rows: file part-NNNNN is shard NNNNN, each record followed by a line end."""
    rows.select(F.col("record").cast("string")).write.option("lineSep", "\n").text(path)


def materialise(docs: DataFrame, path: str, *, id_col: str = "doc_id", text_col: str = "text", length: int = LENGTH, key: int = KEY, per_shard: int = PER_SHARD) -> DataFrame:
    """Write a corpus as shards in training order; returns the manifest (shard, file, records) of what is there."""
    write_shards(ordered(sequences(by_content(docs, id_col=id_col, text_col=text_col), length=length), key=key, per_shard=per_shard), path)
    return manifest(docs.sparkSession, path, length=length)


def manifest(spark: SparkSession, path: str, *, length: int = LENGTH) -> DataFrame:
    """(shard, file, records) of the written shards, from the names and sizes of their files."""
    root = spark._jvm.org.apache.hadoop.fs.Path(f"{path}/part-*")
    found = root.getFileSystem(spark._jsc.hadoopConfiguration()).globStatus(root) or []
    rows = [(int(f.getPath().getName().split("-")[1]), f.getPath().toString(), f.getLen() // (2 * length + 1)) for f in found]
    return spark.createDataFrame(sorted(rows), "shard int, file string, records long").where("records > 0")


def read_records(file: str, first: int = 0, count: int | None = None, *, length: int = LENGTH) -> np.ndarray:
    """Ids of the records of one shard's file from ``first`` on, a row each: one seek, and no byte before it is read."""
    stride = 2 * length + 1
    system, name = pa.fs.FileSystem.from_uri(file) if ":/" in file else (pa.fs.LocalFileSystem(), file)
    with system.open_input_file(name) as f:
        f.seek(min(first * stride, f.size()))
        data = f.read(None if count is None else count * stride)
    return np.frombuffer(data, dtype=np.uint8).reshape(-1, stride)[:, :-1].copy().view("<u2")


def read_shard(spark: SparkSession, path: str, shard: int, first: int = 0, *, length: int = LENGTH) -> DataFrame:
    """(place, ids) of one written shard from record ``first`` on; executors seek to the spans that they read."""
    files = manifest(spark, path, length=length).where(F.col("shard") == shard)
    spans = files.select("file", F.explode(F.sequence(F.lit(first), F.greatest(F.col("records") - 1, F.lit(first)), F.lit(READ))).alias("begin")).where("begin < records")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for file, begin in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                ids = read_records(file, begin, READ, length=length).astype(np.int32)
                yield pa.RecordBatch.from_arrays([pa.array(begin + np.arange(len(ids))), pa.array(list(ids), pa.list_(pa.int32()))], ["place", "ids"])

    return spans.mapInArrow(run, "place long, ids array<int>")


def op3_training_order(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ordered(sequences(by_content(read(spark, sf_dir, "documents"))))
