"""SimHash near-dedup through a byte-position inverted index with count filtering.

Fingerprints within 2 bits differ in at most 2 of their 8 bytes, so they share at least 6 positional bytes: that is the
guaranteed minimum of the count filter. The index has posting lists of positional bytes; in each list the shared positional
bytes of its pairs are tallied, pairs that reach the minimum are kept and verified by their bits.

A list of one byte would hold N / 256 entries, so a list's key takes as many of a fingerprint's bytes, ``depth``, as make lists of
about ``USUAL`` entries among evenly spread fingerprints. A pair that shares 6 of 8 positions is met in the list of its first shared ones:
the j-th of them is at most position j + 1 (from 0), so C(depth + 2, depth) choices of positions are enough: 3, 6, 10 lists for a
fingerprint at depth 1, 2, 3. A list of more than ``LONG`` entries, as of texts with much in common, is extended to all six
positions that a pair shares at least; its entries then differ only in the two bytes left over, so it has at most 65,536
distinct fingerprints whatever the data, and the verification looks up the at most 136 neighbours within 2 bits of each entry.

Each list sends on the edges of a spanning star for each of its linked parts, never all pairs; copies with one
fingerprint are a single entry. Components come from :mod:`components`.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations, repeat

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import bounded_batches, free_name, materialize, read, text_columns
from .components import connected_components

SHINGLE = 3
SEED = 42
BITS = 2
BYTES = 8
#: positional bytes that linked fingerprints share at least
SHARED = BYTES - BITS
#: entries of a posting list among evenly spread fingerprints, and of lists that are extended
USUAL = 32
LONG = 512
#: entries whose lists are worked on together
TOGETHER = 1 << 13

#: bits set in each value of a byte, by bit
_BYTE_BITS = np.unpackbits(np.arange(256, dtype=np.uint8)[:, None], axis=1, bitorder="little").astype(np.int64)


def fingerprint(text: bytes | None, shingle: int = SHINGLE) -> int:
    """Unsigned 64-bit majority fingerprint over all word shingles; 0 without words."""
    words = (text or b"").lower().split()
    n = max(len(words) - shingle + 1, min(len(words), 1))
    if n == 0:
        return 0
    joined = b" ".join(words)
    if n == 1:
        return xxhash.xxh64_intdigest(joined, SEED)
    ends = np.cumsum(np.fromiter(map(len, words), dtype=np.int64, count=len(words)) + 1) - 1
    starts = np.concatenate([[0], ends[:-1] + 1])
    cut = [joined[a:b] for a, b in zip(starts[:n].tolist(), ends[shingle - 1 :].tolist(), strict=True)]
    h = np.fromiter(map(xxhash.xxh64_intdigest, cut, repeat(SEED)), dtype="<u8", count=n)
    if n < 250:
        counts = np.unpackbits(h.view(np.uint8), bitorder="little").reshape(n, 64).sum(axis=0, dtype=np.int64)
    else:
        by_byte = h.view(np.uint8).reshape(n, 8)
        counts = np.concatenate([np.bincount(by_byte[:, k], minlength=256) @ _BYTE_BITS for k in range(8)])
    return int(np.packbits(2 * counts > n, bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", shingle: int = SHINGLE) -> DataFrame:
    """(doc_id, fp) with the fingerprint as a signed long."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            fps = np.fromiter((fingerprint(x.as_py(), shingle) for x in batch.column(1)), dtype=np.uint64, count=len(batch))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(fps.view(np.int64))], ["doc_id", "fp"])

    return text_columns(docs, id_col, text_col).select("doc_id", F.col("text").cast("binary")).mapInArrow(run, "doc_id long, fp long")


_MASKS = np.array([0, *(1 << i for i in range(16)), *((1 << i) | (1 << j) for i, j in combinations(range(16), 2))], dtype=np.int64)


def _linked_parts(rest: np.ndarray) -> np.ndarray:
    """For distinct 16-bit values: the least index of the part that each reaches by steps of at most 2 bits."""
    n = len(rest)
    label = np.arange(n)
    if n <= 48:
        diff = np.bitwise_count(rest[:, None] ^ rest[None, :]) <= BITS
        while True:
            new = np.where(diff, label[None, :], n).min(axis=1)
            if (new == label).all():
                return label
            label = new
    at = np.full(1 << 16, n, dtype=np.int64)
    at[rest] = np.arange(n)
    near = [at[rest ^ m] for m in _MASKS[1:]]
    while True:
        wide = np.append(label, n)
        new = label.copy()
        for x in near:
            np.minimum(new, wide[x], out=new)
        new = new[new]
        if (new == label).all():
            return label
        label = new


def _spanning(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Least index of each one's connected part."""
    label = np.arange(n)
    while len(a):
        low = np.minimum(label[a], label[b])
        new = label.copy()
        np.minimum.at(new, a, low)
        np.minimum.at(new, b, low)
        new = new[new]
        if (new == label).all():
            break
        label = new
    return label


def list_edges(part: np.ndarray, key: np.ndarray, fp: np.ndarray, node: np.ndarray, deepest: int) -> tuple[np.ndarray, np.ndarray]:
    """Star edges of whole posting lists; parts from ``deepest`` on have keys of all six positions."""
    order = np.lexsort((node, key, part))
    part, key, fp, node = part[order], key[order], fp[order].view(np.uint64), node[order]
    n = len(key)
    new = np.flatnonzero(np.concatenate([[True], (key[1:] != key[:-1]) | (part[1:] != part[:-1])]))
    size = np.diff(np.append(new, n))
    end = np.repeat(new + size, size)
    long = (size > LONG) & (part[new] >= deepest)
    at = np.flatnonzero(~np.repeat(long, size))
    firsts, seconds = [], []
    for d in range(1, int(size[~long].max(initial=1))):
        at = at[at + d < end[at]]
        differ = fp[at] ^ fp[at + d]
        tally = (differ.view(np.uint8).reshape(-1, BYTES) == 0).sum(axis=1)
        met = np.flatnonzero(tally >= SHARED)
        met = at[met[np.bitwise_count(differ[met]) <= BITS]]
        firsts.append(met)
        seconds.append(met + d)
    label = _spanning(n, np.concatenate([np.zeros(0, np.int64), *firsts]), np.concatenate([np.zeros(0, np.int64), *seconds]))
    for a, k in zip(new[long].tolist(), size[long].tolist(), strict=True):
        left = [p for p in range(BYTES) if p not in POSITIONS[SHARED][part[a] - deepest]]
        rest = sum((fp[a : a + k] >> np.uint64(8 * p) & np.uint64(255)) << np.uint64(8 * i) for i, p in enumerate(left)).astype(np.int64)
        label[a : a + k] = a + _linked_parts(rest)
    off = np.flatnonzero(label != np.arange(n))
    return node[off], node[label[off]]


#: By depth: the choices of positions, one of which holds the first shared positions of any linked pair.
POSITIONS = {w: [c for c in combinations(range(BYTES), w) if all(p <= j + BITS for j, p in enumerate(c))] for w in range(1, SHARED + 1)}


def depth(n: int) -> int:
    """Bytes of a key among n fingerprints."""
    return next((w for w in range(1, SHARED) if n <= USUAL * 256**w), SHARED)


def postings(distinct: DataFrame, w: int) -> DataFrame:
    """(part, key, fp, node): every fingerprint in the lists of its bytes at each choice of w positions."""
    return distinct.select("fp", "node", F.explode(F.array(*_keys(w))).alias("e")).select("e.part", "e.key", "fp", "node")


def _keys(w: int, first: int = 0, under: int | None = None) -> list:
    """Parts and keys of depth w; with ``under`` also the part of that depth that they extend."""
    out = []
    for part, c in enumerate(POSITIONS[w]):
        mask = sum(255 << (8 * p) for p in c)
        mask = mask - (1 << 64) if mask >= 1 << 63 else mask
        more = [] if under is None else [F.lit(POSITIONS[under].index(c[:under])).alias("under")]
        out.append(F.struct(F.lit(first + part).alias("part"), F.col("fp").bitwiseAND(F.lit(mask)).alias("key"), *more))
    return out


def links(distinct: DataFrame, n: int | None = None) -> DataFrame:
    """Spanning edges (u, v) between the nodes of (fp, node), fp distinct, whose fingerprints differ in at most 2 bits."""
    w = depth(distinct.count() if n is None else n)
    index, deepest = postings(distinct, w), 0
    if w < SHARED:
        deepest = len(POSITIONS[w])
        long = materialize(index.groupBy("part", "key").agg(F.count("*").alias("n")).where(F.col("n") > LONG).select("part", "key"), "long-lists")
        if not long.isEmpty():
            held = index.join(long, ["part", "key"], "left_semi")
            deep = held.select("fp", "node", F.explode(F.filter(F.array(*_keys(SHARED, deepest, w)), lambda e: e["under"] == F.col("part"))).alias("e"))
            index = index.join(long, ["part", "key"], "left_anti").unionByName(deep.select("e.part", "e.key", "fp", "node"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[list[np.ndarray]] = []
        size = 0
        for batch in batches:
            held.append([batch.column(k).to_numpy(zero_copy_only=False).astype(np.int64) for k in range(4)])
            size += len(batch)
            if size < TOGETHER:
                continue
            now = [np.concatenate(x) for x in zip(*held, strict=True)]
            # the last list may go on in the next batch
            tail = int(np.flatnonzero(np.concatenate([[True], (now[1][1:] != now[1][:-1]) | (now[0][1:] != now[0][:-1])]))[-1])
            held, size = [[x[tail:] for x in now]], size - tail
            if tail:
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in list_edges(*(x[:tail] for x in now), deepest)], ["u", "v"])
        if size:
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in list_edges(*(np.concatenate(x) for x in zip(*held, strict=True)), deepest)], ["u", "v"])

    return index.repartition("part", "key").sortWithinPartitions("part", "key").mapInArrow(run, "u long, v long")


def near_duplicates(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", shingle: int = SHINGLE) -> DataFrame:
    """One row a document: doc_id, fingerprint (16 hex digits), component_id (least doc_id reachable by links).

    Null text counts as empty; texts without words have fingerprint zero and link with each other. A null id gets its
    fingerprint but no component. Rows that repeat an id are one document and each get a row. Empty in, empty out.
    """
    fps = materialize(fingerprints(docs, id_col=id_col, text_col=text_col, shingle=shingle), "fingerprints")
    known = fps.where("doc_id is not null")
    # rows of one id with different texts are one node as well
    nodes = materialize(known.groupBy("fp").agg(F.min("doc_id").alias("node"), F.max("doc_id").alias("top")), "nodes")
    same_id = known.groupBy("doc_id").agg(F.min("fp").alias("a"), F.max("fp").alias("b")).where("a <> b").select("doc_id")
    extra = known.join(same_id, "doc_id").join(nodes, "fp").select(F.col("doc_id").alias("u"), F.col("node").alias("v"))
    found = connected_components(links(nodes.select("fp", "node")).unionByName(extra))
    label = nodes.join(found, nodes.node == found.node, "left").select("fp", F.coalesce("component", nodes.node).alias("component_id"))
    out = known.join(label, "fp").select("doc_id", "fp", "component_id")
    rest = fps.where("doc_id is null").select("doc_id", "fp", F.lit(None).cast("long").alias("component_id"))
    return out.unionByName(rest).select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def keep_one(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Rows of ``docs`` with one of each group of linked fingerprints; rows with a null id all stay.

    Here a text is a node by its fingerprint, not by its id, so rows that repeat an id with other texts are not merged. The row
    that stays has the least id of the group, then the least fingerprint; of rows equal in both, the first by a hash of all columns.
    """

    @F.pandas_udf("long")
    def marked(texts):
        return texts.map(lambda x: fingerprint(bytes(x) if x is not None else None)).astype("uint64").astype("int64")

    at, first, its_id, its_fp = (free_name(docs, x) for x in ("_fp", "_first", "_kept_id", "_kept_fp"))
    rows = materialize(bounded_batches(docs).withColumn(at, marked(F.col(text_col).cast("string").cast("binary"))), "marked")
    known = rows.select(F.col(id_col).cast("long").alias("doc_id"), F.col(at).alias("fp")).where("doc_id is not null")
    nodes = materialize(known.groupBy("fp").agg(F.min("doc_id").alias("doc_id")).withColumn("node", F.col("fp")), "nodes")
    found = connected_components(links(nodes.select("fp", "node")))
    kept = nodes.join(found, "node", "left").groupBy(F.coalesce("component", "node").alias("c")).agg(F.min(F.struct("doc_id", "fp")).alias("k")).select(F.col("k.doc_id").alias(its_id), F.col("k.fp").alias(its_fp))
    same = (F.col(id_col).cast("long") == F.col(its_id)) & (F.col(at) == F.col(its_fp))
    here = rows.where(F.col(id_col).cast("long").isNotNull()).join(kept, same, "left_semi")
    order = Window.partitionBy(F.col(id_col).cast("long"), F.col(at)).orderBy(F.xxhash64(*docs.columns), F.col(text_col))
    here = here.withColumn(first, F.row_number().over(order)).where(F.col(first) == 1)
    return here.select(*docs.columns).unionByName(rows.where(F.col(id_col).cast("long").isNull()).select(*docs.columns))


def op5_simhash_positional_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(read(spark, sf_dir, "documents"))
