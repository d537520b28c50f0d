"""Embedding near-dedup with spherical-cap filters from structured random product codes.

A filter is a direction; a vector belongs to each filter that it exceeds a height with. Directions are sums of one random
codeword for each of two halves of the vector, so B codewords a half make B^2 directions, and list decoding finds all
that a vector exceeds from its 2 B inner products, sorted, without trying B^2. Vectors meet in the filters that they share;
each meeting pair is verified by its cosine in double precision. Height and number of filters follow from the number of
distinct vectors: a cap holds about ``CAP`` of them if they are spread evenly. Several codes are used, each after a random
rotation of its own, so whether a pair meets in one depends on its cosine only, not on where the pair lies or which half
holds its energy, and codes miss independently. The chance that one code misses a pair at the least cosine is sampled;
there are as many codes as bring the chance that all miss under ``MISS``, and at least so many that ``SHARED`` filters are
shared on average. Vectors in no filter are compared with all others, block by block, and so are all vectors of a
dimension that has at most ``CHUNK`` of them. Recall was measured at the least cosine and against all pairs (see README and the tests).

Vectors of doubles stay doubles, others are compared as floats, each in double precision. Vectors of one component are taken by their sign.
Copies of a vector are one entry with a weight. Where more than ``CHUNK`` vectors exceed the same filter the most, the first of them leads
a ball: all within half the angle of ``LEAST`` of it are linked with each other for certain, so they are counted and never compared.
A filter with more than ``CHUNK`` entries is split into chunks, by ball and within it, and each pair of its chunks that are not
of one ball is a group of its own, so no group has more than 2 ``CHUNK`` rows, and a dense ball costs its size and not its square. A pair that shares
several filters is counted in the least of them only. Groups send on counts and the edges of spanning stars, not pairs.

Defined results: a vector that is null, zero, or holds null or non-finite components links with nothing (n_links 0, its own
component), as does one with another number of components than the other; a null id gets no component and links with nothing. Rows
that repeat an id count as vectors each and are one node of a component. An empty table gives an empty table.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache
from statistics import NormalDist

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import bounded_batches, materialize, read
from .components import connected_components

LEAST = 0.9
CAP = 48
SHARED = 20
#: Chance that a pair at the least cosine shares no filter, at most.
MISS = 1e-4
#: Pairs, each with a code of its own, that the chance of one code is sampled from.
TRIALS = 8_000
CHUNK = 512
SEED = 20_240_229
#: In place of filters: in none, and the groups of such vectors with the others.
NONE, REST = -1, -2


@dataclass(frozen=True)
class Plan:
    height: float  # in standard deviations of a random direction's inner product
    codewords: int  # in each half of a code
    codes: int = 1


@lru_cache(maxsize=64)
def plan(n: int, least: float = LEAST, cap: int = CAP, shared: int = SHARED, dim: int = 64) -> Plan:
    """Height and codes for n distinct vectors."""
    normal = NormalDist()
    height = normal.inv_cdf(1 - min(0.25, cap / max(n, 1)))
    step = 1e-3
    x = np.arange(height, height + 8, step)
    rest = np.array([1 - normal.cdf((height - least * v) / math.sqrt(1 - least * least)) for v in x])
    both = float((np.exp(-x * x / 2) / math.sqrt(2 * math.pi) * rest).sum() * step)
    # small codes depend less on one lucky codeword; the cube root keeps the inner products few
    codewords = max(4, math.ceil((shared / both) ** (1 / 3)))
    missed = miss(dim, height, codewords, least)
    return Plan(height, codewords, max(math.ceil(shared / both / codewords**2), math.ceil(math.log(MISS) / math.log(missed))))


def miss(dim: int, height: float, codewords: int, least: float = LEAST, trials: int = TRIALS) -> float:
    """Chance that a pair at cosine ``least`` shares no filter of one rotated code: sampled, plus three standard errors."""
    rng = np.random.default_rng([SEED, dim, codewords])
    half, need, missed = dim // 2, _need(height, dim), 0
    for _ in range(trials // 50):
        # a random pair with a fixed code is as good as a fixed pair with a random rotation
        halves = []
        for d in (half, dim - half):
            c = rng.normal(size=(codewords, d))
            halves.append(c / np.maximum(np.linalg.norm(c, axis=1, keepdims=True), 1e-300))
        u, w = unit(rng.normal(size=(50, dim))), rng.normal(size=(50, dim))
        w = unit(w - (w * u).sum(axis=1, keepdims=True) * u)
        v = least * u + math.sqrt(1 - least * least) * w
        su, sv = ((z[:, :half] @ halves[0].T, z[:, half:] @ halves[1].T) for z in (u, v))
        for a, b, c, d in zip(*su, *sv, strict=True):
            missed += not ((a[:, None] + b >= need) & (c[:, None] + d >= need)).any()
    share = missed / (trials // 50 * 50)
    return min(0.999, max(1e-3, share + 3 * math.sqrt(max(share * (1 - share), 1 / trials) / trials)))


def _need(height: float, dim: int) -> float:
    return height / math.sqrt(dim) * math.sqrt(2)


@lru_cache(maxsize=512)
def codes(dim: int, codewords: int, code: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """Unit codewords of the two halves; the same for everyone who asks."""
    rng = np.random.default_rng([SEED, dim, codewords, code])
    halves = []
    for d in (dim // 2, dim - dim // 2):
        c = rng.normal(size=(codewords, d))
        halves.append(c / np.maximum(np.linalg.norm(c, axis=1, keepdims=True), 1e-300))
    return halves[0], halves[1]


@lru_cache(maxsize=512)
def rotation(dim: int, code: int) -> np.ndarray:
    """A random orthogonal matrix; the same for everyone who asks."""
    q, r = np.linalg.qr(np.random.default_rng([SEED, dim, code, 1]).normal(size=(dim, dim)))
    return q * np.sign(np.diag(r))


def unit(x: np.ndarray) -> np.ndarray:
    x = x.astype(np.float64)
    x = x / np.maximum(np.abs(x).max(axis=1, keepdims=True), 1e-300)
    return x / np.linalg.norm(x, axis=1, keepdims=True)


def _passed(x: np.ndarray, p: Plan, code: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """(row, filter) of all filters of one code whose height a unit vector exceeds, in order."""
    one, two = codes(x.shape[1], p.codewords, code)
    half = x.shape[1] // 2
    a, b = x[:, :half] @ one.T, x[:, half:] @ two.T
    need = _need(p.height, x.shape[1])
    # codewords of the first half that are enough with the best of the second; few are
    row, first = np.nonzero(a + b.max(axis=1, keepdims=True) >= need)
    at, second = np.nonzero(a[row, first][:, None] + b[row] >= need)
    return row[at], first[at] * p.codewords + second


def decode(x: np.ndarray, p: Plan) -> list[np.ndarray]:
    """For each unit vector, the sorted ids of all filters of the first code, without its rotation, whose height it exceeds."""
    row, found = _passed(x, p)
    return np.split(found, np.searchsorted(row, np.arange(1, len(x))))


def filters(x: np.ndarray, p: Plan) -> list[np.ndarray]:
    """For each unit vector, the sorted ids of all filters of all codes; ``NONE`` alone if there is none."""
    found = [_passed(x @ rotation(x.shape[1], k), p, k) for k in range(p.codes)]
    row = np.concatenate([r for r, _ in found])
    ids = np.concatenate([f + k * p.codewords**2 for k, (_, f) in enumerate(found)])
    order = np.argsort(row, kind="stable")
    parts = np.split(ids[order], np.searchsorted(row[order], np.arange(1, len(x))))
    return [f if len(f) else np.array([NONE]) for f in parts]


def _anchors(x: np.ndarray, p: Plan) -> np.ndarray:
    one, two = codes(x.shape[1], p.codewords, 0)
    half = x.shape[1] // 2
    x = x @ rotation(x.shape[1], 0)
    return (x[:, :half] @ one.T).argmax(axis=1) * p.codewords + (x[:, half:] @ two.T).argmax(axis=1)


def _with_balls(rows: DataFrame, least: float) -> DataFrame:
    """``rows`` with ``ball``, the leader of the ball that a vector is in, else -1."""
    dense = rows.where(F.col("anchor") != NONE).groupBy("dim", "anchor").agg(F.count("*").alias("n"), F.min_by(F.struct("node", "embedding"), "node").alias("leader")).where(F.col("n") > CHUNK)
    # at most one in CHUNK vectors leads
    leaders = materialize(dense.select("dim", "anchor", "leader"), "leaders")
    if leaders.isEmpty():
        return rows.withColumn("ball", F.lit(-1).cast("long"))
    inside = math.cos(math.acos(max(-1.0, least)) / 2) + 1e-9
    columns = ["dim", "embedding", "node", "weight", "filters"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sizes = np.asarray(batch.column(0))
            for dim in np.unique(sizes).tolist():
                part = batch.filter(pa.array(sizes == dim))
                x, y = unit(_matrix(part.column(1))), unit(_matrix(part.column(6)))
                ball = np.where((x * y).sum(axis=1) >= inside, np.asarray(part.column(5)), -1)
                yield pa.RecordBatch.from_arrays([*part.columns[:5], pa.array(ball, pa.int64())], [*columns, "ball"])

    # only rows whose anchor is dense are looked at; the others are in no ball
    met = rows.join(leaders, ["dim", "anchor"], "left")
    kind = rows.schema["embedding"].dataType.simpleString()
    schema = f"dim int, embedding {kind}, node long, weight long, filters array<int>, ball long"
    near = met.where("leader is not null").select(*columns, F.col("leader.node").alias("lead"), F.col("leader.embedding").alias("other")).mapInArrow(run, schema)
    return near.unionByName(met.where("leader is null").select(*columns, F.lit(-1).cast("long").alias("ball")))


def _matrix(column: pa.Array) -> np.ndarray:
    return np.asarray(column.flatten()).reshape(len(column), -1)


def _filters(distinct: DataFrame, plans: dict[int, Plan | None]) -> DataFrame:
    """(dim, embedding, node, weight, filters) of every distinct vector; without a plan a dimension's vectors are in none."""
    # the anchor is the filter of the first code that a vector exceeds the most
    schema = f"anchor int, dim int, embedding {distinct.schema['embedding'].dataType.simpleString()}, node long, weight long, filters array<int>"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sizes = np.asarray(batch.column(0))
            for dim in np.unique(sizes).tolist():
                part = batch.filter(pa.array(sizes == dim))
                p = plans[dim]
                x = unit(_matrix(part.column(1)))
                found = filters(x, p) if p else [np.array([NONE])] * len(part)
                anchor = _anchors(x, p) if p else np.full(len(part), NONE)
                size = np.cumsum([0, *map(len, found)])
                ids = pa.ListArray.from_arrays(pa.array(size, pa.int32()), pa.array(np.concatenate(found), pa.int32()))
                yield pa.RecordBatch.from_arrays([pa.array(anchor, pa.int32()), *part.columns, ids], ["anchor", *part.schema.names, "filters"])

    return distinct.select("dim", "embedding", "node", "weight").mapInArrow(run, schema)


def close_pairs(within: bool, left: np.ndarray, x: np.ndarray, ball: np.ndarray, least: float) -> np.ndarray | None:
    """Which rows of a group are linked, other than by their ball; None if none are.

    ``left`` marks the rows of the first chunk; pairs are within it if ``within``, else between it and the other chunk.
    """
    if within:
        close = x @ x.T >= least
        np.fill_diagonal(close, False)
        if (ball >= 0).any():
            close &= (ball[:, None] != ball[None, :]) | (ball[:, None] < 0)
        return close if close.any() else None
    part = x[left] @ x[~left].T >= least
    if (ball >= 0).any():
        part &= (ball[left][:, None] != ball[~left][None, :]) | (ball[left][:, None] < 0)
    if not part.any():
        return None
    close = np.zeros((len(x), len(x)), dtype=bool)
    close[np.ix_(left, ~left)] = part
    return close | close.T


def group_links(close: np.ndarray, filters: list[np.ndarray], here: int, weight: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For one group: each row's linked weight among the pairs that belong here, and the least row of its linked part."""
    n = len(close)
    label = np.arange(n)
    counted = np.zeros(n, dtype=np.int64)
    # a pair belongs to the least filter that it shares
    size = np.array([np.searchsorted(f, here) for f in filters])
    earlier = np.concatenate([f[:k] for f, k in zip(filters, size, strict=True)]) if size.sum() else np.zeros(0, np.int64)
    if len(earlier):
        ids, place, often = np.unique(earlier, return_inverse=True, return_counts=True)
        use = np.flatnonzero(often > 1)
        if len(use):
            column = np.full(len(ids), -1)
            column[use] = np.arange(len(use))
            rows, cols = np.repeat(np.arange(n), size), column[place]
            seen = np.zeros((n, len(use)), dtype=np.float32)
            seen[rows[cols >= 0], cols[cols >= 0]] = 1
            counted = np.where(close & (seen @ seen.T == 0), weight[None, :], 0).sum(axis=1)
        else:
            counted = np.where(close, weight[None, :], 0).sum(axis=1)
    else:
        counted = np.where(close, weight[None, :], 0).sum(axis=1)
    while True:
        new = np.minimum(label, np.where(close, label[None, :], n).min(axis=1))
        new = new[new]
        if (new == label).all():
            return counted, label
        label = new


def _meet(rows: DataFrame, least: float) -> DataFrame:
    """(node, links, root) from the groups: linked weight counted there, and the first node of the row's linked part."""
    entry = rows.select("dim", "embedding", "node", "weight", "ball", "filters", F.explode("filters").alias("f"))
    size = entry.groupBy("dim", "f", "ball").agg(F.count("*").alias("n"))
    # the chunks of a filter: one if it is small, else those of its balls one after the other; a row for each filter and ball
    parts = size.groupBy("dim", "f").agg(F.sum("n").alias("n"), F.sort_array(F.collect_list(F.struct("ball", F.ceil(F.col("n") / CHUNK).cast("int").alias("k")))).alias("parts")).where("n > 1")
    small = F.col("n") <= CHUNK
    one = F.transform("parts", lambda p: F.struct(p["ball"].alias("ball"), F.lit(0).alias("a"), F.lit(1).alias("b")))
    upto = lambda i: F.aggregate(F.slice("parts", F.lit(1), i), F.lit(0), lambda s, p: s + p["k"])
    several = F.transform("parts", lambda p, i: F.struct(p["ball"].alias("ball"), upto(i).alias("a"), upto(i + 1).alias("b")))
    chunks = parts.select("dim", "f", small.alias("small"), F.when(small, 1).otherwise(upto(F.size("parts"))).alias("all"), F.explode(F.when(small, one).otherwise(several)).alias("p")).select("dim", "f", "small", "all", "p.*")
    sized = entry.join(chunks, ["dim", "f", "ball"]).withColumn("c", F.col("a") + F.pmod(F.xxhash64("embedding"), F.col("b") - F.col("a")).cast("int"))
    # the row's chunk with each chunk, itself included, but not with those of its own ball
    every = F.sequence(F.lit(0), F.col("all") - 1)
    other = sized.withColumn("o", F.explode(F.when(F.col("small") | (F.col("ball") < 0), every).otherwise(F.array_except(every, F.sequence(F.col("a"), F.col("b") - 1)))))
    grouped = other.select("dim", "f", F.least("c", "o").alias("i"), F.greatest("c", "o").alias("j"), "c", "node", "weight", "ball", "embedding", "filters")
    grouped = grouped.unionByName(_none_with_rest(rows).select(grouped.columns))
    keys = ["dim", "f", "i", "j"]

    def solve(part: pa.RecordBatch | pa.Table) -> pa.RecordBatch | None:
        if len(part) < 2:
            return None
        column = lambda name: c.combine_chunks() if isinstance(c := part.column(name), pa.ChunkedArray) else c
        i, j = part.column("i")[0].as_py(), part.column("j")[0].as_py()
        left = np.asarray(column("c")) == i
        x = unit(_matrix(column("embedding")))
        close = close_pairs(i == j, left, x, np.asarray(column("ball")), least)
        if close is None:
            return None
        # only linked rows go on, the first node first
        node = np.asarray(column("node"))
        rows = np.flatnonzero(close.any(axis=1))
        rows = rows[np.argsort(node[rows], kind="stable")]
        node, weight = node[rows], np.asarray(column("weight"))[rows]
        lists = column("filters")
        begin, ids = np.asarray(lists.offsets), np.asarray(lists.values)
        counted, label = group_links(close[np.ix_(rows, rows)], [ids[begin[k] : begin[k + 1]] for k in rows], part.column("f")[0].as_py(), weight)
        return pa.RecordBatch.from_arrays([pa.array(node), pa.array(counted), pa.array(node[label])], ["node", "links", "root"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        joined = lambda parts: parts[0] if len(parts) == 1 else pa.Table.from_batches(parts)
        last = None
        for batch in batches:
            if not len(batch):
                continue
            k = np.stack([np.asarray(batch.column(i)).astype(np.int64) for i in range(4)], axis=1)
            cut = [0, *(np.flatnonzero((k[1:] != k[:-1]).any(axis=1)) + 1).tolist(), len(k)]
            for a, b in zip(cut, cut[1:], strict=False):
                now = tuple(k[a])
                if now != last and held:
                    if (got := solve(joined(held))) is not None:
                        yield got
                    held = []
                held.append(batch.slice(a, b - a))
                last = now
        if held and (got := solve(joined(held))) is not None:
            yield got

    return grouped.repartition(*keys).sortWithinPartitions(*keys).mapInArrow(run, "node long, links long, root long")


def _none_with_rest(rows: DataFrame) -> DataFrame:
    """Groups of each chunk of vectors in no filter with each chunk of the others; among themselves they share ``NONE``."""
    none = F.get("filters", F.lit(0)) == NONE
    size = rows.groupBy("dim").agg(F.count_if(none).alias("n"), F.count_if(~none).alias("m")).where("n > 0 AND m > 0")
    chunks = lambda n: F.ceil(F.col(n) / CHUNK).cast("int")
    both = rows.join(F.broadcast(size), "dim").withColumn("f", F.lit(REST)).withColumn("n", chunks("n")).withColumn("m", chunks("m"))
    hashed = lambda k: F.pmod(F.xxhash64("embedding"), F.col(k)).cast("int")
    left = both.where(none).withColumn("i", hashed("n")).withColumn("c", F.col("i")).withColumn("j", F.explode(F.sequence(F.col("n"), F.expr("n + m - 1"))))
    right = both.where(~none).withColumn("j", F.col("n") + hashed("m")).withColumn("c", F.col("j")).withColumn("i", F.explode(F.sequence(F.lit(0), F.col("n") - 1)))
    return left.unionByName(right)


def near_duplicates(vectors: DataFrame, *, id_col: str = "vec_id", vector_col: str = "embedding", least: float = LEAST, cap: int = CAP, shared: int = SHARED) -> DataFrame:
    """One row a vector: vec_id, n_links, component_id, kept."""
    kind = "array<float>" if vectors.select(vector_col).schema[0].dataType == T.ArrayType(T.FloatType()) else "array<double>"
    rows = bounded_batches(vectors).select(F.col(id_col).cast("long").alias("vec_id"), F.col(vector_col).cast(kind).alias("embedding"))
    bad = lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf"))
    ok = F.col("vec_id").isNotNull() & F.col("embedding").isNotNull() & ~F.exists("embedding", bad) & F.exists("embedding", lambda x: x != 0)
    rows = rows.select("vec_id", "embedding", F.coalesce(ok, F.lit(False)).alias("ok"))
    # a single component has two directions only
    good = rows.where("ok").withColumn("embedding", F.when(F.size("embedding") == 1, F.transform("embedding", lambda x: F.signum(x).cast(kind[6:-1]))).otherwise(F.col("embedding")))
    distinct = materialize(good.groupBy("embedding").agg(F.min("vec_id").alias("node"), F.count("*").alias("weight")).withColumn("dim", F.size("embedding")), "vectors")
    sizes = distinct.groupBy("dim").agg(F.count("*").alias("n")).collect()  # one row a dimension
    plans = {r.dim: plan(r.n, least, cap, shared, r.dim) if r.n > CHUNK else None for r in sizes}
    placed = materialize(_with_balls(materialize(_filters(distinct, plans), "filters"), least), "balls")
    met = materialize(_meet(placed, least), "links")
    # members of a ball are linked with each other: counted by weight, joined by a star
    member = placed.where("ball >= 0").select("node", "weight", "ball")
    inner = member.join(member.groupBy("ball").agg(F.sum("weight").alias("w")), "ball").select("node", (F.col("w") - F.col("weight")).alias("links"))
    edges = met.select(F.col("node").alias("u"), F.col("root").alias("v")).unionByName(member.select(F.col("node").alias("u"), F.col("ball").alias("v")))
    found = connected_components(edges.where("u <> v").distinct())
    total = met.select("node", "links").unionByName(inner).groupBy("node").agg(F.sum("links").alias("links"))
    label = distinct.select("embedding", "node", "weight").join(total, "node", "left").join(found, "node", "left")
    label = label.select("embedding", (F.coalesce("links", F.lit(0)) + F.col("weight") - 1).alias("n_links"), F.coalesce("component", "node").alias("component_id"))
    out = good.select("vec_id", "embedding").join(label, "embedding").select("vec_id", "n_links", "component_id")
    rest = rows.where("not ok").select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"))
    return out.unionByName(rest).withColumn("kept", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(True)))


def op9_embedding_cap_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(read(spark, sf_dir, "embeddings"))
