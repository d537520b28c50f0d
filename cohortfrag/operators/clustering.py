"""Clustering of a term set around heads, so that every term is at least alpha-similar to its head.

Farthest-first splitting: one cluster with a first head; while some term is too far from its head, the farthest one becomes
a new head and pulls every term, of any cluster, that is at least as near to it as to its own head. Heads never move.
On path lengths the threshold is an integer radius, so no floating-point comparison decides anything.

Two engines give the same result: ``kernel`` runs all rounds in one Arrow task over compact level codes (for term sets up to
``KERNEL_TERMS``), ``dataframe`` keeps the state distributed and runs one aggregate a round.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import from_path_len, radius, tree_path_len
from ..functions.numbers import HEIGHT, ROOT, WIDTH
from ..sources import discard, materialize
from .similarity import build_table, nearest_heads, term_path_len

KERNEL_TERMS = 200_000
DECIMALS = 12
SCHEMA = "term string, head string, cluster_id int, path_len int, sim double"


def _grid(numbers: list[str], height: int) -> np.ndarray:
    """One row a number: codes of its prefixes by level, -1 below its depth."""
    out = np.full((len(numbers), height + 1), -1, dtype=np.int64)
    for k in range(height + 1):
        n = ROOT + WIDTH * k
        has = [i for i, x in enumerate(numbers) if len(x) >= n]
        _, code = np.unique(np.array([numbers[i][:n] for i in has], dtype=object).astype(str), return_inverse=True)
        out[has, k] = code
    return out


class TreeDistance:
    """Path lengths from one term to all, the least over positions; ``numbers`` holds each term's tree numbers."""

    def __init__(self, numbers: list[list[str]], height: int = HEIGHT):
        flat = [x for xs in numbers for x in xs]
        self.owner = np.repeat(np.arange(len(numbers)), [len(xs) for xs in numbers])
        self.grid = _grid(flat, height)
        self.depth = (self.grid >= 0).sum(axis=1)
        self.begin = np.concatenate([[0], np.cumsum([len(xs) for xs in numbers])])

    def __call__(self, i: int) -> np.ndarray:
        best = None
        for p in range(self.begin[i], self.begin[i + 1]):
            row = self.grid[p]
            common = ((self.grid == row) & (row >= 0)).sum(axis=1)
            length = self.depth + self.depth[p] - 2 * common
            best = length if best is None else np.minimum(best, length)
        return np.minimum.reduceat(best, self.begin[:-1])


def split(distance, terms: list[str], limit: int, *, first: int = 0, newest: bool = True, pick=None, max_clusters: int | None = None) -> tuple[np.ndarray, np.ndarray, list[int]]:
    """(cluster, path length, heads) for terms in ascending order; ``distance(i)`` gives the lengths from term i."""
    length = distance(first)
    cluster = np.zeros(len(terms), dtype=np.int64)
    heads = [first]
    while len(heads) < (max_clusters or len(terms) + 1):
        worst = int(length.max())
        if worst <= limit or worst == 0:
            break
        at = np.flatnonzero(length == worst)
        head = int(at[0] if pick is None else pick(at))
        new = distance(head)
        pull = new <= length if newest else new < length
        pull[heads] = False
        pull[head] = True
        cluster[pull], length[pull] = len(heads), new[pull]
        heads.append(head)
    return cluster, length, heads


def _kernel(positions: DataFrame, limit: int, height: int, first_head: str | None, newest: bool, rng_seed: int | None, max_clusters: int | None) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[str, list[str]] = {}
        for batch in batches:
            for term, number in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                held.setdefault(term, []).append(number)
        if not held:
            return
        terms = sorted(held, key=lambda t: t.encode())
        rng = np.random.default_rng(rng_seed)
        first = terms.index(first_head) if first_head is not None else int(rng.integers(len(terms))) if rng_seed is not None else 0
        pick = (lambda at: rng.choice(at)) if rng_seed is not None else None
        cluster, length, heads = split(TreeDistance([held[t] for t in terms], height), terms, limit, first=first, newest=newest, pick=pick, max_clusters=max_clusters)
        yield pa.RecordBatch.from_arrays(
            [pa.array(terms), pa.array([terms[heads[c]] for c in cluster]), pa.array(cluster.astype(np.int32)), pa.array(length.astype(np.int32)), pa.array(1.0 / (length + 1))], ["term", "head", "cluster_id", "path_len", "sim"]
        )

    return positions.select("term", "tree_number").coalesce(1).mapInArrow(run, SCHEMA)


def _to_head(numbers: Column, head: list[str], height: int) -> Column:
    return F.array_min(F.flatten(F.transform(numbers, lambda x: F.array(*(tree_path_len(x, F.lit(h), height) for h in head)))))


def _loop(positions: DataFrame, limit: int, height: int, first_head: str | None, newest: bool, max_clusters: int | None, rng_seed: int | None = None) -> DataFrame:
    """Distributed state; each round is one aggregate that brings one row to the driver, and a narrow update.

    With a seed, the first head and the choices among equally far terms follow a hash of seed, round and term.
    """
    order = lambda n: F.struct(F.xxhash64(F.lit(rng_seed), F.lit(n), "term"), F.col("term")) if rng_seed is not None else F.struct("term")
    state = kept = materialize(positions.groupBy("term").agg(F.collect_set("tree_number").alias("numbers")), "cluster-state")
    first = state.where(F.col("term") == first_head).first() if first_head is not None else state.agg(F.min_by(F.struct("term", "numbers"), order(0)).alias("x")).first().x
    if first is None:
        return state.sparkSession.createDataFrame([], SCHEMA)
    state = state.select("term", "numbers", F.lit(first.term).alias("head"), F.lit(0).alias("cluster_id"), _to_head(F.col("numbers"), first.numbers, height).alias("path_len"))
    rounds = 0
    while rounds + 1 < (max_clusters or 1 << 30):
        # the farthest term, the first in order among equals
        far = state.agg(F.max("path_len").alias("n"), F.min_by(F.struct("term", "numbers"), F.struct(-F.col("path_len"), order(rounds + 1))).alias("x")).first()
        if far.n <= limit or far.n == 0:
            break
        rounds += 1
        new = _to_head(F.col("numbers"), far.x.numbers, height)
        near = new <= F.col("path_len") if newest else new < F.col("path_len")
        pull = ((F.col("term") != F.col("head")) & near) | (F.col("term") == far.x.term)
        state = state.select("term", "numbers", F.when(pull, far.x.term).otherwise(F.col("head")).alias("head"), F.when(pull, rounds).otherwise(F.col("cluster_id")).alias("cluster_id"), F.when(pull, new).otherwise(F.col("path_len")).alias("path_len"))
        if rounds % 4 == 0:
            before, kept = kept, materialize(state, "cluster-state")
            state = kept
            discard(before)
    return state.select("term", "head", "cluster_id", "path_len", from_path_len("path_len").alias("sim"))


def farthest_first(positions: DataFrame, alpha: float, *, first_head: str | None = None, tie_rule: str = "newest", rng_seed: int | None = None, max_clusters: int | None = None, engine: str = "auto", height: int = HEIGHT) -> DataFrame:
    """(term, head, cluster_id, path_len, sim) for the terms of (term, tree_number); a term may have several numbers.

    ``tie_rule``: ``newest`` also pulls terms that are equally near to the new head, ``oldest`` only nearer ones. The first head is
    the smallest term, ``first_head``, or with ``rng_seed`` random, as are then the choices among equally far terms (each engine has its own).
    ``auto`` takes the kernel up to ``KERNEL_TERMS`` positions, which bounds what its one task holds, else the distributed loop.
    """
    if tie_rule not in ("newest", "oldest"):
        raise ValueError("tie_rule is newest or oldest")
    p = positions.where("term is not null and tree_number is not null").select("term", "tree_number").distinct()
    if engine == "auto":
        engine = "kernel" if p.limit(KERNEL_TERMS + 1).count() <= KERNEL_TERMS else "dataframe"
    if engine == "dataframe":
        return _loop(p, radius(alpha), height, first_head, tie_rule == "newest", max_clusters, rng_seed)
    return _kernel(p, radius(alpha), height, first_head, tie_rule == "newest", rng_seed, max_clusters)


def farthest_first_table(table: DataFrame, alpha: float, *, first_head: str | None = None, tie_rule: str = "newest", max_clusters: int | None = None) -> DataFrame:
    """The same on any stored similarity table (a, b, sim) with both directions: each round reads one head's rows only."""
    sims = table.select("a", "b", "sim")
    terms = sims.select(F.col("a").alias("term")).distinct()
    head = first_head if first_head is not None else terms.agg(F.min("term")).first()[0]
    if head is None:
        return table.sparkSession.createDataFrame([], "term string, head string, cluster_id int, sim double")
    row = lambda h: sims.where(F.col("a") == F.lit(h)).select(F.col("b").alias("term"), F.col("sim").alias("_new"))
    start = F.when(F.col("term") == F.lit(head), 1.0).otherwise(F.coalesce("_new", F.lit(0.0)))
    state = materialize(terms.join(row(head), "term", "left").select("term", F.lit(head).alias("head"), F.lit(0).alias("cluster_id"), start.alias("sim")), "cluster-state")
    rounds = 0
    while rounds + 1 < (max_clusters or 1 << 30):
        far = state.where("term <> head").agg(F.min("sim").alias("s"), F.min_by("term", F.struct("sim", "term")).alias("t")).first()
        if far.s is None or far.s >= alpha:
            break
        rounds += 1
        both = state.join(row(far.t), "term", "left")
        new = F.coalesce("_new", F.lit(0.0))
        near = new >= F.col("sim") if tie_rule == "newest" else new > F.col("sim")
        pull = ((F.col("term") != F.col("head")) & near) | (F.col("term") == F.lit(far.t))
        state = materialize(both.select("term", F.when(pull, F.lit(far.t)).otherwise(F.col("head")).alias("head"), F.when(pull, rounds).otherwise(F.col("cluster_id")).alias("cluster_id"), F.when(F.col("term") == F.lit(far.t), 1.0).when(pull, new).otherwise(F.col("sim")).alias("sim")), "cluster-state")
    return state


def farthest_first_vectors(vectors: DataFrame, alpha: float, *, id_col: str = "vec_id", vector_col: str = "embedding", engine: str = "auto") -> DataFrame:
    """(term, head, cluster_id, sim): the same on all vectors under scaled cosine; each round compares all with the new head only.

    A vector without a direction, or of another length, is similar to nothing else. Similarities count to ``DECIMALS`` decimals, so the
    order in which a product is summed decides nothing. Engines as in ``farthest_first``.
    """
    from ..functions import cosine_similarity

    v = vectors.select(F.col(id_col).cast("long").alias("term"), F.col(vector_col).cast("array<double>").alias("v")).where("term is not null")
    schema = "term long, head long, cluster_id int, sim double"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = sorted(((t, x or []) for b in batches for t, x in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True)), key=lambda x: x[0])
        if not held:
            return
        terms, size = np.array([t for t, _ in held]), np.array([len(x) for _, x in held])
        x = np.zeros((len(held), max(1, size.max())))
        for i, (_, y) in enumerate(held):
            x[i, : size[i]] = [np.nan if z is None else z for z in y]
        x[~np.isfinite(x).all(axis=1)] = 0
        norm = np.linalg.norm(x, axis=1)
        x /= np.where(norm > 0, norm, 1)[:, None]
        usable = norm > 0
        near = lambda i: np.where(usable & usable[i] & (size == size[i]), np.round((x @ x[i] + 1) / 2, DECIMALS), 0.0)
        sim, cluster, hs = near(0), np.zeros(len(terms), dtype=np.int32), [0]
        sim[0] = 1.0
        while True:
            least = sim.copy()
            least[hs] = np.inf
            far = int(least.argmin())
            if least[far] >= alpha:
                break
            new = near(far)
            pull = new >= sim
            pull[hs] = False
            pull[far] = True
            cluster[pull], sim[pull], sim[far] = len(hs), new[pull], 1.0
            hs.append(far)
            sim[hs] = 1.0
        yield pa.RecordBatch.from_arrays([pa.array(terms), pa.array(terms[hs][cluster]), pa.array(cluster), pa.array(sim)], ["term", "head", "cluster_id", "sim"])

    if engine == "kernel" or engine == "auto" and v.limit(KERNEL_TERMS + 1).count() <= KERNEL_TERMS:
        return v.coalesce(1).mapInArrow(run, schema)
    bad = F.exists("v", lambda z: z.isNull() | F.isnan(z) | (F.abs(z) == float("inf"))) | ~F.exists("v", lambda z: z != 0)
    state = materialize(v.withColumn("v", F.when(~bad, F.col("v"))), "vectors")
    first = state.agg(F.min_by(F.struct("term", "v"), "term").alias("x")).first().x
    if first is None:
        return state.sparkSession.createDataFrame([], schema)

    def to(h) -> Column:
        if h.v is None:
            return F.lit(0.0)
        return F.coalesce(F.when(F.size("v") == len(h.v), F.round(cosine_similarity(F.col("v"), F.array(*(F.lit(z) for z in h.v))), DECIMALS)), F.lit(0.0))

    state = materialize(state.select("term", "v", F.lit(first.term).alias("head"), F.lit(0).alias("cluster_id"), F.when(F.col("term") == first.term, 1.0).otherwise(to(first)).alias("sim")), "cluster-state")
    rounds = 0
    while True:
        far = state.where("term <> head").agg(F.min("sim").alias("s"), F.min_by(F.struct("term", "v"), F.struct("sim", "term")).alias("x")).first()
        if far.s is None or far.s >= alpha:
            return state.select("term", "head", "cluster_id", "sim")
        rounds += 1
        here, new = F.col("term") == far.x.term, to(far.x)
        pull = here | ((F.col("term") != F.col("head")) & (new >= F.col("sim")))
        state = materialize(state.select("term", "v", F.when(pull, far.x.term).otherwise(F.col("head")).alias("head"), F.when(pull, rounds).otherwise(F.col("cluster_id")).alias("cluster_id"), F.when(here, 1.0).when(pull, new).otherwise(F.col("sim")).alias("sim")), "cluster-state")


def heads(assignment: DataFrame) -> DataFrame:
    return assignment.select("cluster_id", "head").distinct()


def members(assignment: DataFrame) -> DataFrame:
    """(cluster_id, head, terms, n) in order of creation."""
    return assignment.groupBy("cluster_id", "head").agg(F.sort_array(F.collect_list("term")).alias("terms"), F.count("*").alias("n"))


def audit(assignment: DataFrame, positions: DataFrame, alpha: float, *, height: int = HEIGHT) -> DataFrame:
    """(check, violations): every term once, similar enough, no head nearer than its own, heads apart, heads at home.

    Terms and heads meet at common ancestors, so no check compares every term with every head.
    """
    r = radius(alpha)
    numbers = positions.groupBy("term").agg(F.collect_set("tree_number").alias("numbers"))
    at_home = assignment.where("term = head").select("term", "cluster_id").join(positions, "term")
    nearest = nearest_heads(positions, at_home.select("cluster_id", "tree_number")).select("term", F.col("path_len").alias("d"))
    own = term_path_len(positions, assignment.select("term", "head", "path_len").withColumnRenamed("path_len", "_said"), a="term", b="head", height=height)
    close = build_table(at_home.select("term", "tree_number"), at_home, min_sim=alpha) if r < 1 << 30 else None
    count = lambda df, name: df.agg(F.count("*").alias("violations")).select(F.lit(name).alias("check"), "violations")
    out = count(numbers.join(assignment, "term", "left_anti"), "not_covered")
    out = out.unionByName(count(assignment.groupBy("term").count().where("count > 1"), "assigned_twice"))
    out = out.unionByName(count(assignment.where(F.col("path_len") > r), "too_far"))
    out = out.unionByName(count(assignment.join(nearest, "term").where("d < path_len"), "nearer_head"))
    out = out.unionByName(count(own.where("path_len <> _said"), "wrong_length"))
    if close is not None:
        out = out.unionByName(count(close.where("a <> b"), "heads_too_near"))
    return out.unionByName(count(assignment.select("head").distinct().join(assignment.where("term = head").select("head"), "head", "left_anti"), "head_not_at_home"))


def insert_terms(assignment: DataFrame, old: DataFrame, new: DataFrame, alpha: float, *, rebalance: bool = False, height: int = HEIGHT) -> DataFrame:
    """``assignment`` with the terms of ``new`` (term, tree_number): to the nearest head if similar enough, else split off among
    themselves by farthest-first. ``rebalance`` also moves old terms to new heads that are nearer."""
    r = radius(alpha)
    fresh = new.join(assignment, "term", "left_anti").select("term", "tree_number")
    h = assignment.where("term = head").join(old.select("term", "tree_number"), "term").select("cluster_id", "tree_number")
    best = nearest_heads(fresh, h).drop("ties").join(heads(assignment), "cluster_id").select("term", "head", "cluster_id", "path_len")
    best = materialize(best, "nearest")
    taken = best.where(F.col("path_len") <= r)
    rest = farthest_first(fresh.join(taken, "term", "left_anti"), alpha, height=height)
    top = int(assignment.agg(F.coalesce(F.max("cluster_id"), F.lit(-1))).first()[0])
    split_off = rest.withColumn("cluster_id", F.col("cluster_id") + top + 1)
    base = assignment
    if rebalance:
        new_heads = split_off.where("term = head").join(new.select("term", "tree_number"), "term").select("cluster_id", "tree_number")
        near = nearest_heads(old.select("term", "tree_number"), new_heads).select("term", F.col("cluster_id").alias("_c"), F.col("path_len").alias("_d"))
        moved = assignment.where("term <> head").join(near, "term").where("_d < path_len").join(heads(split_off).select(F.col("cluster_id").alias("_c"), F.col("head").alias("_n")), "_c").select("term", "_n", "_c", "_d")
        base = assignment.join(moved, "term", "left").select("term", F.coalesce("_n", "head").alias("head"), F.coalesce("_c", "cluster_id").alias("cluster_id"), F.coalesce("_d", "path_len").cast("int").alias("path_len"))
    out = base.select("term", "head", "cluster_id", "path_len").unionByName(taken).unionByName(split_off.select("term", "head", "cluster_id", "path_len"))
    return out.withColumn("sim", from_path_len("path_len"))


def delete_terms(assignment: DataFrame, positions: DataFrame, gone: DataFrame, alpha: float, *, height: int = HEIGHT) -> DataFrame:
    """``assignment`` without the terms of ``gone``: members just leave; clusters that lose their head are split anew, each by itself."""
    left = assignment.join(gone.select("term").distinct(), "term", "left_anti")
    broken = materialize(assignment.where("term = head").join(gone.select("term").distinct(), "term", "left_semi").select("cluster_id"), "broken")
    keep = left.join(broken, "cluster_id", "left_anti").select("term", "head", "cluster_id", "path_len")
    loose = materialize(left.join(broken, "cluster_id").select("term", "cluster_id").join(positions.select("term", "tree_number"), "term"), "loose")
    # a cluster beyond what one task may hold is split by the distributed loop; there is at most one in so many terms
    large = [r.cluster_id for r in loose.groupBy("cluster_id").count().where(F.col("count") > KERNEL_TERMS).collect()]
    limit = radius(alpha)

    def run(key: tuple[pa.Scalar, ...], table: pa.Table) -> pa.Table:
        held: dict[str, list[str]] = {}
        for t, n in zip(table.column("term").to_pylist(), table.column("tree_number").to_pylist(), strict=True):
            held.setdefault(t, []).append(n)
        terms = sorted(held, key=lambda t: t.encode())
        cluster, length, hs = split(TreeDistance([held[t] for t in terms], height), terms, limit)
        old = pa.array([key[0].as_py()] * len(terms), pa.int32())
        return pa.table({"term": terms, "head": [terms[hs[c]] for c in cluster], "old": old, "part": cluster.astype(np.int32), "path_len": length.astype(np.int32)})

    again = loose.where(~F.col("cluster_id").isin(large)).groupBy("cluster_id").applyInArrow(run, "term string, head string, old int, part int, path_len int")
    for c in large:
        one = farthest_first(loose.where(F.col("cluster_id") == c), alpha, engine="dataframe", height=height)
        again = again.unionByName(one.select("term", "head", F.lit(c).alias("old"), F.col("cluster_id").alias("part"), "path_len"))
    again = materialize(again, "split-again")
    top = int(assignment.agg(F.coalesce(F.max("cluster_id"), F.lit(-1))).first()[0])
    parts = again.groupBy("old").agg(F.max("part").alias("n"))
    # the first part keeps the old id, the others get new ones after all that exist
    from pyspark.sql import Window

    shift = parts.withColumn("base", F.coalesce(F.sum("n").over(Window.orderBy("old").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)) + top)
    named = again.join(shift.select("old", "base"), "old").select("term", "head", F.when(F.col("part") == 0, F.col("old")).otherwise(F.col("base") + F.col("part")).cast("int").alias("cluster_id"), "path_len")
    return keep.unionByName(named).withColumn("sim", from_path_len("path_len"))


def subtree_cut(positions: DataFrame, level: int) -> DataFrame:
    """(term, cluster): terms under one node of a level are a cluster; shallower terms are their own."""
    return positions.select("term", F.substring("tree_number", 1, ROOT + WIDTH * level).alias("cluster")).distinct()


def label_groups(df: DataFrame, term: str, label: str) -> DataFrame:
    """(term, cluster): given labels as clusters; terms without a label are left out."""
    return df.where(F.col(term).isNotNull() & F.col(label).isNotNull()).select(F.col(term).alias("term"), F.col(label).alias("cluster")).distinct()


def threshold_components(pairs: DataFrame) -> DataFrame:
    """(term, cluster): single linkage on pairs (a, b) that are similar enough; the least term names the cluster.

    Labels spread along the pairs and jump to their label's label each round, until nothing changes.
    """
    both = materialize(pairs.select("a", "b").unionByName(pairs.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "pairs")
    label = materialize(both.select(F.col("a").alias("term")).distinct().withColumn("cluster", F.col("term")), "labels")
    while True:
        spread = both.join(label, both.b == label.term).groupBy("a").agg(F.min("cluster").alias("least"))
        new = label.join(spread, label.term == spread.a, "left").select("term", F.least("cluster", F.coalesce("least", "cluster")).alias("cluster"), F.col("cluster").alias("_old"))
        jump = new.select(F.col("term").alias("_t"), F.col("cluster").alias("_j"))
        new = materialize(new.join(jump, new.cluster == jump._t, "left").select("term", F.least("cluster", F.coalesce("_j", "cluster")).alias("cluster"), "_old"), "labels")
        if new.where("cluster <> _old").isEmpty():
            return new.select("term", "cluster")
        label = new.select("term", "cluster")


def brute_force_min_clusters(numbers: list[str], alpha: float, height: int = HEIGHT) -> int:
    """Least number of heads that cover at most 12 numbers; for tests of how far the splitting is from it."""
    if len(numbers) > 12:
        raise ValueError("brute force is for at most 12 terms")
    d = TreeDistance([[x] for x in numbers], height)
    near = np.array([d(i) <= radius(alpha) for i in range(len(numbers))])
    return next(k for k in range(len(numbers) + 1) if any(near[list(c)].any(axis=0).all() for c in combinations(range(len(numbers)), k)))
