"""Similarity-based answers: find the fragment of the most similar head, drop the condition on the attribute, stay in it."""

from __future__ import annotations

import hashlib
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import from_path_len, radius, tree_path_len
from ..functions.numbers import HEIGHT
from .layout import Dataset
from .similarity import nearest_heads

KEY = "person_id"


@dataclass(frozen=True)
class CohortQuery:
    """A conjunctive select-join query: terms of each condition alias, the secondaries joined on the person, and what is returned.

    ``similar`` has one entry an alias of the condition; several terms of an alias are alternatives. ``residual`` holds other
    predicates by alias as SQL text. ``secondaries`` names profile and therapy.
    """

    similar: dict[str, tuple[str, ...]]
    secondaries: tuple[str, ...] = ()
    select: tuple[str, ...] = ()
    residual: dict[str, tuple[str, ...]] = field(default_factory=dict)
    distinct_pairs: bool = False


def _numbers(ds: Dataset, terms: tuple[str, ...]) -> list[str]:
    """Tree numbers of all the terms; a term without one is refused."""
    rows = ds.positions.where(F.col("term").isin(list(terms))).select("term", "tree_number").distinct().collect()
    if missing := set(terms) - {r.term for r in rows}:
        raise ValueError(f"{sorted(missing)[0]} is not in the taxonomy")
    return sorted({r.tree_number for r in rows})


def _nearest(number: Column | str, to: list[str], height: int) -> Column:
    lens = [tree_path_len(number, F.lit(n), height) for n in to]
    return F.least(*lens) if len(lens) > 1 else lens[0]


def head_lengths(ds: Dataset, term: str, height: int = HEIGHT) -> DataFrame:
    """(cluster_id, head, path_len, sim) of one term to every head; the term need not be in the active domain."""
    to = _nearest("tree_number", _numbers(ds, (term,)), height)
    heads = ds.assignment.select("cluster_id", F.col("head").alias("term")).distinct().join(ds.positions, "term")
    return heads.groupBy("cluster_id", F.col("term").alias("head")).agg(F.min(to).alias("path_len")).withColumn("sim", from_path_len("path_len"))


def drawn(seed: int, term: str, n: int) -> int:
    """A draw below n that follows from seed and term only."""
    return int(hashlib.md5(f"{seed}/{term}".encode()).hexdigest()[:8], 16) % n


def locate(ds: Dataset, term: str, *, tie_policy: str = "own", rng_seed: int = 0) -> list[int]:
    """Fragments that answer for a term. ``own``: its own cluster if it is in the active domain, else the first best; ``first``:
    the first best head; ``random``: one of the best heads, by seed; ``union``: all of them."""
    if tie_policy not in ("own", "first", "random", "union"):
        raise ValueError("tie_policy is own, first, random or union")
    if tie_policy == "own" and (own := ds.cluster_of(term)) is not None:
        return [own]
    best = [(r.path_len, r.cluster_id) for r in head_lengths(ds, term).select("cluster_id", "path_len").collect()]  # one row a cluster
    least = min(best)[0]
    ids = sorted(c for n, c in best if n == least)
    if tie_policy == "union":
        return ids
    return [ids[drawn(rng_seed, term, len(ids))]] if tie_policy == "random" else ids[:1]


def _ball(ds: Dataset, term: str) -> list[int]:
    """Fragments that can hold a term at least alpha-similar to ``term``.

    On a tree these are the ones whose heads are within twice the radius. Where terms have several positions path lengths are no
    metric and that bound does not hold, so the near terms themselves are looked up and their clusters taken.
    """
    r = radius(ds.alpha)
    if ds.single_position:
        rows = head_lengths(ds, term).where(F.col("path_len") <= 2 * r)
    else:
        rows = term_sims(ds, term).where(F.col("path_len") <= r).join(ds.assignment.select(F.col("term").alias("_t"), "cluster_id"), "_t")
    return sorted(x.cluster_id for x in rows.select("cluster_id").distinct().collect())


def _conditions(ds: Dataset, q: CohortQuery, pick) -> dict[str, DataFrame]:
    """Each alias's rows: columns alias_term and the person, with residual predicates kept."""
    out = {}
    for alias, terms in q.similar.items():
        rows = pick(alias, terms)
        for text in q.residual.get(alias, ()):
            rows = rows.where(text)
        out[alias] = rows.select(KEY, F.col("term").alias(f"{alias}_term"))
    return out


def _joined(q: CohortQuery, conditions: dict[str, DataFrame], secondaries: dict[str, DataFrame]) -> DataFrame:
    """Join everything on the person only, so that equal buckets or partitions of it are used as they are."""
    parts = list(conditions.values())
    out = parts[0]
    for other in parts[1:]:
        out = out.join(other, KEY)
    if q.distinct_pairs and len(parts) > 1:
        names = [f"{a}_term" for a in q.similar]
        out = out.where(F.col(names[0]) != F.col(names[1]))
    for name in q.secondaries:
        rows = secondaries[name]
        for text in q.residual.get(name, ()):
            rows = rows.where(text)
        out = out.join(rows, KEY)
    return out.select(*(q.select or out.columns))


def _in_fragments(ds: Dataset, name: str, ids: list[int], owner: DataFrame | None) -> DataFrame:
    """A secondary's rows for the persons of some fragments, each once.

    Stored as copies, the fragments' directories are read; of several, a person's rows come from the first that has the person
    (``owner``), as each has all of them. Stored once with its fragments, rows are kept by that array.
    """
    rows = getattr(ds, name)
    if ds.membership:
        return rows.where(F.arrays_overlap("fragments", F.array(*map(F.lit, ids)))).drop("fragments")
    rows = rows.where(F.col("fragment_id").isin(ids))
    return rows.drop("fragment_id") if owner is None else rows.join(owner, [KEY, "fragment_id"], "left_semi").drop("fragment_id")


def answer(ds: Dataset, q: CohortQuery, *, tie_policy: str = "own", rng_seed: int = 0, scope: str = "cluster", rank: bool = False, min_sim: float | None = None, limit: int | None = None) -> DataFrame:
    """The related rows of a query. Every input is filtered to literal fragments, so directories are pruned.

    Secondaries come from the fragments of the first condition: its persons' rows are all there. ``scope="ball"`` reads every
    fragment that can hold an alpha-similar term. ``rank`` adds ``sim``, the greatest similarity of the first condition's row to any of its
    terms, and orders by it; ``min_sim`` keeps the rows that are that similar. ``limit`` rows are returned at most, the first ones if ranked.
    """
    if scope not in ("cluster", "ball"):
        raise ValueError("scope is cluster or ball")
    at = {alias: sorted({f for t in terms for f in (_ball(ds, t) if scope == "ball" else locate(ds, t, tie_policy=tie_policy, rng_seed=rng_seed))}) for alias, terms in q.similar.items()}
    conditions = _conditions(ds, q, lambda alias, terms: ds.condition.where(F.col("fragment_id").isin(at[alias])))
    alias, terms = next(iter(q.similar.items()))
    first = at[alias]
    owner = None
    if len(first) > 1 and not ds.membership:
        owner = ds.condition.where(F.col("fragment_id").isin(first)).groupBy(KEY).agg(F.min("fragment_id").alias("fragment_id"))
    local = {name: _in_fragments(ds, name, first, owner) for name in q.secondaries}
    if not rank and min_sim is None:
        out = _joined(q, conditions, local)
        return out if limit is None else out.limit(limit)
    base = CohortQuery(q.similar, q.secondaries, (), q.residual, q.distinct_pairs)
    sims = term_sims(ds, *terms)
    out = _joined(base, conditions, local).join(F.broadcast(sims) if ds.route is not None else sims, F.col(f"{alias}_term") == F.col("_t"))
    if min_sim is not None:
        out = out.where(F.col("path_len") <= radius(min_sim))
    out = out.select(*(q.select or [c for c in out.columns if c not in ("_t", "path_len", "sim")]), "sim")
    if rank:
        out = out.orderBy(F.desc("sim"), *[c for c in out.columns if c != "sim"])
    return out if limit is None else out.limit(limit)


def term_sims(ds: Dataset, *terms: str, height: int = HEIGHT) -> DataFrame:
    """(_t, path_len, sim) of every active term to the nearest of some terms."""
    least = _nearest("tree_number", _numbers(ds, terms), height)
    active = ds.assignment.select("term").join(ds.positions, "term")
    return active.groupBy(F.col("term").alias("_t")).agg(F.min(least).alias("path_len")).withColumn("sim", from_path_len("path_len"))


def similar_people(ds: Dataset, person_id: int, k: int = 10) -> DataFrame:
    """The k people who share the most fragments with a person: (person_id, shared); ties to the smaller id."""
    own = ds.condition.where(F.col(KEY) == F.lit(person_id)).select("fragment_id").distinct()
    ids = [r.fragment_id for r in own.collect()]  # a person's fragments are few
    near = ds.condition.where(F.col("fragment_id").isin(ids) & (F.col(KEY) != F.lit(person_id)))
    return near.groupBy(KEY).agg(F.count_distinct("fragment_id").alias("shared")).orderBy(F.desc("shared"), KEY).limit(k)


def local_join(a: DataFrame, b: DataFrame, on: Column | str, *, local_only: bool = True) -> DataFrame:
    """Join of placed relations (with ``site``): sites see only their own rows, or, if asked, all rows."""
    if not local_only:
        return a.join(b.drop("site"), on)
    return a.join(b, [on, "site"])


def explain_rewrite(ds: Dataset, q: CohortQuery, *, tie_policy: str = "own") -> dict:
    """What an answer will read: fragments and heads by alias, and the SQL that is run in place of the original."""
    at = {alias: sorted({f for t in terms for f in locate(ds, t, tie_policy=tie_policy)}) for alias, terms in q.similar.items()}
    first = next(iter(at))
    sources = [f"(SELECT * FROM condition WHERE fragment_id IN ({', '.join(map(str, fs))})) {a}" for a, fs in at.items()]
    sources += [f"(SELECT * FROM {n} WHERE fragment_id IN ({', '.join(map(str, at[first]))})) {n}" for n in q.secondaries]
    names = [*q.similar, *q.secondaries]
    on = [f"{names[0]}.{KEY} = {n}.{KEY}" for n in names[1:]]
    keep = [t for texts in q.residual.values() for t in texts]
    sql = f"SELECT {', '.join(q.select) or '*'} FROM {', '.join(sources)}" + (f" WHERE {' AND '.join(on + keep)}" if on or keep else "")
    return {"fragments": at, "heads": {a: [ds.heads.get(f) for f in fs] for a, fs in at.items()}, "sql": sql}


def locate_all(positions: DataFrame, assignment: DataFrame) -> DataFrame:
    """(term, cluster_id, path_len, ties) for every term of the taxonomy: its first best head and how many heads tie."""
    heads = assignment.select("cluster_id", F.col("head").alias("term")).distinct().join(positions, "term")
    return nearest_heads(positions, heads.select("cluster_id", "tree_number"))
