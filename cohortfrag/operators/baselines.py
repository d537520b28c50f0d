"""What the clustered layout is compared with: other layouts, and other ways to answer."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import radius
from .answering import CohortQuery, _conditions, _joined, term_sims
from .layout import Dataset

#: Terms up to which a widened condition is an IN list; longer ones become a semi-join.
IN_LIST = 200


def hash_layout(tables: dict[str, DataFrame], n_parts: int, key: str = "person_id") -> dict[str, DataFrame]:
    """All tables by hash of the person: joins on it stay in place."""
    return {name: df.repartition(n_parts, key) for name, df in tables.items()}


def round_robin_layout(tables: dict[str, DataFrame], n_parts: int) -> dict[str, DataFrame]:
    """All tables dealt out in turn: every join has to shuffle."""
    return {name: df.repartition(n_parts) for name, df in tables.items()}


def with_site(df: DataFrame, n_sites: int, key: str | None = "person_id") -> DataFrame:
    """``df`` with the site of its row: by hash of a key, or (without one) by a hash of the whole row, for a deal in turn."""
    by = [F.col(key)] if key else [F.col(c) for c in df.columns]
    return df.withColumn("site", F.pmod(F.xxhash64(*by), F.lit(n_sites)).cast("int"))


def cluster_terms(ds: Dataset, terms: tuple[str, ...]) -> DataFrame:
    """(term) of the clusters that hold the given terms."""
    ids = sorted({c for t in terms if (c := ds.cluster_of(t)) is not None})
    return ds.assignment.where(F.col("cluster_id").isin(ids)).select("term")


def _base(ds: Dataset, q: CohortQuery, pick, tables: dict[str, DataFrame] | None = None) -> DataFrame:
    tables = tables or ds.base
    return _joined(q, _conditions(ds, q, lambda a, t: pick(tables["condition"], a, t)), {n: tables[n] for n in q.secondaries})


def answer_in_list(ds: Dataset, q: CohortQuery, tables: dict[str, DataFrame] | None = None) -> DataFrame:
    """The condition widened to all terms of the term's cluster, over all partitions of any layout."""

    def pick(rows: DataFrame, alias: str, terms: tuple[str, ...]) -> DataFrame:
        wide = cluster_terms(ds, terms)
        few = [r.term for r in wide.limit(IN_LIST + 1).collect()]
        # a long list is a semi-join with the cluster's part of the assignment; the engine broadcasts it if it is small
        return rows.where(F.col("term").isin(few)) if len(few) <= IN_LIST else rows.join(wide, "term", "left_semi")

    return _base(ds, q, pick, tables)


def answer_exact(ds: Dataset, q: CohortQuery) -> DataFrame:
    return _base(ds, q, lambda rows, alias, terms: rows.where(F.col("term").isin(list(terms))))


def answer_ball(ds: Dataset, q: CohortQuery) -> DataFrame:
    """Every row whose term is at least alpha-similar, without clusters: the truth that a fragment approximates."""

    def pick(rows: DataFrame, alias: str, terms: tuple[str, ...]) -> DataFrame:
        near = term_sims(ds, *terms).where(F.col("path_len") <= radius(ds.alpha)).select(F.col("_t").alias("term"))
        return rows.join(near, "term", "left_semi")

    return _base(ds, q, pick)


def median_tree_layout(df: DataFrame, attributes: list[str], depth: int) -> DataFrame:
    """``df`` with ``leaf``: halves at the exact median of an attribute, each half again at the median of the next one.

    One aggregate for each level gives the medians of all blocks of that level; rows equal to a median go left.
    """
    out = df.withColumn("leaf", F.lit(0).cast("long"))
    for level in range(depth):
        column = attributes[level % len(attributes)]
        cut = out.groupBy("leaf").agg(F.percentile(F.col(column).cast("double"), F.lit(0.5)).alias("_cut"))
        out = out.join(F.broadcast(cut), "leaf").withColumn("leaf", F.col("leaf") * 2 + F.when(F.col(column) > F.col("_cut"), 1).otherwise(0)).drop("_cut")
    return out


def median_tree_blocks(laid: DataFrame, attribute: str, low: float, high: float) -> DataFrame:
    """(leaf, n_rows) of the blocks that a range condition cannot skip by their least and largest values."""
    ranges = laid.groupBy("leaf").agg(F.count("*").alias("n_rows"), F.min(attribute).alias("lo"), F.max(attribute).alias("hi"))
    return ranges.where((F.col("hi") >= low) & (F.col("lo") <= high)).select("leaf", "n_rows")


def by_hash(key: str) -> Column:
    return F.xxhash64(key)


def by_value(key: str) -> Column:
    """An integer key itself, for partitions by its remainder."""
    return F.col(key).cast("long")


def reference_layout(root: DataFrame, root_key: str, chain: list[tuple[DataFrame, str, str]], n_parts: int, *, by: Callable[[str], Column] = by_hash) -> list[DataFrame]:
    """Root by hash of its key (``part``); each relation follows the rows that it references, once for each partition that they are in.

    A chain step is (relation, its column, the column of the relation before it).
    """
    part = F.pmod(by(root_key), F.lit(n_parts)).cast("int")
    out = [root.withColumn("part", part)]
    for relation, column, before in chain:
        where = out[-1].select(F.col(before).alias("_k"), F.col("part").alias("_p")).distinct()
        out.append(relation.join(where, F.col(column) == F.col("_k")).select(*relation.columns, F.col("_p").alias("part")))
    return out


def single_key_chain(relations: list[tuple[DataFrame, str]], n_sites: int, *, by: Callable[[str], Column] = by_hash) -> list[DataFrame]:
    """Each relation on sites by its one affinity key: a chain over different keys cannot all be local."""
    return [df.withColumn("site", F.pmod(by(key), F.lit(n_sites)).cast("int")) for df, key in relations]

