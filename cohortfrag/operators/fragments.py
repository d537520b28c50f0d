"""Primary and derived horizontal fragmentation."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Fragment of rows whose value has no cluster, and of secondary rows that match no primary row.
CATCH_ALL = -1
#: Distinct terms of an assignment that are broadcast at most (about 100 bytes each); larger ones are joined by shuffle.
BROADCAST_TERMS = 2_000_000


def primary(df: DataFrame, attribute: str, assignment: DataFrame, *, unmapped: str = "keep") -> DataFrame:
    """``df`` with fragment_id, the cluster of the row's term: one pass, no shuffle of ``df``.

    Rows without a cluster go to fragment -1 (``keep``), are left out (``drop``), or raise an error when met (``fail``).
    """
    key = assignment.select(F.col("term").alias("_term"), F.col("cluster_id").alias("_cluster"))
    if key.count() <= BROADCAST_TERMS:
        key = F.broadcast(key)
    found = df.join(key, F.col(attribute) == F.col("_term"), "inner" if unmapped == "drop" else "left")
    missing = F.raise_error(F.concat(F.lit("no cluster for "), F.coalesce(F.col(attribute).cast("string"), F.lit("null")))).cast("int") if unmapped == "fail" else F.lit(CATCH_ALL)
    return found.select(*df.columns, F.coalesce("_cluster", missing).alias("fragment_id"))


def membership(fragmented: DataFrame, key: str) -> DataFrame:
    """Distinct (key, fragment_id): which fragments hold rows of a key."""
    return fragmented.where(F.col(key).isNotNull()).select(key, "fragment_id").distinct()


def derived(secondary: DataFrame, fragmented: DataFrame, key: str, *, orphan: str = "drop", secondary_key: str | None = None) -> DataFrame:
    """Each secondary row once for every fragment that holds its key: all semi-joins in one equi-join.

    Rows that match no primary row are left out (``drop``) or kept in fragment -1 (``keep``).
    """
    member = membership(fragmented, key).select(F.col(key).alias("_k"), F.col("fragment_id").alias("_f"))
    out = secondary.join(member, F.col(secondary_key or key) == F.col("_k"), "left" if orphan == "keep" else "inner")
    return out.select(*secondary.columns, F.coalesce("_f", F.lit(CATCH_ALL)).alias("fragment_id"))


def derived_membership(secondary: DataFrame, fragmented: DataFrame, key: str) -> DataFrame:
    """Secondary rows once, with the sorted array of their fragments: no copies, for layouts where copies would be many."""
    member = membership(fragmented, key).groupBy(F.col(key).alias("_k")).agg(F.sort_array(F.collect_set("fragment_id")).alias("fragments"))
    return secondary.join(member, F.col(key) == F.col("_k"), "left").select(*secondary.columns, F.coalesce("fragments", F.array().cast("array<int>")).alias("fragments"))


def derived_chain(fragmented: DataFrame, steps: list[tuple[DataFrame, str, str]]) -> list[DataFrame]:
    """Derive one relation after another: each step is (relation, its key, key in the relation before it)."""
    out, last = [], fragmented
    for relation, key, parent_key in steps:
        last = derived(relation, last, parent_key, secondary_key=key)
        out.append(last)
    return out


def modify(fragmented: DataFrame, derived_rows: DataFrame, secondary: DataFrame, assignment: DataFrame, *, key: str, attribute: str, deleted: DataFrame, inserted: DataFrame) -> tuple[DataFrame, DataFrame]:
    """A primary and a derived fragmentation after rows (key, attribute) were deleted and inserted; an update is one of each.

    Deleted rows go with all their repeats. Only keys that are touched get new copies of their secondary rows; the others' stay as
    they are stored. New values need a cluster first (see ``clustering.insert_terms``).
    """
    columns = fragmented.columns
    gone = deleted.select(F.col(key).alias("_k"), F.col(attribute).alias("_a")).distinct()
    left = fragmented.join(gone, F.col(key).eqNullSafe(F.col("_k")) & F.col(attribute).eqNullSafe(F.col("_a")), "left_anti")
    after = left.unionByName(primary(inserted, attribute, assignment).select(*columns))
    touched = deleted.select(key).unionByName(inserted.select(key)).distinct()
    again = derived(secondary.join(touched, key, "left_semi"), after.join(touched, key, "left_semi"), key)
    return after, derived_rows.join(touched, key, "left_anti").select(*derived_rows.columns).unionByName(again.select(*derived_rows.columns))


def reconstruct(fragmented: DataFrame, *, row_id: str | None = None) -> DataFrame:
    """The relation from its fragments; derived fragments give each row back once by their row id."""
    if row_id is not None:
        fragmented = fragmented.dropDuplicates([row_id])
    return fragmented.drop("fragment_id")


def audit(relation: DataFrame, fragmented: DataFrame, attribute: str) -> DataFrame:
    """(check, violations) of a primary fragmentation: complete, nothing added, one fragment for each value."""
    back = fragmented.select(*relation.columns)
    count = lambda df, name: df.agg(F.count("*").alias("violations")).select(F.lit(name).alias("check"), "violations")
    return (
        count(relation.exceptAll(back), "lost_rows")
        .unionByName(count(back.exceptAll(relation), "added_rows"))
        .unionByName(count(fragmented.groupBy(attribute).agg(F.countDistinct("fragment_id").alias("n")).where("n > 1"), "value_in_two_fragments"))
    )


def audit_derived(secondary: DataFrame, fragmented: DataFrame, derived_rows: DataFrame, key: str) -> DataFrame:
    """(check, violations): each fragment's keys find their secondary rows there, and nothing else is there.

    Fragment -1 is left out: it may hold orphans besides.
    """
    member = membership(fragmented, key).where(F.col("fragment_id") != CATCH_ALL)
    should = secondary.join(member, key).select(*secondary.columns, "fragment_id")
    have = derived_rows.where(F.col("fragment_id") != CATCH_ALL).select(*secondary.columns, "fragment_id")
    count = lambda df, name: df.agg(F.count("*").alias("violations")).select(F.lit(name).alias("check"), "violations")
    return count(should.exceptAll(have), "not_closed").unionByName(count(have.exceptAll(should), "too_many"))
