"""Placement of fragments on sites and stored layouts."""

from __future__ import annotations

import heapq
import time
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources import materialize
from ..sources.scratch import new_path
from . import clustering, fragments


def place(sizes: DataFrame, n_sites: int, *, policy: str = "modulo", replicas: int = 1) -> DataFrame:
    """(fragment_id, site, replica) for (fragment_id, n_rows).

    ``modulo`` takes the fragment number; ``balanced`` gives the largest fragments first to the least loaded site (one row
    a fragment comes to the driver). Replica k stands k sites further. Fragment -1 has site 0.
    """
    f = F.col("fragment_id")
    if policy == "modulo":
        first = sizes.select("fragment_id", F.when(f < 0, 0).otherwise(F.pmod(f, F.lit(n_sites))).cast("int").alias("site"))
    elif policy == "balanced":
        load = [(0, s) for s in range(n_sites)]
        chosen = []
        for row in sorted(sizes.select("fragment_id", "n_rows").collect(), key=lambda r: (-r.n_rows, r.fragment_id)):
            n, s = heapq.heappop(load)
            chosen.append((row.fragment_id, s))
            heapq.heappush(load, (n + row.n_rows, s))
        first = sizes.sparkSession.createDataFrame(chosen, "fragment_id int, site int")
    else:
        raise ValueError("policy is modulo or balanced")
    copies = first.withColumn("replica", F.explode(F.array(*map(F.lit, range(min(replicas, n_sites))))))
    return copies.select("fragment_id", F.pmod(F.col("site") + F.col("replica"), F.lit(n_sites)).cast("int").alias("site"), "replica")


#: Fragments up to which each is a directory; more are kept in files sorted by fragment, pruned by their statistics.
MAX_DIRECTORIES = 200
#: Rows of a fragment that one task writes to one file, about.
ROWS_PER_FILE = 4_000_000


def write(df: DataFrame, path: str, *, key: str, sizes: DataFrame | None = None, n_fragments: int | None = None, rows_per_file: int = ROWS_PER_FILE) -> DataFrame:
    """Store by fragment_id as a directory, spread by key inside large fragments; returns the stored table.

    ``sizes`` (fragment_id, n_rows) says how many files, and so tasks, a fragment takes; it is counted if it is not given. With more than
    ``MAX_DIRECTORIES`` fragments, range partitions by fragment and key, sorted: a few large files, not many small ones, and a
    large fragment goes over several ranges.
    """
    if sizes is None:
        sizes = df.groupBy("fragment_id").agg(F.count("*").alias("n_rows"))
    # at most a row for each directory comes to the driver
    known = sizes.where("fragment_id is not null").limit(MAX_DIRECTORIES + 1).collect()
    if max(len(known), n_fragments or 0) > MAX_DIRECTORIES:
        df.repartitionByRange("fragment_id", key).sortWithinPartitions("fragment_id", key).write.parquet(path)
        return df.sparkSession.read.schema(df.schema).parquet(path)
    files = {r.fragment_id: -(-r.n_rows // rows_per_file) for r in known}
    of = F.coalesce(F.element_at(F.create_map(*(F.lit(x) for pair in files.items() for x in pair)), F.col("fragment_id")), F.lit(1)) if files else F.lit(1)
    spread = F.pmod(F.xxhash64(key), of)
    # the number of tasks follows the number of files, not the session's default
    df.repartition(max(1, sum(files.values())), "fragment_id", spread).sortWithinPartitions("fragment_id", key).write.partitionBy("fragment_id").parquet(path)
    schema = df.select(*[c for c in df.columns if c != "fragment_id"], "fragment_id").schema
    return df.sparkSession.read.schema(schema).parquet(path)


def write_bucketed(df: DataFrame, table: str, *, key: str, buckets: int) -> DataFrame:
    """Store as a catalogue table by fragment directory and key buckets: equal buckets join on the key without a shuffle."""
    df.repartition(buckets, key).write.partitionBy("fragment_id").bucketBy(buckets, key).sortBy(key).mode("overwrite").saveAsTable(table)
    return df.sparkSession.table(table)


def cache_placed(df: DataFrame, placement: DataFrame, n_sites: int) -> DataFrame:
    """In-memory layout: every row in the partition whose number is its fragment's site."""
    site = placement.where("replica = 0").select("fragment_id", "site")  # one row a fragment
    return df.join(site, "fragment_id").repartitionById(n_sites, F.col("site")).persist()


#: Terms whose clusters the driver keeps, so that a query finds its fragment without a job; about 100 bytes each.
ROUTE_TERMS = 200_000


@dataclass
class Dataset:
    """A fragmented primary relation with its derived relations, the clustering, and the taxonomy positions."""

    condition: DataFrame  # person_id, term, fragment_id
    profile: DataFrame
    therapy: DataFrame
    assignment: DataFrame
    positions: DataFrame
    alpha: float
    base: dict[str, DataFrame]
    report: dict[str, float]
    #: secondaries are stored once, with the array of their fragments, in place of copies
    membership: bool = False

    def __post_init__(self):
        rows = self.assignment.select("cluster_id", "head").distinct().collect()  # one row a cluster
        self.heads = {r.cluster_id: r.head for r in rows}
        few = self.assignment.select("term", "cluster_id").limit(ROUTE_TERMS + 1).collect()
        self.route = {r.term: r.cluster_id for r in few} if len(few) <= ROUTE_TERMS else None
        self.single_position = self.positions.groupBy("term").agg(F.count_distinct("tree_number").alias("n")).where("n > 1").isEmpty()

    def cluster_of(self, term: str) -> int | None:
        """The cluster that holds a term, if it is in the active domain."""
        if self.route is not None:
            return self.route.get(term)
        own = self.assignment.where(F.col("term") == F.lit(term)).select("cluster_id").first()
        return own.cluster_id if own is not None else None


def load(spark: SparkSession, base: dict[str, DataFrame], positions: DataFrame, alpha: float, *, key: str = "person_id", store: bool = True, copies_budget: float = 100.0, membership: bool | None = None, **clustering_options) -> Dataset:
    """Cluster the active terms of ``condition``, fragment it, derive ``profile`` and ``therapy``, and store all three.

    The report has the seconds of each step and how many copies of the secondary rows the derived fragments need. Above
    ``copies_budget`` (or with ``membership=True``) secondaries are stored once with the array of their fragments, before any copy is
    written; answers read them by that array then.
    """
    report, begin = {}, time.perf_counter()
    active = materialize(base["condition"].select("term").where("term is not null").distinct(), "terms")
    assignment = materialize(clustering.farthest_first(positions.join(active, "term", "left_semi"), alpha, **clustering_options), "assignment")
    report["clustering_s"] = time.perf_counter() - begin
    begin = time.perf_counter()
    condition = fragments.primary(base["condition"], "term", assignment)
    member = materialize(fragments.membership(condition, key), "membership")
    keys = member.agg(F.count("*").alias("m"), F.count_distinct(key).alias("k")).first()
    report["copies_per_key"] = keys.m / max(1, keys.k)
    if membership is None:
        membership = report["copies_per_key"] > copies_budget
    out = {"condition": condition}
    for name in ("profile", "therapy"):
        out[name] = fragments.derived_membership(base[name], member, key) if membership else fragments.derived(base[name], member, key)
    if store:
        for name, df in out.items():
            path = new_path(spark, f"layout-{name}")
            if membership and name != "condition":
                df.repartitionByRange(key).sortWithinPartitions(key).write.parquet(path)
                out[name] = spark.read.schema(df.schema).parquet(path)
            else:
                out[name] = write(df, path, key=key)
    report["load_s"] = time.perf_counter() - begin
    return Dataset(out["condition"], out["profile"], out["therapy"], assignment, positions, alpha, base, report, membership)
