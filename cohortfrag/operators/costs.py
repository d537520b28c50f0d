"""Measures of cost and of accuracy."""

from __future__ import annotations

import re
import statistics
import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import radius
from .answering import term_sims
from .layout import Dataset


def time_query(make: Callable[[], DataFrame], *, runs: int = 3, warm_up: int = 1) -> dict[str, float]:
    """Milliseconds of running all of a query without keeping its rows: mean, median and least of the runs."""
    took = []
    for k in range(runs + warm_up):
        begin = time.perf_counter()
        make().write.format("noop").mode("overwrite").save()
        if k >= warm_up:
            took.append((time.perf_counter() - begin) * 1000)
    return {"mean_ms": statistics.fmean(took), "median_ms": statistics.median(took), "min_ms": min(took)}


def time_stage(work: Callable[[], object]) -> tuple[object, float]:
    begin = time.perf_counter()
    out = work()
    return out, time.perf_counter() - begin


def censor(ms: float, cap: float) -> tuple[float, bool]:
    """A runtime cut at the cap, and whether it was."""
    return (min(ms, cap), ms >= cap)


def speedup(runs: DataFrame) -> DataFrame:
    """``runs`` (…, ours_ms, default_ms, censored) with the speedup; it is a lower bound where the default was cut."""
    return runs.withColumn("speedup", F.try_divide(F.col("default_ms"), F.col("ours_ms"))).withColumn("lower_bound", F.col("censored"))


def speedup_cube(runs: DataFrame, by: list[str]) -> DataFrame:
    """Mean speedups over every combination of the columns, with the number of lower bounds in each mean."""
    return speedup(runs).cube(*by).agg(F.round(F.avg("speedup"), 6).alias("mean_speedup"), F.sum(F.col("lower_bound").cast("int")).alias("n_lower_bounds"), F.count("*").alias("n_cells"))


def break_even(setup_s: float, default_ms: float, ours_ms: float) -> float:
    """Queries after which the preparation has paid off; infinite if nothing is saved."""
    saved = (default_ms - ours_ms) / 1000
    return setup_s / saved if saved > 0 else float("inf")


def plan_facts(df: DataFrame) -> dict[str, int | list[str]]:
    """Exchanges, partition filters and pushed filters of the physical plan."""
    text = df._jdf.queryExecution().executedPlan().toString()
    return {
        "exchanges": len(re.findall(r"(?<!Broadcast)(?<!Reused)Exchange (?:hash|range|round|Single)", text)), "broadcasts": len(re.findall(r"BroadcastExchange", text)),
        "partition_filters": re.findall(r"PartitionFilters: \[(.*?)\], ", text), "pushed_filters": re.findall(r"PushedFilters: \[(.*?)\], ", text),
    }


def files_read(df: DataFrame) -> int:
    """Distinct files behind the rows of a query on one stored table."""
    return df.select(F.input_file_name().alias("f")).distinct().count()


def copies(ds: Dataset, name: str) -> DataFrame:
    """Redundancy of a derived relation: rows over all fragments against rows of the base."""
    n = getattr(ds, name).agg(F.count("*").alias("stored"))
    return n.crossJoin(ds.base[name].agg(F.count("*").alias("base"))).select(F.lit(name).alias("relation"), "stored", "base", F.round(F.col("stored") / F.col("base"), 6).alias("redundancy"))


def skew(fragmented: DataFrame) -> DataFrame:
    """Fragments, rows, and the largest fragment and the deviation against the mean."""
    sizes = fragmented.groupBy("fragment_id").agg(F.count("*").alias("n"))
    return sizes.agg(F.count("*").alias("fragments"), F.sum("n").alias("rows"), F.round(F.max("n") / F.avg("n"), 6).alias("max_over_mean"), F.round(F.stddev_pop("n") / F.avg("n"), 6).alias("variation"))


def accuracy(ds: Dataset, term: str, fragment_ids: list[int]) -> DataFrame:
    """Precision and recall of the fragments' rows against the rows whose term is at least alpha-similar to ``term``."""
    near = term_sims(ds, term).select(F.col("_t").alias("term"), (F.col("path_len") <= radius(ds.alpha)).alias("near"))
    rows = ds.condition.join(near, "term")
    got = F.col("fragment_id").isin(fragment_ids)
    count = lambda c: F.sum(c.cast("int"))
    return rows.agg(count(got & F.col("near")).alias("hit"), count(got).alias("returned"), count(F.col("near")).alias("relevant"), count(got & (F.col("term") == F.lit(term))).alias("exact_hit"), count(F.col("term") == F.lit(term)).alias("exact")).select(
        F.lit(term).alias("term"), "hit", "returned", "relevant", F.round(F.try_divide("hit", "returned"), 6).alias("precision"), F.round(F.try_divide("hit", "relevant"), 6).alias("recall"), F.round(F.try_divide("exact_hit", "exact"), 6).alias("exact_recall")
    )


def all_accuracy(assignment: DataFrame, positions: DataFrame, alpha: float) -> DataFrame:
    """(term, hit, in_cluster, in_ball) for every active term: its cluster against its ball, by ancestors and not by all pairs."""
    from .similarity import build_table

    ball = build_table(positions, assignment, min_sim=alpha, symmetric_half=False).select(F.col("a").alias("term"), "b")
    own = assignment.select("term", "cluster_id")
    other = own.select(F.col("term").alias("b"), F.col("cluster_id").alias("c"))
    hits = ball.join(own, "term").join(other, "b").groupBy("term").agg(F.count("*").alias("in_ball"), F.sum((F.col("cluster_id") == F.col("c")).cast("int")).alias("hit"))
    size = own.groupBy("cluster_id").agg(F.count("*").alias("in_cluster"))
    return hits.join(own, "term").join(size, "cluster_id").select("term", "hit", "in_cluster", "in_ball")


def completeness(local: DataFrame, full: DataFrame) -> DataFrame:
    """Rows of local-only joins against all rows of the join."""
    return local.agg(F.count("*").alias("local_rows")).crossJoin(full.agg(F.count("*").alias("all_rows"))).select("local_rows", "all_rows", F.round(F.try_divide("local_rows", "all_rows"), 6).alias("completeness"))


def shipped_rows(a: DataFrame, b: DataFrame, on: str) -> DataFrame:
    """Rows of b that some site needs and does not have: (site, key) of a without a row of b there."""
    need = a.select(on, "site").distinct()
    have = b.select(on, F.col("site").alias("_at"))
    return need.join(have, on).where("site <> _at").agg(F.count("*").alias("shipped_rows"))


def quality(assignment: DataFrame) -> DataFrame:
    """Clusters, mean size, least and mean similarity to the head (heads themselves left out of the mean)."""
    return assignment.agg(
        F.count_distinct("cluster_id").alias("clusters"), F.count("*").alias("terms"), F.min("sim").alias("least_sim"), F.round(F.avg(F.when(F.col("term") != F.col("head"), F.col("sim"))), 6).alias("mean_sim")
    )


def bag_difference(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows that only one side has, counted with their multiplicity; both 0 if the answers are equal."""
    only_a = a.exceptAll(b).agg(F.count("*").alias("only_left"))
    return only_a.crossJoin(b.exceptAll(a).agg(F.count("*").alias("only_right")))


def run_with_cap(spark: SparkSession, make: Callable[[], DataFrame], cap_ms: float) -> tuple[float, bool]:
    """Run a query and cancel its jobs at the cap: (milliseconds, censored)."""
    import threading

    sc = spark.sparkContext
    group = f"capped-{time.time_ns()}"
    sc.setJobGroup(group, "capped run", interruptOnCancel=True)
    cut = threading.Event()

    def stop() -> None:
        cut.set()
        sc.cancelJobGroup(group)

    timer = threading.Timer(cap_ms / 1000, stop)
    begin = time.perf_counter()
    timer.start()
    try:
        make().write.format("noop").mode("overwrite").save()
        return (time.perf_counter() - begin) * 1000, False
    except Exception:
        if not cut.is_set():
            raise
        return cap_ms, True
    finally:
        timer.cancel()
        sc._jsc.clearJobGroup()
