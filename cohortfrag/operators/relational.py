"""Operators around the method that users of cohort data need and Spark has no single call for."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def as_of_join(left: DataFrame, right: DataFrame, *, by: str, left_time: str, right_time: str, values: list[str]) -> DataFrame:
    """``left`` with the values of the latest right row of the same key at or before its time, by one shuffle.

    Both sides are stacked and the last right row is carried forward in each key. Times that tie count as before;
    among right rows of one time the values that are largest in order win. ``left`` must not have columns of those names.
    """
    tag = F.struct(*[F.col(v) for v in values])
    a = left.select(F.col(by).alias("_k"), F.col(left_time).alias("_t"), F.lit(1).alias("_side"), F.struct(*left.columns).alias("_row"), F.lit(None).alias("_v"))
    b = right.select(F.col(by).alias("_k"), F.col(right_time).alias("_t"), F.lit(0).alias("_side"), F.lit(None).alias("_row"), tag.alias("_v"))
    w = Window.partitionBy("_k").orderBy("_t", "_side", "_v").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    stacked = a.unionByName(b).withColumn("_last", F.last("_v", ignorenulls=True).over(w)).where("_side = 1")
    return stacked.select("_row.*", *[F.col(f"_last.{v}").alias(v) for v in values])


def interval_join(left: DataFrame, right: DataFrame, *, by: str, left_time: str, right_time: str, seconds: int) -> DataFrame:
    """Pairs of rows of one key whose times are at most so many seconds apart, as an equi-join on time slots.

    A slot is as long as the interval, so each right row goes to its slot and its two neighbours and a pair meets once.
    """
    slot = lambda c: F.floor(F.unix_seconds(F.col(c).cast("timestamp")) / seconds)
    a = left.withColumn("_s", slot(left_time))
    b = right.select(*[F.col(c).alias(f"r_{c}") for c in right.columns]).withColumn("_s", F.explode(F.array(*(slot(f"r_{right_time}") + d for d in (-1, 0, 1)))))
    gap = F.abs(F.unix_micros(F.col(left_time).cast("timestamp")) - F.unix_micros(F.col(f"r_{right_time}").cast("timestamp")))
    return a.join(b, (F.col(by) == F.col(f"r_{by}")) & (a._s == b._s)).where(gap <= seconds * 1_000_000).drop("_s")


def range_join(points: DataFrame, ranges: DataFrame, *, value: str, low: str, high: str, width: float) -> DataFrame:
    """Points within [low, high] of ranges, by equi-join on bins of a width of about the ranges' length."""
    p = points.withColumn("_b", F.floor(F.col(value) / width))
    r = ranges.withColumn("_b", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor(F.col(high) / width))))
    return p.join(r, "_b").where((F.col(value) >= F.col(low)) & (F.col(value) <= F.col(high))).drop("_b")


def top_per_group(df: DataFrame, group: str, order: list[Column], k: int) -> DataFrame:
    """The first k rows of each group."""
    return df.withColumn("_n", F.row_number().over(Window.partitionBy(group).orderBy(*order))).where(F.col("_n") <= k).drop("_n")


def salted_aggregate(df: DataFrame, key: str, aggregates: dict[str, Column], merge: dict[str, Column], salts: int = 32) -> DataFrame:
    """Group in two steps, first by key and salt: no task has all rows of a hot key even for aggregates without a partial form."""
    first = df.withColumn("_salt", F.pmod(F.xxhash64(*df.columns), F.lit(salts))).groupBy(key, "_salt").agg(*[c.alias(n) for n, c in aggregates.items()])
    return first.groupBy(key).agg(*[c.alias(n) for n, c in merge.items()])


def histogram(df: DataFrame, column: str, width: float) -> DataFrame:
    return df.groupBy((F.floor(F.col(column) / width) * width).alias("low")).agg(F.count("*").alias("n"))


def hash_sample(df: DataFrame, key: str, share: float, seed: str = "") -> DataFrame:
    """Rows whose key's hash is in the given share: the same rows on every run and engine."""
    return df.where(F.conv(F.substring(F.md5(F.concat(F.lit(seed), F.col(key).cast("string"))), 1, 8), 16, 10).cast("long") < int(share * (1 << 32)))


def stratified_sample(df: DataFrame, key: str, stratum: str, shares: dict[str, float], seed: str = "") -> DataFrame:
    """Rows whose key's hash is in their stratum's share; strata without a share have none."""
    hashed = F.conv(F.substring(F.md5(F.concat(F.lit(seed), F.col(key).cast("string"))), 1, 8), 16, 10).cast("long")
    bound = reduce(lambda c, x: c.when(F.col(stratum) == x[0], int(x[1] * (1 << 32))), shares.items(), F.when(F.lit(False), 0)).otherwise(0)
    return df.where(hashed < bound)


def sessions(df: DataFrame, by: str, time: str, gap_seconds: int) -> DataFrame:
    """(key, begin, end, n) of runs of rows with gaps of at most so many seconds."""
    w = Window.partitionBy(by).orderBy(time)
    t = F.unix_micros(F.col(time).cast("timestamp"))
    marked = df.select(by, time, t.alias("_t")).withColumn("_new", (F.col("_t") - F.lag("_t").over(w) > gap_seconds * 1_000_000).cast("int"))
    numbered = marked.withColumn("_s", F.sum(F.coalesce("_new", F.lit(1))).over(w.rowsBetween(Window.unboundedPreceding, 0)))
    return numbered.groupBy(by, "_s").agg(F.min(time).alias("begin"), F.max(time).alias("end"), F.count("*").alias("n")).drop("_s")


def ancestors(df: DataFrame, number: str) -> DataFrame:
    """(…, ancestor, level): a row for each node on the path of a tree number."""
    from ..functions import path_numbers

    return df.select("*", F.posexplode(path_numbers(number)).alias("level", "ancestor"))
