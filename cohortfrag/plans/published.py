"""Published runtimes of the method and its default, and the same measures in rows read on the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators import costs
from ..sources import materialize, read_table

# Milliseconds. Columns: query, tuples, default, then the clustered layout with 100, 500, 1000, 2500 and 4798 terms.
# A default of 4000 is the cut-off, so speedups there are lower bounds.
RUNTIMES = """
1 20000 171.57 80.56 59.15 71.09 59.11 61.70
2 20000 269.27 112.30 58.30 170.10 121.51 102.83
3 20000 180.99 91.21 55.20 108.45 82.77 86.56
4 20000 108.41 113.47 56.56 89.41 76.68 64.20
5 20000 188.60 92.11 55.80 136.02 87.87 89.94
1 200000 424.51 148.24 196.29 135.11 107.74 125.16
2 200000 4000.00 199.12 157.96 146.65 382.47 327.74
3 200000 357.09 138.97 147.80 260.87 534.77 385.51
4 200000 1362.86 146.70 132.54 262.20 250.47 309.57
5 200000 4000.00 181.84 181.10 275.14 256.14 289.77
1 2000000 4000.00 1168.24 1314.28 1150.21 1257.63 1160.64
2 2000000 4000.00 2410.04 2009.41 2301.47 2391.26 2271.32
3 2000000 4000.00 1120.11 1350.73 1540.83 1747.32 1670.13
4 2000000 4000.00 1296.70 1396.45 1320.13 1520.87 1309.04
5 2000000 4000.00 2411.80 2566.07 2700.19 2619.55 2729.25
"""
TERMS = (100, 500, 1000, 2500, 4798)
CAP_MS = 4000.0


# Seconds before the first query with 200,000 tuples. Columns: terms, clustering, similarity table, batch load.
PREPARATION = """
500 0.96 8.21 88.57
1000 2.05 28.82 115.45
2500 13.60 109.00 162.48
4798 75.61 228.03 258.66
"""


def preparation() -> list[tuple[int, float, float, float]]:
    """(terms, clustering, table, load) in seconds."""
    return [(int(n), float(c), float(t), float(load)) for n, c, t, load in (line.split() for line in PREPARATION.split("\n") if line)]


def cells() -> list[tuple[int, int, int, float, float, bool]]:
    """(query, tuples, terms, ours_ms, default_ms, censored) of every measured cell."""
    out = []
    for line in RUNTIMES.split("\n"):
        if line:
            q, tuples, default, *ours = line.split()
            out += [(int(q), int(tuples), n, float(ms), float(default), float(default) >= CAP_MS) for n, ms in zip(TERMS, ours, strict=True)]
    return out


def runs(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(cells(), "query int, tuples int, terms int, ours_ms double, default_ms double, censored boolean")


#: A query on the given tables is cut when it has read so many fifths of all rows that are stored.
CUT_FIFTHS = 4


def rows_read(spark: SparkSession, folder: str) -> tuple[DataFrame, DataFrame]:
    """Rows of the layout by nations, clustered by region, for tables that grow by a year of orders at a time.

    A person is a customer with the nation as condition, itself as profile and its orders as therapy. The first table has (term, year,
    c, c2, t): the conditions of the term's region and of the next region, and the region's orders up to the year. The second has
    (year, conditions, profiles, therapies): the rows of the whole tables.
    """
    nation = read_table(spark, folder, "nation").select("n_nationkey", "n_name", "n_regionkey")
    customer = read_table(spark, folder, "customer").select("c_custkey", "c_nationkey")
    orders = read_table(spark, folder, "orders").where("o_orderdate is not null").select("o_custkey", F.year("o_orderdate").alias("y"))
    held = customer.join(F.broadcast(nation), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", F.col("n_regionkey").alias("r"))
    # a row a region, a row a year, a row for both
    region = materialize(held.groupBy("r").agg(F.count("*").alias("c")), "regions")
    by_year = materialize(orders.groupBy("y").agg(F.count("*").alias("n")), "years")
    both = materialize(held.join(orders, F.col("c_custkey") == F.col("o_custkey")).groupBy("r", "y").agg(F.count("*").alias("n")), "region-years")
    w = Window.orderBy("r")
    region = region.select("r", "c", F.coalesce(F.lead("c").over(w), F.first("c").over(w)).alias("c2"))
    years = by_year.select(F.col("y").alias("year"))
    upto = both.join(years, F.col("y") <= F.col("year")).groupBy("r", "year").agg(F.sum("n").alias("t"))
    ours = nation.join(region, F.col("n_regionkey") == F.col("r")).crossJoin(years).join(upto, ["r", "year"], "left").select(F.col("n_name").alias("term"), "year", "c", "c2", F.coalesce("t", F.lit(0)).alias("t"))
    whole = years.join(by_year, F.col("y") <= F.col("year")).groupBy("year").agg(F.sum("n").alias("therapies"))
    sizes = region.agg(F.coalesce(F.sum("c"), F.lit(0)).alias("conditions")).crossJoin(customer.agg(F.count("*").alias("profiles")))
    return ours, materialize(whole.crossJoin(sizes).select("year", "conditions", "profiles", "therapies"), "whole-tables")


def measured(spark: SparkSession, folder: str) -> DataFrame:
    """(query, year, term, ours_ms, default_ms, censored) in rows read on the given tables: the five queries for each nation and year.

    The default reads whole tables, one of conditions for each condition of the query.
    """
    ours, whole = rows_read(spark, folder)
    cut = whole.agg((F.max(F.col("conditions") + F.col("profiles") + F.col("therapies")) * CUT_FIFTHS / 5).cast("long").alias("cut"))
    c, c2, t, n, p, m = (F.col(x) for x in ("c", "c2", "t", "conditions", "profiles", "therapies"))
    # the second condition of query 2 is in the next region, that of query 5 in the same one
    cost = {1: (c + c, n + p), 2: (c + c2 + c, 2 * n + p), 3: (c + t, n + m), 4: (c + c + t, n + p + m), 5: (2 * c + t, 2 * n + m)}
    each = F.explode(F.array(*(F.struct(F.lit(q).alias("query"), a.alias("ours"), d.alias("whole")) for q, (a, d) in cost.items())))
    rows = ours.join(whole, "year").crossJoin(cut).select("term", "year", "cut", each.alias("q")).select("q.*", "term", "year", "cut")
    return rows.select("query", "year", "term", F.col("ours").cast("double").alias("ours_ms"), F.least("whole", "cut").cast("double").alias("default_ms"), (F.col("whole") >= F.col("cut")).alias("censored"))


def speedup_cube(spark: SparkSession, folder: str) -> DataFrame:
    """Mean savings in rows read over every combination of query, year and nation, with the number of lower bounds in each."""
    return costs.speedup_cube(measured(spark, folder), ["query", "year", "term"])


def speedups(spark: SparkSession, folder: str) -> DataFrame:
    return costs.speedup(measured(spark, folder)).select("query", "year", "term", F.round("speedup", 6).alias("speedup"), "lower_bound")


def break_even(spark: SparkSession, folder: str) -> DataFrame:
    """By year: queries after which the preparation has paid off, at the mean saving of the five queries over all nations, in rows.

    The preparation reads the conditions for their terms, makes the similarities of all pairs of terms, and reads and writes each table.
    """
    runs = measured(spark, folder).groupBy("year").agg((F.avg("default_ms") - F.avg("ours_ms")).alias("saved"), (F.count_distinct("term") * F.count_distinct("term")).alias("pairs"))
    _, whole = rows_read(spark, folder)
    setup = F.col("conditions") + F.col("pairs") + 2 * (F.col("conditions") + F.col("profiles") + F.col("therapies"))
    queries = F.when(F.col("saved") > 0, setup / F.col("saved")).otherwise(F.lit(float("inf")))
    return runs.join(whole, "year").select("year", setup.alias("setup_rows"), F.round("saved", 3).alias("saved_rows"), F.round(queries, 3).alias("queries"))


_RUNS = f"""WITH held AS (SELECT c_custkey, n_regionkey AS r FROM customer JOIN nation ON c_nationkey = n_nationkey),
dated AS (SELECT o_custkey, year(o_orderdate)::INTEGER AS y FROM orders WHERE o_orderdate IS NOT NULL),
region_rows AS (SELECT r, c, coalesce(lead(c) OVER (ORDER BY r), first_value(c) OVER (ORDER BY r)) AS c2 FROM (SELECT r, count(*) AS c FROM held GROUP BY r) z),
years AS (SELECT y, count(*) AS n FROM dated GROUP BY y),
placed AS MATERIALIZED (SELECT r, y, count(*) AS n FROM held JOIN dated ON c_custkey = o_custkey GROUP BY r, y),
whole AS MATERIALIZED (SELECT y AS year, (SELECT count(*) FROM held) AS conditions, (SELECT count(*) FROM customer) AS profiles, sum(n) OVER (ORDER BY y)::BIGINT AS therapies FROM years),
cost AS (SELECT n_name AS term, year, c, c2, coalesce((SELECT sum(p.n) FROM placed p WHERE p.r = n_regionkey AND p.y <= year), 0)::BIGINT AS t, conditions, profiles, therapies,
  (SELECT max(conditions + profiles + therapies) FROM whole) * {CUT_FIFTHS} // 5 AS cut FROM nation JOIN region_rows ON r = n_regionkey, whole),
asked AS (SELECT 1 AS query, term, year, cut, c + c AS ours, conditions + profiles AS full_rows FROM cost UNION ALL SELECT 2, term, year, cut, 2 * c + c2, 2 * conditions + profiles FROM cost
  UNION ALL SELECT 3, term, year, cut, c + t, conditions + therapies FROM cost UNION ALL SELECT 4, term, year, cut, 2 * c + t, conditions + profiles + therapies FROM cost
  UNION ALL SELECT 5, term, year, cut, 2 * c + t, 2 * conditions + therapies FROM cost),
runs AS (SELECT query, year, term, ours::DOUBLE AS ours, least(full_rows, cut)::DOUBLE AS theirs, full_rows >= cut AS censored FROM asked)
"""

QUERIES = {"speedup_cube": speedup_cube, "speedups": speedups, "break_even": break_even}
ORACLES = {
    "speedup_cube": _RUNS + "SELECT query, year, term, round(avg(theirs / ours), 6) AS mean_speedup, count(*) FILTER (WHERE censored) AS n_lower_bounds, count(*) AS n_cells FROM runs GROUP BY CUBE (query, year, term)",
    "speedups": _RUNS + "SELECT query, year, term, round(theirs / ours, 6) AS speedup, censored AS lower_bound FROM runs",
    "break_even": _RUNS + """SELECT year, setup_rows, round(saved, 3) AS saved_rows, round(CASE WHEN saved > 0 THEN setup_rows / saved ELSE 'Infinity'::DOUBLE END, 3) AS queries FROM (
  SELECT w.year, conditions + terms * terms + 2 * (conditions + profiles + therapies) AS setup_rows, saved FROM whole w JOIN (SELECT year, avg(theirs) - avg(ours) AS saved, count(DISTINCT term) AS terms FROM runs GROUP BY 1) m ON m.year = w.year) z""",
}
