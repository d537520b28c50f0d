"""Queries of the findings on tables larger than the given ones, against their SQL."""

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from cohortfrag.operators import costs
from cohortfrag.plans import published

FOLDER = "/root/testdata/sf0.001"


def against_sql(spark, name, folder, tables):
    """(rows, rows that only one side has) of a query and its SQL on the tables of a folder."""
    con = duckdb.connect()
    for t in tables:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet(['{folder}/{t}.parquet'])")
    df = entry.queries()[name](spark, str(folder))
    df.write.parquet(str(folder / f"got-{name}"))
    columns = ", ".join(f'"{c}"' for c in df.columns)
    con.execute(f"CREATE TABLE want AS SELECT {columns} FROM ({entry.oracle_sql()[name]}) z")
    con.execute(f"CREATE TABLE got AS SELECT {columns} FROM '{folder}/got-{name}/*.parquet'")
    n = con.execute("SELECT count(*) FROM got").fetchone()[0]
    return n, con.execute("SELECT count(*) FROM ((SELECT * FROM got EXCEPT ALL SELECT * FROM want) UNION ALL (SELECT * FROM want EXCEPT ALL SELECT * FROM got)) z").fetchone()[0]


@pytest.fixture()
def customers(tmp_path):
    """A folder with 50,000 customers of two nations, 40,000 of them in one."""
    con = duckdb.connect()
    for t in ("region", "nation"):
        con.execute(f"COPY (SELECT * FROM '{FOLDER}/{t}.parquet') TO '{tmp_path}/{t}.parquet' (FORMAT parquet)")
    con.execute(f"""COPY (SELECT i AS c_custkey, 'Customer#' || lpad((i * 7919 % 50000)::VARCHAR, 9, '0') AS c_name, (CASE WHEN i < 40000 THEN 3 ELSE 8 END)::INTEGER AS c_nationkey, 1.0::DOUBLE AS c_acctbal, 'BUILDING' AS c_mktsegment
      FROM range(50000) r(i)) TO '{tmp_path}/customer.parquet' (FORMAT parquet)""")
    return tmp_path


@pytest.mark.parametrize("name", ["customer_levels", "customer_children"])
def test_levels_past_the_letters(spark, customers, name):
    """More customers than a level holds with letters from A to Z: over the whole level, and under one parent."""
    assert against_sql(spark, name, customers, ["region", "nation", "customer"]) == (50_000, 0)


def test_wide_level_codes(spark):
    from cohortfrag.functions import level_code
    from cohortfrag.functions.numbers import MOST, WIDEST
    from cohortfrag.plans.experiments import _WIDE

    values = [0, 1, 999, 1000, MOST, MOST + 1, 249_799, 249_800, 900_000, 5_000_000, WIDEST - 1, WIDEST]
    rows = spark.createDataFrame([(v,) for v in values], "v long").select("v", level_code("v", WIDEST).alias("c")).orderBy("v").collect()
    codes = [r.c for r in rows]
    assert codes == [duckdb.execute(f"SELECT {_WIDE.format(f'{v}::BIGINT')}").fetchone()[0] for v in values]
    assert codes == sorted(codes, key=str.encode) and len(set(codes)) == len(codes) and all(len(c) == 4 for c in codes)
    assert [r.n for r in spark.createDataFrame([(c,) for c in codes], "c string").select(F.length("c").alias("n")).collect()] == [4] * len(codes)
    for wrong in (WIDEST + 1, -1):
        with pytest.raises(Exception, match="a level holds numbers"):
            spark.range(1).select(level_code(F.lit(wrong), WIDEST)).collect()


def test_lateral_of_repeated_customers(spark, tmp_path):
    """Keys that several customer rows have, in one nation and in two, with and without orders of one price."""
    con = duckdb.connect()
    con.execute(f"""COPY (SELECT c_custkey % 40 AS c_custkey, c_name, (CASE WHEN c_custkey % 3 = 0 THEN 4 ELSE 3 END)::INTEGER AS c_nationkey, c_acctbal, c_mktsegment
      FROM '{FOLDER}/customer.parquet') TO '{tmp_path}/customer.parquet' (FORMAT parquet)""")
    con.execute(f"COPY (SELECT * REPLACE (o_custkey % 60 AS o_custkey, floor(o_totalprice / 100000) * 100000 AS o_totalprice) FROM '{FOLDER}/orders.parquet') TO '{tmp_path}/orders.parquet' (FORMAT parquet)")
    n, differ = against_sql(spark, "lateral_top", tmp_path, ["customer", "orders"])
    assert n > 40 and differ == 0


def test_lateral_rows_are_numbered_in_order(spark):
    """The row number has the order itself: what was sorted before a shuffle does not stay sorted where several executors send rows."""
    plan = entry.queries()["lateral_top"](spark, FOLDER)._jdf.queryExecution().optimizedPlan().toString()
    numbers = [x for x in plan.splitlines() if "windowspecdefinition(" in x]
    assert numbers and all("o_totalprice" in x.split("windowspecdefinition(")[1].split("specifiedwindowframe")[0] for x in numbers)


@pytest.fixture()
def five_customers(spark, tmp_path):
    """Two nations of one region with three customers, one of another with two, and one without any; orders of two years."""
    rows = {
        "nation": ([(0, "A", 0), (1, "B", 0), (2, "C", 1), (3, "D", 2)], "n_nationkey int, n_name string, n_regionkey int"),
        "customer": ([(0, 0), (1, 0), (2, 1), (3, 2), (4, 2)], "c_custkey long, c_nationkey int"),
        "orders": ([(0, 0, "1995-03-01"), (1, 3, "1996-01-01"), (2, 3, "1996-12-31"), (3, 0, None)], "o_orderkey long, o_custkey long, o_orderdate string"),
    }
    for name, (data, schema) in rows.items():
        df = spark.createDataFrame(data, schema)
        df = df.withColumn("o_orderdate", F.to_timestamp_ntz("o_orderdate", F.lit("yyyy-MM-dd"))) if name == "orders" else df
        df.write.parquet(str(tmp_path / f"{name}.parquet"))
    return str(tmp_path)


def test_break_even_is_of_the_given_tables(spark, five_customers):
    rows = {r.year: r for r in published.break_even(spark, five_customers).collect()}
    # terms are read, three nations make nine pairs, and all rows are read and written
    assert {y: r.setup_rows for y, r in rows.items()} == {1995: 5 + 9 + 2 * 11, 1996: 5 + 9 + 2 * 13}
    # cut at 10 of 13 rows; A and B read 6, 8, 4, 7, 7 and C reads 4, 7, 2, 4, 4 in 1995
    saved = (10 + 10 + 6 + 10 + 10) / 5 - (2 * (6 + 8 + 4 + 7 + 7) + 4 + 7 + 2 + 4 + 4) / 15
    assert rows[1995].saved_rows == round(saved, 3) and rows[1995].queries == round(36 / saved, 3)


def test_speedup_cube_is_of_the_given_tables(spark, five_customers):
    rows = {(r["query"], r.year, r.term): r for r in published.speedup_cube(spark, five_customers).collect()}
    assert rows[None, None, None].n_cells == 5 * 2 * 3 and rows[None, 1995, None].n_lower_bounds == 3 * 4
    assert rows[3, 1995, None].mean_speedup == round((2 * 6 / 4 + 6 / 2) / 3, 6) and rows[3, None, "C"].mean_speedup == round((6 / 2 + 8 / 4) / 2, 6)


def test_speedups_are_of_the_given_tables(spark, five_customers):
    rows = {(r["query"], r.year, r.term): (r.speedup, r.lower_bound) for r in published.speedups(spark, five_customers).collect()}
    assert len(rows) == 30 and rows[1, 1995, "A"] == (round(10 / 6, 6), True) and rows[2, 1996, "B"] == (1.25, True)
    assert rows[3, 1995, "A"] == (1.5, False) and rows[3, 1996, "C"] == (2.0, False) and rows[4, 1995, "C"] == (2.5, True)


def test_published_preparation_pays_off():
    """The published preparation of 200,000 tuples against the mean saving of its five queries."""
    steps = {terms: sum(s) for terms, *s in published.preparation()}
    cells = [(ours, default) for _, tuples, n, ours, default, _ in published.cells() if tuples == 200_000 and n == 500]
    ours, default = (sum(x) / len(cells) for x in zip(*cells, strict=True))
    assert round(steps[500], 2) == 97.74 and 50 < costs.break_even(steps[500], default, ours) < 60
