"""Queries over the engine's surroundings: formats, kinds of joins and aggregates, windows, variants, streams, samples and user functions."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupStateTimeout

from ..functions import cosine_similarity
from ..operators import relational, taxonomy
from ..sources import read_table
from ..sources.scratch import new_path
from .oracles import _GEO, _with


def formats_round_trip(spark: SparkSession, folder: str) -> DataFrame:
    """Suppliers written in each format and read again with the declared schema."""
    rows = read_table(spark, folder, "supplier")
    root, out = new_path(spark, "formats"), None
    for fmt in ("parquet", "orc", "json", "csv"):
        rows.write.format(fmt).save(f"{root}/supplier.{fmt}")
        one = read_table(spark, root, "supplier", fmt).agg(F.count("*").alias("n"), F.round(F.sum("s_acctbal"), 2).alias("balance")).select(F.lit(fmt).alias("format"), "*")
        out = one if out is None else out.unionByName(one)
    rows.select(F.to_json(F.struct("s_suppkey", "s_acctbal"))).write.text(f"{root}/lines")
    line = F.from_json("value", "s_suppkey long, s_acctbal double")
    text = spark.read.text(f"{root}/lines").select(line.alias("r")).agg(F.count("r").alias("n"), F.round(F.sum("r.s_acctbal"), 2).alias("balance"))
    return out.unionByName(text.select(F.lit("text").alias("format"), "*"))


def join_kinds(spark: SparkSession, folder: str) -> DataFrame:
    """Rows of each kind of join between some customers and some orders."""
    c = read_table(spark, folder, "customer").where("c_custkey % 3 <> 0").select("c_custkey", F.when(F.col("c_custkey") % 5 != 0, F.col("c_nationkey")).alias("nation"))
    o = read_table(spark, folder, "orders").where("o_orderkey % 2 = 0").select("o_custkey", "o_orderkey", F.when(F.col("o_custkey") % 5 != 0, F.col("o_custkey") % 25).alias("region"))
    on = F.col("c_custkey") == F.col("o_custkey")
    out = None
    for kind in ("inner", "left", "right", "full", "left_semi", "left_anti"):
        one = c.join(o, on, kind).agg(F.count("*").alias("n")).select(F.lit(kind).alias("kind"), "n")
        out = one if out is None else out.unionByName(one)
    safe = c.select("nation").distinct().join(o.select("region").distinct(), F.col("nation").eqNullSafe(F.col("region"))).agg(F.count("*").alias("n"))
    return out.unionByName(safe.select(F.lit("null_safe").alias("kind"), "n"))


def lateral_top(spark: SparkSession, folder: str) -> DataFrame:
    """The two dearest orders of each customer key of one nation, by a lateral subquery; a key that several rows have is asked for once.

    Its orders count once for each of those rows, as in a join that is numbered by key. They are numbered before the subquery picks them: of
    an ORDER BY with LIMIT in a lateral subquery Spark makes a row number without an order, over rows that were sorted before a shuffle.
    """
    read_table(spark, folder, "orders").createOrReplaceTempView("lateral_orders")
    read_table(spark, folder, "customer").createOrReplaceTempView("lateral_customers")
    text = """WITH held AS (SELECT c_custkey AS k FROM lateral_customers WHERE c_nationkey = :nation),
      numbered AS (SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM lateral_orders JOIN held ON o_custkey = k)
      SELECT asked.k AS c_custkey, o_orderkey FROM (SELECT DISTINCT k FROM held) asked, LATERAL (SELECT o_orderkey FROM numbered WHERE o_custkey = asked.k AND r <= 2)"""
    return spark.sql(text, args={"nation": 3})


def status_pivot(spark: SparkSession, folder: str) -> DataFrame:
    orders = read_table(spark, folder, "orders")
    return orders.groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count(F.lit(1))).fillna(0)


def price_percentiles(spark: SparkSession, folder: str) -> DataFrame:
    """Exact quartiles, with sketches that must be near them."""
    p = F.col("o_totalprice")
    exact = F.percentile(p, F.array(*map(F.lit, (0.25, 0.5, 0.75))))
    near = F.abs(F.percentile_approx(p, 0.5, 1000) / exact[1] - 1) < 0.05
    few = F.abs(F.approx_count_distinct("o_custkey", 0.02) / F.count_distinct("o_custkey") - 1) < 0.1
    return read_table(spark, folder, "orders").groupBy("o_orderstatus").agg(F.round(exact[0], 4).alias("q1"), F.round(exact[1], 4).alias("median"), F.round(exact[2], 4).alias("q3"), near.alias("sketch_near"), few.alias("count_near"), F.count_if(p > 100_000).alias("dear"))


def window_kinds(spark: SparkSession, folder: str) -> DataFrame:
    c = read_table(spark, folder, "customer").where("c_nationkey < 4").select("c_custkey", "c_nationkey", "c_acctbal")
    w = Window.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey")
    return c.select("c_custkey", F.ntile(4).over(w).alias("quartile"), F.round(F.percent_rank().over(w), 6).alias("rank"), F.lag("c_custkey").over(w).alias("before"), F.round(F.sum("c_acctbal").over(w.rowsBetween(-2, 0)), 2).alias("last_three"))


def event_variants(spark: SparkSession, folder: str) -> DataFrame:
    """The same field by path, by schema and from a variant."""
    e = read_table(spark, folder, "events").select("event_id", "props")
    v = e.select("event_id", F.get_json_object("props", "$.k").cast("int").alias("by_path"), F.from_json("props", "k int")["k"].alias("by_schema"), F.try_variant_get(F.try_parse_json("props"), "$.k", "int").alias("by_variant"))
    return v.groupBy("by_path", "by_schema", "by_variant").agg(F.count("*").alias("n"))


def grouping_sets(spark: SparkSession, folder: str) -> DataFrame:
    read_table(spark, folder, "orders").createOrReplaceTempView("grouped_orders")
    read_table(spark, folder, "customer").createOrReplaceTempView("grouped_customers")
    return spark.sql("""
      WITH big AS (SELECT * FROM grouped_orders o WHERE o_totalprice > (SELECT avg(o_totalprice) FROM grouped_orders) AND EXISTS (SELECT 1 FROM grouped_customers c WHERE c.c_custkey = o.o_custkey))
      SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM big WHERE o_custkey IN (SELECT c_custkey FROM grouped_customers WHERE c_acctbal > 0)
      GROUP BY GROUPING SETS ((o_orderstatus, o_orderpriority), (o_orderstatus), ()) HAVING count(*) > 1""")


def recursive_ancestors(spark: SparkSession, folder: str) -> DataFrame:
    """Ancestors by walking parent edges in a recursive statement."""
    taxonomy.parent_edges(taxonomy.geo_tree(spark, folder), attach_root=False).createOrReplaceTempView("geo_edges")
    return spark.sql("""
      WITH RECURSIVE up AS (SELECT child AS node, parent AS ancestor, 1 AS hops FROM geo_edges
        UNION ALL SELECT up.node, e.parent, up.hops + 1 FROM up JOIN geo_edges e ON e.child = up.ancestor)
      SELECT node, ancestor, hops FROM up""")


def set_operations(spark: SparkSession, folder: str) -> DataFrame:
    """Rows of each operation on two bags of customer ids."""
    o = read_table(spark, folder, "orders")
    a, b = o.where("o_orderkey % 2 = 0").select("o_custkey"), o.where("o_orderkey % 3 = 0").select("o_custkey")
    made = {"union_all": a.union(b), "union": a.union(b).distinct(), "intersect": a.intersect(b), "intersect_all": a.intersectAll(b), "except": a.subtract(b), "except_all": a.exceptAll(b)}
    out = None
    for name, df in made.items():
        one = df.agg(F.count("*").alias("n")).select(F.lit(name).alias("operation"), "n")
        out = one if out is None else out.unionByName(one)
    return out


def order_months(spark: SparkSession, folder: str) -> DataFrame:
    o = read_table(spark, folder, "orders")
    month = F.date_trunc("month", "o_orderdate")
    return o.groupBy(F.date_format(month, "yyyy-MM").alias("month")).agg(F.count("*").alias("n"), F.sum(F.datediff(F.last_day(month), F.to_date("o_orderdate"))).cast("long").alias("days_left"), F.min(F.date_format(F.add_months(month, 3), "yyyy-MM")).alias("quarter_on"))


def session_counts(spark: SparkSession, folder: str) -> DataFrame:
    """The engine's own session windows: a gap of an hour ends a session."""
    e = read_table(spark, folder, "events").select("user_id", F.col("ts").cast("timestamp").alias("ts"))
    s = e.groupBy("user_id", F.session_window("ts", "1 hour").alias("w")).agg(F.count("*").alias("n"))
    return s.groupBy("user_id").agg(F.count("*").alias("n_sessions"), F.max("n").alias("longest"))


def _event_stream(spark: SparkSession, folder: str, kind: str | None = None, twice: bool = False) -> DataFrame:
    rows = read_table(spark, folder, "events").select("event_id", "user_id", "event_type", F.col("ts").cast("timestamp").alias("ts"))
    rows = rows.where(F.col("event_type") == kind) if kind else rows
    path = new_path(spark, "event-files")
    (rows.unionByName(rows) if twice else rows).repartition(2).write.parquet(path)
    return spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 2).parquet(path)


def _drained(df: DataFrame, mode: str, label: str) -> DataFrame:
    """All that a stream over what is there writes, each batch to a folder of its own."""
    spark, out = df.sparkSession, new_path(df.sparkSession, label)

    def put(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={batch_id}")

    df.writeStream.outputMode(mode).foreachBatch(put).option("checkpointLocation", f"{out}-state").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(f"{', '.join(f'{n} {t}' for n, t in df.dtypes)}, batch int").parquet(out)


def stream_interval_join(spark: SparkSession, folder: str) -> DataFrame:
    """Errors with the clicks of the user in the half hour before, two streams with watermarks."""
    a = _event_stream(spark, folder, "error").select(F.col("event_id"), F.col("user_id").alias("u"), F.col("ts").alias("t")).withWatermark("t", "400 days")
    b = _event_stream(spark, folder, "click").select(F.col("event_id").alias("click_id"), F.col("user_id").alias("v"), F.col("ts").alias("s")).withWatermark("s", "400 days")
    met = a.join(b, F.expr("u = v AND s <= t AND s >= t - interval 30 minutes"))
    return _drained(met.select("event_id", "click_id"), "append", "stream-join").select("event_id", "click_id")


def stream_distinct(spark: SparkSession, folder: str) -> DataFrame:
    """Every event arrives twice and is counted once."""
    seen = _event_stream(spark, folder, twice=True).withWatermark("ts", "400 days").dropDuplicatesWithinWatermark(["event_id"])
    return _drained(seen.select("event_id", "event_type"), "append", "stream-distinct").groupBy("event_type").agg(F.count("*").alias("n"))


def _count_state(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
    n = (state.get[0] if state.exists else 0) + sum(len(x) for x in batches)
    state.update((n,))
    yield pd.DataFrame({"event_type": [key[0]], "n": [n]})


def stream_state(spark: SparkSession, folder: str) -> DataFrame:
    """Running counts by type, kept by a function of our own; the largest is the last."""
    counts = _event_stream(spark, folder).groupBy("event_type").applyInPandasWithState(_count_state, "event_type string, n long", "n long", "update", GroupStateTimeout.NoTimeout)
    return _drained(counts, "update", "stream-state").groupBy("event_type").agg(F.max("n").alias("n"))


def stratified_sample(spark: SparkSession, folder: str) -> DataFrame:
    """A share of each status by hash of the key: the same rows on every run."""
    return relational.stratified_sample(read_table(spark, folder, "orders"), "o_orderkey", "o_orderstatus", {"F": 0.1, "O": 0.25}).select("o_orderkey", "o_orderstatus")


def _scaled_cosine(a: pd.Series, b: pd.Series) -> pd.Series:
    import numpy as np

    if not len(a):
        return pd.Series([], dtype="float64")
    x, y = np.stack(a.to_list()).astype("float64"), np.stack(b.to_list()).astype("float64")
    return pd.Series(((x * y).sum(axis=1) / np.linalg.norm(x, axis=1) / np.linalg.norm(y, axis=1) + 1) / 2)


def similarity_function(spark: SparkSession, folder: str) -> DataFrame:
    """Any similarity as a vectorised function of one's own, next to the built-in expression."""
    v = read_table(spark, folder, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("v"))
    one = v.where("vec_id = 0").select(F.col("v").alias("w"))
    own = F.pandas_udf(_scaled_cosine, "double")
    return v.join(F.broadcast(one)).select("vec_id", F.round(own("v", "w"), 6).alias("own"), F.round(cosine_similarity(F.col("v"), F.col("w")), 6).alias("built_in"))


def _middle(x: pd.Series) -> float:
    return float(x.median())


def group_function(spark: SparkSession, folder: str) -> DataFrame:
    """A grouped aggregate of one's own."""
    own = F.pandas_udf(_middle, "double")
    return read_table(spark, folder, "orders").groupBy("o_orderpriority").agg(F.round(own("o_totalprice"), 4).alias("median"))


class _Ancestors:
    def eval(self, number: str):
        for k in range(3, len(number) + 1, 4):
            yield (k - 3) // 4, number[:k]


def table_function(spark: SparkSession, folder: str) -> DataFrame:
    """Ancestors of tree numbers by a table function of one's own; ``relational.ancestors`` is the built-in way."""
    spark.udtf.register("ancestors_of", F.udtf(_Ancestors, returnType="level int, ancestor string"))
    taxonomy.geo_tree(spark, folder).createOrReplaceTempView("geo_numbers")
    return spark.sql("SELECT term, level, ancestor FROM geo_numbers, LATERAL ancestors_of(tree_number)")


QUERIES = {
    "formats_round_trip": formats_round_trip, "join_kinds": join_kinds, "lateral_top": lateral_top, "status_pivot": status_pivot, "price_percentiles": price_percentiles, "window_kinds": window_kinds,
    "event_variants": event_variants, "grouping_sets": grouping_sets, "recursive_ancestors": recursive_ancestors, "set_operations": set_operations, "order_months": order_months,
    "session_counts": session_counts, "stream_interval_join": stream_interval_join, "stream_distinct": stream_distinct, "stream_state": stream_state, "stratified_sample": stratified_sample,
    "similarity_function": similarity_function, "group_function": group_function, "table_function": table_function,
}

_JOINED = """c AS (SELECT c_custkey, CASE WHEN c_custkey % 5 <> 0 THEN c_nationkey END AS nation FROM customer WHERE c_custkey % 3 <> 0),
o AS (SELECT o_custkey, o_orderkey, CASE WHEN o_custkey % 5 <> 0 THEN o_custkey % 25 END AS region FROM orders WHERE o_orderkey % 2 = 0)"""
_BAGS = "a AS (SELECT o_custkey FROM orders WHERE o_orderkey % 2 = 0), b AS (SELECT o_custkey FROM orders WHERE o_orderkey % 3 = 0)"
_OPERATIONS = {"union_all": "UNION ALL", "union": "UNION", "intersect": "INTERSECT", "intersect_all": "INTERSECT ALL", "except": "EXCEPT", "except_all": "EXCEPT ALL"}
_COSINE = "round((list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]) + 1) / 2, 6)"

ORACLES = {
    "formats_round_trip": " UNION ALL ".join(f"SELECT '{f}' AS format, count(*) AS n, round(sum(s_acctbal), 2) AS balance FROM supplier" for f in ("parquet", "orc", "json", "csv", "text")),
    "join_kinds": f"WITH {_JOINED} " + " UNION ALL ".join(f"SELECT '{k}' AS kind, count(*) AS n FROM c {j} JOIN o ON c_custkey = o_custkey" for k, j in (("inner", "INNER"), ("left", "LEFT"), ("right", "RIGHT"), ("full", "FULL"), ("left_semi", "SEMI"), ("left_anti", "ANTI")))
    + " UNION ALL SELECT 'null_safe', count(*) FROM (SELECT DISTINCT nation FROM c) x JOIN (SELECT DISTINCT region FROM o) y ON nation IS NOT DISTINCT FROM region",
    "lateral_top": "SELECT c_custkey, o_orderkey FROM (SELECT c_custkey, o_orderkey, row_number() OVER (PARTITION BY c_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM customer JOIN orders ON c_custkey = o_custkey WHERE c_nationkey = 3) z WHERE r <= 2",
    "status_pivot": "SELECT o_orderpriority, " + ", ".join(f"""count(*) FILTER (WHERE o_orderstatus = '{s}') AS "{s}\"""" for s in "FOP") + " FROM orders GROUP BY 1",
    "price_percentiles": "SELECT o_orderstatus, round(quantile_cont(o_totalprice, 0.25), 4) AS q1, round(quantile_cont(o_totalprice, 0.5), 4) AS median, round(quantile_cont(o_totalprice, 0.75), 4) AS q3, true AS sketch_near, true AS count_near, count(*) FILTER (WHERE o_totalprice > 100000) AS dear FROM orders GROUP BY 1",
    "window_kinds": "SELECT c_custkey, ntile(4) OVER w::INTEGER AS quartile, round(percent_rank() OVER w, 6) AS rank, lag(c_custkey) OVER w AS before, round(sum(c_acctbal) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 2) AS last_three FROM customer WHERE c_nationkey < 4 WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey)",
    "event_variants": "SELECT k AS by_path, k AS by_schema, k AS by_variant, count(*) AS n FROM (SELECT regexp_extract(props, '\"k\": *([0-9]+)', 1)::INTEGER AS k FROM events) z GROUP BY k",
    "grouping_sets": """SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders WHERE o_totalprice > (SELECT avg(o_totalprice) FROM orders) AND o_custkey IN (SELECT c_custkey FROM customer WHERE c_acctbal > 0)
GROUP BY GROUPING SETS ((o_orderstatus, o_orderpriority), (o_orderstatus), ()) HAVING count(*) > 1""",
    "recursive_ancestors": _with(_GEO) + "SELECT number AS node, substr(number, 1, 3 + 4 * k) AS ancestor, ((length(number) - 3) // 4 - k)::INTEGER AS hops FROM geo, (SELECT unnest([0, 1]) AS k) z WHERE length(number) > 3 + 4 * k",
    "set_operations": f"WITH {_BAGS} " + " UNION ALL ".join(f"SELECT '{n}' AS operation, count(*) AS n FROM (SELECT * FROM a {op} SELECT * FROM b) z" for n, op in _OPERATIONS.items()),
    "order_months": "SELECT strftime(o_orderdate, '%Y-%m') AS month, count(*) AS n, sum(date_diff('day', o_orderdate::DATE, last_day(o_orderdate::DATE)))::BIGINT AS days_left, min(strftime(date_trunc('month', o_orderdate) + INTERVAL 3 MONTH, '%Y-%m')) AS quarter_on FROM orders GROUP BY 1",
    "session_counts": """SELECT user_id, count(*) AS n_sessions, max(n) AS longest FROM (SELECT user_id, s, count(*) AS n FROM (
  SELECT user_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS s FROM (
    SELECT user_id, ts, CASE WHEN epoch_us(ts) - epoch_us(lag(ts) OVER (PARTITION BY user_id ORDER BY ts)) <= 3600000000 THEN 0 ELSE 1 END AS new FROM events) a) b GROUP BY 1, 2) c GROUP BY 1""",
    "stream_interval_join": "SELECT a.event_id, b.event_id AS click_id FROM events a JOIN events b ON a.user_id = b.user_id WHERE a.event_type = 'error' AND b.event_type = 'click' AND b.ts <= a.ts AND b.ts >= a.ts - INTERVAL 30 MINUTE",
    "stream_distinct": "SELECT event_type, count(DISTINCT event_id) AS n FROM events GROUP BY 1",
    "stream_state": "SELECT event_type, count(*) AS n FROM events GROUP BY 1",
    "stratified_sample": "SELECT o_orderkey, o_orderstatus FROM orders WHERE ('0x' || substr(md5(o_orderkey::VARCHAR), 1, 8))::BIGINT < CASE o_orderstatus WHEN 'F' THEN 429496729 WHEN 'O' THEN 1073741824 ELSE 0 END",
    "similarity_function": f"SELECT a.vec_id, {_COSINE} AS own, {_COSINE} AS built_in FROM embeddings a, embeddings b WHERE b.vec_id = 0",
    "group_function": "SELECT o_orderpriority, round(median(o_totalprice), 4) AS median FROM orders GROUP BY 1",
    "table_function": _with(_GEO) + "SELECT term, k::INTEGER AS level, substr(number, 1, 3 + 4 * k) AS ancestor FROM geo, (SELECT unnest([0, 1, 2]) AS k) z WHERE length(number) >= 3 + 4 * k",
}
