"""The given tables with fixed schemas: nothing is inferred at read time."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

SCHEMAS = {
    "region": "r_regionkey int, r_name string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "customer": "c_custkey long, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "supplier": "s_suppkey long, s_name string, s_nationkey int, s_acctbal double",
    "part": "p_partkey long, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "orders": "o_orderkey long, o_custkey long, o_orderstatus string, o_totalprice double, o_orderdate timestamp_ntz, o_orderpriority string",
    "lineitem": "l_orderkey long, l_partkey long, l_suppkey long, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp_ntz",
    "events": "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string",
    "documents": "doc_id long, text string, lang string, source string, n_chars long",
    "embeddings": "vec_id long, embedding array<float>, label int",
    "pages": "page_id long, url string, html string",
    "labels": "doc_id long, quality int, toxic int",
}


def read_table(spark: SparkSession, folder: str, name: str, fmt: str = "parquet", **options) -> DataFrame:
    """One given table; other formats (csv, json, orc) by ``fmt`` with the same schema."""
    path = f"{folder}/{name}.{fmt}"
    reader = spark.read.options(**options)
    return reader.parquet(path) if fmt == "parquet" else reader.schema(SCHEMAS[name]).format(fmt).load(path)


def read_events_stream(spark: SparkSession, folder: str, max_files: int = 1) -> DataFrame:
    """A stream over a folder of event files."""
    return spark.readStream.schema(SCHEMAS["events"]).option("maxFilesPerTrigger", max_files).parquet(folder)


def rows(spark: SparkSession, data: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(data, schema)
