"""Taxonomies: loading, building from tables, edges, checks, views, and mapping of raw values to terms."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import depth, level_code, parent_number, path_numbers
from ..functions.numbers import MOST, ROOT, WIDEST
from ..sources import materialize, read_table

VIRTUAL_ROOT = "(root)"


def read_positions(spark: SparkSession, path: str, *, number_col: int = 0, term_col: int = 1, header: bool = False) -> DataFrame:
    """(tree_number, term) from a CSV file, columns by position; one node a line. A number that occurs twice raises an error."""
    width = max(number_col, term_col) + 1
    schema = ", ".join(f"c{i} string" for i in range(width))
    raw = spark.read.schema(schema).option("header", header).csv(path)
    out = raw.select(F.trim(f"c{number_col}").alias("tree_number"), F.trim(f"c{term_col}").alias("term")).where("tree_number <> ''")
    twice = out.groupBy("tree_number").count().where("count > 1").limit(1).collect()
    if twice:
        raise ValueError(f"tree number {twice[0].tree_number} occurs more than once")
    return out


def codes(values: DataFrame, name: str) -> DataFrame:
    """(value, code) with a dense rank from 1 over the distinct values of a column.

    A level holds at most ``MOST`` values, so one more than that are ranked at most, in one task of bounded size; the code of
    the one too many raises an error where it becomes a level (see ``level_code``).
    """
    few = values.select(F.col(name).alias("value")).where("value is not null").distinct().limit(MOST + 1)
    return few.withColumn("code", F.dense_rank().over(Window.orderBy("value")))


def wide_codes(values: DataFrame, name: str) -> DataFrame:
    """The same for a level of any size, in no single task: distinct values are dealt out by ranges, sorted and written once, and a
    value's code is its place in that table, counted from the sizes of its partitions."""
    distinct = values.select(F.col(name).alias("value")).where("value is not null").distinct()
    table = materialize(distinct.repartitionByRange("value").sortWithinPartitions("value").withColumn("_at", F.monotonically_increasing_id()), "level")
    table = table.withColumn("_part", F.shiftright("_at", 33))
    # one row a partition
    begin = table.groupBy("_part").agg(F.count("*").alias("_n")).select("_part", (F.sum("_n").over(Window.orderBy("_part")) - F.col("_n")).alias("_begin"))
    return table.join(F.broadcast(begin), "_part").select("value", (F.col("_begin") + F.col("_at").bitwiseAND(F.lit((1 << 33) - 1)) + 1).alias("code"))


def from_levels(df: DataFrame, levels: list[str], root: str, *, depth_expr: Column | None = None, number_col: str = "tree_number", within: str = "level", most: int = MOST) -> DataFrame:
    """``df`` with the tree number of its level columns.

    ``within="level"`` ranks each level's distinct values over the whole table; up to ``MOST`` of them are broadcast. ``within="parent"``
    ranks the distinct values under each parent number, in as many tasks as there are parents, and joins them on parent and value, so
    a level may hold any number of values as long as no parent has more than ``most``. With ``most`` above ``MOST`` a level (or a
    parent) may have that many values (see ``level_code``); a level that does is ranked by ranges and joined by a shuffle.
    ``depth_expr`` says how many levels a row has (all by default), which makes trees of unequal depth.
    """
    if within not in ("level", "parent"):
        raise ValueError("within is level or parent")
    size = F.lit(len(levels)) if depth_expr is None else depth_expr
    out = df.withColumn("_number", F.lit(root))
    for k, level in enumerate(levels):
        if within == "level":
            rank = codes(df.select(level), level)
            large = most > MOST and rank.count() > MOST
            rank = (wide_codes(df.select(level), level) if large else rank).select(F.col("value").alias("_v"), F.col("code").alias("_c"))
            out = out.join(rank.hint("merge") if large else F.broadcast(rank), F.col(level) == F.col("_v"), "left")
        else:
            pairs = out.where(F.col(level).isNotNull()).select(F.col("_number").alias("_p"), F.col(level).alias("_v")).distinct()
            rank = pairs.withColumn("_c", F.row_number().over(Window.partitionBy("_p").orderBy("_v")))
            out = out.join(rank, (F.col("_number") == F.col("_p")) & (F.col(level) == F.col("_v")), "left").drop("_p")
        out = out.withColumn("_number", F.concat("_number", F.when(size > k, level_code("_c", most)).otherwise(F.lit("")))).drop("_v", "_c")
    return out.select(*df.columns, F.col("_number").alias(number_col))


def nodes(active: DataFrame, number_col: str = "tree_number") -> DataFrame:
    """(tree_number, depth) of all numbers and their ancestors."""
    return active.select(F.explode(path_numbers(number_col)).alias("tree_number")).distinct().withColumn("depth", depth("tree_number"))


def parent_edges(positions: DataFrame, *, attach_root: bool = True) -> DataFrame:
    """(child, parent): the number without its last level, if there is such a node; else the virtual root."""
    child = positions.select(F.col("tree_number").alias("child")).distinct()
    there = child.select(F.col("child").alias("parent"))
    found = child.withColumn("_p", parent_number("child")).join(there, F.col("_p") == F.col("parent"), "left").select("child", "parent")
    if not attach_root:
        return found.where("parent is not null")
    # a tree with a single root needs no virtual one
    single = found.agg(F.sum(F.when(F.col("parent").isNull(), 1).otherwise(0)).alias("n"))
    return found.crossJoin(F.broadcast(single)).where("parent is not null or n > 1").select("child", F.coalesce("parent", F.lit(VIRTUAL_ROOT)).alias("parent"))


def validate(positions: DataFrame) -> DataFrame:
    """(check, violations) of: duplicate numbers, missing parents, numbers of a wrong length, roots beyond one, nodes - edges - 1."""
    numbers = positions.select("tree_number")
    distinct = numbers.distinct()
    edges = parent_edges(positions, attach_root=False)
    duplicate = numbers.groupBy("tree_number").count().where("count > 1").agg(F.count("*").alias("violations")).select(F.lit("duplicate_number").alias("check"), "violations")
    orphan = distinct.where(F.length("tree_number") > ROOT).join(edges, F.col("tree_number") == F.col("child"), "left_anti").agg(F.count("*").alias("violations")).select(F.lit("missing_parent").alias("check"), "violations")
    shape = distinct.where((F.length("tree_number") - ROOT) % 4 != 0).agg(F.count("*").alias("violations")).select(F.lit("odd_length").alias("check"), "violations")
    roots = distinct.where(F.length("tree_number") <= ROOT).agg(F.abs(F.count("*") - 1).alias("violations")).select(F.lit("single_root").alias("check"), "violations")
    n = distinct.agg(F.count("*").alias("n")).crossJoin(edges.agg(F.count("*").alias("e"))).select(F.lit("nodes_less_edges").alias("check"), F.abs(F.col("n") - F.col("e") - 1).alias("violations"))
    return duplicate.unionByName(orphan).unionByName(shape).unionByName(roots).unionByName(n)


def with_path(positions: DataFrame) -> DataFrame:
    return positions.withColumn("path", path_numbers("tree_number")).withColumn("depth", depth("tree_number"))


def subtree(positions: DataFrame, number: str) -> DataFrame:
    """The node and everything below it; the prefix test is pushed to the scan."""
    return positions.where(F.col("tree_number").startswith(number)).where((F.col("tree_number") == number) | F.col("tree_number").startswith(number + "."))


def map_terms(df: DataFrame, col: str, terms: DataFrame, *, synonyms: DataFrame | None = None, nearest: int = 0) -> DataFrame:
    """``df`` with ``mapped_term``: equal, else equal after folding of case and blanks, else by synonym (value, term).

    ``nearest`` > 0 also takes the one closest folded term within that edit distance (ties to the first in order), for the
    values that nothing else maps; terms are few, values are mapped once each. Unmapped values stay null.
    """
    fold = lambda c: F.lower(F.regexp_replace(F.trim(c), r"\s+", " "))
    values = df.select(F.col(col).alias("_raw")).distinct().where("_raw is not null").withColumn("_fold", fold("_raw"))
    known = terms.select("term").distinct()
    folded = known.groupBy(fold("term").alias("_fold")).agg(F.min("term").alias("_by_fold"))
    found = values.join(known.withColumn("_exact", F.col("term")), F.col("_raw") == F.col("_exact"), "left").drop("term").join(folded, "_fold", "left")
    pick = [F.col("_exact"), F.col("_by_fold")]
    if synonyms is not None:
        table = synonyms.groupBy(fold("value").alias("_fold")).agg(F.min("term").alias("_by_synonym"))
        found = found.join(table, "_fold", "left")
        pick.append(F.col("_by_synonym"))
    found = found.select("_raw", "_fold", F.coalesce(*pick).alias("mapped_term"))
    if nearest > 0:
        rest = found.where("mapped_term is null")
        close = rest.join(folded.withColumnRenamed("_fold", "_other"), F.levenshtein("_fold", "_other") <= nearest)
        best = close.groupBy("_raw").agg(F.min(F.struct(F.levenshtein("_fold", "_other").alias("d"), F.col("_by_fold").alias("term"))).alias("b")).select("_raw", F.col("b.term").alias("_near"))
        found = found.join(best, "_raw", "left").select("_raw", F.coalesce("mapped_term", "_near").alias("mapped_term"))
    return df.join(found.select("_raw", "mapped_term"), F.col(col) == F.col("_raw"), "left").drop("_raw")


# Standing taxonomies on the given tables.


def catalog_parts(spark: SparkSession, folder: str) -> DataFrame:
    """(p_partkey, tree_number): type, noun, adjective, brand; parts up to size 10 have two levels, up to 20 three, else four."""
    part = read_table(spark, folder, "part").select("p_partkey", "p_type", F.split_part("p_name", F.lit(" "), F.lit(2)).alias("noun"), F.split_part("p_name", F.lit(" "), F.lit(1)).alias("adjective"), "p_brand", "p_size")
    size = F.when(F.col("p_size") <= 10, 2).when(F.col("p_size") <= 20, 3).otherwise(4)
    return from_levels(part, ["p_type", "noun", "adjective", "p_brand"], "P00", depth_expr=size).select("p_partkey", "tree_number")


def catalog_tree(spark: SparkSession, folder: str) -> DataFrame:
    """Positions of the catalogue tree: each node is its own term."""
    return nodes(catalog_parts(spark, folder)).select("tree_number", F.col("tree_number").alias("term"))


def catalog_multi(spark: SparkSession, folder: str) -> DataFrame:
    """Positions where a term (brand and name) stands in several subtrees."""
    part = read_table(spark, folder, "part").select("p_name", "p_type", F.split_part("p_name", F.lit(" "), F.lit(2)).alias("noun"), F.split_part("p_name", F.lit(" "), F.lit(1)).alias("adjective"), "p_brand")
    return from_levels(part, ["p_type", "noun", "adjective", "p_brand"], "P00").select("tree_number", F.concat_ws(" ", "p_brand", "p_name").alias("term")).distinct()


def customer_codes(spark: SparkSession, folder: str, within: str = "level") -> DataFrame:
    """(c_custkey, tree_number): region, nation, customer; a level of more than 999 values, and of more than ``MOST`` in larger tables."""
    nation = read_table(spark, folder, "nation").select("n_nationkey", "n_name", "n_regionkey")
    people = read_table(spark, folder, "customer").select("c_custkey", "c_name", "c_nationkey").join(F.broadcast(nation), F.col("c_nationkey") == F.col("n_nationkey"))
    return from_levels(people, ["n_regionkey", "n_name", "c_name"], "K00", within=within, most=WIDEST).select("c_custkey", "tree_number")


def geo_tree(spark: SparkSession, folder: str) -> DataFrame:
    region, nation = read_table(spark, folder, "region"), read_table(spark, folder, "nation")
    top = F.concat(F.lit("G00"), level_code(F.col("n_regionkey") + 1))
    low = nation.select(F.concat(top, level_code(F.col("n_nationkey") + 1)).alias("tree_number"), F.col("n_name").alias("term"))
    mid = region.select(F.concat(F.lit("G00"), level_code(F.col("r_regionkey") + 1)).alias("tree_number"), F.col("r_name").alias("term"))
    return mid.unionByName(low).unionByName(region.limit(1).select(F.lit("G00").alias("tree_number"), F.lit("WORLD").alias("term")))


def event_codes(spark: SparkSession, folder: str) -> DataFrame:
    """(event_id, user_id, ts, tree_number): type, tens and units of the JSON value k."""
    events = read_table(spark, folder, "events")
    k = F.get_json_object("props", "$.k").cast("int")
    kinds = codes(events.select("event_type"), "event_type")
    coded = events.join(F.broadcast(kinds.withColumnRenamed("value", "_kind")), F.col("event_type") == F.col("_kind"), "left")
    number = F.concat(F.lit("E00"), level_code("code"), level_code((k / 10).cast("int") + 1), level_code(k % 10 + 1))
    return coded.select("event_id", "user_id", "ts", number.alias("tree_number"))


def event_tree(spark: SparkSession, folder: str) -> DataFrame:
    return nodes(event_codes(spark, folder).where("tree_number is not null")).select("tree_number", F.col("tree_number").alias("term"))


def doc_codes(spark: SparkSession, folder: str) -> DataFrame:
    docs = read_table(spark, folder, "documents").select("doc_id", "lang", "source", "n_chars")
    return from_levels(docs, ["lang", "source"], "D00")


def doc_tree(spark: SparkSession, folder: str) -> DataFrame:
    return nodes(doc_codes(spark, folder)).select("tree_number", F.col("tree_number").alias("term"))


def url_codes(spark: SparkSession, folder: str) -> DataFrame:
    """(page_id, tree_number): top domain, domain, host, and the path's first segment where it has two letters."""
    pages = read_table(spark, folder, "pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), F.parse_url("url", F.lit("PATH")).alias("path"))
    label = F.split("host", r"\.")
    lang = F.regexp_extract("path", r"^/([a-z]{2})/", 1)
    levels = pages.select("page_id", F.element_at(label, -1).alias("tld"), F.concat_ws(".", F.slice(label, -2, 2)).alias("domain"), "host", F.when(lang != "", lang).alias("lang"))
    size = F.when(F.col("lang").isNull(), 3).otherwise(4)
    return from_levels(levels, ["tld", "domain", "host", "lang"], "U00", depth_expr=size).select("page_id", "tree_number")


def url_tree(spark: SparkSession, folder: str) -> DataFrame:
    return nodes(url_codes(spark, folder)).select("tree_number", F.col("tree_number").alias("term"))
