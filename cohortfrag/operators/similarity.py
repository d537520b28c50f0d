"""Path lengths and similarities of taxonomy terms: closed form on trees, breadth-first search on any graph, tables of pairs."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import from_path_len, radius, tree_path_len
from ..functions.numbers import HEIGHT, ROOT, WIDTH, depth, path_numbers
from ..sources import materialize


def term_path_len(positions: DataFrame, pairs: DataFrame, *, a: str = "a", b: str = "b", height: int = HEIGHT) -> DataFrame:
    """``pairs`` with path_len, the least over all positions of the two terms; null if a term has no position.

    The distinct terms of the pairs get their positions as arrays, so a pair stays one row.
    """
    held = positions.groupBy("term").agg(F.collect_set("tree_number").alias("numbers"))
    left = held.select(F.col("term").alias(a), F.col("numbers").alias("_x"))
    right = held.select(F.col("term").alias(b), F.col("numbers").alias("_y"))
    both = pairs.join(left, a, "left").join(right, b, "left")
    lens = F.flatten(F.transform("_x", lambda x: F.transform("_y", lambda y: tree_path_len(x, y, height))))
    return both.select(*pairs.columns, F.array_min(lens).alias("path_len"))


def sim(positions: DataFrame, a: str, b: str) -> float:
    """Similarity of two terms on demand; 0.0 if one is not in the taxonomy."""
    spark = positions.sparkSession
    pair = spark.createDataFrame([(a, b)], "a string, b string")
    here = positions.where(F.col("term").isin(a, b))
    return term_path_len(here, pair).select(from_path_len("path_len")).first()[0]


def build_table(positions: DataFrame, terms: DataFrame, *, min_sim: float | None = None, symmetric_half: bool = True, height: int = HEIGHT) -> DataFrame:
    """(a, b, path_len, sim) of all pairs of terms, each with itself included.

    With ``min_sim`` only pairs that near: both terms climb to their ancestors within the radius and meet there by an
    equi-join, so the work follows the result and not the square of the terms. Without it every pair is asked for.
    """
    t = terms.select("term").distinct()
    if min_sim is None:
        left, right = t.select(F.col("term").alias("a")), t.select(F.col("term").alias("b"))
        pairs = left.join(right, F.col("a") <= F.col("b") if symmetric_half else F.lit(True))
        return term_path_len(positions, pairs, height=height).select("a", "b", "path_len", from_path_len("path_len").alias("sim"))
    r = radius(min_sim)
    climb = climbed(positions.join(t, "term"), "term").where(F.col("up") <= r)
    meet = climb.select(F.col("term").alias("a"), F.col("up").alias("ua"), "node").join(climb.select(F.col("term").alias("b"), F.col("up").alias("ub"), "node"), "node")
    near = meet.where((F.col("ua") + F.col("ub") <= r) & (F.col("a") <= F.col("b") if symmetric_half else F.lit(True)))
    return near.groupBy("a", "b").agg(F.min(F.col("ua") + F.col("ub")).cast("int").alias("path_len")).withColumn("sim", from_path_len("path_len"))


def climbed(positions: DataFrame, *keep: str, number: str = "tree_number") -> DataFrame:
    """The ``keep`` columns with every ancestor of the number, itself first: (…, up, node), ``up`` edges away.

    The node above all roots is the empty number, so trees with different roots meet there as ``tree_path_len`` has it.
    """
    return positions.select(*keep, F.posexplode(F.concat(F.reverse(path_numbers(number)), F.array(F.lit("")))).alias("up", "node"))


def nearest_heads(positions: DataFrame, heads: DataFrame) -> DataFrame:
    """(term, cluster_id, path_len, ties) for the terms of (term, tree_number): the nearest of the heads (cluster_id, tree_number).

    Heads climb first and leave at each node the least way down to one of them; terms climb and meet there by an equi-join. So the
    work is terms and heads times the height, never their product. Of equally near heads the first cluster is taken, and
    ``ties`` counts them (one with several positions once for each node where it ties).
    """
    down = climbed(heads, "cluster_id").groupBy("node", "up").agg(F.min("cluster_id").alias("cluster_id"), F.count_distinct("cluster_id").alias("n"))
    best = down.groupBy("node").agg(F.min(F.struct("up", "cluster_id", "n")).alias("b")).select("node", "b.*").withColumnRenamed("up", "down")
    reach = climbed(positions, "term").join(best, "node").groupBy("term", (F.col("up") + F.col("down")).cast("int").alias("path_len")).agg(F.min("cluster_id").alias("cluster_id"), F.sum("n").alias("ties"))
    return reach.groupBy("term").agg(F.min(F.struct("path_len", "cluster_id", "ties")).alias("b")).select("term", "b.cluster_id", "b.path_len", F.col("b.ties").cast("int").alias("ties"))


def graph_path_len(edges: DataFrame, sources: DataFrame, *, a: str = "child", b: str = "parent", max_hops: int | None = None) -> DataFrame:
    """(source, node, path_len) of every node that a source reaches over undirected edges, by frontier joins.

    Each round joins the frontier with the edges and drops what was seen; the loop ends with an empty frontier.
    """
    both = materialize(edges.select(F.col(a).alias("x"), F.col(b).alias("y")).unionByName(edges.select(F.col(b).alias("x"), F.col(a).alias("y"))).distinct(), "edges")
    seen = materialize(sources.select(F.col(sources.columns[0]).alias("source")).distinct().select("source", F.col("source").alias("node"), F.lit(0).alias("path_len")), "reached")
    hop = 0
    while max_hops is None or hop < max_hops:
        hop += 1
        front = seen.where(F.col("path_len") == hop - 1)
        step = front.join(both, front.node == both.x).select("source", F.col("y").alias("node")).distinct()
        new = materialize(step.join(seen, ["source", "node"], "left_anti").withColumn("path_len", F.lit(hop)), "frontier")
        if new.isEmpty():
            break
        seen = seen.unionByName(new)
        if hop % 8 == 0:
            seen = materialize(seen, "reached")
    return seen


def merged_term_edges(positions: DataFrame) -> DataFrame:
    """Edges between terms when all positions of a term are one node: the graph may then be no tree."""
    up = positions.select(F.col("term").alias("child"), F.substring("tree_number", F.lit(1), F.length("tree_number") - WIDTH).alias("_p")).where(F.length("_p") >= ROOT)
    return up.join(positions.select(F.col("tree_number").alias("_p"), F.col("term").alias("parent")), "_p").select("child", "parent").where("child <> parent").distinct()


def vector_table(vectors: DataFrame, heads: DataFrame, *, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """(a, b, sim) of all vectors a against head vectors b by scaled cosine; the heads are few and broadcast."""
    from ..functions import cosine_similarity

    h = heads.select(F.col(id_col).alias("b"), F.col(vector_col).alias("_h"))
    return vectors.select(F.col(id_col).alias("a"), F.col(vector_col).alias("_v")).join(F.broadcast(h)).select("a", "b", cosine_similarity(F.col("_v"), F.col("_h")).alias("sim"))


def tree_height(spark: SparkSession, positions: DataFrame) -> int:
    return int(positions.agg(F.max(depth("tree_number"))).first()[0] or 0)
