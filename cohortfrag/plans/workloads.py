"""The experiment workloads on the given tables, as named queries (spark, folder) -> DataFrame."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import level_code, numeric_similarity, path_numbers, set_similarity, weighted
from ..operators import answering, baselines, clustering, costs, fragments, layout, relational, similarity, taxonomy
from ..operators.answering import CohortQuery
from ..operators.layout import Dataset
from ..sources import materialize, read_table
from ..sources.scratch import new_path
from ..streaming import fragment_stream
from . import published, sqlfront

ALPHA = 0.15
TIES_ALPHA = 0.22
GEO_ALPHA = 0.25
#: Sizes of the term sets that are clustered by themselves.
SUBSETS = (100, 500, 1000, 2500, 4798)
SITES = 4

_KEPT: dict[tuple, object] = {}


def _once(spark: SparkSession, name: str, folder: str, make):
    """Build a dataset once for a session and folder: several queries then read the same stored layout."""
    key = (spark.sparkContext.applicationId, name, folder)
    if key not in _KEPT:
        _KEPT[key] = make()
    return _KEPT[key]


def order_tables(spark: SparkSession, folder: str) -> dict[str, DataFrame]:
    """A person is an order: several conditions each, one profile, one therapy."""
    parts = taxonomy.catalog_parts(spark, folder)
    lines = read_table(spark, folder, "lineitem").select(F.col("l_orderkey").alias("person_id"), "l_partkey")
    orders, customer = read_table(spark, folder, "orders"), read_table(spark, folder, "customer")
    return {
        "condition": lines.join(parts, F.col("l_partkey") == F.col("p_partkey")).select("person_id", F.col("tree_number").alias("term")),
        "profile": orders.join(customer, F.col("o_custkey") == F.col("c_custkey")).select(F.col("o_orderkey").alias("person_id"), F.col("c_name").alias("name"), F.col("o_totalprice").alias("age"), F.col("c_mktsegment").alias("address")),
        "therapy": orders.select(F.col("o_orderkey").alias("person_id"), F.col("o_orderpriority").alias("prescription")),
    }


def customer_tables(spark: SparkSession, folder: str) -> dict[str, DataFrame]:
    """A person is a customer: many conditions each, so derived fragments overlap a lot."""
    parts = taxonomy.catalog_parts(spark, folder)
    lines, orders = read_table(spark, folder, "lineitem"), read_table(spark, folder, "orders")
    return {
        "condition": lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(parts, F.col("l_partkey") == F.col("p_partkey")).select(F.col("o_custkey").alias("person_id"), F.col("tree_number").alias("term")),
        "profile": read_table(spark, folder, "customer").select(F.col("c_custkey").alias("person_id"), F.col("c_name").alias("name"), F.col("c_acctbal").alias("age"), F.col("c_mktsegment").alias("address")),
        "therapy": orders.select(F.col("o_custkey").alias("person_id"), F.col("o_orderpriority").alias("prescription")),
    }


def geo_tables(spark: SparkSession, folder: str) -> dict[str, DataFrame]:
    customer, nation, orders = (read_table(spark, folder, t) for t in ("customer", "nation", "orders"))
    return {
        "condition": customer.join(F.broadcast(nation), F.col("c_nationkey") == F.col("n_nationkey")).select(F.col("c_custkey").alias("person_id"), F.col("n_name").alias("term")),
        "profile": customer.select(F.col("c_custkey").alias("person_id"), F.col("c_name").alias("name"), F.col("c_acctbal").alias("age"), F.col("c_mktsegment").alias("address")),
        "therapy": orders.select(F.col("o_custkey").alias("person_id"), F.col("o_orderpriority").alias("prescription")),
    }


def document_tables(spark: SparkSession, folder: str) -> dict[str, DataFrame]:
    """A secondary relation that covers only some of the persons."""
    codes = taxonomy.doc_codes(spark, folder)
    labels = read_table(spark, folder, "labels")
    return {
        "condition": codes.select(F.col("doc_id").alias("person_id"), F.col("tree_number").alias("term")),
        "profile": codes.select(F.col("doc_id").alias("person_id"), F.col("lang").alias("name"), F.col("n_chars").cast("double").alias("age"), F.col("source").alias("address")),
        "therapy": labels.select(F.col("doc_id").alias("person_id"), F.concat_ws("/", "quality", "toxic").alias("prescription")),
    }


def event_tables(spark: SparkSession, folder: str) -> dict[str, DataFrame]:
    """A person is a user: a condition an event, a profile from all of a user's events, a therapy a type that the user had."""
    coded = taxonomy.event_codes(spark, folder).where("tree_number is not null")
    events = read_table(spark, folder, "events")
    return {
        "condition": coded.select(F.col("user_id").alias("person_id"), F.col("tree_number").alias("term")),
        "profile": events.groupBy(F.col("user_id").alias("person_id")).agg(F.concat(F.lit("user "), F.first("user_id").cast("string")).alias("name"), F.count("*").cast("double").alias("age"), F.min("event_type").alias("address")),
        "therapy": events.select(F.col("user_id").alias("person_id"), F.col("event_type").alias("prescription")).distinct(),
    }


def dataset(spark: SparkSession, folder: str, workload: str = "orders", alpha: float = ALPHA) -> Dataset:
    def make() -> Dataset:
        tables, tree = {
            "orders": (order_tables, taxonomy.catalog_tree), "customers": (customer_tables, taxonomy.catalog_tree),
            "geo": (geo_tables, taxonomy.geo_tree), "documents": (document_tables, taxonomy.doc_tree), "events": (event_tables, taxonomy.event_tree),
        }[workload]
        return layout.load(spark, tables(spark, folder), materialize(tree(spark, folder), "positions"), alpha)

    return _once(spark, f"{workload}-{alpha}", folder, make)


def query_terms(ds: Dataset) -> dict[str, str]:
    """s1: the first term by md5 among clusters of several; same: the next one in its cluster; diff: the first one elsewhere."""
    size = ds.assignment.groupBy("cluster_id").agg(F.count("*").alias("n"))
    ranked = ds.assignment.join(size, "cluster_id").withColumn("h", F.md5("term"))
    first = ranked.where("n > 1").orderBy("h").select("term", "cluster_id").first()
    here = F.col("cluster_id") == F.lit(first.cluster_id)
    same = ranked.where(here & (F.col("term") != F.lit(first.term))).orderBy("h").first()
    other = ranked.where(~here).orderBy("h").first()
    return {"s1": first.term, "same": same.term, "diff": other.term if other is not None else same.term}


def cohort_queries(ds: Dataset) -> dict[str, CohortQuery]:
    t = query_terms(ds)
    profile, therapy = ("person_id", "name", "age", "address"), ("person_id", "prescription")
    return {
        "q1": CohortQuery({"c": (t["s1"],)}, ("profile",), profile),
        "q2": CohortQuery({"c": (t["s1"],), "d": (t["diff"],)}, ("profile",), profile),
        "q3": CohortQuery({"c": (t["s1"],)}, ("therapy",), therapy),
        "q4": CohortQuery({"c": (t["s1"],)}, ("profile", "therapy"), ("person_id", "name", "age", "prescription")),
        "q5": CohortQuery({"c": (t["s1"],), "d": (t["same"],)}, ("therapy",), therapy),
    }


def _cohort(name: str, way: str):
    def run(spark: SparkSession, folder: str) -> DataFrame:
        ds = dataset(spark, folder)
        q = _once(spark, "cohort-queries", folder, lambda: cohort_queries(ds))[name]
        if way == "clustered":
            return answering.answer(ds, q)
        if way == "exact":
            return baselines.answer_exact(ds, q)
        if way == "ball":
            return baselines.answer_ball(ds, q)
        lay = baselines.hash_layout if way == "hash_in" else baselines.round_robin_layout
        return baselines.answer_in_list(ds, q, lay(ds.base, SITES))

    return run


def entry(spark: SparkSession, folder: str) -> DataFrame:
    """Profiles of customers from nations like one nation."""
    return geo_answer(spark, folder)


def geo_answer(spark: SparkSession, folder: str) -> DataFrame:
    ds = dataset(spark, folder, "geo", GEO_ALPHA)
    return sqlfront.cohort_sql(spark, "SELECT p.person_id, p.name, p.age, p.address FROM condition c, profile p WHERE c.person_id = p.person_id AND c.term = 'NATION_7'", ds)


def taxonomy_nodes(spark, folder):
    return taxonomy.nodes(taxonomy.catalog_parts(spark, folder))


def taxonomy_edges(spark, folder):
    return taxonomy.parent_edges(taxonomy.catalog_tree(spark, folder))


def taxonomy_validate(spark, folder):
    return taxonomy.validate(taxonomy.catalog_tree(spark, folder)).withColumn("violations", F.col("violations").cast("long"))


def taxonomy_counts(spark, folder):
    out = None
    for name in ("catalog", "geo", "event", "doc", "url"):
        positions = getattr(taxonomy, f"{name}_tree")(spark, folder)
        edges = taxonomy.parent_edges(positions)
        one = positions.agg(F.count("*").alias("nodes")).crossJoin(edges.agg(F.count("*").alias("edges"))).select(F.lit(name).alias("taxonomy"), "nodes", "edges")
        out = one if out is None else out.unionByName(one)
    return out


def taxonomy_paths(spark, folder):
    return taxonomy.with_path(taxonomy.geo_tree(spark, folder)).select("tree_number", "term", F.array_join("path", "/").alias("path"), "depth")


def taxonomy_subtree(spark, folder):
    return taxonomy.subtree(taxonomy.catalog_tree(spark, folder), "P00.001.002").select("tree_number")


def term_mapping(spark, folder):
    raw = read_table(spark, folder, "nation").select(F.concat(F.lit(" "), F.lower("n_name"), F.lit("  ")).alias("raw")).unionByName(spark.createDataFrame([("NATION_3",), ("natoin_11",), ("home",), ("nowhere at all",)], "raw string"))
    synonyms = spark.createDataFrame([("Home", "NATION_5")], "value string, term string")
    return taxonomy.map_terms(raw, "raw", taxonomy.geo_tree(spark, folder), synonyms=synonyms, nearest=2).select("raw", "mapped_term")


def path_len_pairs(spark, folder):
    geo = taxonomy.geo_tree(spark, folder)
    return similarity.build_table(geo, geo.select("term"), symmetric_half=False)


def similarity_sparse(spark, folder):
    tree = taxonomy.catalog_tree(spark, folder)
    active = taxonomy.catalog_parts(spark, folder).select(F.col("tree_number").alias("term")).distinct()
    return similarity.build_table(tree, active, min_sim=0.3)


def path_len_multi(spark, folder):
    positions = materialize(taxonomy.catalog_multi(spark, folder), "positions")
    few = positions.select("term").distinct().orderBy(F.md5("term")).limit(60)  # the feature: a term subset in md5 order
    return similarity.build_table(positions, few).drop("sim")


def path_len_all_multi(spark, folder):
    """All pairs of the terms with several positions, of which path_len_multi holds a subset only."""
    positions = materialize(taxonomy.catalog_multi(spark, folder), "positions")
    return similarity.build_table(positions, positions.select("term")).drop("sim")


def graph_bfs(spark, folder):
    edges = taxonomy.parent_edges(taxonomy.geo_tree(spark, folder))
    sources = spark.createDataFrame([("G00.001",), ("G00.003.008",)], "source string")
    return similarity.graph_path_len(edges, sources)


def merged_graph(spark, folder):
    """Path lengths on the graph where a term's positions are one node."""
    geo = taxonomy.geo_tree(spark, folder)
    return similarity.graph_path_len(similarity.merged_term_edges(geo), spark.createDataFrame([("NATION_7",)], "source string"))


def _active(spark: SparkSession, folder: str) -> DataFrame:
    return taxonomy.catalog_parts(spark, folder).select("tree_number", F.col("tree_number").alias("term")).distinct()


def clusters_geo(spark, folder):
    return clustering.farthest_first(taxonomy.geo_tree(spark, folder).where(F.length("tree_number") == 11), GEO_ALPHA)


def clusters_geo_loop(spark, folder):
    return clustering.farthest_first(taxonomy.geo_tree(spark, folder).where(F.length("tree_number") == 11), GEO_ALPHA, engine="dataframe")


def clusters_geo_table(spark, folder):
    geo = taxonomy.geo_tree(spark, folder)
    nations = geo.where(F.length("tree_number") == 11).select("term")
    return clustering.farthest_first_table(similarity.build_table(geo, nations, symmetric_half=False), GEO_ALPHA).select("term", "head", "cluster_id", "sim")


def clusters_catalog(alpha: float = ALPHA, tie_rule: str = "newest"):
    return lambda spark, folder: clustering.farthest_first(_active(spark, folder), alpha, tie_rule=tie_rule)


def cluster_members(spark, folder):
    return clustering.members(dataset(spark, folder).assignment).select("cluster_id", "head", F.array_join("terms", ",").alias("terms"), "n")


def clusters_audit(spark, folder):
    ds = dataset(spark, folder)
    active = ds.base["condition"].select("term").distinct()
    return clustering.audit(ds.assignment, ds.positions.join(active, "term", "left_semi"), ALPHA)


def alpha_sweep(spark, folder):
    out, active = None, materialize(_active(spark, folder), "terms")
    for alpha in (0.12, 0.15, 0.22, 0.3):
        one = costs.quality(clustering.farthest_first(active, alpha)).select(F.lit(alpha).alias("alpha"), "clusters", "terms", "least_sim", "mean_sim")
        out = one if out is None else out.unionByName(one)
    return out


def term_subsets(spark, folder):
    """Clusters of the first N terms in md5 order, for growing N."""
    from pyspark.sql import Window

    active = _active(spark, folder)
    ranked = materialize(active.withColumn("k", F.row_number().over(Window.orderBy(F.md5("term")))), "ranked-terms")
    out = None
    for n in SUBSETS:
        one = clustering.farthest_first(ranked.where(F.col("k") <= n).drop("k"), ALPHA).agg(F.count("*").alias("terms"), F.count_distinct("cluster_id").alias("clusters")).select(F.lit(n).alias("asked"), "terms", "clusters")
        out = one if out is None else out.unionByName(one)
    return out


def subtree_cut(spark, folder):
    return clustering.subtree_cut(_active(spark, folder), 2).groupBy("cluster").agg(F.count("*").alias("n"))


def threshold_components(spark, folder):
    pairs = path_len_pairs(spark, folder).where((F.col("sim") >= 1 / 3 - 1e-12) & F.col("a").startswith("NATION") & F.col("b").startswith("NATION"))
    return clustering.threshold_components(pairs.select("a", "b"))


def incremental_insert(spark, folder):
    """Audit after terms were added in two steps."""
    active = materialize(_active(spark, folder).withColumn("h", F.substring(F.md5("term"), 1, 1)), "terms")
    old, new = active.where("h < 'c'").drop("h"), active.where("h >= 'c'").drop("h")
    grown = materialize(clustering.insert_terms(clustering.farthest_first(old, ALPHA), old, new, ALPHA), "grown")
    bad = clustering.audit(grown, active.drop("h"), ALPHA).where(F.col("check").isin("not_covered", "assigned_twice", "too_far", "heads_too_near"))
    return bad.unionByName(grown.agg(F.count("*").alias("violations")).select(F.lit("terms").alias("check"), "violations"))


def delete_terms(spark, folder):
    """Audit after a tenth of the terms, heads among them, was removed."""
    active = materialize(_active(spark, folder), "terms")
    assignment = materialize(clustering.farthest_first(active, ALPHA), "assignment")
    gone = active.where(F.substring(F.md5("term"), 1, 1).isin("0", "7")).unionByName(active.orderBy("term").limit(1))
    left = materialize(clustering.delete_terms(assignment, active, gone, ALPHA), "left")
    bad = clustering.audit(left, active.join(gone, "term", "left_anti"), ALPHA).where(F.col("check").isin("not_covered", "assigned_twice", "too_far"))
    return bad.unionByName(left.agg(F.count("*").alias("violations")).select(F.lit("terms").alias("check"), "violations"))


def primary_fragment_sizes(spark, folder):
    return dataset(spark, folder).condition.groupBy("fragment_id").agg(F.count("*").alias("n_rows"), F.count_distinct("term").alias("n_terms"), F.count_distinct("person_id").alias("n_persons"))


def derived_fragment_sizes(spark, folder):
    ds = dataset(spark, folder)
    one = ds.profile.groupBy("fragment_id").agg(F.count("*").alias("profile_rows"))
    return one.join(ds.therapy.groupBy("fragment_id").agg(F.count("*").alias("therapy_rows")), "fragment_id", "full")


def derived_arrays(spark, folder):
    """How many fragments each therapy row is in, when memberships are kept instead of copies."""
    ds = dataset(spark, folder)
    return fragments.derived_membership(ds.base["therapy"], ds.condition, "person_id").groupBy(F.size("fragments").alias("n_fragments")).agg(F.count("*").alias("n_rows"))


def derived_orphans(spark, folder):
    """Secondary rows without a primary row go to fragment -1 if they are kept."""
    ds = dataset(spark, folder)
    kept = fragments.derived(ds.base["profile"], ds.condition, "person_id", orphan="keep")
    return kept.agg(F.count("*").alias("kept_rows"), F.sum((F.col("fragment_id") == fragments.CATCH_ALL).cast("int")).alias("orphans"))


def derived_chain(spark, folder):
    """Orders by the fragments of their lines, customers by the fragments of their orders."""
    ds = dataset(spark, folder)
    orders = read_table(spark, folder, "orders").select("o_orderkey", "o_custkey")
    customer = read_table(spark, folder, "customer").select("c_custkey")
    a, b = fragments.derived_chain(ds.condition, [(orders, "o_orderkey", "person_id"), (customer, "c_custkey", "o_custkey")])
    return a.groupBy("fragment_id").agg(F.count("*").alias("orders")).join(b.groupBy("fragment_id").agg(F.count("*").alias("customers")), "fragment_id")


def fragment_audit(spark, folder):
    ds = dataset(spark, folder)
    return fragments.audit(ds.base["condition"], ds.condition, "term").unionByName(fragments.audit_derived(ds.base["profile"], ds.condition, ds.profile, "person_id"))


def reconstruct_primary(spark, folder):
    ds = dataset(spark, folder)
    return fragments.reconstruct(ds.condition).groupBy("term").agg(F.count("*").alias("n_rows"))


def placement(spark, folder):
    sizes = dataset(spark, folder).condition.groupBy("fragment_id").agg(F.count("*").alias("n_rows"))
    return layout.place(sizes, SITES, replicas=2)


def placement_balanced(spark, folder):
    """Rows by site when large fragments are dealt out first."""
    sizes = dataset(spark, folder).condition.groupBy("fragment_id").agg(F.count("*").alias("n_rows"))
    return layout.place(sizes, SITES, policy="balanced").join(sizes, "fragment_id").groupBy("site").agg(F.sum("n_rows").alias("n_rows"), F.count("*").alias("n_fragments"))


def redundancy(spark, folder):
    ds = dataset(spark, folder)
    return costs.copies(ds, "profile").unionByName(costs.copies(ds, "therapy"))


def redundancy_customers(spark, folder):
    ds = dataset(spark, folder, "customers")
    return costs.copies(ds, "profile").unionByName(costs.copies(ds, "therapy"))


def skew(spark, folder):
    return costs.skew(dataset(spark, folder).condition)


def locate_terms(spark, folder):
    ds = dataset(spark, folder)
    return answering.locate_all(ds.positions, ds.assignment)


def locate_ties(spark, folder):
    """Active terms by the number of heads that tie for them."""
    active = materialize(_active(spark, folder), "terms")
    assignment = materialize(clustering.farthest_first(active, TIES_ALPHA), "assignment")
    return answering.locate_all(active, assignment).groupBy("ties").agg(F.count("*").alias("n_terms"))


def tie_policies(spark, folder):
    """Rows returned for a term with tied heads under each policy, and its exact recall."""
    ds = dataset(spark, folder, "orders", TIES_ALPHA)
    term = answering.locate_all(ds.positions.join(ds.assignment, "term", "left_semi"), ds.assignment).where("ties > 1").orderBy(F.md5("term")).first()
    term = term.term if term is not None else query_terms(ds)["s1"]
    out = None
    for policy in ("own", "first", "random", "union"):
        ids = answering.locate(ds, term, tie_policy=policy)
        one = costs.accuracy(ds, term, ids).select(F.lit(policy).alias("policy"), "term", "returned", "exact_recall")
        out = one if out is None else out.unionByName(one)
    return out


def q_or_terms(spark, folder):
    ds = dataset(spark, folder)
    t = query_terms(ds)
    return answering.answer(ds, CohortQuery({"c": (t["s1"], t["diff"])}, ("profile",), ("c_term", "person_id", "name", "age", "address")))


def q_residual(spark, folder):
    """Other predicates of the query stay."""
    ds = dataset(spark, folder)
    t = query_terms(ds)
    text = f"SELECT c.term, p.person_id, p.age FROM condition c JOIN profile p ON c.person_id = p.person_id WHERE c.term = '{t['s1']}' AND p.age BETWEEN 1000 AND 200000 AND p.address IN ('BUILDING', 'MACHINERY')"
    return sqlfront.cohort_sql(spark, text, ds)


def ranked_answer(spark, folder):
    ds = dataset(spark, folder)
    t = query_terms(ds)
    return answering.answer(ds, CohortQuery({"c": (t["s1"],)}, ("profile",), ("c_term", "person_id", "name")), rank=True, limit=100)


def ball_scope(spark, folder):
    """Rows of all fragments that can hold similar terms, kept if they are: the exact answer from few fragments."""
    ds = dataset(spark, folder)
    t = query_terms(ds)
    return answering.answer(ds, CohortQuery({"c": (t["s1"],)}, ("therapy",), ("c_term", "person_id", "prescription")), scope="ball", min_sim=ALPHA)


def similar_people(spark, folder):
    ds = dataset(spark, folder)
    person = ds.condition.agg(F.min("person_id")).first()[0]
    return answering.similar_people(ds, person, 10)


def answer_equality(spark, folder):
    """Rows that only the clustered answer or only the widened one has: none, for every query."""
    ds = dataset(spark, folder)
    out = None
    for name, q in cohort_queries(ds).items():
        one = costs.bag_difference(answering.answer(ds, q), baselines.answer_in_list(ds, q)).select(F.lit(name).alias("query"), "only_left", "only_right")
        out = one if out is None else out.unionByName(one)
    return out


def scanned_rows(spark, folder):
    """Rows that each query reads in the clustered layout and in the default one."""
    ds = dataset(spark, folder)
    n = {"condition": ds.condition.groupBy("fragment_id").count(), "profile": ds.profile.groupBy("fragment_id").count(), "therapy": ds.therapy.groupBy("fragment_id").count()}
    n = {k: {r.fragment_id: r["count"] for r in v.collect()} for k, v in n.items()}  # one row a fragment
    total = {k: v.count() for k, v in ds.base.items()}
    rows = []
    for name, q in cohort_queries(ds).items():
        at = [answering.locate(ds, t[0])[0] for t in q.similar.values()]
        ours = sum(n["condition"].get(f, 0) for f in at) + sum(n[s].get(at[0], 0) for s in q.secondaries)
        rows.append((name, ours, total["condition"] * len(at) + sum(total[s] for s in q.secondaries), len(set(at))))
    return spark.createDataFrame(rows, "query string, ours long, default_rows long, fragments int")


def scan_cube(spark, folder):
    """Mean saving in rows read, over every combination of query and number of conditions."""
    runs = scanned_rows(spark, folder).select("query", F.col("fragments").cast("string").alias("fragments"), F.col("ours").cast("double").alias("ours_ms"), F.col("default_rows").cast("double").alias("default_ms"), F.lit(False).alias("censored"))
    return costs.speedup_cube(runs, ["query", "fragments"]).select("query", "fragments", "mean_speedup", "n_lower_bounds", "n_cells")


def precision_recall(spark, folder):
    ds = dataset(spark, folder)
    return costs.all_accuracy(ds.assignment, ds.positions, ALPHA)


def row_accuracy(spark, folder):
    ds = dataset(spark, folder)
    t = query_terms(ds)
    return costs.accuracy(ds, t["s1"], answering.locate(ds, t["s1"])).unionByName(costs.accuracy(ds, t["diff"], answering.locate(ds, t["diff"])))


def _modulo_site(df: DataFrame, key: Column | str) -> DataFrame:
    return df.withColumn("site", F.pmod(key if isinstance(key, Column) else F.col(key), F.lit(SITES)).cast("int"))


def local_join_completeness(spark, folder):
    """A chain of three relations with one affinity key each: its joins cannot all be local."""
    lines = read_table(spark, folder, "lineitem").select("l_orderkey", "l_partkey")
    orders = read_table(spark, folder, "orders").select("o_orderkey", "o_custkey")
    customer = read_table(spark, folder, "customer").select("c_custkey")
    ls, os_, cs = _modulo_site(lines, "l_orderkey"), _modulo_site(orders, "o_orderkey"), _modulo_site(customer, "c_custkey")
    first = costs.completeness(ls.join(os_, (F.col("l_orderkey") == F.col("o_orderkey")) & (ls.site == os_.site)), lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey"))).select(F.lit("lineitem-orders").alias("join"), "*")
    second = costs.completeness(os_.join(cs, (F.col("o_custkey") == F.col("c_custkey")) & (os_.site == cs.site)), orders.join(customer, F.col("o_custkey") == F.col("c_custkey"))).select(F.lit("orders-customer").alias("join"), "*")
    return first.unionByName(second)


def round_robin_completeness(spark, folder):
    """Dealt out in turn, a person's rows stand on different sites and local joins lose most of them."""
    ds = dataset(spark, folder)
    from pyspark.sql import Window

    deal = lambda df, *order: df.withColumn("site", F.pmod(F.row_number().over(Window.partitionBy(F.pmod(F.col("person_id"), F.lit(7))).orderBy(*order)), F.lit(SITES)).cast("int"))
    a, b = deal(ds.base["condition"], "person_id", "term"), deal(ds.base["therapy"], F.desc("person_id"))
    return costs.completeness(answering.local_join(a, b, "person_id"), answering.local_join(a, b, "person_id", local_only=False))


def fragment_completeness(spark, folder):
    """With derived fragments at their primary fragment's site every join is local."""
    ds = dataset(spark, folder)
    a, b = ds.condition.withColumnRenamed("fragment_id", "site"), ds.therapy.withColumnRenamed("fragment_id", "site")
    return costs.completeness(answering.local_join(a, b, "person_id"), ds.base["condition"].join(ds.base["therapy"], "person_id"))


def shipped_rows(spark, folder):
    """Rows that non-local joins would move, orders to customers."""
    orders = _modulo_site(read_table(spark, folder, "orders").select(F.col("o_custkey").alias("k"), "o_orderkey"), "o_orderkey")
    customer = _modulo_site(read_table(spark, folder, "customer").select(F.col("c_custkey").alias("k")), "k")
    return costs.shipped_rows(orders, customer, "k")


def median_tree(spark, folder):
    orders = read_table(spark, folder, "orders").select("o_orderkey", "o_custkey", "o_totalprice")
    laid = baselines.median_tree_layout(orders, ["o_custkey", "o_totalprice"], 3)
    return laid.groupBy("leaf").agg(F.count("*").alias("n_rows"), F.min("o_custkey").alias("lo"), F.max("o_custkey").alias("hi"))


def median_tree_skipping(spark, folder):
    orders = read_table(spark, folder, "orders").select("o_orderkey", "o_custkey", "o_totalprice")
    laid = baselines.median_tree_layout(orders, ["o_custkey", "o_totalprice"], 3)
    return baselines.median_tree_blocks(laid, "o_custkey", 10, 40)


def reference_layout(spark, folder):
    """Customers by key; orders follow their customer and lines their order: rows for each partition."""
    customer = read_table(spark, folder, "customer").select("c_custkey")
    orders = read_table(spark, folder, "orders").select("o_orderkey", "o_custkey")
    lines = read_table(spark, folder, "lineitem").select("l_orderkey")
    a, b, c = baselines.reference_layout(customer, "c_custkey", [(orders, "o_custkey", "c_custkey"), (lines, "l_orderkey", "o_orderkey")], SITES, by=baselines.by_value)
    n = lambda df, name: df.groupBy(F.col("part").alias("fragment_id")).agg(F.count("*").alias(name))
    return n(a, "customers").join(n(b, "orders"), "fragment_id").join(n(c, "lines"), "fragment_id")


def geo_documents(spark, folder):
    """Partial secondary: labels of documents from sources like one source."""
    ds = dataset(spark, folder, "documents", 0.3)
    return answering.answer(ds, CohortQuery({"c": ("D00.002.001",)}, ("therapy",), ("c_term", "person_id", "prescription")))


def stream_replay(spark, folder):
    """Events through a stream with their fragments, counted by hour; the batch over the same rows is the oracle."""
    path, out = new_path(spark, "events"), new_path(spark, "stream")
    coded = taxonomy.event_codes(spark, folder).where("tree_number is not null").select("event_id", F.col("ts").cast("timestamp").alias("ts"), F.col("tree_number").alias("term"))
    coded.repartition(3).write.parquet(path)
    terms = materialize(coded.select("term", F.col("term").alias("tree_number")).distinct(), "terms")
    assignment = materialize(clustering.farthest_first(terms, ALPHA), "assignment")
    stream = spark.readStream.schema(coded.schema).option("maxFilesPerTrigger", 1).parquet(path)
    counts = fragment_stream(stream, assignment).groupBy(F.date_trunc("hour", "ts").alias("hour"), "fragment_id").agg(F.count("*").alias("n"))

    def put(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={batch_id}")

    counts.writeStream.outputMode("complete").foreachBatch(put).option("checkpointLocation", f"{out}-state").trigger(availableNow=True).start().awaitTermination()
    done = spark.read.parquet(out)
    last = done.agg(F.max("batch").alias("b"))
    return done.join(F.broadcast(last), F.col("batch") == F.col("b")).select(F.date_format("hour", "yyyy-MM-dd HH").alias("hour"), F.col("fragment_id").cast("int").alias("fragment_id"), "n")


def cosine_clusters(spark, folder):
    """Clusters of all vectors under scaled cosine, each at least 0.6 similar to its head."""
    return clustering.farthest_first_vectors(read_table(spark, folder, "embeddings"), 0.6).withColumn("sim", F.round("sim", 6))


def profile_similarity(spark, folder):
    """Suppliers most like supplier 0 by place, balance and name characters."""
    from ..functions import from_path_len, tree_path_len

    nation = read_table(spark, folder, "nation").select("n_nationkey", F.concat(F.lit("G00"), level_code(F.col("n_regionkey") + 1), level_code(F.col("n_nationkey") + 1)).alias("number"))
    s = read_table(spark, folder, "supplier").join(F.broadcast(nation), F.col("s_nationkey") == F.col("n_nationkey"))
    one = s.where("s_suppkey = 0").select(F.col("number").alias("n0"), F.col("s_acctbal").alias("b0"), F.split("s_name", "").alias("c0"))
    sim = weighted([(from_path_len(tree_path_len("number", "n0")), 2.0), (numeric_similarity(F.col("s_acctbal"), F.col("b0"), 10_000), 1.0), (set_similarity(F.split("s_name", ""), F.col("c0")), 1.0)])
    return s.join(F.broadcast(one)).select("s_suppkey", F.round(sim, 6).alias("sim"))


def as_of_join(spark, folder):
    """Each order with the user's latest event value at or before a time derived from it."""
    events = read_table(spark, folder, "events").select("user_id", "ts", "value")
    asks = events.groupBy("user_id").agg((F.max("ts") - F.expr("interval 6 hours")).alias("asked"))
    return relational.as_of_join(asks, events, by="user_id", left_time="asked", right_time="ts", values=["value"]).select("user_id", "value")


def interval_join(spark, folder):
    events = read_table(spark, folder, "events")
    errors = events.where("event_type = 'error'").select("user_id", "ts", "event_id")
    clicks = events.where("event_type = 'click'").select("user_id", "ts", "event_id")
    return relational.interval_join(errors, clicks, by="user_id", left_time="ts", right_time="ts", seconds=1800).select("event_id", "r_event_id")


def range_join(spark, folder):
    parts = read_table(spark, folder, "part").select("p_partkey", "p_retailprice")
    bands = spark.createDataFrame([(k, 900.0 + 60 * k, 1000.0 + 60 * k) for k in range(8)], "band int, low double, high double")
    return relational.range_join(parts, bands, value="p_retailprice", low="low", high="high", width=100.0).groupBy("band").agg(F.count("*").alias("n"))


def top_orders(spark, folder):
    orders = read_table(spark, folder, "orders").select("o_custkey", "o_orderkey", "o_totalprice")
    return relational.top_per_group(orders, "o_custkey", [F.desc("o_totalprice"), F.col("o_orderkey")], 2)


def price_histogram(spark, folder):
    return relational.histogram(read_table(spark, folder, "orders"), "o_totalprice", 10_000.0)


def event_sessions(spark, folder):
    return relational.sessions(read_table(spark, folder, "events"), "user_id", "ts", 3600).groupBy("user_id").agg(F.count("*").alias("n_sessions"), F.max("n").alias("longest"))


def hash_sample(spark, folder):
    return relational.hash_sample(read_table(spark, folder, "orders"), "o_orderkey", 0.1).select("o_orderkey")


def node_ancestors(spark, folder):
    return relational.ancestors(taxonomy.geo_tree(spark, folder), "tree_number").select("term", "level", "ancestor")


def salted_totals(spark, folder):
    lines = read_table(spark, folder, "lineitem").select("l_returnflag", "l_quantity", "l_orderkey", "l_linenumber", "l_partkey")
    return relational.salted_aggregate(lines, "l_returnflag", {"q": F.sum("l_quantity"), "n": F.count("*")}, {"quantity": F.sum("q"), "n_rows": F.sum("n")})


def rollup_cube(spark, folder):
    """Rows of fragments by level: a roll-up of the condition along the tree."""
    c = dataset(spark, folder).condition.select(path_numbers("term").alias("p"))
    return c.rollup(F.get("p", F.lit(1)).alias("level_1"), F.get("p", F.lit(2)).alias("level_2")).agg(F.count("*").alias("n_rows"))


QUERIES = {
    "geo_answer": geo_answer, "taxonomy_nodes": taxonomy_nodes, "taxonomy_edges": taxonomy_edges, "taxonomy_validate": taxonomy_validate, "taxonomy_counts": taxonomy_counts,
    "taxonomy_paths": taxonomy_paths, "taxonomy_subtree": taxonomy_subtree, "term_mapping": term_mapping, "path_len_pairs": path_len_pairs, "path_len_multi": path_len_multi, "path_len_all_multi": path_len_all_multi,
    "graph_bfs": graph_bfs, "merged_graph": merged_graph, "similarity_sparse": similarity_sparse, "clusters_geo": clusters_geo, "clusters_geo_loop": clusters_geo_loop,
    "clusters_geo_table": clusters_geo_table, "clusters_catalog": clusters_catalog(), "clusters_catalog_oldest": clusters_catalog(tie_rule="oldest"), "clusters_catalog_fine": clusters_catalog(TIES_ALPHA),
    "cluster_members": cluster_members, "clusters_audit": clusters_audit, "alpha_sweep": alpha_sweep, "term_subsets": term_subsets, "subtree_cut": subtree_cut,
    "threshold_components": threshold_components, "incremental_insert": incremental_insert, "delete_terms": delete_terms, "primary_fragment_sizes": primary_fragment_sizes,
    "derived_fragment_sizes": derived_fragment_sizes, "derived_arrays": derived_arrays, "derived_orphans": derived_orphans, "derived_chain": derived_chain, "fragment_audit": fragment_audit,
    "reconstruct_primary": reconstruct_primary, "placement": placement, "placement_balanced": placement_balanced, "redundancy": redundancy, "redundancy_customers": redundancy_customers, "skew": skew,
    "locate_terms": locate_terms, "locate_ties": locate_ties, "tie_policies": tie_policies, "q_or_terms": q_or_terms, "q_residual": q_residual, "ranked_answer": ranked_answer,
    "ball_scope": ball_scope, "similar_people": similar_people, "answer_equality": answer_equality, "scanned_rows": scanned_rows, "scan_cube": scan_cube, "precision_recall": precision_recall,
    "row_accuracy": row_accuracy, "local_join_completeness": local_join_completeness, "round_robin_completeness": round_robin_completeness, "fragment_completeness": fragment_completeness,
    "shipped_rows": shipped_rows, "median_tree": median_tree, "median_tree_skipping": median_tree_skipping, "reference_layout": reference_layout, "geo_documents": geo_documents,
    "stream_replay": stream_replay, "cosine_clusters": cosine_clusters, "profile_similarity": profile_similarity, "as_of_join": as_of_join, "interval_join": interval_join,
    "range_join": range_join, "top_orders": top_orders, "price_histogram": price_histogram, "event_sessions": event_sessions, "hash_sample": hash_sample, "node_ancestors": node_ancestors,
    "salted_totals": salted_totals, "rollup_cube": rollup_cube,
} | published.QUERIES | {f"{q}_{way}": _cohort(q, way) for q in ("q1", "q2", "q3", "q4", "q5") for way in ("clustered", "hash_in", "round_robin_in", "exact", "ball")}

