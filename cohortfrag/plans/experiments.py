"""The experiments: growing tables and term sets, thresholds, layouts side by side, and modifications, each with its SQL twin.

The tables of :func:`ratio_tables` have the shape of the published ones: two conditions, one profile and one therapy a person, terms
drawn evenly from the first N terms, any number of tuples.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import from_path_len, radius
from ..operators import answering, baselines, clustering, costs, fragments, layout, similarity, taxonomy
from ..operators.layout import Dataset
from ..sources import materialize, read_table
from ..sources.scratch import new_path
from ..streaming import ingest
from ..streaming.ingest import ClusterState
from . import oracles as sql
from . import sqlfront
from .workloads import ALPHA, GEO_ALPHA, SITES, _active, _once, cohort_queries, dataset, query_terms

#: Sizes of the term sets; None is all terms. A size beyond what there is takes all.
TERM_SETS = (100, 500, 1000, 2500, 4798, None)
TUPLES = (20_000, 200_000, 2_000_000)
ALPHAS = (0.12, 0.15, 0.22, 0.3, 0.6)
#: Tuples of the queries that SQL checks.
CHECKED = 20_000


def _draw(text: Column, n: Column) -> Column:
    """A number below n from 32 bits of a text's MD5."""
    return F.pmod(F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long"), n)


def ratio_tables(spark: SparkSession, folder: str, tuples: int, n_terms: int | None = None) -> dict[str, DataFrame]:
    """``tuples`` in all, a quarter of them persons: person i has two drawn conditions, and the profile and therapy of order i modulo the orders."""
    orders = read_table(spark, folder, "orders")
    n_orders = max(1, orders.count())
    ranked = _active(spark, folder).withColumn("k", F.row_number().over(Window.orderBy(F.md5("term"))) - 1)
    terms = materialize(ranked.where(F.col("k") < n_terms) if n_terms is not None else ranked, "term-set")
    size = terms.count()
    persons = spark.range(max(1, tuples // 4)).withColumnRenamed("id", "person_id")
    drawn = persons.select("person_id", F.explode(F.array(F.lit(1), F.lit(2))).alias("i")).select("person_id", _draw(F.concat_ws("/", "person_id", "i"), F.lit(size)).alias("k"))
    customer = read_table(spark, folder, "customer")
    held = orders.join(customer, F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "c_name", "o_totalprice", "c_mktsegment")
    order = F.pmod("person_id", F.lit(n_orders))
    return {
        "condition": drawn.join(terms.select("k", "term"), "k").select("person_id", "term"),
        "profile": persons.join(held, order == F.col("o_orderkey")).select("person_id", F.col("c_name").alias("name"), F.col("o_totalprice").alias("age"), F.col("c_mktsegment").alias("address")),
        "therapy": persons.join(orders, order == F.col("o_orderkey")).select("person_id", F.col("o_orderpriority").alias("prescription")),
    }


def ratio_dataset(spark: SparkSession, folder: str, tuples: int, n_terms: int | None) -> Dataset:
    def make() -> Dataset:
        tree = _once(spark, "catalog-positions", folder, lambda: materialize(taxonomy.catalog_tree(spark, folder), "positions"))
        return layout.load(spark, {k: materialize(v, k) for k, v in ratio_tables(spark, folder, tuples, n_terms).items()}, tree, ALPHA)

    return _once(spark, f"ratio-{tuples}-{n_terms}", folder, make)


def rows_read(ds: Dataset) -> dict[str, tuple[int, int]]:
    """By query: rows of the fragments that the clustered answer reads, and of the tables that the default one reads."""
    n = {name: {r.fragment_id: r["count"] for r in getattr(ds, name).groupBy("fragment_id").count().collect()} for name in ("condition", "profile", "therapy")}  # one row a fragment
    total = {k: v.count() for k, v in ds.base.items()}
    out = {}
    for name, q in cohort_queries(ds).items():
        at = [answering.locate(ds, t[0])[0] for t in q.similar.values()]
        out[name] = sum(n["condition"].get(f, 0) for f in at) + sum(n[s].get(at[0], 0) for s in q.secondaries), total["condition"] * len(at) + sum(total[s] for s in q.secondaries)
    return out


def term_queries(spark: SparkSession, folder: str) -> DataFrame:
    """The five queries for each size of the term set: answers, and rows read by the clustered and the default layout."""
    rows = []
    for n in TERM_SETS:
        ds = ratio_dataset(spark, folder, CHECKED, n)
        read = rows_read(ds)
        for name, q in cohort_queries(ds).items():
            rows.append((n or 0, name, answering.answer(ds, q).count(), *read[name]))
    return spark.createDataFrame(rows, "asked int, query string, answers long, rows_clustered long, rows_default long")


def size_queries(spark: SparkSession, folder: str) -> DataFrame:
    """The five queries on all terms for growing tables: answers and their share of the rows that each layout reads."""
    rows = []
    for tuples in (2_000, 20_000, 100_000):
        ds = ratio_dataset(spark, folder, tuples, None)
        read = rows_read(ds)
        for name, q in cohort_queries(ds).items():
            rows.append((tuples, name, answering.answer(ds, q).count(), *read[name]))
    return spark.createDataFrame(rows, "tuples int, query string, answers long, rows_clustered long, rows_default long")


def term_sweep(spark: SparkSession, folder: str) -> DataFrame:
    """For each size of the term set: rows, terms, clusters, copies of a person's secondary rows, and a fragment's mean share of the rows."""
    out = None
    for n in TERM_SETS:
        ds = ratio_dataset(spark, folder, CHECKED, n)
        member = fragments.membership(ds.condition, "person_id").agg(F.count("*").alias("memberships"), F.count_distinct("person_id").alias("persons"))
        one = ds.condition.agg(F.count("*").alias("n_rows"), F.count_distinct("term").alias("terms"), F.count_distinct("fragment_id").alias("clusters")).crossJoin(member)
        one = one.select(F.lit(n or 0).alias("asked"), "n_rows", "terms", "clusters", F.round(F.col("memberships") / F.col("persons"), 6).alias("copies"), F.round(1 / F.col("clusters"), 6).alias("mean_share"))
        out = one if out is None else out.unionByName(one)
    return out


def alpha_measures(spark: SparkSession, folder: str) -> DataFrame:
    """For each threshold: clusters, mean precision and recall of a cluster against its term's ball, skew of the fragments, copies of a row."""
    base = _once(spark, "ratio-tables-alpha", folder, lambda: {k: materialize(v, k) for k, v in ratio_tables(spark, folder, CHECKED, 500).items()})
    positions = materialize(base["condition"].select("term", F.col("term").alias("tree_number")).distinct(), "terms")
    out = None
    for alpha in ALPHAS:
        assignment = materialize(clustering.farthest_first(positions, alpha), "assignment")
        f = fragments.primary(base["condition"], "term", assignment)
        accuracy = costs.all_accuracy(assignment, positions, alpha).agg(F.round(F.avg(F.col("hit") / F.col("in_cluster")), 6).alias("precision"), F.round(F.avg(F.col("hit") / F.col("in_ball")), 6).alias("recall"))
        copies = fragments.membership(f, "person_id").agg(F.round(F.count("*") / F.count_distinct("person_id"), 6).alias("copies"))
        one = costs.skew(f).select("fragments", "max_over_mean").crossJoin(accuracy).crossJoin(copies).select(F.lit(alpha).alias("alpha"), "*")
        out = one if out is None else out.unionByName(one)
    return out


def layout_comparison(spark: SparkSession, folder: str) -> DataFrame:
    """The first query on three layouts: rows stored for its tables, rows and sites that it touches, and rows of the answer.

    ``clusters`` reads one fragment at one site. ``references`` keeps persons and what refers to them together by the remainder
    of their id, as a chain of references from a root does; related terms are everywhere. ``medians`` halves the primary table by terms
    and persons and skips blocks by their ranges; the joined table is read whole.
    """
    ds = dataset(spark, folder)
    q = cohort_queries(ds)["q1"]
    c, p = ds.base["condition"], ds.base["profile"]
    n = {k: v.count() for k, v in (("c", c), ("p", p), ("fc", ds.condition), ("fp", ds.profile))}
    read = rows_read(ds)["q1"]
    site = layout.place(ds.condition.groupBy("fragment_id").agg(F.count("*").alias("n_rows")), SITES)
    answers = answering.answer(ds, q).count()
    at = answering.locate(ds, next(iter(q.similar.values()))[0])
    rows = [("clusters", n["fc"] + n["fp"], read[0], site.where(F.col("fragment_id").isin(at)).select("site").distinct().count(), answers)]
    # persons by remainder; their conditions follow them
    people, ill = baselines.reference_layout(p, "person_id", [(c, "person_id", "person_id")], SITES, by=baselines.by_value)
    wide = baselines.cluster_terms(ds, next(iter(q.similar.values()))).withColumnRenamed("term", "_t")
    related = ill.join(wide, F.col("term") == F.col("_t"), "left_semi")
    local = related.join(people.select("person_id", "part", "name"), ["person_id", "part"])
    rows.append(("references", people.count() + ill.count(), people.count() + ill.count(), related.select("part").distinct().count(), local.count()))
    # blocks by halves of the terms' ranks and of the persons
    rank = materialize(c.select("term").distinct().withColumn("rank", F.row_number().over(Window.orderBy("term"))), "ranks")
    laid = baselines.median_tree_layout(c.join(rank, "term"), ["rank", "person_id"], 4)
    wanted = rank.join(wide, F.col("term") == F.col("_t"), "left_semi").agg(F.min("rank").alias("lo"), F.max("rank").alias("hi")).first()
    blocks = baselines.median_tree_blocks(laid, "rank", wanted.lo, wanted.hi).collect()  # 2^4 blocks at most
    kept = laid.where(F.col("leaf").isin([b.leaf for b in blocks])).join(wide, F.col("term") == F.col("_t"), "left_semi").join(p, "person_id")
    rows.append(("medians", n["c"] + n["p"], sum(b.n_rows for b in blocks) + n["p"], len({b.leaf % SITES for b in blocks}), kept.count()))
    return spark.createDataFrame(rows, "layout string, rows_stored long, rows_read long, sites long, answers long")


def single_key_chain(spark: SparkSession, folder: str) -> DataFrame:
    """Rows of the whole chain lines - orders - customers that sites find on their own, one affinity key a relation."""
    lines = read_table(spark, folder, "lineitem").select("l_orderkey", "l_linenumber")
    orders = read_table(spark, folder, "orders").select("o_orderkey", "o_custkey")
    customer = read_table(spark, folder, "customer").select("c_custkey")
    a, b, c = baselines.single_key_chain([(lines, "l_orderkey"), (orders, "o_orderkey"), (customer, "c_custkey")], SITES, by=baselines.by_value)
    at = lambda x, y: (F.col("l_orderkey") == F.col("o_orderkey")) & (x.site == y.site)
    local = a.join(b, at(a, b)).join(c, (F.col("o_custkey") == F.col("c_custkey")) & (b.site == c.site))
    whole = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(customer, F.col("o_custkey") == F.col("c_custkey"))
    return costs.completeness(local, whole)


def site_answers(spark: SparkSession, folder: str) -> DataFrame:
    """Rows of the first query's answer by the site that gives them: one for a clustered layout, all with hashed persons."""
    ds = dataset(spark, folder)
    q = cohort_queries(ds)["q1"]
    at = answering.locate(ds, next(iter(q.similar.values()))[0])[0]
    site = layout.place(ds.condition.groupBy("fragment_id").agg(F.count("*").alias("n_rows")), SITES).where("replica = 0")
    c = ds.condition.where(F.col("fragment_id") == at).join(site, "fragment_id")
    p = ds.profile.where(F.col("fragment_id") == at).join(site, "fragment_id").select("person_id", "name", "site")
    ours = answering.local_join(c, p, "person_id").groupBy("site").agg(F.count("*").alias("n")).select(F.lit("clusters").alias("layout"), "site", "n")
    people, ill = baselines.reference_layout(ds.base["profile"], "person_id", [(ds.base["condition"], "person_id", "person_id")], SITES, by=baselines.by_value)
    wide = baselines.cluster_terms(ds, next(iter(q.similar.values())))
    hashed = ill.join(wide, "term", "left_semi").join(people.select("person_id", "part"), ["person_id", "part"]).groupBy(F.col("part").alias("site")).agg(F.count("*").alias("n"))
    return ours.unionByName(hashed.select(F.lit("references").alias("layout"), "site", "n"))


def modifications(spark: SparkSession, folder: str) -> DataFrame:
    """(step, check, violations): terms in three batches, then rows deleted and updated, each against a layout made anew."""
    ds = dataset(spark, folder)
    active = materialize(_active(spark, folder).withColumn("h", F.substring(F.md5("term"), 1, 1)), "terms")
    batches = [active.where(c).drop("h") for c in ("h < '5'", "h >= '5' and h < 'a'", "h >= 'a'")]
    assignment, held = materialize(clustering.farthest_first(batches[0], ALPHA), "assignment"), batches[0]
    for new in batches[1:]:
        assignment = materialize(clustering.insert_terms(assignment, held, new, ALPHA), "assignment")
        held = held.unionByName(new)
    wanted = ["not_covered", "assigned_twice", "too_far", "heads_too_near"]
    out = clustering.audit(assignment, held, ALPHA).where(F.col("check").isin(wanted)).select(F.lit("batches").alias("step"), "check", "violations")
    # every ninth person leaves; every seventh gets the term that is next in order
    following = active.select("term", F.coalesce(F.lead("term").over(Window.orderBy("term")), F.first("term").over(Window.orderBy("term").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))).alias("_next"))
    condition, therapy = ds.base["condition"], ds.base["therapy"]
    gone = condition.where("person_id % 9 = 0").select("person_id").distinct()
    changed = condition.where("person_id % 9 <> 0 and person_id % 7 = 0").join(following, "term")
    old, new = changed.select("person_id", "term"), changed.select("person_id", F.col("_next").alias("term"))
    before = fragments.primary(condition, "term", assignment)
    secondary = fragments.derived(therapy, before, "person_id")
    after, derived = fragments.modify(before, secondary, therapy, assignment, key="person_id", attribute="term", deleted=condition.join(gone, "person_id", "left_semi").unionByName(old), inserted=new)
    kept = condition.where("person_id % 9 <> 0 and person_id % 7 <> 0").unionByName(new)
    fresh = fragments.primary(kept, "term", assignment)
    count = lambda df, name: df.agg(F.count("*").alias("violations")).select(F.lit("rows").alias("step"), F.lit(name).alias("check"), "violations")
    return (
        out.unionByName(count(after.exceptAll(fresh), "condition_added")).unionByName(count(fresh.exceptAll(after), "condition_lost"))
        .unionByName(count(derived.exceptAll(fragments.derived(therapy, fresh, "person_id").select(*derived.columns)), "therapy_added"))
        .unionByName(count(fragments.derived(therapy, fresh, "person_id").select(*derived.columns).exceptAll(derived), "therapy_lost"))
        .unionByName(count(after, "n_condition"))
    )


def label_groups(spark: SparkSession, folder: str) -> DataFrame:
    """Given labels as clusters of the vectors."""
    vectors = read_table(spark, folder, "embeddings")
    return clustering.label_groups(vectors, "vec_id", "label").groupBy("cluster").agg(F.count("*").alias("n"), F.min("term").alias("first"))


def customer_levels(spark: SparkSession, folder: str) -> DataFrame:
    """Tree numbers of all customers in a level of more than 999 values."""
    return taxonomy.customer_codes(spark, folder)


def customer_children(spark: SparkSession, folder: str) -> DataFrame:
    """The same tree with customers numbered within their nation."""
    return taxonomy.customer_codes(spark, folder, within="parent")


def array_layout_answers(spark: SparkSession, folder: str) -> DataFrame:
    """Answers of the five queries from secondaries that are stored once, with the array of their fragments."""
    def make() -> Dataset:
        ds = dataset(spark, folder)
        return layout.load(spark, ds.base, ds.positions, ALPHA, membership=True)

    ds = _once(spark, "orders-arrays", folder, make)
    return spark.createDataFrame([(name, answering.answer(ds, q).count()) for name, q in cohort_queries(ds).items()], "query string, answers long")


#: Thresholds of the further workloads.
WORKLOADS = {"customers": ALPHA, "documents": 0.3, "events": ALPHA}


def workload_queries(spark: SparkSession, folder: str) -> DataFrame:
    """The five queries on the further workloads: many conditions a person, a partial secondary, a stream's rows."""
    rows = []
    for name, alpha in WORKLOADS.items():
        ds = dataset(spark, folder, name, alpha)
        read = rows_read(ds)
        rows += [(name, q, answering.answer(ds, query).count(), *read[q]) for q, query in cohort_queries(ds).items()]
    return spark.createDataFrame(rows, "workload string, query string, answers long, rows_clustered long, rows_default long")


def clusters_graph(spark: SparkSession, folder: str) -> DataFrame:
    """Clusters of nations on path lengths that a search of the graph found, through a stored similarity table."""
    geo = taxonomy.geo_tree(spark, folder)
    nations = materialize(geo.where(F.length("tree_number") == 11).select("term"), "nations")
    found = similarity.graph_path_len(similarity.merged_term_edges(geo), nations)
    table = found.join(nations.withColumnRenamed("term", "node"), "node", "left_semi").select(F.col("source").alias("a"), F.col("node").alias("b"), from_path_len("path_len").alias("sim"))
    return clustering.farthest_first_table(materialize(table, "graph-table"), GEO_ALPHA).select("term", "head", "cluster_id", "sim")


def on_demand(spark: SparkSession, folder: str) -> DataFrame:
    """Similarities asked one at a time; a term that is in no tree is similar to nothing."""
    geo = taxonomy.geo_tree(spark, folder)
    pairs = [("NATION_7", "NATION_2"), ("NATION_7", "NATION_3"), ("WORLD", "NATION_3"), ("NATION_4", "NATION_4"), ("NATION_4", "nowhere")]
    return spark.createDataFrame([(a, b, similarity.sim(geo, a, b)) for a, b in pairs], "a string, b string, sim double")


def cached_sites(spark: SparkSession, folder: str) -> DataFrame:
    """The in-memory layout: every site is one partition, and has its fragments' rows."""
    ds = dataset(spark, folder)
    place = layout.place(ds.condition.groupBy("fragment_id").agg(F.count("*").alias("n_rows")), SITES)
    held = layout.cache_placed(ds.condition, place, SITES)
    out = held.groupBy("site", F.spark_partition_id().alias("part")).agg(F.count("*").alias("n_rows"), F.count_distinct("fragment_id").alias("fragments")).collect()  # a row a site
    held.unpersist()
    return spark.createDataFrame([(r.site, r.part, r.n_rows, r.fragments) for r in out], "site int, part int, n_rows long, fragments long")


def rewrite_facts(spark: SparkSession, folder: str) -> DataFrame:
    """What the rewritten text of a query reads, by alias."""
    ds = dataset(spark, folder)
    t = query_terms(ds)
    text = f"SELECT p.name FROM condition c JOIN condition d ON c.person_id = d.person_id JOIN profile p ON p.person_id = c.person_id WHERE c.term = '{t['s1']}' AND d.term = '{t['diff']}'"
    facts = sqlfront.explain_rewrite(spark, text, ds)
    return spark.createDataFrame([(a, f, h, "'" in facts["sql"]) for a in facts["fragments"] for f, h in zip(facts["fragments"][a], facts["heads"][a], strict=True)], "alias string, fragment_id int, head string, names_a_term boolean")


def ingest_stream(spark: SparkSession, folder: str) -> DataFrame:
    """Events loaded batch by batch, new terms splitting off as they come: rows and fragments of each term."""
    rows = taxonomy.event_codes(spark, folder).where("tree_number is not null").select("event_id", F.col("tree_number").alias("term"), "tree_number")
    source, out = new_path(spark, "ingest-in"), new_path(spark, "ingest-out")
    rows.repartition(3).write.parquet(source)
    known = materialize(rows.where("event_id % 50 = 0").select("term", "tree_number").distinct(), "known-terms")
    state = ClusterState(clustering.farthest_first(known, ALPHA), known, ALPHA, f"{out}-state")
    stream = spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(source)
    ingest(stream, state, out, f"{out}-checkpoint").awaitTermination()
    return spark.read.parquet(out).groupBy("term").agg(F.count("*").alias("n_rows"), F.count_distinct("fragment_id").alias("fragments"))


def several_fragments(spark: SparkSession, folder: str) -> DataFrame:
    """Alternatives from two clusters, ranked by the nearer of their terms, the first 200."""
    ds = dataset(spark, folder)
    t = query_terms(ds)
    return answering.answer(ds, answering.CohortQuery({"c": (t["s1"], t["diff"])}, ("therapy",), ("c_term", "person_id", "prescription")), rank=True, limit=200)


def _terms_sql(n: int | None) -> str:
    return f"terms AS (SELECT term, number FROM (SELECT term, term AS number, row_number() OVER (ORDER BY md5(term)) AS r FROM active) z{'' if n is None else f' WHERE r <= {n}'})"


def _ratio_sql(tuples: int, n: int | None) -> list[str]:
    return [
        sql._CATALOG, _terms_sql(n), "ranks AS MATERIALIZED (SELECT term, row_number() OVER (ORDER BY md5(term)) - 1 AS k, count(*) OVER () AS size FROM terms)",
        f"persons AS (SELECT unnest(range(0, {max(1, tuples // 4)})) AS person_id)",
        """condition AS MATERIALIZED (SELECT person_id, term FROM (SELECT person_id, ('0x' || substr(md5(person_id || '/' || i), 1, 8))::BIGINT AS h FROM persons, (SELECT unnest([1, 2]) AS i) y) z
  JOIN ranks ON z.h % size = k)""",
        """profile AS MATERIALIZED (SELECT person_id, c_name AS name, o_totalprice AS age, c_mktsegment AS address FROM persons JOIN orders ON o_orderkey = person_id % (SELECT count(*) FROM orders) JOIN customer ON o_custkey = c_custkey)""",
        """therapy AS MATERIALIZED (SELECT person_id, o_orderpriority AS prescription FROM persons JOIN orders ON o_orderkey = person_id % (SELECT count(*) FROM orders))""",
        "used AS (SELECT DISTINCT term, term AS number FROM condition)",
    ]


def _five_sql(parts: list[str], head: str, tag: str) -> str:
    """One row a query: answers, and rows read in either layout. ``parts`` end with the clustering, and have the three tables."""
    parts = [*parts, sql._FRAGMENTED, sql._PICK]
    parts += [f"x{i} AS MATERIALIZED (SELECT person_id FROM f JOIN {s} s ON f.fragment_id = s.cluster_id)" for i, s in enumerate(("s1", "s2", "s3"))]
    parts += [f"n{t} AS MATERIALIZED (SELECT count(*) AS n FROM member m JOIN {t} USING (person_id) JOIN s1 ON m.fragment_id = s1.cluster_id)" for t in ("profile", "therapy")]
    rows = []
    for q, (_, joins, terms) in sql._SELECT.items():
        named = [f"x{int(s[1]) - 1}" for s in terms]
        second = [t for t in ("profile", "therapy") if f"JOIN {t} " in joins]
        ours = " + ".join([f"(SELECT count(*) FROM {x})" for x in named] + [f"(SELECT n FROM n{t})" for t in second])
        default = " + ".join([f"{len(terms)} * (SELECT count(*) FROM condition)"] + [f"(SELECT count(*) FROM {t})" for t in second])
        met = f"(SELECT {named[0]}.person_id FROM {named[0]}" + "".join(f" JOIN {x} ON {x}.person_id = {named[0]}.person_id" for x in named[1:]) + ") met"
        rows.append(f"SELECT {head}, '{q}' AS query, (SELECT count(*) FROM {met} {joins}) AS answers, {ours} AS rows_clustered, {default} AS rows_default")
    return "SELECT * FROM (" + sql._with(*parts) + " UNION ALL ".join(rows) + f") z_{tag}"


def _ratio_five(tuples: int, n: int | None, head: str) -> str:
    return _five_sql([*_ratio_sql(tuples, n), sql._clusters("used", ALPHA)], head, f"{tuples}_{n or 0}")


_EVENT_TABLES = """condition AS MATERIALIZED (SELECT user_id AS person_id, number AS term FROM event JOIN events USING (event_id) WHERE number IS NOT NULL),
profile AS MATERIALIZED (SELECT user_id AS person_id, 'user ' || user_id AS name, count(*)::DOUBLE AS age, min(event_type) AS address FROM events GROUP BY 1),
therapy AS MATERIALIZED (SELECT DISTINCT user_id AS person_id, event_type AS prescription FROM events)"""
_DOCUMENT_TABLES = """condition AS MATERIALIZED (SELECT doc_id AS person_id, number AS term FROM doc),
profile AS MATERIALIZED (SELECT doc_id AS person_id, lang AS name, n_chars::DOUBLE AS age, source AS address FROM documents),
therapy AS MATERIALIZED (SELECT doc_id AS person_id, quality || '/' || toxic AS prescription FROM labels)"""


def _alpha_sql(alpha: float) -> str:
    near = f"{sql._len('a.term', 'b.term')} <= {radius(alpha)}"
    return "SELECT * FROM (" + sql._with(*_ratio_sql(CHECKED, 500), sql._clusters("used", alpha), sql._FRAGMENTED) + f"""
SELECT {alpha}::DOUBLE AS alpha, s.fragments, s.max_over_mean, round(avg(hit / in_cluster), 6) AS "precision", round(avg(hit / in_ball), 6) AS recall, (SELECT round(count(*) / count(DISTINCT person_id), 6) FROM member) AS copies
FROM (SELECT a.term, count(*) FILTER (WHERE a.cluster_id = b.cluster_id AND {near}) AS hit, count(*) FILTER (WHERE a.cluster_id = b.cluster_id) AS in_cluster, count(*) FILTER (WHERE {near}) AS in_ball FROM assignment a, assignment b GROUP BY a.term) t,
  (SELECT count(*) AS fragments, round(max(n) / avg(n), 6) AS max_over_mean FROM (SELECT count(*) AS n FROM f GROUP BY fragment_id) y) s GROUP BY s.fragments, s.max_over_mean) z"""


def _sweep_sql(n: int | None) -> str:
    return "SELECT * FROM (" + sql._with(*_ratio_sql(CHECKED, n), sql._clusters("used", ALPHA), sql._FRAGMENTED) + f"""
SELECT {n or 0} AS asked, count(*) AS n_rows, count(DISTINCT term) AS terms, count(DISTINCT fragment_id) AS clusters, (SELECT round(count(*) / count(DISTINCT person_id), 6) FROM member) AS copies, round(1 / count(DISTINCT fragment_id), 6) AS mean_share FROM f) z"""


_WIDE = "(CASE WHEN {0} < 1000 THEN '.' || lpad({0}::VARCHAR, 3, '0') ELSE '.' || chr((65 + ({0} - 1000) // 1296)::INTEGER) || substr('0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZ', (({0} - 1000) % 1296 // 36 + 1)::INTEGER, 1) || substr('0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZ', (({0} - 1000) % 36 + 1)::INTEGER, 1) END)"
_PEOPLE = "people AS (SELECT c_custkey, c_name, n_name, n_regionkey FROM customer JOIN nation ON c_nationkey = n_nationkey)"
_RELATED = "related AS MATERIALIZED (SELECT a.term FROM assignment a JOIN s1 ON a.cluster_id = s1.cluster_id)"

QUERIES = {
    "term_queries": term_queries, "size_queries": size_queries, "term_sweep": term_sweep, "alpha_measures": alpha_measures, "layout_comparison": layout_comparison,
    "single_key_chain": single_key_chain, "site_answers": site_answers, "modifications": modifications, "label_groups": label_groups, "customer_levels": customer_levels,
    "workload_queries": workload_queries, "clusters_graph": clusters_graph, "on_demand": on_demand, "cached_sites": cached_sites, "rewrite_facts": rewrite_facts, "ingest_stream": ingest_stream,
    "customer_children": customer_children, "array_layout_answers": array_layout_answers, "several_fragments": several_fragments,
}

ORACLES = {
    "workload_queries": " UNION ALL ".join(_five_sql(parts, f"'{name}' AS workload", name) for name, parts in {
        "customers": sql._ds(tables=sql._CUSTOMER_TABLES)[:-1],
        "documents": [sql._DOCS, "terms AS (SELECT DISTINCT number AS term, number FROM doc)", sql._clusters("terms", 0.3), _DOCUMENT_TABLES],
        "events": [sql._EVENTS, "terms AS (SELECT DISTINCT number AS term, number FROM event WHERE number IS NOT NULL)", sql._clusters("terms", ALPHA), _EVENT_TABLES],
    }.items()),
    "clusters_graph": sql.ORACLES["clusters_geo_table"],
    "on_demand": sql._with(sql._GEO, "asked AS (SELECT * FROM (VALUES ('NATION_7', 'NATION_2'), ('NATION_7', 'NATION_3'), ('WORLD', 'NATION_3'), ('NATION_4', 'NATION_4'), ('NATION_4', 'nowhere')) v(a, b))")
    + f"SELECT a, b, coalesce(1.0::DOUBLE / ({sql._len('x.number', 'y.number')} + 1), 0.0) AS sim FROM asked LEFT JOIN geo x ON x.term = a LEFT JOIN geo y ON y.term = b",
    "cached_sites": sql._with(*sql._ds()) + f"SELECT (fragment_id % {SITES})::INTEGER AS site, (fragment_id % {SITES})::INTEGER AS part, count(*) AS n_rows, count(DISTINCT fragment_id) AS fragments FROM f GROUP BY 1",
    "rewrite_facts": sql._with(*sql._ds(), sql._PICK) + " UNION ALL ".join(f"SELECT '{a}' AS alias, s.cluster_id::INTEGER AS fragment_id, h.head, false AS names_a_term FROM {t} s JOIN (SELECT DISTINCT cluster_id, head FROM assignment) h USING (cluster_id)" for a, t in (("c", "s1"), ("d", "s3"))),
    "ingest_stream": f"WITH {sql._EVENTS} SELECT number AS term, count(*) AS n_rows, 1::BIGINT AS fragments FROM event WHERE number IS NOT NULL GROUP BY 1",
    "term_queries": " UNION ALL ".join(_ratio_five(CHECKED, n, f"{n or 0} AS asked") for n in TERM_SETS),
    "size_queries": " UNION ALL ".join(_ratio_five(t, None, f"{t} AS tuples") for t in (2_000, 20_000, 100_000)),
    "term_sweep": " UNION ALL ".join(map(_sweep_sql, TERM_SETS)),
    "alpha_measures": " UNION ALL ".join(map(_alpha_sql, ALPHAS)),
    "layout_comparison": sql._with(*sql._ds(), sql._PICK, _RELATED, "x AS MATERIALIZED (SELECT person_id FROM f JOIN s1 ON fragment_id = cluster_id)",
        "hits AS MATERIALIZED (SELECT person_id FROM condition JOIN related USING (term))",
        "ranks AS MATERIALIZED (SELECT term, row_number() OVER (ORDER BY term) AS rank FROM (SELECT DISTINCT term FROM condition) z)",
        "wanted AS MATERIALIZED (SELECT min(rank) AS lo, max(rank) AS hi FROM ranks JOIN related USING (term))",
        "l0 AS MATERIALIZED (SELECT person_id, rank, 0 AS leaf FROM condition JOIN ranks USING (term))",
        *(f"m{k} AS MATERIALIZED (SELECT leaf, quantile_cont({c}::DOUBLE, 0.5) AS m FROM l{k} GROUP BY leaf), l{k + 1} AS MATERIALIZED (SELECT person_id, rank, leaf * 2 + CASE WHEN {c} > m THEN 1 ELSE 0 END AS leaf FROM l{k} JOIN m{k} USING (leaf))" for k, c in enumerate(("rank", "person_id", "rank", "person_id"))),
        "blocks AS MATERIALIZED (SELECT leaf, count(*) AS n FROM l4, wanted GROUP BY leaf, lo, hi HAVING max(rank) >= lo AND min(rank) <= hi)") + f"""
SELECT 'clusters' AS layout, (SELECT count(*) FROM f) + (SELECT count(*) FROM member JOIN profile USING (person_id)) AS rows_stored,
  (SELECT count(*) FROM x) + (SELECT count(*) FROM member m JOIN s1 ON m.fragment_id = s1.cluster_id JOIN profile p ON p.person_id = m.person_id) AS rows_read, 1 AS sites, (SELECT count(*) FROM x JOIN profile USING (person_id)) AS answers
UNION ALL SELECT 'references', (SELECT count(*) FROM condition) + (SELECT count(*) FROM profile), (SELECT count(*) FROM condition) + (SELECT count(*) FROM profile), (SELECT count(DISTINCT person_id % {SITES}) FROM hits), (SELECT count(*) FROM hits JOIN profile USING (person_id))
UNION ALL SELECT 'medians', (SELECT count(*) FROM condition) + (SELECT count(*) FROM profile), (SELECT sum(n) FROM blocks)::BIGINT + (SELECT count(*) FROM profile), (SELECT count(DISTINCT leaf % {SITES}) FROM blocks), (SELECT count(*) FROM hits JOIN profile USING (person_id))""",
    "single_key_chain": f"SELECT count(*) FILTER (WHERE l_orderkey % {SITES} = o_orderkey % {SITES} AND o_orderkey % {SITES} = c_custkey % {SITES}) AS local_rows, count(*) AS all_rows, round(count(*) FILTER (WHERE l_orderkey % {SITES} = o_orderkey % {SITES} AND o_orderkey % {SITES} = c_custkey % {SITES}) / count(*), 6) AS completeness FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey",
    "site_answers": sql._with(*sql._ds(), sql._PICK, _RELATED) + f"""SELECT 'clusters' AS layout, (s1.cluster_id % {SITES})::INTEGER AS site, count(*) AS n FROM f JOIN s1 ON f.fragment_id = s1.cluster_id JOIN profile USING (person_id) GROUP BY 2
UNION ALL SELECT 'references', (person_id % {SITES})::INTEGER, count(*) FROM condition JOIN related USING (term) JOIN profile USING (person_id) GROUP BY 2""",
    "modifications": "SELECT * FROM (" + " UNION ALL ".join(f"SELECT '{s}' AS step, '{c}' AS \"check\", 0::BIGINT AS violations" for s, c in [("batches", x) for x in ("not_covered", "assigned_twice", "too_far", "heads_too_near")] + [("rows", x) for x in ("condition_added", "condition_lost", "therapy_added", "therapy_lost")])
    + ") z UNION ALL SELECT * FROM (" + sql._with(sql._PART_CODES, sql._TABLES) + "SELECT 'rows', 'n_condition', count(*) FROM condition WHERE person_id % 9 <> 0) y",
    "label_groups": "SELECT label AS cluster, count(*) AS n, min(vec_id) AS first FROM embeddings GROUP BY 1",
    "customer_levels": f"WITH {_PEOPLE}, " + ", ".join(sql._rank(f"g{i}", c, "people") for i, c in enumerate(("n_regionkey", "n_name", "c_name")))
    + f" SELECT c_custkey, 'K00' || {_WIDE.format('g0.c')} || {_WIDE.format('g1.c')} || {_WIDE.format('g2.c')} AS tree_number FROM people JOIN g0 ON n_regionkey = g0.v JOIN g1 ON n_name = g1.v JOIN g2 ON c_name = g2.v",
    "customer_children": f"WITH {_PEOPLE} SELECT c_custkey, 'K00' || {_WIDE.format('r')} || {_WIDE.format('n')} || {_WIDE.format('c')} AS tree_number FROM (SELECT c_custkey, dense_rank() OVER (ORDER BY n_regionkey) AS r, dense_rank() OVER (PARTITION BY n_regionkey ORDER BY n_name) AS n, dense_rank() OVER (PARTITION BY n_regionkey, n_name ORDER BY c_name) AS c FROM people) z",
    "array_layout_answers": "SELECT query, answers FROM (" + " UNION ALL ".join(f"SELECT '{q}' AS query, count(*) AS answers FROM ({sql._cohort(q, 'cluster')}) z_{q}" for q in sql._SELECT) + ") z",
    "several_fragments": sql._with(*sql._ds(), sql._PICK, f"sims AS MATERIALIZED (SELECT a.term, min(least({sql._len('a.term', 's1.term')}, {sql._len('a.term', 's3.term')})) AS len FROM assignment a, s1, s3 GROUP BY 1)",
        "asked AS (SELECT cluster_id FROM s1 UNION SELECT cluster_id FROM s3)")
    + "SELECT f.term AS c_term, person_id, t.prescription, 1.0::DOUBLE / (len + 1) AS sim FROM f JOIN asked ON fragment_id = cluster_id JOIN sims ON f.term = sims.term JOIN therapy t USING (person_id) ORDER BY sim DESC, c_term, person_id, prescription LIMIT 200",
}
