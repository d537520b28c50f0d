"""Worked examples and properties of the methods on small fixtures."""

import itertools

import pytest
from pyspark.sql import functions as F

from cohortfrag.functions import radius, tree_path_len
from cohortfrag.operators import answering, baselines, clustering, costs, fragments, layout, relational, similarity, taxonomy
from cohortfrag.operators.answering import CohortQuery
from cohortfrag.plans import sqlfront, workloads

GEO = "/root/testdata/sf0.001"

# Three liver terms (two siblings, one a level below their parent's sibling), one lung term and one bone term.
LIVER_A, LIVER_B, LIVER_C = "C00.001.001.001.001", "C00.001.001.001.002", "C00.001.001.001.003"
LIVER_D = "C00.001.001.002"
LUNG, BONE = "C00.002.001.001.001", "C00.003.001"


@pytest.fixture(scope="module")
def medical(spark):
    data = [(LIVER_A, "liver a"), (LIVER_B, "liver b"), (LIVER_D, "liver d"), (LUNG, "lung"), (BONE, "bone")]
    return spark.createDataFrame(data, "tree_number string, term string").cache()


def lens(df):
    return {(r.a, r.b): r.path_len for r in df.collect()}


def clusters(df):
    out = {}
    for r in df.collect():
        out.setdefault(r.cluster_id, set()).add(r.term)
    return sorted(out.values(), key=str)


def test_radius_is_exact():
    assert [radius(a) for a in (1, 0.5, 0.34, "1/3", 0.25, 0.2, 0.15, 0.125, 0.12, 1.5)] == [0, 1, 1, 2, 3, 4, 5, 7, 7, -1]


def test_tree_lengths_and_worked_example(spark, medical):
    got = lens(similarity.build_table(medical, medical))
    assert got["liver a", "liver b"] == 2 and got["liver a", "liver d"] == 3 and got["liver a", "lung"] == 8 and got["liver d", "lung"] == 7
    for alpha in (0.2, 0.17, 0.15, 0.145, 0.25):
        parts = clusters(clustering.farthest_first(medical, alpha))
        assert {"liver a", "liver b", "liver d"} in parts and {"lung"} in parts
    together = clusters(clustering.farthest_first(medical, 0.11))
    assert len(together) == 1


def test_special_cases(spark, medical):
    one = medical.where("term = 'lung'")
    assert clusters(clustering.farthest_first(one, 0.5)) == [{"lung"}]
    assert clustering.farthest_first(medical.limit(0), 0.5).count() == 0
    for alpha in (0.6, 1, 2):
        assert len(clusters(clustering.farthest_first(medical, alpha))) == 5
    assert len(clusters(clustering.farthest_first(medical, 0.01))) == 1
    assert len(clusters(clustering.farthest_first(medical, 0.9, max_clusters=3))) == 3
    nulls = medical.unionByName(spark.createDataFrame([(None, "x"), ("C00.009", None)], "tree_number string, term string"))
    assert len(clusters(clustering.farthest_first(nulls, 0.2))) == len(clusters(clustering.farthest_first(medical, 0.2)))


@pytest.mark.parametrize("alpha", [0.12, 0.15, 0.25])
@pytest.mark.parametrize("tie", ["newest", "oldest"])
def test_engines_agree_and_audit_is_clean(spark, alpha, tie):
    few = taxonomy.catalog_parts(spark, GEO).select("tree_number", F.col("tree_number").alias("term")).distinct().where("substr(tree_number, 4, 4) in ('.001', '.002')")
    a = clustering.farthest_first(few, alpha, tie_rule=tie, max_clusters=12)
    b = clustering.farthest_first(few, alpha, tie_rule=tie, engine="dataframe", max_clusters=12)
    assert a.exceptAll(b).count() == 0 and b.exceptAll(a).count() == 0
    full = clustering.farthest_first(few, alpha, tie_rule=tie)
    bad = {r.check: r.violations for r in clustering.audit(full, few, alpha).collect() if r.violations}
    assert not bad or (tie == "oldest" and set(bad) <= {"nearer_head"})
    assert full.exceptAll(clustering.farthest_first(few.orderBy(F.rand(3)), alpha, tie_rule=tie)).count() == 0


def test_table_engine_agrees(spark, medical):
    table = similarity.build_table(medical, medical, symmetric_half=False)
    for alpha in (0.11, 0.2, 0.3):
        a = clustering.farthest_first(medical, alpha).select("term", "head", "cluster_id")
        assert a.exceptAll(clustering.farthest_first_table(table, alpha).select("term", "head", "cluster_id")).count() == 0


def test_random_choices_are_seeded(spark, medical):
    one, two = (clustering.farthest_first(medical, 0.2, rng_seed=5).collect() for _ in range(2))
    assert sorted(one) == sorted(two)
    assert clustering.farthest_first(medical, 0.2, first_head="lung").where("head = 'lung' and cluster_id = 0").count() == 1


def test_within_twice_of_the_optimum(spark):
    numbers = [LIVER_A, LIVER_B, LIVER_C, LIVER_D, LUNG, BONE, "C00.002", "C00.001"]
    df = spark.createDataFrame([(n, n) for n in numbers], "tree_number string, term string")
    for alpha, half in ((0.2, 0.34), (1 / 7, 0.25)):
        greedy = clustering.farthest_first(df, alpha).select("head").distinct().count()
        assert clustering.brute_force_min_clusters(numbers, alpha) <= greedy <= clustering.brute_force_min_clusters(numbers, half)


def test_positions_closed_form_bfs_and_table_agree(spark, medical):
    tree = taxonomy.nodes(medical).select("tree_number", F.col("tree_number").alias("term"))
    bfs = similarity.graph_path_len(taxonomy.parent_edges(tree), spark.createDataFrame([(LIVER_A,), (BONE,)], "source string"))
    closed = tree.crossJoin(spark.createDataFrame([(LIVER_A,), (BONE,)], "source string")).select("source", F.col("tree_number").alias("node"), tree_path_len("tree_number", "source").alias("path_len"))
    assert bfs.exceptAll(closed).count() == 0 and closed.exceptAll(bfs).count() == 0
    sparse = similarity.build_table(medical, medical, min_sim=0.2)
    dense = similarity.build_table(medical, medical).where(F.col("path_len") <= radius(0.2))
    assert sparse.exceptAll(dense).count() == 0 and dense.exceptAll(sparse).count() == 0


def test_terms_at_several_positions(spark):
    df = spark.createDataFrame([("A00.001.001", "x"), ("A00.002.001", "x"), ("A00.002.002", "y"), ("B00.001", "z")], "tree_number string, term string")
    got = lens(similarity.build_table(df, df))
    assert got["x", "y"] == 2 and got["x", "x"] == 0 and got["x", "z"] == 2 + 1 + 2
    assert similarity.sim(df, "x", "y") == 1 / 3 and similarity.sim(df, "x", "nowhere") == 0.0
    edges = similarity.merged_term_edges(spark.createDataFrame([("A00", "r"), ("A00.001", "p"), ("A00.002", "q"), ("A00.001.001", "x"), ("A00.002.001", "x")], "tree_number string, term string"))
    assert {tuple(r) for r in edges.collect()} == {("p", "r"), ("q", "r"), ("x", "p"), ("x", "q")}


def test_csv_and_validation(spark, tmp_path):
    path = tmp_path / "tree.csv"
    path.write_text("C00,root\nC00.001, one \nC00.001.002,two\nC00.005.001,lost\n")
    p = taxonomy.read_positions(spark, str(path))
    assert {r.term for r in p.collect()} == {"root", "one", "two", "lost"}
    assert {r.check: r.violations for r in taxonomy.validate(p).collect()} == {"duplicate_number": 0, "missing_parent": 1, "odd_length": 0, "single_root": 0, "nodes_less_edges": 1}
    assert taxonomy.subtree(p, "C00.001").count() == 2
    (tmp_path / "twice.csv").write_text("C00,a\nC00,b\n")
    with pytest.raises(ValueError, match="more than once"):
        taxonomy.read_positions(spark, str(tmp_path / "twice.csv"))
    two = spark.createDataFrame([("A00", "a"), ("B00", "b"), ("B00.001", "c")], "tree_number string, term string")
    assert {tuple(r) for r in taxonomy.parent_edges(two).collect()} == {("A00", taxonomy.VIRTUAL_ROOT), ("B00", taxonomy.VIRTUAL_ROOT), ("B00.001", "B00")}


def test_fragments_of_nulls_unknown_terms_and_orphans(spark, medical):
    asg = clustering.farthest_first(medical, 0.2)
    r = spark.createDataFrame([(1, "lung"), (1, "liver a"), (2, None), (3, "unknown"), (3, "liver b"), (3, "liver b")], "person_id int, term string")
    f = fragments.primary(r, "term", asg)
    assert sorted(x.fragment_id for x in f.where("term is null or term = 'unknown'").collect()) == [-1, -1]
    assert {x.violations for x in fragments.audit(r, f, "term").collect()} == {0}
    assert fragments.primary(r, "term", asg, unmapped="drop").count() == 4
    with pytest.raises(Exception, match="no cluster"):
        fragments.primary(r, "term", asg, unmapped="fail").collect()
    s = spark.createDataFrame([(1, "p"), (1, "p"), (3, "q"), (9, "z")], "person_id int, note string")
    g = fragments.derived(s, f, "person_id")
    assert {x.violations for x in fragments.audit_derived(s, f, g, "person_id").collect()} == {0}
    assert g.where("person_id = 1").count() == 4 and g.where("person_id = 9").count() == 0
    assert fragments.derived(s, f, "person_id", orphan="keep").where("fragment_id = -1 and person_id = 9").count() == 1
    back = fragments.reconstruct(g.withColumn("_row", F.xxhash64("person_id", "note")), row_id="_row")
    assert back.count() == 2


def test_placement(spark):
    sizes = spark.createDataFrame([(-1, 5), (0, 100), (1, 60), (2, 50), (3, 10)], "fragment_id int, n_rows long")
    got = {r.fragment_id: r.site for r in layout.place(sizes, 2, policy="balanced").collect()}
    assert got[0] != got[1] and got[1] == got[2]
    assert layout.place(sizes, 3, replicas=2).where("fragment_id = 2").select("site").distinct().count() == 2
    df = spark.createDataFrame([(k % 4, k) for k in range(40)], "fragment_id int, person_id int")
    placed = layout.cache_placed(df, layout.place(sizes.where("fragment_id >= 0"), 2), 2)
    by = placed.select("site", F.spark_partition_id().alias("p")).distinct().collect()
    assert all(r.site == r.p for r in by)
    placed.unpersist()


@pytest.fixture(scope="module")
def geo(spark):
    return workloads.dataset(spark, GEO, "geo", workloads.GEO_ALPHA)


def test_tie_policies_and_unknown_terms(spark, geo):
    assert answering.locate(geo, "NATION_7") == answering.locate(geo, "NATION_2")
    inner = answering.locate(geo, "WORLD", tie_policy="union")
    assert len(inner) == 5 and answering.locate(geo, "WORLD", tie_policy="first") == inner[:1]
    assert answering.locate(geo, "WORLD", tie_policy="random", rng_seed=1)[0] in inner
    with pytest.raises(ValueError, match="not in the taxonomy"):
        answering.locate(geo, "ATLANTIS")


def test_equal_answers_and_locality(spark, geo):
    q = CohortQuery({"c": ("NATION_7",)}, ("profile", "therapy"), ("person_id", "name", "prescription"))
    a = answering.answer(geo, q)
    d = costs.bag_difference(a, baselines.answer_in_list(geo, q)).first()
    assert d.only_left == d.only_right == 0 and a.count() > 0
    facts = costs.plan_facts(answering.answer(geo, CohortQuery({"c": ("NATION_7",)})))
    assert any("fragment_id" in x for x in facts["partition_filters"]) and facts["exchanges"] == 0
    r = costs.accuracy(geo, "NATION_7", answering.locate(geo, "NATION_7")).first()
    assert r.precision == r.recall == r.exact_recall == 1.0


def test_bucketed_fragments_join_without_shuffle(spark, geo):
    c = layout.write_bucketed(geo.condition, "t_condition", key="person_id", buckets=4)
    p = layout.write_bucketed(geo.profile, "t_profile", key="person_id", buckets=4)
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", -1)
    try:
        df = c.where("fragment_id = 1").join(p.where("fragment_id = 1").drop("fragment_id"), "person_id")
        assert costs.plan_facts(df)["exchanges"] == 0 and df.count() == c.where("fragment_id = 1").count()
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
        spark.sql("drop table t_condition")
        spark.sql("drop table t_profile")


def test_distinct_pairs_and_residual(spark, geo):
    q = CohortQuery({"c": ("NATION_7",), "d": ("NATION_2",)}, (), ("person_id",))
    assert answering.answer(geo, q).count() > 0
    assert answering.answer(geo, CohortQuery(q.similar, (), ("person_id",), {}, True)).count() == 0


SQL_OK = [
    ("SELECT * FROM condition c WHERE c.term = 'NATION_1'", {"c": ("NATION_1",)}, ()),
    ("select p.name from condition as c, profile p where c.person_id = p.person_id and c.term in ('a','b') and p.age between 1 and 2 and p.name <> 'x'", {"c": ("a", "b")}, ("profile",)),
    ("SELECT t.prescription FROM condition a JOIN condition b ON a.person_id = b.person_id JOIN therapy t ON t.person_id = b.person_id WHERE (a.term = 'x' OR a.term = 'y''s') AND b.term = 'z'", {"a": ("x", "y's"), "b": ("z",)}, ("therapy",)),
]


@pytest.mark.parametrize("text, similar, secondaries", SQL_OK)
def test_sql_front(spark, text, similar, secondaries):
    q = sqlfront.parse(spark, text)
    assert q.similar == similar and q.secondaries == secondaries


@pytest.mark.parametrize(
    "text",
    [
        "SELECT * FROM condition c WHERE c.term <> 'a'", "SELECT * FROM condition c WHERE c.term LIKE 'a%'", "SELECT * FROM condition c", "SELECT count(*) FROM condition c WHERE c.term = 'a' GROUP BY c.person_id",
        "SELECT * FROM condition c, profile p WHERE c.term = 'a'", "SELECT * FROM other o WHERE o.term = 'a'", "SELECT * FROM condition c, profile p WHERE c.person_id = p.age AND c.term = 'a'", "SELECT x.name FROM condition c WHERE c.term = 'a'",
    ],
)
def test_sql_front_refuses(spark, text):
    with pytest.raises(sqlfront.UnsupportedQuery):
        sqlfront.parse(spark, text)


def test_sql_rewrite_runs(spark, geo):
    text = "SELECT p.person_id, p.name FROM condition c JOIN profile p ON c.person_id = p.person_id WHERE c.term = 'NATION_7'"
    facts = sqlfront.explain_rewrite(spark, text, geo)
    assert len(facts["fragments"]["c"]) == 1 and "NATION_7" not in facts["sql"]
    geo.condition.createOrReplaceTempView("condition")
    geo.profile.createOrReplaceTempView("profile")
    want = spark.sql(facts["sql"].replace("SELECT person_id, name", "SELECT profile.person_id, profile.name"))
    assert costs.bag_difference(sqlfront.cohort_sql(spark, text, geo), want).first().only_left == 0


def test_measures(spark):
    runs = spark.createDataFrame([("q1", 10.0, 40.0, False), ("q1", 10.0, 20.0, True), ("q2", 5.0, 5.0, False)], "q string, ours_ms double, default_ms double, censored boolean")
    cube = {r.q: (r.mean_speedup, r.n_lower_bounds) for r in costs.speedup_cube(runs, ["q"]).collect()}
    assert cube == {"q1": (3.0, 1), "q2": (1.0, 0), None: (round(7 / 3, 6), 1)}
    assert costs.break_even(10, 500, 400) == 100 and costs.break_even(1, 1, 2) == float("inf") and costs.censor(5000, 4000) == (4000, True)
    took, cut = costs.run_with_cap(spark, lambda: spark.range(10), 60_000)
    assert took < 60_000 and not cut
    assert costs.run_with_cap(spark, lambda: spark.range(1 << 40).where("pow(id, 1.5) < 0"), 500) == (500, True)
    assert costs.time_query(lambda: spark.range(10), runs=2)["min_ms"] > 0


def test_copies_budget(spark):
    """Above the budget secondaries are stored once with their fragments, and answers are the same."""
    tables, tree = workloads.customer_tables(spark, GEO), taxonomy.catalog_tree(spark, GEO)
    arrays, copies = layout.load(spark, tables, tree, 0.15, copies_budget=2), layout.load(spark, tables, tree, 0.15)
    assert arrays.membership and not copies.membership and arrays.therapy.count() == tables["therapy"].count() < copies.therapy.count()
    t = workloads.query_terms(copies)
    for terms in ((t["s1"],), (t["s1"], t["diff"])):
        q = CohortQuery({"c": terms}, ("profile", "therapy"), ("person_id", "name", "prescription"))
        d = costs.bag_difference(answering.answer(arrays, q), answering.answer(copies, q)).first()
        assert d.only_left == d.only_right == 0 and answering.answer(copies, q).count() > 0


def test_level_codes_are_distinct_and_refused_past_their_end(spark):
    from cohortfrag.functions import level_code
    from cohortfrag.functions.numbers import MOST

    df = spark.range(1, 3000).withColumn("c", level_code("id"))
    rows = [r.c for r in df.orderBy("id").collect()]
    assert len(set(rows)) == len(rows) and rows == sorted(rows) and all(len(c) == 4 for c in rows)
    assert rows[:3] == [".001", ".002", ".003"] and rows[998:1001] == [".999", ".A00", ".A01"]
    assert spark.range(1).select(level_code(F.lit(MOST)).alias("c"), level_code(F.lit(None).cast("int")).alias("n")).first() == (".ZZZ", None)
    for wrong in (MOST + 1, -1):
        with pytest.raises(Exception, match="a level holds numbers"):
            spark.range(1).select(level_code(F.lit(wrong))).collect()
    people = spark.range(1001).select(F.format_string("n%04d", "id").alias("a"), (F.col("id") % 3).alias("p"))
    for within in ("level", "parent"):
        coded = taxonomy.from_levels(people, ["p", "a"], "X00", within=within)
        assert coded.select("tree_number").distinct().count() == 1001 == coded.where("length(tree_number) = 11").count()
    assert taxonomy.from_levels(people, ["p", "a"], "X00", within="parent").where("tree_number like '%.A%'").count() == 0


def test_large_fragments_go_over_several_files(spark, tmp_path):
    df = spark.range(10_000).select(F.col("id").alias("person_id"), F.when(F.col("id") < 7000, 0).otherwise(F.col("id") % 5 + 1).cast("int").alias("fragment_id"))
    back = layout.write(df, str(tmp_path / "a"), key="person_id", rows_per_file=1000)
    files = {f: len(list((tmp_path / "a" / f"fragment_id={f}").glob("*.parquet"))) for f in range(6)}
    assert 4 <= files[0] <= 7 and all(files[f] == 1 for f in range(1, 6)) and back.exceptAll(df).count() == 0 == df.exceptAll(back).count()
    per_file = back.where("fragment_id = 0").groupBy(F.input_file_name()).count().agg(F.max("count")).first()[0]
    assert per_file < 3500
    assert any("fragment_id" in x for x in costs.plan_facts(back.where("fragment_id = 3"))["partition_filters"])
    many = layout.write(df.withColumn("fragment_id", (F.col("person_id") % 300).cast("int")), str(tmp_path / "b"), key="person_id")
    assert many.count() == 10_000 and costs.files_read(many.where("fragment_id = 7")) <= 2


def test_several_fragments_are_read_and_not_the_base(spark):
    ds = workloads.dataset(spark, GEO)
    t = workloads.query_terms(ds)
    q = CohortQuery({"c": (t["s1"], t["diff"])}, ("profile",), ("c_term", "person_id", "name"))
    df = answering.answer(ds, q)
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert "layout-profile" in plan and "orders.parquet" not in plan
    d = costs.bag_difference(df, baselines.answer_in_list(ds, q)).first()
    assert d.only_left == d.only_right == 0
    assert answering.answer(ds, q, limit=3).count() == 3


def test_ranks_take_the_nearest_of_several_terms(spark):
    ds = workloads.dataset(spark, GEO)
    t = workloads.query_terms(ds)
    rows = answering.answer(ds, CohortQuery({"c": (t["s1"], t["diff"])}, (), ("c_term", "person_id")), rank=True).collect()
    best = {r.c_term: r.sim for r in rows}
    assert best[t["s1"]] == best[t["diff"]] == 1.0
    for term, s in best.items():
        assert abs(s - max(similarity.sim(ds.positions, term, t["s1"]), similarity.sim(ds.positions, term, t["diff"]))) < 1e-12
    with pytest.raises(ValueError, match="not in the taxonomy"):
        answering.answer(ds, CohortQuery({"c": (t["s1"], "nothing")}), rank=True)


def test_ball_with_several_positions(spark):
    """Where a term stands in two places a head may be far from a near term; the ball is still whole."""
    positions = spark.createDataFrame([("a", "T00.001.001.001"), ("x", "T00.001.001"), ("x", "T00.009.001"), ("b", "T00.009.001.001"), ("h", "T00.009.001.001.001"), ("far", "T00.005.001.001")], "term string, tree_number string")
    people = [(i, term) for i, term in enumerate(["a", "x", "b", "h", "far"] * 3)]
    base = {"condition": spark.createDataFrame(people, "person_id long, term string"), "profile": spark.createDataFrame([(i, f"n{i}") for i, _ in people], "person_id long, name string"), "therapy": spark.createDataFrame([(i, "t") for i, _ in people], "person_id long, prescription string")}
    ds = layout.load(spark, base, positions, 0.5)
    assert not ds.single_position
    for term in ("a", "x", "b", "h", "far"):
        q = CohortQuery({"c": (term,)}, ("profile",), ("c_term", "person_id", "name"))
        got = answering.answer(ds, q, scope="ball", min_sim=0.5).drop("sim")
        d = costs.bag_difference(got, baselines.answer_ball(ds, q).select(*got.columns)).first()
        assert d.only_left == d.only_right == 0 and got.count() >= 3


def test_nearest_heads_against_all_pairs(spark):
    numbers = [f"{r}{''.join(f'.{d:03}' for d in ds)}" for r in ("A00", "B00") for ds in [(), (1,), (2,), (1, 1), (1, 2), (2, 1), (1, 1, 1), (2, 1, 4)]]
    positions = spark.createDataFrame([(f"t{i}", n) for i, n in enumerate(numbers)], "term string, tree_number string")
    heads = spark.createDataFrame([(0, "A00.001.001"), (1, "A00.002"), (2, "B00.001"), (3, "A00.002.001.004")], "cluster_id int, tree_number string")
    every = positions.crossJoin(heads.withColumnRenamed("tree_number", "h")).select("term", "cluster_id", tree_path_len("tree_number", "h").alias("d")).collect()
    got = {r.term: (r.cluster_id, r.path_len, r.ties) for r in similarity.nearest_heads(positions, heads).collect()}
    for term in {r.term for r in every}:
        mine = sorted((r.d, r.cluster_id) for r in every if r.term == term)
        assert got[term] == (mine[0][1], mine[0][0], sum(d == mine[0][0] for d, _ in mine)), term
    table = {(r.a, r.b): r.path_len for r in similarity.build_table(positions, positions, min_sim=0.3, symmetric_half=False).collect()}
    full = {(r.a, r.b): r.path_len for r in similarity.build_table(positions, positions, symmetric_half=False).collect()}
    assert table == {k: v for k, v in full.items() if v <= 2} and any(numbers[int(a[1:])][:3] != numbers[int(b[1:])][:3] for a, b in table)


def test_median_tree_and_chain_functions(spark):
    orders = spark.createDataFrame([(i, i % 7) for i in range(60)], "o int, c int")
    customers = spark.createDataFrame([(i,) for i in range(7)], "k int")
    a, b = baselines.reference_layout(customers, "k", [(orders, "c", "k")], 3, by=baselines.by_value)
    assert b.count() == 60 and b.where("part <> c % 3").count() == 0 and a.where("part <> k % 3").count() == 0
    hashed = baselines.reference_layout(customers, "k", [(orders, "c", "k")], 3)
    assert hashed[1].join(hashed[0].withColumnRenamed("part", "p"), F.col("c") == F.col("k")).where("part <> p").count() == 0
    one, two = baselines.single_key_chain([(orders, "o"), (customers, "k")], 3)
    assert 0 < one.join(two, (F.col("c") == F.col("k")) & (one.site == two.site)).count() < 60


def test_golden_cluster_counts(spark):
    active = taxonomy.catalog_parts(spark, GEO).select("tree_number", F.col("tree_number").alias("term")).distinct()
    assert active.count() == 176 and taxonomy.nodes(active).count() == 279
    for alpha, n in ((0.15, 34), (0.22, 94), (0.3, 110)):
        assert clustering.farthest_first(active, alpha).select("head").distinct().count() == n


def test_insert_and_delete_keep_the_threshold(spark, medical):
    old, new = medical.where("term <> 'lung' and term <> 'liver b'"), medical.where("term in ('lung', 'liver b')")
    first = clustering.farthest_first(old, 0.2)
    for rebalance in (False, True):
        grown = clustering.insert_terms(first, old, new, 0.2, rebalance=rebalance)
        assert {r.check: r.violations for r in clustering.audit(grown, medical, 0.2).collect() if r.check in ("not_covered", "assigned_twice", "too_far")} == {"not_covered": 0, "assigned_twice": 0, "too_far": 0}
    left = clustering.delete_terms(grown, medical, medical.where("term in ('liver a', 'bone')"), 0.2)
    assert {r.term for r in left.collect()} == {"liver b", "liver d", "lung"} and left.where("term = head").count() == left.select("cluster_id").distinct().count()


def test_relational_operators(spark):
    rows = spark.createDataFrame([(1, float(k)) for k in range(100)] + [(2, 5.0)], "g int, v double")
    assert {r.low: r.n for r in relational.histogram(rows, "v", 50.0).collect()} == {0.0: 51, 50.0: 50}
    out = relational.salted_aggregate(rows, "g", {"s": F.sum("v")}, {"s": F.sum("s")})
    assert {r.g: r.s for r in out.collect()} == {1: 4950.0, 2: 5.0}
    assert {(r.g, r.v) for r in relational.top_per_group(rows, "g", [F.desc("v")], 1).collect()} == {(1, 99.0), (2, 5.0)}


def test_similarity_properties(spark, medical):
    got = lens(similarity.build_table(medical, medical, symmetric_half=False))
    names = sorted({a for a, _ in got})
    for a, b, c in itertools.product(names, repeat=3):
        assert got[a, b] == got[b, a] and (got[a, b] == 0) == (a == b) and got[a, c] <= got[a, b] + got[b, c]


def test_published_means(spark):
    from cohortfrag.plans import published

    rows = {(r["query"], r.tuples, r.terms): r for r in costs.speedup_cube(published.runs(spark), ["query", "tuples", "terms"]).collect()}
    assert round(rows[None, None, None].mean_speedup, 2) == 4.79 and rows[None, None, None].n_lower_bounds == 35
    assert [round(rows[None, n, None].mean_speedup, 2) for n in (20_000, 200_000, 2_000_000)] == [2.24, 9.66, 2.46]
    assert sum(d / o < 1 for _, _, _, o, d, _ in published.cells()) == 3


def test_large_term_sets_take_the_distributed_engine(spark, medical, monkeypatch):
    kernel = clustering.farthest_first(medical, 0.2)
    monkeypatch.setattr(clustering, "KERNEL_TERMS", 2)
    loop = clustering.farthest_first(medical, 0.2)
    assert "MapInArrow" not in loop._jdf.queryExecution().toString() and kernel.exceptAll(loop).count() == 0


def test_path_lengths_of_all_terms_with_several_positions(spark):
    folder = "/root/testdata/sf0.001"
    n = taxonomy.catalog_multi(spark, folder).select("term").distinct().count()
    assert n > 60 and workloads.path_len_all_multi(spark, folder).count() == n * (n + 1) // 2


def test_all_vectors_are_clustered_near_enough(spark):
    folder = "/root/testdata/sf0.001"
    rows = workloads.cosine_clusters(spark, folder).collect()
    assert len(rows) == spark.read.parquet(f"{folder}/embeddings.parquet").count() and all(r.sim >= 0.6 for r in rows)
    few = spark.createDataFrame([(i, [float(i % 3), float(i % 5) - 2, 1.0]) for i in range(9)] + [(9, None)], "vec_id long, embedding array<double>")
    one, two = ({r.term: (r.head, r.cluster_id) for r in clustering.farthest_first_vectors(few, 0.7, engine=e).collect()} for e in ("kernel", "dataframe"))
    assert one == two and len(one) == 10
