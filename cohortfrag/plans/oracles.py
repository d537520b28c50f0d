"""SQL twins of the workload queries for DuckDB: set-at-a-time statements that share no code with the Spark side.

The clustering is one recursive statement: its state is every term with head, cluster and distance, and each step splits once.
"""

from __future__ import annotations

from ..functions import radius
from . import published
from .workloads import ALPHA, GEO_ALPHA, SITES, SUBSETS, TIES_ALPHA


def _len(a: str, b: str, height: int = 4) -> str:
    same = " + ".join(f"(CASE WHEN length({a}) >= {3 + 4 * k} AND length({b}) >= {3 + 4 * k} AND substr({a}, 1, {3 + 4 * k}) = substr({b}, 1, {3 + 4 * k}) THEN 1 ELSE 0 END)" for k in range(height + 1))
    return f"((length({a}) - 3) // 4 + (length({b}) - 3) // 4 + 2 - 2 * ({same}))"


def _rank(name: str, value: str, source: str) -> str:
    return f"{name} AS (SELECT v, dense_rank() OVER (ORDER BY v) AS c FROM (SELECT DISTINCT {value} AS v FROM {source}) x WHERE v IS NOT NULL)"


_code = "'.' || lpad({}::VARCHAR, 3, '0')".format

_PART_CODES = ", ".join(
    [_rank("r1", "p_type", "part"), _rank("r2", "split_part(p_name, ' ', 2)", "part"), _rank("r3", "split_part(p_name, ' ', 1)", "part"), _rank("r4", "p_brand", "part")]
) + f""",
coded AS (
  SELECT p.p_partkey, 'P00' || {_code('r1.c')} || {_code('r2.c')} || CASE WHEN p_size > 10 THEN {_code('r3.c')} ELSE '' END || CASE WHEN p_size > 20 THEN {_code('r4.c')} ELSE '' END AS number
  FROM part p JOIN r1 ON p_type = r1.v JOIN r2 ON split_part(p_name, ' ', 2) = r2.v JOIN r3 ON split_part(p_name, ' ', 1) = r3.v JOIN r4 ON p_brand = r4.v),
active AS (SELECT DISTINCT number AS term FROM coded)"""

_CATALOG = _PART_CODES + """,
tree AS (SELECT DISTINCT substr(number, 1, 3 + 4 * k) AS number FROM coded, (SELECT unnest(range(0, 5)) AS k) z WHERE length(number) >= 3 + 4 * k)"""

_GEO = f"""geo AS (
  SELECT 'G00' AS number, 'WORLD' AS term
  UNION ALL SELECT 'G00' || {_code('(r_regionkey + 1)')}, r_name FROM region
  UNION ALL SELECT 'G00' || {_code('(n_regionkey + 1)')} || {_code('(n_nationkey + 1)')}, n_name FROM nation)"""


def _clusters(terms: str, alpha: float, *, name: str = "assignment", loop: str = "k", newest: bool = True) -> str:
    """CTEs that cluster (term, number) of ``terms``; needs WITH RECURSIVE."""
    to = _len("k.number", "w.number")
    near = "<=" if newest else "<"
    pull = f"(k.term = w.term OR (k.term <> k.head AND {to} {near} k.len))"
    body = f"""{loop} AS (
  SELECT t.term, t.number, h.term AS head, 0 AS cid, {_len('t.number', 'h.number')} AS len, 0 AS round
  FROM {terms} t, (SELECT term, number FROM {terms} ORDER BY term LIMIT 1) h
  UNION ALL
  SELECT k.term, k.number, CASE WHEN {pull} THEN w.term ELSE k.head END, CASE WHEN {pull} THEN k.round + 1 ELSE k.cid END, CASE WHEN {pull} THEN {to} ELSE k.len END, k.round + 1
  FROM {loop} k, (SELECT term, number FROM {loop} WHERE len > {radius(alpha)} AND len > 0 ORDER BY len DESC, term LIMIT 1) w)"""
    return body + f""",
{name} AS MATERIALIZED (SELECT term, head, cid AS cluster_id, len AS path_len, 1.0::DOUBLE / (len + 1) AS sim FROM {loop} WHERE round = (SELECT max(round) FROM {loop}))"""


_ACTIVE = "terms AS (SELECT DISTINCT number AS term, number FROM coded)"
_NATIONS = "terms AS (SELECT term, number FROM geo WHERE length(number) = 11)"

_TABLES = """condition AS (SELECT l_orderkey AS person_id, number AS term FROM lineitem JOIN coded ON l_partkey = p_partkey),
profile AS (SELECT o_orderkey AS person_id, c_name AS name, o_totalprice AS age, c_mktsegment AS address FROM orders JOIN customer ON o_custkey = c_custkey),
therapy AS (SELECT o_orderkey AS person_id, o_orderpriority AS prescription FROM orders)"""

_CUSTOMER_TABLES = """condition AS (SELECT o_custkey AS person_id, number AS term FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN coded ON l_partkey = p_partkey),
profile AS (SELECT c_custkey AS person_id, c_name AS name, c_acctbal AS age, c_mktsegment AS address FROM customer),
therapy AS (SELECT o_custkey AS person_id, o_orderpriority AS prescription FROM orders)"""

_PICK = """big AS MATERIALIZED (SELECT cluster_id FROM assignment GROUP BY cluster_id HAVING count(*) > 1),
s1 AS MATERIALIZED (SELECT term, cluster_id FROM assignment JOIN big USING (cluster_id) ORDER BY md5(term) LIMIT 1),
s2 AS MATERIALIZED (SELECT a.term, a.cluster_id FROM assignment a JOIN s1 ON a.cluster_id = s1.cluster_id AND a.term <> s1.term ORDER BY md5(a.term) LIMIT 1),
s3 AS MATERIALIZED (SELECT a.term, a.cluster_id FROM assignment a JOIN s1 ON a.cluster_id <> s1.cluster_id ORDER BY md5(a.term) LIMIT 1)"""

_FRAGMENTED = """f AS MATERIALIZED (SELECT c.person_id, c.term, a.cluster_id AS fragment_id FROM condition c JOIN assignment a ON c.term = a.term),
member AS MATERIALIZED (SELECT DISTINCT person_id, fragment_id FROM f)"""


def _with(*parts: str) -> str:
    return "WITH RECURSIVE " + ",\n".join(parts) + "\n"


def _ds(alpha: float = ALPHA, tables: str = _TABLES) -> list[str]:
    return [_CATALOG, _ACTIVE, _clusters("terms", alpha), tables, _FRAGMENTED]


_SELECT = {
    "q1": ("person_id, p.name, p.age, p.address", "JOIN profile p USING (person_id)", ("s1",)),
    "q2": ("person_id, p.name, p.age, p.address", "JOIN profile p USING (person_id)", ("s1", "s3")),
    "q3": ("person_id, t.prescription", "JOIN therapy t USING (person_id)", ("s1",)),
    "q4": ("person_id, p.name, p.age, t.prescription", "JOIN profile p USING (person_id) JOIN therapy t USING (person_id)", ("s1",)),
    "q5": ("person_id, t.prescription", "JOIN therapy t USING (person_id)", ("s1", "s2")),
}


def _cohort(q: str, way: str) -> str:
    columns, joins, terms = _SELECT[q]
    on = {
        "cluster": "f.fragment_id = s.cluster_id", "exact": "f.term = s.term",
        "ball": f"{_len('f.term', 's.term')} <= {radius(ALPHA)}",
    }[way]
    # one step at a time: each condition's rows, then their join, then the secondaries
    picked = [f"x{i} AS MATERIALIZED (SELECT f.person_id FROM f JOIN {s} s ON {on})" for i, s in enumerate(terms)]
    picked.append("met AS MATERIALIZED (SELECT x0.person_id FROM x0" + "".join(f" JOIN x{i} ON x{i}.person_id = x0.person_id" for i in range(1, len(terms))) + ")")
    return _with(*_ds(), _PICK, *picked) + f"SELECT {columns} FROM met {joins}"


def _count(name: str, value: str) -> str:
    return f"SELECT '{name}' AS \"check\", {value}::BIGINT AS violations"


ORACLES: dict[str, str] = {
    "geo_answer": "SELECT c_custkey AS person_id, c_name AS name, c_acctbal AS age, c_mktsegment AS address FROM customer JOIN nation ON c_nationkey = n_nationkey WHERE n_regionkey = (SELECT n_regionkey FROM nation WHERE n_name = 'NATION_7')",
    "taxonomy_nodes": _with(_CATALOG) + "SELECT number AS tree_number, ((length(number) - 3) // 4)::INTEGER AS depth FROM tree",
    "taxonomy_edges": _with(_CATALOG) + "SELECT number AS child, substr(number, 1, length(number) - 4) AS parent FROM tree WHERE length(number) > 3",
    "taxonomy_validate": " UNION ALL ".join(_count(n, "0") for n in ("duplicate_number", "missing_parent", "odd_length", "single_root", "nodes_less_edges")),
    "taxonomy_paths": _with(_GEO) + "SELECT number AS tree_number, term, CASE length(number) WHEN 3 THEN number WHEN 7 THEN 'G00/' || number ELSE 'G00/' || substr(number, 1, 7) || '/' || number END AS path, ((length(number) - 3) // 4)::INTEGER AS depth FROM geo",
    "taxonomy_subtree": _with(_CATALOG) + "SELECT number AS tree_number FROM tree WHERE number LIKE 'P00.001.002%'",
    "term_mapping": "SELECT ' ' || lower(n_name) || '  ' AS raw, n_name AS mapped_term FROM nation UNION ALL VALUES ('NATION_3', 'NATION_3'), ('natoin_11', 'NATION_11'), ('home', 'NATION_5'), ('nowhere at all', NULL)",
    "path_len_pairs": _with(_GEO) + f"SELECT a, b, path_len::INTEGER AS path_len, 1.0::DOUBLE / (path_len + 1) AS sim FROM (SELECT x.term AS a, y.term AS b, {_len('x.number', 'y.number')} AS path_len FROM geo x, geo y) z",
    "path_len_multi": _with(_PART_CODES, f"""pos AS (SELECT DISTINCT 'P00' || {_code('r1.c')} || {_code('r2.c')} || {_code('r3.c')} || {_code('r4.c')} AS number, p_brand || ' ' || p_name AS term
  FROM part JOIN r1 ON p_type = r1.v JOIN r2 ON split_part(p_name, ' ', 2) = r2.v JOIN r3 ON split_part(p_name, ' ', 1) = r3.v JOIN r4 ON p_brand = r4.v)""",
        "few AS (SELECT term FROM (SELECT DISTINCT term FROM pos) z ORDER BY md5(term) LIMIT 60)")
    + f"SELECT x.term AS a, y.term AS b, min({_len('x.number', 'y.number')})::INTEGER AS path_len FROM pos x, pos y WHERE x.term IN (SELECT term FROM few) AND y.term IN (SELECT term FROM few) AND x.term <= y.term GROUP BY 1, 2",
    "path_len_all_multi": _with(_PART_CODES, f"""pos AS (SELECT DISTINCT 'P00' || {_code('r1.c')} || {_code('r2.c')} || {_code('r3.c')} || {_code('r4.c')} AS number, p_brand || ' ' || p_name AS term
  FROM part JOIN r1 ON p_type = r1.v JOIN r2 ON split_part(p_name, ' ', 2) = r2.v JOIN r3 ON split_part(p_name, ' ', 1) = r3.v JOIN r4 ON p_brand = r4.v)""")
    + f"SELECT x.term AS a, y.term AS b, min({_len('x.number', 'y.number')})::INTEGER AS path_len FROM pos x, pos y WHERE x.term <= y.term GROUP BY 1, 2",
    "graph_bfs": _with(_GEO) + f"SELECT s.v AS source, g.number AS node, {_len('s.v', 'g.number')}::INTEGER AS path_len FROM geo g, (SELECT unnest(['G00.001', 'G00.003.008']) AS v) s",
    "merged_graph": _with(_GEO) + f"SELECT s.term AS source, g.term AS node, {_len('s.number', 'g.number')}::INTEGER AS path_len FROM geo g, geo s WHERE s.term = 'NATION_7'",
    "similarity_sparse": _with(_CATALOG) + f"SELECT a, b, path_len::INTEGER AS path_len, 1.0::DOUBLE / (path_len + 1) AS sim FROM (SELECT x.term AS a, y.term AS b, {_len('x.term', 'y.term')} AS path_len FROM active x, active y WHERE x.term <= y.term) z WHERE path_len <= {radius(0.3)}",
    "clusters_catalog": _with(_PART_CODES, _ACTIVE, _clusters("terms", ALPHA)) + "SELECT term, head, cluster_id::INTEGER AS cluster_id, path_len::INTEGER AS path_len, sim FROM assignment",
    "clusters_catalog_oldest": _with(_PART_CODES, _ACTIVE, _clusters("terms", ALPHA, newest=False)) + "SELECT term, head, cluster_id::INTEGER AS cluster_id, path_len::INTEGER AS path_len, sim FROM assignment",
    "clusters_catalog_fine": _with(_PART_CODES, _ACTIVE, _clusters("terms", TIES_ALPHA)) + "SELECT term, head, cluster_id::INTEGER AS cluster_id, path_len::INTEGER AS path_len, sim FROM assignment",
    "cluster_members": _with(_PART_CODES, _ACTIVE, _clusters("terms", ALPHA)) + "SELECT cluster_id::INTEGER AS cluster_id, head, string_agg(term, ',' ORDER BY term) AS terms, count(*) AS n FROM assignment GROUP BY 1, 2",
    "clusters_audit": " UNION ALL ".join(_count(n, "0") for n in ("not_covered", "assigned_twice", "too_far", "nearer_head", "wrong_length", "heads_too_near", "head_not_at_home")),
    "alpha_sweep": _with(_PART_CODES, _ACTIVE, *(_clusters("terms", a, name=f"a{i}", loop=f"k{i}") for i, a in enumerate((0.12, 0.15, 0.22, 0.3))))
    + " UNION ALL ".join(f"SELECT {a}::DOUBLE AS alpha, count(DISTINCT cluster_id) AS clusters, count(*) AS terms, min(sim) AS least_sim, round(avg(sim) FILTER (WHERE term <> head), 6) AS mean_sim FROM a{i}" for i, a in enumerate((0.12, 0.15, 0.22, 0.3))),
    "term_subsets": _with(_PART_CODES, _ACTIVE, "ranked AS (SELECT term, number, row_number() OVER (ORDER BY md5(term)) AS r FROM terms)", *(f"t{n} AS (SELECT term, number FROM ranked WHERE r <= {n}), " + _clusters(f"t{n}", ALPHA, name=f"a{n}", loop=f"k{n}") for n in SUBSETS))
    + " UNION ALL ".join(f"SELECT {n} AS asked, count(*) AS terms, count(DISTINCT cluster_id) AS clusters FROM a{n}" for n in SUBSETS),
    "subtree_cut": _with(_PART_CODES) + "SELECT substr(term, 1, 11) AS cluster, count(*) AS n FROM active GROUP BY 1",
    "threshold_components": "SELECT n_name AS term, (SELECT min(m.n_name) FROM nation m WHERE m.n_regionkey = n.n_regionkey) AS cluster FROM nation n",
    "incremental_insert": "SELECT * FROM (" + " UNION ALL ".join(_count(n, "0") for n in ("not_covered", "assigned_twice", "too_far", "heads_too_near")) + ") z UNION ALL SELECT * FROM (" + _with(_PART_CODES) + "SELECT 'terms' AS \"check\", count(*) AS violations FROM active) y",
    "delete_terms": "SELECT * FROM (" + " UNION ALL ".join(_count(n, "0") for n in ("not_covered", "assigned_twice", "too_far")) + ") z UNION ALL SELECT * FROM (" + _with(_PART_CODES) + "SELECT 'terms' AS \"check\", count(*) AS violations FROM active WHERE substr(md5(term), 1, 1) NOT IN ('0', '7') AND term <> (SELECT min(term) FROM active)) y",
    "primary_fragment_sizes": _with(*_ds()) + "SELECT fragment_id::INTEGER AS fragment_id, count(*) AS n_rows, count(DISTINCT term) AS n_terms, count(DISTINCT person_id) AS n_persons FROM f GROUP BY 1",
    "derived_fragment_sizes": _with(*_ds()) + "SELECT p.fragment_id::INTEGER AS fragment_id, p.n AS profile_rows, t.n AS therapy_rows FROM (SELECT fragment_id, count(*) AS n FROM member JOIN profile USING (person_id) GROUP BY 1) p FULL JOIN (SELECT fragment_id, count(*) AS n FROM member JOIN therapy USING (person_id) GROUP BY 1) t ON p.fragment_id = t.fragment_id",
    "derived_arrays": _with(*_ds()) + "SELECT n::INTEGER AS n_fragments, count(*) AS n_rows FROM (SELECT t.person_id, (SELECT count(*) FROM member m WHERE m.person_id = t.person_id) AS n FROM therapy t) z GROUP BY 1",
    "derived_orphans": _with(*_ds()) + "SELECT (SELECT count(*) FROM member JOIN profile USING (person_id)) + o.n AS kept_rows, o.n AS orphans FROM (SELECT count(*) AS n FROM profile WHERE person_id NOT IN (SELECT person_id FROM f)) o",
    "derived_chain": _with(*_ds()) + "SELECT fragment_id::INTEGER AS fragment_id, count(DISTINCT o_orderkey) AS orders, count(DISTINCT c_custkey) AS customers FROM member JOIN orders ON person_id = o_orderkey JOIN customer ON o_custkey = c_custkey GROUP BY 1",
    "fragment_audit": " UNION ALL ".join(_count(n, "0") for n in ("lost_rows", "added_rows", "value_in_two_fragments", "not_closed", "too_many")),
    "reconstruct_primary": _with(_PART_CODES, _TABLES) + "SELECT term, count(*) AS n_rows FROM condition GROUP BY 1",
    "placement": _with(*_ds()) + f"SELECT DISTINCT fragment_id::INTEGER AS fragment_id, ((fragment_id + r) % {SITES})::INTEGER AS site, r::INTEGER AS replica FROM f, (SELECT unnest([0, 1]) AS r) z",
    "redundancy": _with(*_ds()) + " UNION ALL ".join(f"SELECT '{t}' AS relation, s.n AS stored, b.n AS base, round(s.n / b.n, 6) AS redundancy FROM (SELECT count(*) AS n FROM member JOIN {t} USING (person_id)) s, (SELECT count(*) AS n FROM {t}) b" for t in ("profile", "therapy")),
    "redundancy_customers": _with(*_ds(tables=_CUSTOMER_TABLES)) + " UNION ALL ".join(f"SELECT '{t}' AS relation, s.n AS stored, b.n AS base, round(s.n / b.n, 6) AS redundancy FROM (SELECT count(*) AS n FROM member JOIN {t} USING (person_id)) s, (SELECT count(*) AS n FROM {t}) b" for t in ("profile", "therapy")),
    "skew": _with(*_ds()) + "SELECT count(*) AS fragments, sum(n)::BIGINT AS rows, round(max(n) / avg(n), 6) AS max_over_mean, round(stddev_pop(n) / avg(n), 6) AS variation FROM (SELECT fragment_id, count(*) AS n FROM f GROUP BY 1) z",
    "locate_terms": _with(_CATALOG, _ACTIVE, _clusters("terms", ALPHA)) + f"""SELECT number AS term, cluster_id::INTEGER AS cluster_id, len::INTEGER AS path_len, ties::INTEGER AS ties FROM (
  SELECT number, cluster_id, len, row_number() OVER (PARTITION BY number ORDER BY len, cluster_id) AS r, count(*) FILTER (WHERE len = least) OVER (PARTITION BY number) AS ties FROM (
    SELECT *, min(len) OVER (PARTITION BY number) AS least FROM (SELECT t.number, h.cluster_id, {_len('t.number', 'h.head')} AS len FROM tree t, (SELECT DISTINCT cluster_id, head FROM assignment) h) x) y) z WHERE r = 1""",
    "locate_ties": _with(_PART_CODES, _ACTIVE, _clusters("terms", TIES_ALPHA)) + f"""SELECT ties::INTEGER AS ties, count(*) AS n_terms FROM (SELECT term, count(*) FILTER (WHERE len = least) AS ties FROM (
    SELECT *, min(len) OVER (PARTITION BY term) AS least FROM (SELECT t.term, {_len('t.term', 'h.head')} AS len FROM terms t, (SELECT DISTINCT head FROM assignment) h) x) y GROUP BY term) z GROUP BY 1""",
    "q_or_terms": _with(*_ds(), _PICK) + "SELECT f.term AS c_term, person_id, p.name, p.age, p.address FROM f JOIN profile p USING (person_id) WHERE fragment_id IN (SELECT cluster_id FROM s1 UNION SELECT cluster_id FROM s3)",
    "q_residual": _with(*_ds(), _PICK) + "SELECT f.term AS c_term, person_id, p.age FROM f JOIN profile p USING (person_id) WHERE fragment_id = (SELECT cluster_id FROM s1) AND p.age BETWEEN 1000 AND 200000 AND p.address IN ('BUILDING', 'MACHINERY')",
    "ranked_answer": _with(*_ds(), _PICK) + f"SELECT f.term AS c_term, person_id, p.name, 1.0::DOUBLE / ({_len('f.term', '(SELECT term FROM s1)')} + 1) AS sim FROM f JOIN profile p USING (person_id) WHERE fragment_id = (SELECT cluster_id FROM s1) ORDER BY sim DESC, c_term, person_id, name LIMIT 100",
    "ball_scope": _with(*_ds(), _PICK) + f"SELECT f.term AS c_term, person_id, t.prescription, 1.0::DOUBLE / ({_len('f.term', '(SELECT term FROM s1)')} + 1) AS sim FROM f JOIN therapy t USING (person_id) WHERE {_len('f.term', '(SELECT term FROM s1)')} <= {radius(ALPHA)}",
    "similar_people": _with(*_ds()) + "SELECT person_id, count(*) AS shared FROM member WHERE fragment_id IN (SELECT fragment_id FROM member WHERE person_id = (SELECT min(person_id) FROM f)) AND person_id <> (SELECT min(person_id) FROM f) GROUP BY 1 ORDER BY shared DESC, person_id LIMIT 10",
    "answer_equality": " UNION ALL ".join(f"SELECT '{q}' AS query, 0::BIGINT AS only_left, 0::BIGINT AS only_right" for q in _SELECT),
    "scanned_rows": _with(*_ds(), _PICK, "n AS (SELECT fragment_id, count(*) AS c FROM f GROUP BY 1)", "np AS (SELECT fragment_id, count(*) AS c FROM member JOIN profile USING (person_id) GROUP BY 1)", "nt AS (SELECT fragment_id, count(*) AS c FROM member JOIN therapy USING (person_id) GROUP BY 1)")
    + " UNION ALL ".join(
        f"SELECT '{q}' AS query, " + " + ".join([f"(SELECT c FROM n WHERE fragment_id = (SELECT cluster_id FROM {s}))" for s in terms] + [f"(SELECT c FROM {x} WHERE fragment_id = (SELECT cluster_id FROM s1))" for x in sec])
        + f" AS ours, {len(terms)} * (SELECT count(*) FROM condition)" + "".join(f" + (SELECT count(*) FROM {t})" for t in (["profile"] if "np" in sec else []) + (["therapy"] if "nt" in sec else []))
        + f" AS default_rows, {2 if q == 'q2' else 1} AS fragments"
        for q, terms, sec in (("q1", ("s1",), ("np",)), ("q2", ("s1", "s3"), ("np",)), ("q3", ("s1",), ("nt",)), ("q4", ("s1",), ("np", "nt")), ("q5", ("s1", "s2"), ("nt",)))
    ),
    "precision_recall": _with(_PART_CODES, _ACTIVE, _clusters("terms", ALPHA)) + f"SELECT a.term, count(*) FILTER (WHERE a.cluster_id = b.cluster_id AND {_len('a.term', 'b.term')} <= {radius(ALPHA)})::BIGINT AS hit, count(*) FILTER (WHERE a.cluster_id = b.cluster_id) AS in_cluster, count(*) FILTER (WHERE {_len('a.term', 'b.term')} <= {radius(ALPHA)}) AS in_ball FROM assignment a, assignment b GROUP BY a.term",
    "row_accuracy": _with(*_ds(), _PICK) + " UNION ALL ".join(f"""SELECT (SELECT term FROM {s}) AS term, count(*) FILTER (WHERE g AND n) AS hit, count(*) FILTER (WHERE g) AS returned, count(*) FILTER (WHERE n) AS relevant,
  round(count(*) FILTER (WHERE g AND n) / count(*) FILTER (WHERE g), 6) AS "precision", round(count(*) FILTER (WHERE g AND n) / count(*) FILTER (WHERE n), 6) AS recall, round(count(*) FILTER (WHERE g AND e) / count(*) FILTER (WHERE e), 6) AS exact_recall
  FROM (SELECT fragment_id = (SELECT cluster_id FROM {s}) AS g, {_len('f.term', f'(SELECT term FROM {s})')} <= {radius(ALPHA)} AS n, term = (SELECT term FROM {s}) AS e FROM f) z""" for s in ("s1", "s3")),
    "local_join_completeness": f"""SELECT 'lineitem-orders' AS "join", count(*) FILTER (WHERE l_orderkey % {SITES} = o_orderkey % {SITES}) AS local_rows, count(*) AS all_rows, round(count(*) FILTER (WHERE l_orderkey % {SITES} = o_orderkey % {SITES}) / count(*), 6) AS completeness FROM lineitem JOIN orders ON l_orderkey = o_orderkey
  UNION ALL SELECT 'orders-customer', count(*) FILTER (WHERE o_orderkey % {SITES} = c_custkey % {SITES}), count(*), round(count(*) FILTER (WHERE o_orderkey % {SITES} = c_custkey % {SITES}) / count(*), 6) FROM orders JOIN customer ON o_custkey = c_custkey""",
    "fragment_completeness": _with(_PART_CODES, _TABLES) + "SELECT count(*) AS local_rows, count(*) AS all_rows, 1.0::DOUBLE AS completeness FROM condition JOIN therapy USING (person_id)",
    "shipped_rows": f"SELECT count(*) AS shipped_rows FROM (SELECT DISTINCT o_custkey, o_orderkey % {SITES} AS s FROM orders JOIN customer ON o_custkey = c_custkey) z WHERE s <> o_custkey % {SITES}",
    "median_tree": """WITH l1 AS (SELECT *, CASE WHEN o_custkey > (SELECT quantile_cont(o_custkey, 0.5) FROM orders) THEN 1 ELSE 0 END AS a FROM orders),
c1 AS (SELECT a, quantile_cont(o_totalprice, 0.5) AS m FROM l1 GROUP BY a), l2 AS (SELECT l1.*, CASE WHEN o_totalprice > m THEN 1 ELSE 0 END AS b FROM l1 JOIN c1 USING (a)),
c2 AS (SELECT a, b, quantile_cont(o_custkey, 0.5) AS m FROM l2 GROUP BY a, b)
SELECT (a * 4 + b * 2 + CASE WHEN o_custkey > m THEN 1 ELSE 0 END)::BIGINT AS leaf, count(*) AS n_rows, min(o_custkey) AS lo, max(o_custkey) AS hi FROM l2 JOIN c2 USING (a, b) GROUP BY 1""",
    "reference_layout": f"""WITH c AS (SELECT c_custkey, (c_custkey % {SITES})::INTEGER AS fragment_id FROM customer), o AS (SELECT o_orderkey, fragment_id FROM orders JOIN c ON o_custkey = c_custkey), l AS (SELECT l_orderkey, fragment_id FROM lineitem JOIN (SELECT DISTINCT o_orderkey, fragment_id FROM o) q ON l_orderkey = o_orderkey)
SELECT fragment_id, (SELECT count(*) FROM c x WHERE x.fragment_id = y.fragment_id) AS customers, (SELECT count(*) FROM o x WHERE x.fragment_id = y.fragment_id) AS orders, (SELECT count(*) FROM l x WHERE x.fragment_id = y.fragment_id) AS lines FROM (SELECT DISTINCT fragment_id FROM c) y""",
    "stream_replay": None,
    "profile_similarity": None,
    "as_of_join": """SELECT a.user_id, (SELECT e.value FROM events e WHERE e.user_id = a.user_id AND e.ts <= a.asked ORDER BY e.ts DESC, e.value DESC LIMIT 1) AS value FROM (SELECT user_id, max(ts) - INTERVAL 6 HOUR AS asked FROM events GROUP BY 1) a""",
    "interval_join": "SELECT a.event_id, b.event_id AS r_event_id FROM events a JOIN events b ON a.user_id = b.user_id WHERE a.event_type = 'error' AND b.event_type = 'click' AND abs(epoch_us(a.ts) - epoch_us(b.ts)) <= 1800000000",
    "range_join": "SELECT band::INTEGER AS band, count(*) AS n FROM part, (SELECT unnest(range(0, 8)) AS band) z WHERE p_retailprice BETWEEN 900.0 + 60 * band AND 1000.0 + 60 * band GROUP BY 1",
    "top_orders": "SELECT o_custkey, o_orderkey, o_totalprice FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) z WHERE r <= 2",
    "price_histogram": "SELECT floor(o_totalprice / 10000.0) * 10000.0 AS low, count(*) AS n FROM orders GROUP BY 1",
    "event_sessions": """SELECT user_id, count(*) AS n_sessions, max(n) AS longest FROM (SELECT user_id, s, count(*) AS n FROM (
  SELECT user_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS s FROM (
    SELECT user_id, ts, CASE WHEN epoch_us(ts) - epoch_us(lag(ts) OVER (PARTITION BY user_id ORDER BY ts)) <= 3600000000 THEN 0 ELSE 1 END AS new FROM events) a) b GROUP BY 1, 2) c GROUP BY 1""",
    "hash_sample": "SELECT o_orderkey FROM orders WHERE ('0x' || substr(md5(o_orderkey::VARCHAR), 1, 8))::BIGINT < 429496729",
    "node_ancestors": _with(_GEO) + "SELECT term, k::INTEGER AS level, substr(number, 1, 3 + 4 * k) AS ancestor FROM geo, (SELECT unnest([0, 1, 2]) AS k) z WHERE length(number) >= 3 + 4 * k",
    "salted_totals": "SELECT l_returnflag, sum(l_quantity) AS quantity, count(*) AS n_rows FROM lineitem GROUP BY 1",
    "rollup_cube": _with(_PART_CODES, _TABLES) + "SELECT substr(term, 1, 7) AS level_1, substr(term, 1, 11) AS level_2, count(*) AS n_rows FROM condition GROUP BY ROLLUP (1, 2)",
}
for _name in ("clusters_geo", "clusters_geo_loop"):
    ORACLES[_name] = _with(_GEO, _NATIONS, _clusters("terms", GEO_ALPHA)) + "SELECT term, head, cluster_id::INTEGER AS cluster_id, path_len::INTEGER AS path_len, sim FROM assignment"
ORACLES["clusters_geo_table"] = _with(_GEO, _NATIONS, _clusters("terms", GEO_ALPHA)) + "SELECT term, head, cluster_id::INTEGER AS cluster_id, sim FROM assignment"
ORACLES |= {f"{q}_{way}": _cohort(q, {"exact": "exact", "ball": "ball"}.get(way, "cluster")) for q in _SELECT for way in ("clustered", "hash_in", "round_robin_in", "exact", "ball")}
ORACLES["scan_cube"] = f"SELECT query, fragments::VARCHAR AS fragments, round(avg(default_rows / ours), 6) AS mean_speedup, 0::BIGINT AS n_lower_bounds, count(*) AS n_cells FROM ({ORACLES['scanned_rows']}) z GROUP BY CUBE (query, fragments)"
ORACLES["median_tree_skipping"] = f"SELECT leaf, n_rows FROM ({ORACLES['median_tree']}) z WHERE hi >= 10 AND lo <= 40"
_DOCS = ", ".join([_rank("d1", "lang", "documents"), _rank("d2", "source", "documents")]) + f""",
doc AS (SELECT doc_id, 'D00' || {_code('d1.c')} || {_code('d2.c')} AS number FROM documents JOIN d1 ON lang = d1.v JOIN d2 ON source = d2.v)"""
ORACLES["geo_documents"] = _with(_DOCS, "terms AS (SELECT DISTINCT number AS term, number FROM doc)", _clusters("terms", 0.3)) + """SELECT d.number AS c_term, d.doc_id AS person_id, quality || '/' || toxic AS prescription
FROM doc d JOIN assignment a ON d.number = a.term JOIN labels l ON l.doc_id = d.doc_id WHERE a.cluster_id = (SELECT cluster_id FROM assignment WHERE term = 'D00.002.001')"""
_EVENTS = _rank("e1", "event_type", "events") + f""",
event AS (SELECT event_id, 'E00' || {_code('e1.c')} || {_code('(k // 10 + 1)')} || {_code('(k % 10 + 1)')} AS number FROM (SELECT event_id, event_type, regexp_extract(props, '"k": *([0-9]+)', 1)::INTEGER AS k FROM events) x JOIN e1 ON event_type = e1.v)"""
_HOST = "regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1)"
_URLS = f"""host AS (SELECT page_id, {_HOST} AS host, regexp_extract(url, '^[a-z]+://[^/]+/([a-z][a-z])/', 1) AS lang, string_split({_HOST}, '.') AS parts FROM pages),
level AS (SELECT page_id, parts[-1] AS tld, parts[-2] || '.' || parts[-1] AS domain, host, nullif(lang, '') AS lang FROM host),
""" + ", ".join(_rank(f"u{i}", c, "level") for i, c in enumerate(("tld", "domain", "host", "lang"))) + f""",
url AS (SELECT page_id, 'U00' || {_code('u0.c')} || {_code('u1.c')} || {_code('u2.c')} || CASE WHEN l.lang IS NULL THEN '' ELSE {_code('u3.c')} END AS number
  FROM level l JOIN u0 ON tld = u0.v JOIN u1 ON domain = u1.v JOIN u2 ON l.host = u2.v LEFT JOIN u3 ON l.lang = u3.v)"""
ORACLES["taxonomy_counts"] = _with(_CATALOG, _GEO, _DOCS, _EVENTS, _URLS) + " UNION ALL ".join(
    f"SELECT '{name}' AS taxonomy, count(DISTINCT substr(number, 1, 3 + 4 * k)) AS nodes, count(DISTINCT substr(number, 1, 3 + 4 * k)) - 1 AS edges FROM {source}, (SELECT unnest(range(0, 5)) AS k) z WHERE length(number) >= 3 + 4 * k"
    for name, source in (("catalog", "tree"), ("geo", "geo"), ("event", "event"), ("doc", "doc"), ("url", "url")))
ORACLES["stream_replay"] = _with(_EVENTS, "terms AS (SELECT DISTINCT number AS term, number FROM event WHERE number IS NOT NULL)", _clusters("terms", ALPHA)) + """SELECT strftime(ts, '%Y-%m-%d %H') AS hour, cluster_id::INTEGER AS fragment_id, count(*) AS n
FROM event JOIN events USING (event_id) JOIN assignment ON number = term GROUP BY 1, 2"""
ORACLES["tie_policies"] = _with(*_ds(TIES_ALPHA), f"""near AS (SELECT t.term, h.cluster_id, {_len('t.term', 'h.head')} AS len FROM terms t, (SELECT DISTINCT cluster_id, head FROM assignment) h),
best AS (SELECT term, cluster_id FROM (SELECT *, min(len) OVER (PARTITION BY term) AS least FROM near) x WHERE len = least),
tied AS (SELECT term FROM best GROUP BY term HAVING count(*) > 1 ORDER BY md5(term) LIMIT 1),
allowed AS (SELECT 'own' AS policy, cluster_id FROM assignment JOIN tied USING (term) UNION ALL SELECT 'first', min(cluster_id) FROM best JOIN tied USING (term) UNION ALL SELECT 'union', cluster_id FROM best JOIN tied USING (term)
  UNION ALL SELECT 'random', cluster_id FROM (SELECT term, cluster_id, row_number() OVER (ORDER BY cluster_id) - 1 AS i, count(*) OVER () AS n FROM best JOIN tied USING (term)) z WHERE i = ('0x' || substr(md5('0/' || term), 1, 8))::BIGINT % n)""") + """
SELECT policy, (SELECT term FROM tied) AS term, count(*) AS returned, round(count(*) FILTER (WHERE term = (SELECT term FROM tied)) / (SELECT count(*) FROM f WHERE term = (SELECT term FROM tied)), 6) AS exact_recall
FROM f JOIN allowed ON fragment_id = cluster_id GROUP BY policy"""
ORACLES["profile_similarity"] = f"""WITH s AS (SELECT s_suppkey, s_acctbal, string_split(s_name, '') AS c, 'G00' || {_code('(n_regionkey + 1)')} || {_code('(n_nationkey + 1)')} AS number FROM supplier JOIN nation ON s_nationkey = n_nationkey)
SELECT a.s_suppkey, round((2.0 / ({_len('a.number', 'b.number')} + 1) + greatest(0.0, 1 - abs(a.s_acctbal - b.s_acctbal) / 10000.0)
  + (len(list_distinct(list_intersect(a.c, b.c))) / len(a.c) + len(list_distinct(list_intersect(a.c, b.c))) / len(b.c)) / 2) / 4.0, 6) AS sim FROM s a, s b WHERE b.s_suppkey = 0"""
_LEAST = "CASE WHEN l0 <= l1 AND l0 <= l2 AND l0 <= l3 THEN 0 WHEN l1 <= l2 AND l1 <= l3 THEN 1 WHEN l2 <= l3 THEN 2 ELSE 3 END"  # four sites
ORACLES["placement_balanced"] = _with(*_ds(), "ordered AS MATERIALIZED (SELECT n, row_number() OVER (ORDER BY n DESC, fragment_id) AS k FROM (SELECT fragment_id, count(*) AS n FROM f GROUP BY 1) z)", f"""deal AS (
  SELECT 0::BIGINT AS k, {", ".join(f"0::BIGINT AS l{i}, 0::BIGINT AS c{i}" for i in range(SITES))}
  UNION ALL SELECT o.k, {", ".join(f"l{i} + CASE WHEN s = {i} THEN n ELSE 0 END, c{i} + CASE WHEN s = {i} THEN 1 ELSE 0 END" for i in range(SITES))} FROM (SELECT *, {_LEAST} AS s FROM deal) d JOIN ordered o ON o.k = d.k + 1)""",
    "dealt AS (SELECT * FROM deal ORDER BY k DESC LIMIT 1)") + " UNION ALL ".join(f"SELECT {i} AS site, l{i} AS n_rows, c{i} AS n_fragments FROM dealt WHERE c{i} > 0" for i in range(SITES))
ORACLES["round_robin_completeness"] = _with(_PART_CODES, _TABLES, f"a AS MATERIALIZED (SELECT person_id, row_number() OVER (PARTITION BY person_id % 7 ORDER BY person_id, term) % {SITES} AS site FROM condition)",
    f"b AS MATERIALIZED (SELECT person_id, row_number() OVER (PARTITION BY person_id % 7 ORDER BY person_id DESC) % {SITES} AS site FROM therapy)") + """
SELECT l AS local_rows, n AS all_rows, round(l / n, 6) AS completeness FROM (SELECT count(*) AS n, count(*) FILTER (WHERE a.site = b.site) AS l FROM a JOIN b USING (person_id)) z"""
_SCALED = "round((list_cosine_similarity(t.e, {0}.e) + 1) / 2, 12)"
ORACLES["cosine_clusters"] = _with("v AS MATERIALIZED (SELECT vec_id AS term, embedding::DOUBLE[] AS e FROM embeddings)", f"""k AS (
  SELECT t.term, h.term AS head, 0 AS cid, CASE WHEN t.term = h.term THEN 1.0::DOUBLE ELSE {_SCALED.format('h')} END AS sim, 0 AS round FROM v t, (SELECT * FROM v ORDER BY term LIMIT 1) h
  UNION ALL SELECT term, CASE WHEN pull THEN w ELSE head END, CASE WHEN pull THEN round + 1 ELSE cid END, CASE WHEN term = w THEN 1.0 WHEN pull THEN new ELSE sim END, round + 1 FROM (
    SELECT k.*, w.term AS w, {_SCALED.format('x')} AS new, k.term = w.term OR (k.term <> k.head AND {_SCALED.format('x')} >= k.sim) AS pull
    FROM k JOIN v t ON t.term = k.term, (SELECT term FROM k WHERE term <> head AND sim < 0.6 ORDER BY sim, term LIMIT 1) w JOIN v x ON x.term = w.term) z)""") + "SELECT term, head, cid AS cluster_id, round(sim, 6) AS sim FROM k WHERE round = (SELECT max(round) FROM k)"
ORACLES |= published.ORACLES
ORACLES = {k: v for k, v in ORACLES.items() if v}
