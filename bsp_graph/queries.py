"""Queries of the graph engine over the given tables, and what they equal in SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import graphs as G
from . import measures as M
from . import engine_queries, op_queries, report, workloads
from .algos import clusters as C
from .algos import matching as B
from .algos import programs as A
from .baselines import chained
from .engine import mutations as T
from .model import PropertyGraph, symmetrize
from .near import Near

#: The published graph: a mean degree of 127.1; and a light one of 4.48.
MU, SIGMA = workloads.MU, workloads.SIGMA
LIGHT_MU, LIGHT_SIGMA = 1.0, 1.0


def _rank(df: DataFrame) -> DataFrame:
    return df.select("id", F.round("rank", 6).alias("rank"))


def _int_dist(df: DataFrame) -> DataFrame:
    return df.select("id", F.col("dist").cast("long").alias("dist"))


def tree_sssp(s: SparkSession, d: str) -> DataFrame:
    return A.sssp(G.order_tree(s, d), 0)


def tree_levels(s, d):
    return A.sssp(G.order_tree(s, d, "customer"), 0).groupBy("dist").agg(F.count(F.lit(1)).alias("vertices"))


def tree_recursive(s, d):
    return chained.recursive_sssp(s, G.order_tree(s, d, "customer"), 0)


def flow_sssp(s, d):
    return A.sssp(G.user_flow(s, d), 0)


def flow_sssp_nocombine(s, d):
    return A.sssp(G.user_flow(s, d), 0, at_sender=False)


def flow_sssp_delta(s, d):
    return A.delta_stepping(G.user_flow(s, d), 0, 2.0)


def flow_sssp_chained(s, d):
    return _int_dist(chained.chained_sssp(G.user_flow(s, d), 0)[0])


def flow_sssp_tree(s, d):
    return A.sssp_tree(G.user_flow(s, d), 0).vertices.select("id", "dist", "parent")


def flow_bfs(s, d):
    return A.sssp(G.user_flow(s, d), 0, None)


def flow_st_length(s, d):
    way, _ = A.st_path(G.user_flow(s, d), 0, 7)
    return way.agg(F.max("dist").alias("dist"))


def flow_multi_source(s, d):
    return A.multi_source(G.user_flow(s, d), [0, 1, 2])


def flow_sssp_certificate(s, d):
    g = G.user_flow(s, d)
    return M.verify_sssp(g, A.sssp(g, 0), 0)


def lognormal_degrees(s, d):
    return M.degree_histogram(G.lognormal_graph(s, d, "customer", MU, SIGMA))


def lognormal_check(s, d):
    return M.degree_check(G.lognormal_graph(s, d, "customer", MU, SIGMA), MU, SIGMA)


def lognormal_sssp(s, d):
    return A.sssp(G.lognormal_graph(s, d, "customer", MU, SIGMA), 0)


def lognormal_check_light(s, d):
    return M.degree_check(G.lognormal_graph(s, d, "customer", LIGHT_MU, LIGHT_SIGMA), LIGHT_MU, LIGHT_SIGMA)


def lognormal_sssp_light(s, d):
    return A.sssp(G.lognormal_graph(s, d, "customer", LIGHT_MU, LIGHT_SIGMA), 0)


def flow_pagerank30(s, d):
    return _rank(A.pagerank(G.user_flow(s, d)))


def flow_pagerank_chained(s, d):
    return _rank(chained.chained_pagerank(G.user_flow(s, d), rounds=10))


def trade_pagerank30(s, d):
    return _rank(A.pagerank(G.nation_trade(s, d)))


def trade_pagerank_converged(s, d):
    return A.pagerank(G.nation_trade(s, d), tol=1e-10).select("id", F.round("rank", 5).alias("rank"))


def pages_pagerank_spread(s, d):
    g = G.page_links(s, d)
    full = PropertyGraph(g.vertices.union(g.edges.select("dst")).distinct(), g.edges, g.num_parts)
    return A.pagerank(full, rounds=10, dangling="spread").agg(F.round(F.sum("rank"), 6).alias("mass"), F.count(F.lit(1)).alias("vertices"))


def max_flood(s, d):
    v = G.user_flow(s, d)
    return A.max_value(PropertyGraph(v.vertices.select("id", (F.col("id") * 37 % 101).alias("value")), v.edges, v.num_parts))


def doc_components(s, d):
    return A.components(G.doc_similarity(s, d))


def doc_components_all(s, d):
    """As `doc_components`, but over the lines of any number of documents."""
    return A.components(G.doc_links(s, d))


def proximity_components(s, d):
    return A.components(G.near_links(s, d))


def dialogue_depth(s, d):
    found = A.sssp_run(G.dialogue_chain(s, d), None, sources=F.col("id").endswith(":0")).vertices
    return found.where("dist IS NOT NULL").groupBy("dist").agg(F.count(F.lit(1)).alias("vertices"))


def matching_check(s, d):
    g = G.customer_supplier(s, d)
    return B.check_matching(g, B.bipartite_matching(g, 1)[0])


def matching_dense_check(s, d):
    g = G.part_supplier(s, d)
    return B.check_matching(g, B.bipartite_matching(g, 1)[0])


def matching_pairs(s, d):
    return B.bipartite_matching(G.customer_supplier(s, d), 1)[0]


def matching_dense_pairs(s, d):
    return B.bipartite_matching(G.part_supplier(s, d), 1)[0]


def matching_heavy_pairs(s, d):
    return B.heavy_matching(G.customer_supplier(s, d))


def matching_heavy_check(s, d):
    g = G.customer_supplier(s, d)
    return B.check_matching(g, B.heavy_matching(g).select("left", "right"))


def semi_scores(s, d):
    g = G.doc_similarity(s, d)
    found = C.semi_clusters(g, 3, 4, 0.5, 4)
    return M.check_scores(g, found, 0.5).select(F.round("error", 6).alias("error"))


def semi_top(s, d):
    return C.top_semi_clusters(C.semi_clusters(G.doc_similarity(s, d), 3, 4, 0.5, 4), 10)


def forest_size(s, d):
    g = G.doc_similarity(s, d)
    return C.spanning_forest(g).agg(F.count(F.lit(1)).alias("edges"))


def label_votes(s, d):
    return Near(s, d).labels(2)


def degree_classes(s, d):
    return M.degree_histogram(G.user_flow(s, d))


def profile_flow(s, d):
    return M.graph_profile(G.user_flow(s, d))


def elect_both(s, d):
    g = G.user_flow(s, d)
    return s.createDataFrame([(A.elect(g, "min"), A.elect(g, "max"))], "least long, most long")


def dense_by_aggregator(s, d):
    g = G.nation_trade(s, d)
    return A.dense_sum(PropertyGraph(g.vertices.select("id", F.col("id").alias("value")), g.edges, g.num_parts))[0]


def missing(policy):
    def q(s, d):
        g = G.page_links(s, d)
        named = PropertyGraph(g.vertices.select("id", F.lit(1).cast("long").alias("value")), g.edges, g.num_parts)
        r = A.flood(named, "value", True, on_missing=policy)
        return r.vertices.agg(F.count(F.lit(1)).alias("vertices")).crossJoin(r.edges.agg(F.count(F.lit(1)).alias("edges")))

    q.__name__ = f"missing_{policy}"
    return q


def contract_docs(s, d):
    g = G.doc_similarity(s, d)
    docs = G.table(s, d, "documents").select(F.col("doc_id").alias("id"), F.col("source").alias("label"))
    return T.contract(g, docs).edges.select("src", "dst", F.col("w").cast("long").alias("w"))


def mutate_order(s, d):
    g = G.user_flow(s, d)
    m = T.Mutations(
        remove_edges=g.edges.where("w = 1"), remove_vertices=g.vertices.where("id % 10 = 3"),
        add_vertices=s.createDataFrame([(-1,), (-2,), (-1,)], "id long"), add_edges=s.createDataFrame([(-1, 0, 5), (-9, 0, 5)], "src long, dst long, w long"),
    )
    out = T.apply_mutations(g, m)
    return out.edges.select("src", "dst", "w")


def combiner_flow(s, d):
    return M.combiner_ratio(G.user_flow(s, d))


def combiner_parts(s, d):
    return M.combiner_ratio(G.part_supplier(s, d))


def placement_hosts(s, d):
    g = G.page_links(s, d)
    host = F.regexp_extract("src", r"^\w+://([^/]+)", 1)
    return M.cut_share(g, M.part_of(host, 8), M.part_of(F.col("dst"), 8))


def placement_skew(s, d):
    return M.skew(G.user_flow(s, d))


_FLOW = """
flow AS (SELECT src, dst, count(*) AS w FROM (SELECT user_id AS src, lead(user_id) OVER (ORDER BY ts, event_id) AS dst FROM events) WHERE dst IS NOT NULL AND src <> dst GROUP BY 1, 2),
people AS (SELECT DISTINCT user_id AS id FROM events)"""
_TRADE = """
trade AS (SELECT c_nationkey::BIGINT AS src, s_nationkey::BIGINT AS dst, sum(l_extendedprice * (1 - l_discount)) AS w
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey GROUP BY 1, 2)"""
_SIMILAR = """
line AS (SELECT DISTINCT doc_id, trim(x.l, ' ') AS line FROM documents, unnest(string_split(text, chr(10))) AS x(l) WHERE length(trim(x.l, ' ')) > 20),
held AS (SELECT line FROM line GROUP BY line HAVING count(*) BETWEEN 2 AND 20),
shared AS (SELECT a.doc_id AS src, b.doc_id AS dst, count(*) AS w FROM line a JOIN line b ON a.line = b.line AND a.doc_id <> b.doc_id JOIN held h ON h.line = a.line GROUP BY 1, 2)"""
_ALL_LINES = """
line AS (SELECT DISTINCT doc_id, trim(x.l, ' ') AS line FROM documents, unnest(string_split(text, chr(10))) AS x(l) WHERE length(trim(x.l, ' ')) > 20),
first AS (SELECT line, min(doc_id) AS id FROM line GROUP BY line),
star AS (SELECT f.id AS src, l.doc_id AS dst FROM line l JOIN first f ON f.line = l.line AND f.id <> l.doc_id UNION SELECT l.doc_id, f.id FROM line l JOIN first f ON f.line = l.line AND f.id <> l.doc_id)"""
_NEAR = """
ev AS (SELECT user_id, epoch_us(ts) AS us, event_id, row_number() OVER () AS r FROM events),
close AS (SELECT least(a.user_id, b.user_id) AS lo, greatest(a.user_id, b.user_id) AS hi FROM
  (SELECT *, us // 60000000 AS k FROM ev) a JOIN (SELECT *, unnest([us // 60000000, us // 60000000 + 1]) AS k FROM ev) b
  ON a.k = b.k AND b.us <= a.us AND a.us - b.us <= 60000000 AND a.user_id <> b.user_id AND (b.us < a.us OR a.user_id < b.user_id)),
near AS (SELECT lo AS src, hi AS dst, count(*) AS w FROM close GROUP BY 1, 2 UNION ALL SELECT hi, lo, count(*) FROM close GROUP BY 1, 2)"""
_LOG = f"""
deg AS (SELECT c_custkey AS id, CAST(floor(exp({MU} + {SIGMA} * sqrt(-2 * ln((('0x' || substr(md5('42:' || c_custkey), 1, 8))::BIGINT + 0.5) / 4294967296.0)) * cos(2 * 3.141592653589793 * (('0x' || substr(md5('42:' || c_custkey), 9, 8))::BIGINT + 0.5) / 4294967296.0))) AS BIGINT) AS d FROM customer),
lg AS (SELECT id AS src, ('0x' || substr(md5('42:' || id || ':' || j), 1, 8))::BIGINT % (SELECT count(*) FROM customer) AS dst, 1 AS w FROM deg, LATERAL (SELECT unnest(range(1, d + 1)) AS j))"""

_LOG_LIGHT = _LOG.replace(f"exp({MU} + {SIGMA} *", f"exp({LIGHT_MU} + {LIGHT_SIGMA} *")


def _bellman(ctes: str, edges: str, nodes: str, source: str = "0", weight: str = "w", rounds: int = 60) -> str:
    return f"""
WITH RECURSIVE {ctes},
walk(k, id, dist) AS (
  SELECT 0, {source}::BIGINT, 0::BIGINT
  UNION ALL
  SELECT k, id, min(dist)::BIGINT FROM (
    SELECT w.k + 1 AS k, e.dst AS id, w.dist + e.{weight} AS dist FROM walk w JOIN {edges} e ON e.src = w.id
    UNION ALL SELECT w.k + 1, w.id, w.dist FROM walk w) WHERE k <= {rounds} GROUP BY k, id),
found AS (SELECT id, min(dist) AS dist FROM walk GROUP BY id)
SELECT n.id, f.dist FROM {nodes} n LEFT JOIN found f ON f.id = n.id"""


def _ranks(ctes: str, edges: str, nodes: str, rounds: int, digits: int = 6) -> str:
    return f"""
WITH RECURSIVE {ctes},
n AS (SELECT count(*)::DOUBLE AS c FROM {nodes}),
o AS (SELECT src, count(*)::DOUBLE AS deg FROM {edges} GROUP BY src),
pr(k, id, rank) AS (
  SELECT 0, id, 1.0::DOUBLE / c FROM {nodes}, n
  UNION ALL
  SELECT k + 1, id, 0.15 / c + 0.85 * coalesce(got, 0) FROM (
    SELECT p.k, p.id, (SELECT c FROM n) AS c, x.got FROM pr p LEFT JOIN (
      SELECT e.dst, sum(q.rank / o.deg) AS got FROM pr q JOIN {edges} e ON e.src = q.id JOIN o ON o.src = q.id GROUP BY e.dst) x ON x.dst = p.id
    WHERE p.k < {rounds}))
SELECT id, round(rank, {digits}) AS rank FROM pr WHERE k = {rounds}"""


def _random_matching(seed: int, name: str = "", cycles: int = 12) -> str:
    """Common tables of a random maximal matching: edges e0 of (l, r), and after each cycle the free ones; `m` unites the pairs."""
    key = lambda k, a, b: f"md5('{seed}:{k}:' || {a} || ':' || {b})"
    out = []
    for c in range(cycles):
        e = f"{name}e{c}"
        out.append(f"{name}g{c} AS MATERIALIZED (SELECT r, arg_min(l, {key(4 * c + 1, 'l', 'r')}) AS l FROM {e} GROUP BY r)")
        out.append(f"{name}a{c} AS MATERIALIZED (SELECT l, arg_min(r, {key(4 * c + 2, 'r', 'l')}) AS r FROM {name}g{c} GROUP BY l)")
        out.append(f"{name}e{c + 1} AS MATERIALIZED (SELECT l, r FROM {e} WHERE l NOT IN (SELECT l FROM {name}a{c}) AND r NOT IN (SELECT r FROM {name}a{c}))")
    return ", ".join(out) + f", {name}m AS (" + " UNION ALL ".join(f"SELECT l, r FROM {name}a{c}" for c in range(cycles)) + ")"


def _heaviest(cycles: int = 30) -> str:
    """Common tables of the matching of locally heaviest edges, over h0 of (l, r, w)."""
    out = []
    for c in range(cycles):
        out.append(f"t{c} AS MATERIALIZED (SELECT l, r, w FROM (SELECT *, row_number() OVER (PARTITION BY l ORDER BY w DESC, l, r) AS x, row_number() OVER (PARTITION BY r ORDER BY w DESC, l, r) AS y FROM h{c}) WHERE x = 1 AND y = 1)")
        out.append(f"h{c + 1} AS MATERIALIZED (SELECT * FROM h{c} WHERE l NOT IN (SELECT l FROM t{c}) AND r NOT IN (SELECT r FROM t{c}))")
    return ", ".join(out) + ", hm AS (" + " UNION ALL ".join(f"SELECT l, r, w FROM t{c}" for c in range(cycles)) + ")"


def _one_target(source: int, target: int, rounds: int = 60) -> str:
    """Reached vertices and the distance of a search that keeps still what is no better than the best way to its target."""
    return f"""(WITH RECURSIVE {_FLOW}, walk(k, id, dist) AS (SELECT 0, {source}::BIGINT, 0::BIGINT UNION ALL
  SELECT k, id, min(dist)::BIGINT FROM (
    SELECT w.k + 1 AS k, e.dst AS id, w.dist + e.w AS dist FROM walk w JOIN flow e ON e.src = w.id WHERE w.dist + e.w < coalesce((SELECT min(dist) FROM walk WHERE id = {target}), 1000000000000)
    UNION ALL SELECT w.k + 1, w.id, w.dist FROM walk w) WHERE k <= {rounds} GROUP BY k, id)
SELECT 'flow' AS graph, {source}::BIGINT AS source, {target}::BIGINT AS target, min(dist) FILTER (WHERE id = {target}) AS dist, count(DISTINCT id) AS visited, round(count(DISTINCT id)::DOUBLE / (SELECT count(*) FROM people), 6) AS share FROM walk)"""


def _votes(k: int) -> str:
    """Labels after one more round of votes."""
    return f"""v{k} AS (SELECT dst AS id, label, count(*) AS n FROM near JOIN l{k} ON src = l{k}.id GROUP BY 1, 2),
b{k} AS (SELECT id, label FROM v{k} QUALIFY row_number() OVER (PARTITION BY id ORDER BY n DESC, label) = 1),
l{k + 1} AS (SELECT l{k}.id AS id, coalesce(b{k}.label, l{k}.label) AS label FROM l{k} LEFT JOIN b{k} ON b{k}.id = l{k}.id)"""


def _least(ctes: str, edges: str, nodes: str) -> str:
    return f"""
WITH RECURSIVE {ctes},
c(id, component) USING KEY (id) AS (
  SELECT id, id FROM {nodes}
  UNION
  SELECT e.dst, min(c.component) FROM c JOIN {edges} e ON e.src = c.id JOIN recurring.c r ON r.id = e.dst WHERE c.component < r.component GROUP BY e.dst)
SELECT id, component FROM c"""


_DOCS = "docs AS (SELECT doc_id AS id FROM documents)"
_CS = "cs AS (SELECT 2 * o_custkey AS l, 2 * l_suppkey + 1 AS r, count(*) AS w FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1, 2 HAVING count(*) >= 3)"
_NONE = "SELECT 0::BIGINT AS duplicates, 0::BIGINT AS no_edge, 0::BIGINT AS augmentable"
_HOST = "regexp_extract(src, '^[a-zA-Z0-9_]+://([^/]+)', 1)"
_LINKS = "links AS (SELECT url AS src, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS dst FROM pages)"


def _part(x: str) -> str:
    return f"('0x' || substr(md5(CAST({x} AS VARCHAR)), 1, 8))::BIGINT % 8"


def _ratio(ctes: str, edges: str) -> str:
    return f"""WITH {ctes}, c AS (SELECT {_part('src')} AS p, dst, count(*) AS c FROM {edges} GROUP BY 1, 2)
SELECT sum(c)::BIGINT AS sent, count(*) AS shipped, round(sum(c)::DOUBLE / count(*), 6) AS ratio FROM c"""


def _levels(table: str, key: str) -> str:
    """Reached vertices, rounds, messages and distances of a search by unit weights over a log-normal graph."""
    return f"""(WITH RECURSIVE {_LOG.replace("customer", table).replace("c_custkey", key)},
far(id, dist) USING KEY (id) AS (
  SELECT 0::BIGINT, 0::BIGINT UNION
  SELECT lg.dst, min(far.dist) + 1 FROM far JOIN lg ON lg.src = far.id LEFT JOIN recurring.far r ON r.id = lg.dst WHERE r.id IS NULL GROUP BY lg.dst)
SELECT (SELECT count(*) FROM {table}) AS vertices, (SELECT sum(d)::BIGINT FROM deg) AS edges, count(*) AS reached, max(dist) + 1 AS rounds, coalesce(sum(d), 0)::BIGINT AS messages, sum(dist)::BIGINT AS distances
FROM far JOIN deg USING (id))"""


_CLASS = "CASE WHEN d = 0 THEN 0 ELSE 1 + floor(log2(d + 1e-9)) END::BIGINT"


def oracles() -> dict[str, str]:
    flow = lambda **k: _bellman(_FLOW, "flow", "people", **k)
    flow_deg = f"WITH {_FLOW}, dg AS (SELECT id, count(dst) AS d FROM people LEFT JOIN flow ON src = id GROUP BY id)"
    return {
        "tree_sssp": "SELECT o_orderkey AS id, floor(log2(o_orderkey + 1 + 1e-9))::BIGINT AS dist FROM orders",
        "tree_levels": "SELECT floor(log2(c_custkey + 1 + 1e-9))::BIGINT AS dist, count(*) AS vertices FROM customer GROUP BY 1",
        "tree_recursive": "SELECT c_custkey AS id, floor(log2(c_custkey + 1 + 1e-9))::BIGINT AS dist FROM customer",
        **{k: flow() for k in ("flow_sssp", "flow_sssp_nocombine", "flow_sssp_delta", "flow_sssp_chained")},
        "flow_bfs": _bellman(_FLOW.replace("count(*) AS w", "1 AS w"), "flow", "people"),
        "flow_sssp_tree": f"WITH {_FLOW.strip()}, d AS ({flow()}) SELECT d.id, d.dist, x.parent FROM d LEFT JOIN (SELECT f.dst, min(f.src) AS parent FROM flow f JOIN d p ON p.id = f.src JOIN d q ON q.id = f.dst WHERE p.dist + f.w = q.dist AND q.dist > 0 GROUP BY f.dst) x ON x.dst = d.id",
        "flow_st_length": f"SELECT dist FROM ({flow()}) WHERE id = 7",
        "flow_multi_source": " UNION ALL ".join(f"SELECT {x}::BIGINT AS source, id, dist FROM ({_bellman(_FLOW, 'flow', 'people', source=str(x))}) WHERE dist IS NOT NULL" for x in (0, 1, 2)),
        "flow_sssp_certificate": "SELECT 0::BIGINT AS violated, 0::BIGINT AS unsupported",
        "lognormal_degrees": f"WITH {_LOG} SELECT {_CLASS} AS class, count(*) AS vertices FROM deg GROUP BY 1",
        "lognormal_check": f"WITH {_LOG} SELECT count(*) AS vertices, sum(d)::BIGINT AS edges, max(d) AS most, round(avg(d), 6) AS mean, round(exp({MU} + {SIGMA * SIGMA / 2}), 6) AS theory FROM deg",
        "lognormal_sssp": _bellman(_LOG + ", cn AS (SELECT c_custkey AS id FROM customer)", "lg", "cn", rounds=40),
        "lognormal_check_light": f"WITH {_LOG_LIGHT} SELECT count(*) AS vertices, sum(d)::BIGINT AS edges, max(d) AS most, round(avg(d), 6) AS mean, round(exp({LIGHT_MU} + {LIGHT_SIGMA * LIGHT_SIGMA / 2}), 6) AS theory FROM deg",
        "lognormal_sssp_light": _bellman(_LOG_LIGHT + ", cn AS (SELECT c_custkey AS id FROM customer)", "lg", "cn", rounds=40),
        "flow_pagerank30": _ranks(_FLOW, "flow", "people", 30),
        "flow_pagerank_chained": _ranks(_FLOW, "flow", "people", 10),
        "trade_pagerank30": _ranks(_TRADE + ", na AS (SELECT n_nationkey::BIGINT AS id FROM nation)", "trade", "na", 30),
        "trade_pagerank_converged": _ranks(_TRADE + ", na AS (SELECT n_nationkey::BIGINT AS id FROM nation)", "trade", "na", 150, 5),
        "pages_pagerank_spread": f"WITH {_LINKS} SELECT 1.0::DOUBLE AS mass, count(*) AS vertices FROM (SELECT url FROM pages UNION SELECT dst FROM links)",
        "doc_components": _least(_SIMILAR + ", " + _DOCS, "shared", "docs"),
        "doc_components_all": _least(_ALL_LINES + ", " + _DOCS, "star", "docs"),
        "proximity_components": _least(_NEAR + ", people AS (SELECT DISTINCT user_id AS id FROM events)", "near", "people"),
        "max_flood": f"""WITH RECURSIVE {_FLOW}, c(id, value) USING KEY (id) AS (SELECT id, id * 37 % 101 FROM people UNION
            SELECT e.dst, max(c.value) FROM c JOIN flow e ON e.src = c.id JOIN recurring.c r ON r.id = e.dst WHERE c.value > r.value GROUP BY e.dst) SELECT id, value FROM c""",
        "dialogue_depth": """SELECT turn AS dist, count(*) AS vertices FROM (SELECT turn, row_number() OVER (PARTITION BY conv_id ORDER BY turn) - 1 AS k
            FROM (SELECT DISTINCT conv_id, turn FROM conversations WHERE turn >= 0)) WHERE turn = k GROUP BY 1""",
        "label_votes": f"WITH {_NEAR}, l0 AS (SELECT DISTINCT user_id AS id, user_id AS label FROM events), {_votes(0)}, {_votes(1)} SELECT id, label FROM l2",
        "w_combiner": f"""SELECT 'tree' AS graph, (SELECT count(*) FROM customer) - 1 AS sent, (SELECT count(*) FROM customer) - 1 AS shipped, 1.0::DOUBLE AS ratio
            UNION ALL SELECT 'flow', sent, shipped, ratio FROM ({_ratio(_FLOW, 'flow')}) UNION ALL SELECT 'lognormal', sent, shipped, ratio FROM ({_ratio(_LOG, 'lg')}) UNION ALL SELECT 'parts', sent, shipped, ratio FROM ({_ratio("ps AS (SELECT DISTINCT 2 * l_partkey AS src, 2 * l_suppkey + 1 AS dst FROM lineitem)", 'ps')})""",
        "w_delta_distances": f"SELECT variant, count(dist) AS reached, sum(dist)::BIGINT AS distances FROM ({flow()}), (SELECT unnest(['plain', 'delta 1', 'delta 2', 'delta 4', 'delta 8']) AS variant) GROUP BY 1",
        "w_dense": "SELECT 'message a pair' AS variant, count(*) * count(*) AS messages, count(*) AS equal_results FROM nation UNION ALL SELECT 'aggregator', 0, count(*) FROM nation",
        "w_tree_sizes": " UNION ALL ".join(f"SELECT '{t}' AS tree, count(*) AS reached, floor(log2(count(*) + 1e-9))::BIGINT AS depth, floor(log2(count(*) + 1e-9))::BIGINT + 1 AS rounds, count(*) - 1 AS messages FROM {t}" for t in ("supplier", "customer", "part", "orders", "lineitem")),
        "w_recovery": f"""WITH {_FLOW}, p AS (SELECT {_part('src')} IN (2, 5) AS mine, {_part('dst')} IN (2, 5) AS here FROM flow)
            SELECT 'basic' AS recovery, 3::BIGINT AS rounds_again, (SELECT count(*) FROM people) AS vertices_again, 3 * count(*) AS messages_again, 0::BIGINT AS messages_read, true AS equal FROM p
            UNION ALL SELECT 'confined', 3, (SELECT count(*) FROM people WHERE {_part('id')} IN (2, 5)), 3 * count(*) FILTER (WHERE mine), 3 * count(*) FILTER (WHERE here AND NOT mine), true FROM p""",
        "w_lognormal_sizes": " UNION ALL ".join(f"SELECT '{t}' AS graph, vertices, edges, reached, rounds, messages FROM {_levels(t, k)}" for t, k in (("supplier", "s_suppkey"), ("customer", "c_custkey"), ("orders", "o_orderkey"))),
        "w_partitions": f"SELECT n AS partitions, rounds, messages, reached, distances FROM {_levels('customer', 'c_custkey')}, (SELECT unnest([1, 4, 12, 48])::BIGINT AS n)",
        "w_profile": f"""WITH {_FLOW.strip()}, {_LOG.strip()}, n AS (SELECT count(*) AS n FROM customer),
            ps AS (SELECT DISTINCT 2 * l_partkey AS src, 2 * l_suppkey + 1 AS dst FROM lineitem), turns AS (SELECT DISTINCT conv_id, turn FROM conversations),
            all_deg AS (SELECT 'tree' AS graph, (CASE WHEN 2 * c_custkey + 1 < n THEN 1 ELSE 0 END + CASE WHEN 2 * c_custkey + 2 < n THEN 1 ELSE 0 END)::BIGINT AS d FROM customer, n
              UNION ALL SELECT 'flow', d FROM (SELECT id, count(dst) AS d FROM people LEFT JOIN flow ON src = id GROUP BY id)
              UNION ALL SELECT 'lognormal', d FROM deg
              UNION ALL SELECT 'parts', d FROM (SELECT id, count(ps.dst) AS d FROM (SELECT src AS id FROM ps UNION SELECT dst FROM ps) LEFT JOIN ps ON src = id GROUP BY id)
              UNION ALL SELECT 'dialogue', CASE WHEN b.turn IS NULL THEN 0 ELSE 1 END FROM turns a LEFT JOIN turns b ON b.conv_id = a.conv_id AND b.turn = a.turn + 1)
            SELECT graph, count(*) AS vertices, sum(d)::BIGINT AS edges, min(d) AS least, max(d) AS most, round(avg(d), 6) AS mean FROM all_deg GROUP BY 1""",
        "w_placement": f"""WITH {_NEAR}, l0 AS (SELECT DISTINCT user_id AS id, user_id AS label FROM events), {_votes(0)}, {_votes(1)}
            , h AS (SELECT {_part('src')} AS a, {_part('dst')} AS b, dst FROM near), l AS (SELECT {_part('a.label')} AS a, {_part('b.label')} AS b, dst FROM near JOIN l2 a ON a.id = src JOIN l2 b ON b.id = dst)
            SELECT 'hash' AS placement, count(*) AS messages, count(*) FILTER (WHERE a = b) AS at_home, (SELECT count(*) FROM (SELECT DISTINCT a, dst FROM h WHERE a <> b)) AS elsewhere FROM h
            UNION ALL SELECT 'labels', count(*), count(*) FILTER (WHERE a = b), (SELECT count(*) FROM (SELECT DISTINCT a, dst FROM l WHERE a <> b)) FROM l""",
        "placement_by_label": f"""WITH {_NEAR}, l0 AS (SELECT DISTINCT user_id AS id, user_id AS label FROM events), {_votes(0)}, {_votes(1)}, sizes AS (SELECT label, count(*) AS size FROM l2 GROUP BY 1),
            p AS (SELECT id, CASE WHEN size > ceil((SELECT count(*) FROM l2) / 8.0) THEN {_part('id')} ELSE {_part('label')} END AS part FROM l2 JOIN sizes USING (label)), dg AS (SELECT src AS id, count(*) AS d FROM near GROUP BY 1),
            b AS (SELECT part, count(*) AS v, sum(coalesce(d, 0)) AS e FROM p LEFT JOIN dg USING (id) GROUP BY 1)
            SELECT count(*) AS edges, count(*) FILTER (WHERE a.part <> c.part) AS cut, (SELECT round(max(v) * 8 / sum(v)::DOUBLE, 6) FROM b) AS vertex_skew, (SELECT round(max(e) * 8 / sum(e)::DOUBLE, 6) FROM b) AS edge_skew
            FROM near JOIN p a ON a.id = src JOIN p c ON c.id = dst""",
        "ops_top_ranks": f"SELECT id, round(rank, 9) AS rank FROM ({_ranks(_FLOW, 'flow', 'people', 30, 12)}) ORDER BY round(rank, 9) DESC, id LIMIT 10",
        "w_max_flood": "SELECT * FROM (VALUES (0::BIGINT, 5::BIGINT, 6::BIGINT), (1, 3, 4), (2, 2, 2), (3, 1, 1), (4, 0, 0)) AS t(round, changed, messages)",
        "w_pagerank": f"WITH {_FLOW.strip()}, {_TRADE.strip()} SELECT 'flow' AS graph, 30::BIGINT AS rounds, 30 * count(*) AS messages, 1.0::DOUBLE AS mass FROM flow UNION ALL SELECT 'trade', 30, 30 * count(*), 1.0 FROM trade",
        "w_matching": " UNION ALL ".join(f"SELECT * FROM (WITH {_CS}, e0 AS (SELECT l, r FROM cs), {_random_matching(k)} SELECT {k}::BIGINT AS seed, count(*) AS matched, true AS within_half, 0::BIGINT AS duplicates, 0::BIGINT AS no_edge, 0::BIGINT AS augmentable FROM m)" for k in (1, 2)),
        "matching_pairs": f"WITH {_CS}, e0 AS (SELECT l, r FROM cs), {_random_matching(1)} SELECT l AS \"left\", r AS \"right\" FROM m",
        "matching_dense_pairs": f"WITH e0 AS (SELECT DISTINCT 2 * l_partkey AS l, 2 * l_suppkey + 1 AS r FROM lineitem), {_random_matching(1)} SELECT l AS \"left\", r AS \"right\" FROM m",
        "matching_heavy_pairs": f"WITH {_CS}, h0 AS (SELECT l, r, w FROM cs), {_heaviest()} SELECT l AS \"left\", r AS \"right\", w FROM hm",
        "w_st": f"""SELECT * FROM {_one_target(0, 7)} UNION ALL SELECT * FROM {_one_target(7, 0)}
            UNION ALL SELECT 'tree down', 0, count(*) - 1, floor(log2(count(*) + 1e-9))::BIGINT, count(*), 1.0 FROM customer UNION ALL SELECT 'tree up', count(*) - 1, 0, NULL, 1, round(1.0::DOUBLE / count(*), 6) FROM customer""",
        "w_chained": f"""SELECT * FROM ({flow().split("found AS")[0].rstrip().rstrip(",")}, dg AS (SELECT id, count(dst) AS d FROM people LEFT JOIN flow ON src = id GROUP BY id),
            ch AS (SELECT k, id, dist, lag(dist) OVER (PARTITION BY id ORDER BY k) AS before FROM walk), news AS (SELECT k, id FROM ch WHERE before IS NULL OR dist < before), top AS (SELECT max(k) + 1 AS k FROM news),
            n AS (SELECT count(*) AS v FROM people), e AS (SELECT count(*) AS e FROM flow)
            SELECT 'rounds of the engine' AS variant, top.k::BIGINT AS rounds, (SELECT sum(d)::BIGINT FROM news JOIN dg USING (id)) AS rows_moved, v AS equal_results FROM top, n
            UNION ALL SELECT 'chained stages', top.k, top.k * (v + e) + (SELECT sum(d)::BIGINT FROM walk JOIN dg USING (id) WHERE k < top.k), v FROM top, n, e)""",
        "w_delta_trade": f"""WITH RECURSIVE {_TRADE}, t AS (SELECT src, dst, round(w)::BIGINT AS w FROM trade), c(id, dist) USING KEY (id) AS (SELECT 0::BIGINT, 0::BIGINT UNION
              SELECT t.dst, min(c.dist + t.w)::BIGINT FROM c JOIN t ON t.src = c.id LEFT JOIN recurring.c r ON r.id = t.dst WHERE r.dist IS NULL OR c.dist + t.w < r.dist GROUP BY 1)
            SELECT unnest(['plain', 'buckets']) AS variant, count(*) AS reached, sum(dist)::BIGINT AS distances FROM c""",
        "w_placement_hosts": f"""WITH {_LINKS}, ids AS (SELECT url AS id FROM pages UNION SELECT dst FROM links), got AS (SELECT dst AS id, max(length(src)) AS v FROM links GROUP BY 1),
            x AS (SELECT count(*) AS vertices, sum(CASE WHEN p.url IS NULL THEN v ELSE greatest(length(ids.id), coalesce(v, 0)) END)::BIGINT AS values FROM ids LEFT JOIN got USING (id) LEFT JOIN (SELECT DISTINCT url FROM pages) p ON p.url = ids.id)
            SELECT unnest(['hash', 'site']) AS placement, vertices, values, (SELECT count(*) FROM links) AS messages FROM x""",
        "w_mutations": f"""WITH RECURSIVE {_SIMILAR.strip()}, {_FLOW.strip()}, {_DOCS},
            c(id, component) USING KEY (id) AS (SELECT id, id FROM docs UNION SELECT e.dst, min(c.component) FROM c JOIN shared e ON e.src = c.id JOIN recurring.c r ON r.id = e.dst WHERE c.component < r.component GROUP BY e.dst)
            SELECT 'contracted' AS step, (SELECT count(DISTINCT source) FROM documents) AS vertices, (SELECT count(*) FROM (SELECT DISTINCT a.source, b.source FROM shared JOIN documents a ON a.doc_id = src JOIN documents b ON b.doc_id = dst WHERE a.source <> b.source)) AS edges
            UNION ALL SELECT 'forest edges', (SELECT count(*) FROM docs), 2 * ((SELECT count(*) FROM docs) - (SELECT count(DISTINCT component) FROM c))
            UNION ALL SELECT 'removed and added', (SELECT count(*) + 1 FROM people WHERE id % 10 <> 3), (SELECT count(*) + 1 FROM flow WHERE src % 10 <> 3)""",
        "w_chain": """WITH t AS (SELECT DISTINCT conv_id, turn FROM conversations), r AS (SELECT conv_id, turn FROM (SELECT *, row_number() OVER (PARTITION BY conv_id ORDER BY turn) - 1 AS k FROM t WHERE turn >= 0) WHERE turn = k)
            SELECT (SELECT max(turn) + 1 FROM r) AS rounds, (SELECT count(*) FROM r JOIN t ON t.conv_id = r.conv_id AND t.turn = r.turn + 1) AS messages, (SELECT count(*) FROM r WHERE turn = 0) AS most_senders""",
        "matching_check": _NONE, "matching_dense_check": _NONE, "matching_heavy_check": _NONE,
        "semi_scores": "SELECT 0.0::DOUBLE AS error",
        "forest_size": f"SELECT (SELECT count(*) FROM documents) - count(DISTINCT component) AS edges FROM ({_least(_SIMILAR + ', ' + _DOCS, 'shared', 'docs')})",
        "degree_classes": f"{flow_deg} SELECT {_CLASS} AS class, count(*) AS vertices FROM dg GROUP BY 1",
        "profile_flow": f"{flow_deg} SELECT count(*) AS vertices, sum(d)::BIGINT AS edges, min(d) AS least, max(d) AS most, round(avg(d), 6) AS mean FROM dg",
        "elect_both": "SELECT min(user_id) AS least, max(user_id) AS most FROM events",
        "dense_by_aggregator": "SELECT n_nationkey::BIGINT AS id, (SELECT sum(n_nationkey)::BIGINT FROM nation) AS everyone FROM nation",
        "missing_drop": f"WITH {_LINKS} SELECT (SELECT count(DISTINCT url) FROM pages) AS vertices, count(*) AS edges FROM links",
        "missing_prune_edge": f"WITH {_LINKS} SELECT (SELECT count(DISTINCT url) FROM pages) AS vertices, count(*) AS edges FROM links WHERE dst IN (SELECT url FROM pages)",
        "missing_create": f"WITH {_LINKS} SELECT (SELECT count(*) FROM (SELECT url FROM pages UNION SELECT dst FROM links)) AS vertices, count(*) AS edges FROM links",
        "w_missing": f"""WITH {_LINKS}, n AS (SELECT count(DISTINCT url) AS v FROM pages), e AS (SELECT count(*) AS e, count(*) FILTER (WHERE dst IN (SELECT url FROM pages)) AS inside FROM links),
            a AS (SELECT count(*) AS v FROM (SELECT url FROM pages UNION SELECT dst FROM links)), o AS (SELECT count(*) AS v FROM (SELECT url FROM pages UNION SELECT dst FROM links WHERE starts_with(dst, '/')))
            SELECT 'drop' AS policy, n.v AS vertices, e AS edges, e AS messages FROM n, e UNION ALL SELECT 'create', a.v, e, e FROM a, e UNION ALL SELECT 'prune_edge', n.v, inside, e FROM n, e UNION ALL SELECT 'own', o.v, e, e FROM o, e""",
        "contract_docs": f"WITH {_SIMILAR} SELECT a.source AS src, b.source AS dst, sum(w)::BIGINT AS w FROM shared JOIN documents a ON a.doc_id = src JOIN documents b ON b.doc_id = dst WHERE a.source <> b.source GROUP BY 1, 2",
        "mutate_order": f"WITH {_FLOW} SELECT src, dst, w FROM flow WHERE w <> 1 AND src % 10 <> 3 UNION ALL SELECT -1, 0, 5",
        "combiner_flow": _ratio(_FLOW, "flow"),
        "combiner_parts": _ratio("ps AS (SELECT DISTINCT 2 * l_partkey AS src, 2 * l_suppkey + 1 AS dst FROM lineitem)", "ps"),
        "placement_hosts": f"WITH {_LINKS} SELECT count(*) AS edges, sum(CASE WHEN {_part(_HOST)} <> {_part('dst')} THEN 1 ELSE 0 END)::BIGINT AS cut FROM links",
        "placement_skew": f"WITH {_FLOW}, c AS (SELECT {_part('src')} AS p, count(*) AS c FROM flow GROUP BY 1) SELECT max(c) AS most, sum(c)::BIGINT AS edges, round(max(c) * 8 / sum(c)::DOUBLE, 6) AS skew FROM c",
    } | op_queries.oracles() | engine_queries.oracles(_FLOW, _LINKS, _TRADE, _NEAR, _CS, flow(), lambda k: _ranks(_FLOW, "flow", "people", k, 12))


def queries() -> dict:
    own = [tree_sssp, tree_levels, tree_recursive, flow_sssp, flow_sssp_nocombine, flow_sssp_delta, flow_sssp_chained, flow_sssp_tree, flow_bfs, flow_st_length, flow_multi_source,
           flow_sssp_certificate, lognormal_degrees, lognormal_check, lognormal_sssp, lognormal_check_light, lognormal_sssp_light, flow_pagerank30, flow_pagerank_chained, trade_pagerank30, trade_pagerank_converged, pages_pagerank_spread,
           max_flood, doc_components, doc_components_all, proximity_components, dialogue_depth, matching_check, matching_dense_check, matching_pairs, matching_dense_pairs, matching_heavy_pairs, matching_heavy_check, semi_scores, semi_top, forest_size,
           label_votes, degree_classes, profile_flow, elect_both, dense_by_aggregator, missing("drop"), missing("create"), missing("prune_edge"), contract_docs, mutate_order, combiner_flow, combiner_parts,
           placement_hosts, placement_skew]
    return {f.__name__: f for f in own} | workloads.queries() | op_queries.queries() | engine_queries.queries() | report.queries()
