"""Queries that each use one feature of the engine or one helper of graphs, and what they equal in SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import graphs as G
from . import measures as M
from . import model
from .algos import clusters as C
from .algos import programs as A
from .algos.relaxed import relaxed_sssp
from .engine import placement as P
from .engine.mutations import Handlers
from .engine.program import Agg, Ctx, TopK, VertexProgram, phased
from .engine.runner import run
from .model import PropertyGraph
from .near import Near

BOUNDS = (2, 4, 8, 16, 32, 64)


def _flow(s: SparkSession, d: str) -> PropertyGraph:
    g = G.user_flow(s, d)
    return PropertyGraph(g.vertices.select("id", F.col("id").alias("value")), g.edges, g.num_parts)


def _still(ctx: Ctx) -> dict:
    return {}


def _none(ctx: Ctx):
    return F.lit(0)


def run_direct_messages(s: SparkSession, d: str) -> DataFrame:
    """Every vertex writes to the one whose id is its square modulo 50, edge or not."""
    send = lambda ctx: F.array(F.struct(F.pmod(F.col("value") * F.col("value"), F.lit(50)).alias("dst"), F.col("value").alias("m")))
    p = VertexProgram(
        lambda ctx: {"value": F.col("value"), "sum": F.lit(None).cast("long")}, lambda ctx: {"send": F.lit(True)} if ctx.round == 0 else {"sum": F.col("msg")},
        _none, "sum", along=False, send_to=send,
    )
    return run(_flow(s, d), p).vertices.select("id", F.col("sum").alias("total"))


def run_top_senders(s, d):
    """The three largest ids among those with an edge to a vertex, by a combiner that keeps three."""
    p = VertexProgram(
        lambda ctx: {"value": F.col("value"), "top": F.lit(None).cast("array<bigint>")}, lambda ctx: {"send": F.lit(True)} if ctx.round == 0 else {"top": F.col("msg")},
        lambda ctx: F.col("value"), TopK(3, largest=True),
    )
    return run(_flow(s, d), p).vertices.select("id", F.concat_ws(",", F.transform("top", lambda x: x.cast("string"))).alias("top"))


def run_histogram(s, d):
    """Vertices by out-degree, from an aggregator of a run."""
    p = VertexProgram(lambda ctx: {"value": F.col("value")}, _still, _none, "min", {"degrees": Agg("histogram", "out_degree", BOUNDS)})
    counts = run(_flow(s, d), p).aggregates[0]["degrees"]
    return s.createDataFrame([(int(a), int(n)) for a, n in zip((0, *BOUNDS), counts)], "from_degree long, vertices long")


def run_aggregates(s, d):
    """One aggregate of each kind over the vertices of a run; in round 1 only receivers run, so the second row has theirs alone."""
    of = {"total": Agg("sum", "value"), "least": Agg("min", "value"), "most": Agg("max", "value"), "n": Agg("count", "value"), "mean": Agg("mean", "value"), "every": Agg("and", F.col("value") >= 0), "some": Agg("or", F.col("value") == 1)}
    p = VertexProgram(lambda ctx: {"value": F.col("value")}, lambda ctx: {"send": (F.col("value") < 5) & F.lit(ctx.round == 0)}, lambda ctx: F.lit(1), "min", of)
    rows = [(x["round"], *(x[k] for k in of)) for x in run(_flow(s, d), p).aggregates]
    return s.createDataFrame([(r[0], *r[1:5], round(r[5], 6), *r[6:]) for r in rows], "round long, total long, least long, most long, n long, mean double, every boolean, some boolean")


def run_edge_updates(s, d):
    """Edges after their owners dropped those of weight 1 and added their out-degree to the others."""
    p = VertexProgram(
        lambda ctx: {"value": F.col("value")}, _still, _none, "min",
        edges=lambda ctx: {"keep": F.col("w") > 1, "w": F.col("w") + F.col("out_degree")} if ctx.round == 0 else None,
    )
    return run(_flow(s, d), p).edges.select("src", "dst", "w")


def run_mutations(s, d):
    """The graph after vertices asked, in a run: ids that end in 3 go, ids that end in 4 make a vertex and an edge to it, and cut their edges to 0."""
    asks = lambda k: F.col("value") % 10 == k

    def mutate(ctx: Ctx):
        if ctx.round:
            return None
        one = lambda cond, *c: F.when(cond, F.array(F.struct(*c) if len(c) > 1 else c[0])).otherwise(F.array())
        new = -F.col("value") - 1
        return {
            "remove_vertices": one(asks(3), F.col("id")), "add_vertices": one(asks(4), new.alias("id"), F.lit(7).cast("long").alias("value")),
            "add_edges": one(asks(4), F.col("id").alias("src"), new.alias("dst"), F.lit(1).cast("long").alias("w")), "remove_edges": one(asks(4), F.col("id").alias("src"), F.lit(0).cast("long").alias("dst")),
        }

    counted = {"edges": Agg("sum", "out_degree")}
    p = VertexProgram(lambda ctx: {"value": F.col("value")}, lambda ctx: {"halt": F.lit(ctx.round > 0)}, _none, "min", counted, mutate=mutate)
    r = run(_flow(s, d), p, handlers=Handlers(dangling="drop"))
    known = {"vertices": r.stats[-1]["vertices"], "edges": r.aggregates[-1]["edges"], "edge_rows": r.edges.count(), "made": r.vertices.where("value = 7 AND id < 0").count(), "rounds": r.rounds}
    return s.createDataFrame([tuple(int(x) for x in known.values())], ", ".join(f"{k} long" for k in known))


def run_phases(s, d):
    """Two phases: the largest id that reaches a vertex, by votes on whether all are done; then the least of the neighbours that found the same."""
    def flood(ctx: Ctx):
        if ctx.round == 0:
            return {"send": F.lit(True), "halt": F.lit(False)}
        news = F.col("got") & (F.col("msg") > F.col("best"))
        return {"best": F.when(news, F.col("msg")).otherwise(F.col("best")), "settled": ~news, "send": news, "halt": F.lit(False)}

    def ask(ctx: Ctx):
        said = F.col("asked")
        return {"asked": F.lit(True), "send": ~said, "seen": F.when(said & F.col("got"), F.col("msg")).otherwise(F.col("seen")), "halt": said}

    first = VertexProgram(
        lambda ctx: {"best": F.col("value"), "seen": F.lit(None).cast("long"), "settled": F.lit(False), "asked": F.lit(False)}, flood, lambda ctx: F.col("best"), "max", {"quiet": Agg("and", "settled")})
    second = VertexProgram(first.initial, ask, lambda ctx: F.col("id"), "max")
    return run(_flow(s, d), phased([first, second], "quiet")).vertices.select("id", "best", "seen")


def run_sssp_placed(s, d):
    """Shortest paths with users of equal tens in one partition."""
    return A.sssp(G.user_flow(s, d), 0, placement=P.keyed(8, lambda c: F.floor(c / 10)))


def run_sssp_changed_rows(s, d):
    """Shortest paths on a deep tree, writing changed rows alone in every round that allows it."""
    return A.sssp(G.order_tree(s, d, "customer"), 0, delta_share=1.0, delta_from=0)


def run_traffic(s, d):
    """Senders and messages of each round of a search by unit weights."""
    return s.createDataFrame([(x["round"], x["senders"], x["sent"]) for x in A.sssp_run(G.user_flow(s, d), 0).stats], "round long, senders long, sent long")


def run_sssp_relaxed(s, d):
    """Shortest paths with two relaxations in each partition between exchanges."""
    return relaxed_sssp(G.user_flow(s, d), 0)[0]


def run_actor_largest(s, d):
    """A vertex program in Python: every vertex takes the largest id among its senders."""
    from .engine.actor import VertexActor, run_actor, values

    def step(turn, inbox):
        if turn.round == 0:
            turn.send_all(turn.value)
        elif inbox:
            turn.value = max(inbox)
        turn.sleep()

    g = _flow(s, d)
    return values(run_actor(g.vertices, g.edges, VertexActor(step, combine=max), parts=g.num_parts), value_type="long")


def semi_pairs(s, d):
    """The three best semi-clusters of at most two users each, by nearness in time."""
    found = Near(s, d).semi_clusters(3, 2, (0.1,), 1)
    return found.select("id", F.col("rank").cast("long").alias("place"), F.when(F.col("id").isNotNull(), F.concat_ws(",", F.transform("members", lambda x: x.cast("string")))).alias("members"), F.round("score", 6).alias("score"))


def flow_all_pairs(s, d):
    """Distances from every user, summed up by source."""
    pairs = A.all_pairs(G.user_flow(s, d))
    return pairs.groupBy("source").agg(F.count(F.lit(1)).alias("reached"), F.sum("dist").cast("long").alias("total"), F.max("dist").cast("long").alias("farthest"))


def flow_rank_error(s, d):
    """Ranks after ten rounds beside those after thirty."""
    g = G.user_flow(s, d)
    return M.rank_error(A.pagerank(g, rounds=10), A.pagerank(g, rounds=30)).select(*[F.round(c, 6).alias(c) for c in ("l1", "most", "mass")])


def checks_flow(s, d):
    return M.graph_checks(G.user_flow(s, d))


def checks_pages(s, d):
    return M.graph_checks(G.page_links(s, d))


def checks_bipartite(s, d):
    return M.graph_checks(G.customer_supplier(s, d))


def checks_strong(s, d):
    return s.createDataFrame([(n, M.strongly_connected(g)) for n, g in (("flow", G.user_flow(s, d)), ("tree", G.order_tree(s, d, "supplier")))], "graph string, strong boolean")


def pages_encoded(s, d):
    """Pages and targets under whole numbers for their addresses: as many vertices, edges and names."""
    g, names = model.encode_ids(G.page_links(s, d))
    back = names.select(F.col("code").alias("src"), F.col("id").alias("name"))
    known = g.edges.join(back, "src").agg(F.countDistinct("name")).first()[0]
    return s.createDataFrame([(g.vertices.count(), g.edges.count(), names.count(), known)], "vertices long, edges long, names long, sources long")


def pages_pruned(s, d):
    """Links left when loops, parallel links and links to no page go, one after the other."""
    g = G.page_links(s, d)
    n = lambda step, e: (step, e.count())
    once = model.dedupe_edges(g.edges.withColumn("w", F.lit(1)), "sum")
    return s.createDataFrame([n("all", g.edges), n("no loops", model.drop_loops(g.edges)), n("once", once), n("pages", model.prune_dangling(g).edges)], "step string, links long")


def flow_subgraph(s, d):
    return model.subgraph(G.user_flow(s, d), "id % 2 = 0", "w > 1").edges.select("src", "dst", "w")


def trade_triplets(s, d):
    g = G.nation_trade(s, d)
    return model.triplets(g).groupBy(F.col("region").cast("long").alias("region")).agg(F.count(F.lit(1)).alias("edges"), F.round(F.sum("w"), 2).alias("w"))


def trade_reversed(s, d):
    """Trade by the nation that sells."""
    g = model.reverse(G.nation_trade(s, d))
    return g.edges.groupBy("src").agg(F.count(F.lit(1)).alias("edges"), F.round(F.sum("w"), 2).alias("w"))


def vector_pairs(s, d):
    """Vectors with a cosine above 0.3 to others: neighbours of each, by pairs of blocks."""
    return G.vector_similarity(s, d).edges.groupBy("src").agg(F.count(F.lit(1)).alias("near"), F.round(F.max("w"), 5).alias("nearest"))


def queries() -> dict:
    own = [
        run_direct_messages, run_top_senders, run_histogram, run_aggregates, run_edge_updates, run_mutations, run_phases, run_sssp_placed, run_sssp_changed_rows, run_traffic, run_sssp_relaxed, run_actor_largest, semi_pairs,
        flow_all_pairs, flow_rank_error, checks_flow, checks_pages, checks_bipartite, checks_strong, pages_encoded, pages_pruned, flow_subgraph, trade_triplets, trade_reversed, vector_pairs,
    ]
    return {f.__name__: f for f in own}


def oracles(flow: str, links: str, trade: str, near: str, both: str, distances: str, ranks) -> dict[str, str]:
    """`flow` ... are common tables; `distances` a query for those from user 0; `ranks` makes one for ranks after so many rounds."""
    reach = """r{0}(id) USING KEY (id) AS (SELECT min(id) FROM {1} UNION SELECT e.{3} FROM r{0} JOIN {2} e ON e.{4} = r{0}.id LEFT JOIN recurring.r{0} q ON q.id = e.{3} WHERE q.id IS NULL)"""
    checks = lambda ctes, e, ids: f"""WITH {ctes}, e AS (SELECT src, dst FROM {e}), ids AS ({ids})
        SELECT 'one way' AS check, count(*) AS found FROM e WHERE NOT EXISTS (SELECT 1 FROM e x WHERE x.src = e.dst AND x.dst = e.src)
        UNION ALL SELECT 'loops', count(*) FROM e WHERE src = dst UNION ALL SELECT 'parallel', (SELECT count(*) FROM e) - (SELECT count(*) FROM (SELECT DISTINCT src, dst FROM e))
        UNION ALL SELECT 'no source', count(*) FROM e WHERE src NOT IN (SELECT id FROM ids) UNION ALL SELECT 'no target', count(*) FROM e WHERE dst NOT IN (SELECT id FROM ids)
        UNION ALL SELECT 'both sides', count(*) FROM (SELECT src FROM e INTERSECT SELECT dst FROM e)"""  # noqa: E731
    degrees = f"WITH {flow}, dg AS (SELECT id, count(dst) AS d FROM people LEFT JOIN flow ON src = id GROUP BY id)"
    classes = " UNION ALL ".join(f"SELECT {a}::BIGINT AS from_degree, count(*) FILTER (WHERE d >= {a} AND d < {b}) AS vertices FROM dg" for a, b in zip((0, *BOUNDS), (*BOUNDS, 10**12)))
    best = f"""c(id, value) USING KEY (id) AS (SELECT id, id FROM people UNION SELECT e.dst, max(c.value) FROM c JOIN flow e ON e.src = c.id JOIN recurring.c r ON r.id = e.dst WHERE c.value > r.value GROUP BY e.dst)"""
    kinds = "sum(id)::BIGINT AS total, min(id) AS least, max(id) AS most, count(*) AS n, round(avg(id), 6) AS mean, bool_and(id >= 0) AS every, bool_or(id = 1) AS some"
    walk = distances.split("found AS")[0].rstrip().rstrip(",")
    return {
        "run_direct_messages": f"WITH {flow} SELECT p.id, m.total FROM people p LEFT JOIN (SELECT id * id % 50 AS dst, sum(id)::BIGINT AS total FROM people GROUP BY 1) m ON m.dst = p.id",
        "run_top_senders": f"""WITH {flow}, t AS (SELECT dst, src FROM flow QUALIFY row_number() OVER (PARTITION BY dst ORDER BY src DESC) <= 3)
            SELECT p.id, coalesce(string_agg(CAST(src AS VARCHAR), ',' ORDER BY src DESC), '') AS top FROM people p LEFT JOIN t ON t.dst = p.id GROUP BY 1""",
        "run_histogram": f"{degrees} {classes}",
        "run_aggregates": f"WITH {flow} SELECT 0::BIGINT AS round, {kinds} FROM people UNION ALL SELECT 1, {kinds} FROM people WHERE id IN (SELECT dst FROM flow WHERE src < 5)",
        "run_edge_updates": f"{degrees} SELECT src, dst, w + d AS w FROM flow JOIN dg ON dg.id = src WHERE w > 1",
        "run_mutations": f"""WITH {flow}, kept AS (SELECT * FROM flow WHERE NOT (src % 10 = 4 AND dst = 0) AND src % 10 <> 3 AND dst % 10 <> 3), made AS (SELECT id FROM people WHERE id % 10 = 4),
            n AS (SELECT (SELECT count(*) FROM kept) + (SELECT count(*) FROM made) AS e)
            SELECT (SELECT count(*) FROM people WHERE id % 10 <> 3) + (SELECT count(*) FROM made) AS vertices, e::BIGINT AS edges, e AS edge_rows, (SELECT count(*) FROM made) AS made, 1::BIGINT AS rounds FROM n""",
        "run_phases": f"WITH RECURSIVE {flow.strip()}, {best} SELECT c.id, c.value AS best, m.seen FROM c LEFT JOIN (SELECT dst, max(src) AS seen FROM flow GROUP BY 1) m ON m.dst = c.id",
        "run_sssp_placed": distances,
        "run_sssp_relaxed": distances,
        "run_sssp_changed_rows": "SELECT c_custkey AS id, floor(log2(c_custkey + 1 + 1e-9))::BIGINT AS dist FROM customer",
        "run_traffic": f"""{walk}, news AS (SELECT k, id FROM (SELECT k, id, dist, lag(dist) OVER (PARTITION BY id ORDER BY k) AS before FROM walk) WHERE before IS NULL OR dist < before),
            dg AS (SELECT id, count(dst) AS d FROM people LEFT JOIN flow ON src = id GROUP BY id), per AS (SELECT k, count(*) AS senders, sum(d)::BIGINT AS sent FROM news JOIN dg USING (id) GROUP BY 1)
            SELECT k::BIGINT AS round, senders, sent FROM per UNION ALL SELECT max(k) + 1, 0, 0 FROM per""",
        "run_actor_largest": f"WITH {flow} SELECT p.id, coalesce(m.v, p.id) AS value FROM people p LEFT JOIN (SELECT dst, max(src) AS v FROM flow GROUP BY 1) m ON m.dst = p.id",
        "semi_pairs": f"""WITH {near}, people AS (SELECT DISTINCT user_id AS id FROM events), total AS (SELECT src, sum(w) AS t FROM near GROUP BY 1),
            own AS (SELECT id, CAST(id AS VARCHAR) AS members, 1.0::DOUBLE AS score, 1 AS size, id AS a, id AS b FROM people
              UNION ALL SELECT n.src, least(n.src, n.dst) || ',' || greatest(n.src, n.dst), n.w - 0.1::DOUBLE * (x.t + y.t - 2 * n.w), 2, least(n.src, n.dst), greatest(n.src, n.dst) FROM near n JOIN total x ON x.src = n.src JOIN total y ON y.src = n.dst)
            SELECT id, row_number() OVER w - 1 AS place, members, round(score, 6) AS score FROM own WINDOW w AS (PARTITION BY id ORDER BY round(score, 9) DESC, size, a, b) QUALIFY place < 3""",
        "flow_all_pairs": f"""WITH RECURSIVE {flow}, c(source, id, dist) USING KEY (source, id) AS (SELECT id, id, 0::BIGINT FROM people UNION
              SELECT c.source, e.dst, min(c.dist + e.w)::BIGINT FROM c JOIN flow e ON e.src = c.id LEFT JOIN recurring.c r ON r.source = c.source AND r.id = e.dst WHERE r.dist IS NULL OR c.dist + e.w < r.dist GROUP BY 1, 2)
            SELECT source, count(*) AS reached, sum(dist)::BIGINT AS total, max(dist) AS farthest FROM c GROUP BY 1""",
        "flow_rank_error": f"SELECT round(sum(abs(a.rank - b.rank)), 6) AS l1, round(max(abs(a.rank - b.rank)), 6) AS most, round(sum(a.rank), 6) AS mass FROM ({ranks(10)}) a JOIN ({ranks(30)}) b USING (id)",
        "checks_flow": checks(flow, "flow", "SELECT id FROM people"),
        "checks_pages": checks(links, "links", "SELECT DISTINCT url AS id FROM pages"),
        "checks_bipartite": checks(both, "(SELECT l AS src, r AS dst FROM cs)", "SELECT l AS id FROM cs UNION SELECT r FROM cs"),
        "checks_strong": f"""WITH RECURSIVE {flow}, {reach.format(1, 'people', 'flow', 'dst', 'src')}, {reach.format(2, 'people', 'flow', 'src', 'dst')}
            SELECT 'flow' AS graph, (SELECT count(*) FROM r1) = (SELECT count(*) FROM people) AND (SELECT count(*) FROM r2) = (SELECT count(*) FROM people) AS strong UNION ALL SELECT 'tree', false""",
        "pages_encoded": f"WITH {links} SELECT (SELECT count(DISTINCT url) FROM pages) AS vertices, (SELECT count(*) FROM links) AS edges, (SELECT count(*) FROM (SELECT url FROM pages UNION SELECT dst FROM links)) AS names, (SELECT count(DISTINCT src) FROM links) AS sources",
        "pages_pruned": f"""WITH {links} SELECT 'all' AS step, count(*) AS links FROM links UNION ALL SELECT 'no loops', count(*) FROM links WHERE src <> dst
            UNION ALL SELECT 'once', count(*) FROM (SELECT DISTINCT src, dst FROM links) UNION ALL SELECT 'pages', count(*) FROM links WHERE dst IN (SELECT url FROM pages)""",
        "flow_subgraph": f"WITH {flow} SELECT src, dst, w FROM flow WHERE src % 2 = 0 AND dst % 2 = 0 AND w > 1",
        "trade_triplets": f"WITH {trade} SELECT n_regionkey::BIGINT AS region, count(*) AS edges, round(sum(w), 2) AS w FROM trade JOIN nation ON n_nationkey = src GROUP BY 1",
        "trade_reversed": f"WITH {trade} SELECT dst AS src, count(*) AS edges, round(sum(w), 2) AS w FROM trade GROUP BY 1",
        "vector_pairs": """WITH v AS (SELECT vec_id AS id, CAST(embedding AS DOUBLE[]) AS x FROM embeddings WHERE embedding IS NOT NULL), c AS (SELECT a.id AS src, round(list_cosine_similarity(a.x, b.x), 9) AS w FROM v a JOIN v b ON a.id <> b.id)
            SELECT src, count(*) AS near, round(max(w), 5) AS nearest FROM c WHERE w > 0.3 GROUP BY 1""",
    }
