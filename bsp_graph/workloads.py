"""Experiment workloads: one row a variant, with counts that do not depend on the machine; seconds are in `report.py`."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import graphs as G
from . import measures as M
from .algos import clusters as C
from .algos import matching as B
from .algos import programs as A
from .baselines import chained
from .baselines.single_machine import dijkstra, largest_matching
from .engine import mutations as T
from .engine import placement as P
from .engine.bundles import bundled, search
from .engine.checkpoint import CheckpointStore
from .engine.recovery import MessageLog, recover_partitions
from .engine.runner import total
from .model import PropertyGraph
from .near import Near
from .session import reliable, shared_folder

#: The published random graph: a mean out-degree of 127.1.
MU, SIGMA = 4.0, 1.3
#: What a baseline on one machine may hold.
MOST_EDGES = 200_000
TREES = ("supplier", "customer", "part", "orders", "lineitem")
DELTAS = (1.0, 2.0, 4.0, 8.0)
PARTS = 8


def w_tree_sizes(s: SparkSession, d: str) -> DataFrame:
    """Shortest paths over binary trees of growing size: a message an edge, a round a level."""
    rows = []
    for name in TREES:
        r = A.sssp_run(G.order_tree(s, d, name), 0)
        depth, reached = r.vertices.agg(F.max("dist"), F.count("dist")).first()
        rows.append((name, reached, depth, r.rounds, total(r.stats, "sent")))
    return s.createDataFrame(rows, "tree string, reached long, depth long, rounds long, messages long")


def w_lognormal_sizes(s: SparkSession, d: str, mu: float = MU, sigma: float = SIGMA) -> DataFrame:
    """Shortest paths over log-normal graphs: each reached vertex sends once along its edges."""
    rows = []
    for name in ("supplier", "customer", "orders"):
        g = G.lognormal_graph(s, d, name, mu, sigma)
        r = A.sssp_run(g, 0)
        rows.append((name, r.vertices.count(), g.edges.count(), r.vertices.where("dist IS NOT NULL").count(), r.rounds, total(r.stats, "sent")))
    return s.createDataFrame(rows, "graph string, vertices long, edges long, reached long, rounds long, messages long")


def first_exchange(g: PropertyGraph, placement: P.Placement, at_sender: bool = True) -> dict:
    """Counts of the first exchange of a run in which every vertex sends along all its edges."""
    flat = PropertyGraph(g.vertices.select("id", F.lit(1).cast("long").alias("value")), g.edges.select("src", "dst"), g.num_parts)
    return A.flood(flat, "value", placement=placement, at_sender=at_sender, max_rounds=1).stats[1]


def w_combiner(s: SparkSession, d: str) -> DataFrame:
    """Messages sent and shipped in the first exchange of a run, by graph: as many on a tree, fewer where targets share senders' partitions."""
    graphs, rows = {"tree": G.order_tree(s, d, "customer"), "flow": G.user_flow(s, d), "parts": G.part_supplier(s, d), "lognormal": G.lognormal_graph(s, d, "customer", MU, SIGMA)}, []
    for name, g in graphs.items():
        with_, without = (first_exchange(g, P.hashed(PARTS), x) for x in (True, False))
        rows.append((name, without["shipped"], with_["shipped"], round(without["shipped"] / with_["shipped"], 6)))
    return s.createDataFrame(rows, "graph string, sent long, shipped long, ratio double")


def w_delta(s: SparkSession, d: str) -> DataFrame:
    """Plain search beside bucketed search of several widths, and a sequential one: the same distances, fewer relaxations in more rounds."""
    g = G.user_flow(s, d)
    runs = {"plain": A.sssp_run(g, 0)} | {f"delta {x:g}": A.delta_run(g, 0, x) for x in DELTAS}
    rows = []
    for name, r in runs.items():
        reached, far = r.vertices.agg(F.count("dist"), F.sum("dist").cast("long")).first()
        rows.append((name, r.rounds, total(r.stats, "delivered"), reached, far))
    edges = [tuple(r) for r in g.edges.select("src", "dst", "w").limit(MOST_EDGES + 1).collect()]
    if len(edges) <= MOST_EDGES:
        dist, relaxed = dijkstra(edges, 0)
        rows.append(("sequential", 0, relaxed, len(dist), sum(dist.values())))
    return s.createDataFrame(rows, "variant string, rounds long, relaxations long, reached long, distances long")


def w_delta_distances(s: SparkSession, d: str) -> DataFrame:
    return w_delta(s, d).where("variant != 'sequential'").select("variant", "reached", "distances")


def w_delta_trade(s: SparkSession, d: str) -> DataFrame:
    """The same on trade between nations, weighed by revenue: distances of the plain search and of buckets."""
    g = G.nation_trade(s, d)
    g = PropertyGraph(g.vertices.select("id"), g.edges.select("src", "dst", F.round("w").cast("long").alias("w")), g.num_parts)
    widest = float(g.edges.agg(F.max("w")).first()[0] or 1)
    rows = []
    for name, r in (("plain", A.sssp_run(g, 0)), ("buckets", A.delta_run(g, 0, widest / 4))):
        rows.append((name, *r.vertices.agg(F.count("dist"), F.sum("dist").cast("long")).first()))
    return s.createDataFrame(rows, "variant string, reached long, distances long")


def w_chained(s: SparkSession, d: str) -> DataFrame:
    """Rows moved by chained stages (values, edges and messages each round) and by the engine (messages alone), as counted in the runs."""
    g = G.user_flow(s, d)
    n = g.vertices.count()
    r = A.sssp_run(g, 0)
    dist, rounds, moved = chained.chained_sssp(g, 0)
    same = r.vertices.select("id", F.col("dist").alias("x")).join(dist, "id").where(F.col("x").cast("double").eqNullSafe(F.col("dist"))).count()
    rows = [("rounds of the engine", r.rounds, total(r.stats, "sent"), n), ("chained stages", rounds, moved, same)]
    return s.createDataFrame(rows, "variant string, rounds long, rows_moved long, equal_results long")


def w_st(s: SparkSession, d: str) -> DataFrame:
    """Vertices that a search for one target visits, and their share."""
    g, tree = G.user_flow(s, d), G.order_tree(s, d, "customer")
    n, t = g.vertices.count(), tree.vertices.count()
    rows = []
    for name, graph, size, a, b in (("flow", g, n, 0, 7), ("flow", g, n, 7, 0), ("tree down", tree, t, 0, t - 1), ("tree up", tree, t, t - 1, 0)):
        way, seen = A.st_path(graph, a, b)
        rows.append((name, a, b, way.agg(F.max("dist")).first()[0], seen, round(seen / size, 6)))
    return s.createDataFrame(rows, "graph string, source long, target long, dist long, visited long, share double")


def w_recovery(s: SparkSession, d: str) -> DataFrame:
    """Ranks stopped after round 13 with a checkpoint every 5: all partitions go on from 10, or two lost ones alone catch up.

    What is done again, as counted: rounds, vertices, messages computed again and messages read from the log.
    """
    g = G.user_flow(s, d)
    folder = f"{shared_folder(s)}/recovery-{uuid.uuid4().hex}"
    store, log, lost, place = CheckpointStore(s, f"{folder}/states", 5), MessageLog(f"{folder}/messages"), [2, 5], P.hashed(PARTS)
    broken = A.pagerank_run(g, 30, store=store, log=log, stop_after=13, placement=place)
    part, done = recover_partitions(g, A.pagerank_program(30), store, log, broken.aggregates, lost, 13, place)
    inside = broken.vertices.where(M.part_of("id", PARTS).isin(*lost))
    gap = lambda a, b: a.select("id", "rank").join(b.select("id", F.col("rank").alias("other")), "id").agg(F.count(F.lit(1)), F.max(F.abs(F.col("rank") - F.col("other")))).first()
    confined = gap(part, inside)
    again = A.pagerank_run(g, 30, store=store, resume=True, stop_after=13, placement=place)
    basic, since = gap(again.vertices, broken.vertices), [x for x in again.stats if x["round"] > 10]
    rows = [
        ("basic", len(since), since[-1]["vertices"], sum(x["delivered"] for x in since), 0, basic[1] < 1e-9),
        ("confined", done["rounds"], done["vertices"], done["resent"], done["replayed"], confined[0] == inside.count() and confined[1] < 1e-9),
    ]
    return s.createDataFrame(rows, "recovery string, rounds_again long, vertices_again long, messages_again long, messages_read long, equal boolean")


def w_placement(s: SparkSession, d: str) -> DataFrame:
    """First exchange of a run under placement by hash and by the labels of two rounds of votes: messages sent, left at home, shipped elsewhere after combining.

    All users send along all edges, so the exchange is counted from each user's neighbours and their parts.
    """
    near, rows = Near(s, d), []
    placed = reliable(near.labels(2).where("id IS NOT NULL").select("id", M.part_of("id", PARTS).alias("hash"), M.part_of("label", PARTS).alias("labels")))
    sums = near.traffic(placed, PARTS).groupBy("placement").agg(F.sum("edges"), F.sum("home"), F.sum("reached"))
    found = {r[0]: tuple(r)[1:] for r in sums.collect()}
    for name in ("hash", "labels"):
        rows.append((name, *found.get(name, (0, 0, 0))))
    return s.createDataFrame(rows, "placement string, messages long, at_home long, elsewhere long")


def w_placement_hosts(s: SparkSession, d: str) -> DataFrame:
    """The same for pages under placement by their site: components of pages and targets run to their end, with equal results."""
    g = G.page_links(s, d)
    from .functions.scalars import host_of

    rows = []
    for name, place in (("hash", P.hashed(PARTS)), ("site", P.keyed(PARTS, host_of))):
        r = A.flood(PropertyGraph(g.vertices.select("id", F.length("id").cast("long").alias("value")), g.edges, g.num_parts), "value", placement=place, on_missing="create")
        rows.append((name, r.vertices.count(), *r.vertices.agg(F.sum("best").cast("long")).first(), r.stats[1]["posted"]))
    return s.createDataFrame(rows, "placement string, vertices long, values long, messages long")


def w_dense(s: SparkSession, d: str) -> DataFrame:
    """A value to all vertices: a message a pair, or one aggregator and no message; messages as counted in the runs."""
    g = G.nation_trade(s, d)
    named = PropertyGraph(g.vertices.select("id", F.col("id").alias("value")), g.edges, g.num_parts)
    pairs = A.dense_messages(named)
    out, stats = A.dense_sum(named)
    same = out.withColumnRenamed("everyone", "x").join(pairs.vertices.select("id", "everyone"), "id").where("x = everyone").count()
    return s.createDataFrame([("message a pair", total(pairs.stats, "sent"), same), ("aggregator", total(stats, "sent"), same)], "variant string, messages long, equal_results long")


def w_partitions(s: SparkSession, d: str) -> DataFrame:
    """The same search over 1, 4, 12 and 48 partitions: the same result, the same rounds and messages."""
    g, rows = G.lognormal_graph(s, d, "customer", MU, SIGMA), []
    packed = bundled(g)
    for n in (1, 4, 12, 48):
        r = search(packed, 0, n) if packed else A.sssp_run(PropertyGraph(g.vertices, g.edges, n), 0)
        rows.append((n, r.rounds, total(r.stats, "sent"), *r.vertices.agg(F.count("dist"), F.sum("dist")).first()))
    if packed:
        packed.free()
    return s.createDataFrame(rows, "partitions long, rounds long, messages long, reached long, distances long")


def w_profile(s: SparkSession, d: str) -> DataFrame:
    graphs = {"tree": G.order_tree(s, d, "customer"), "flow": G.user_flow(s, d), "lognormal": G.lognormal_graph(s, d, "customer", MU, SIGMA), "parts": G.part_supplier(s, d), "dialogue": G.dialogue_chain(s, d)}
    out = None
    for name, g in graphs.items():
        one = M.graph_profile(g).select(F.lit(name).alias("graph"), "*")
        out = one if out is None else out.union(one)
    return out


def w_max_flood(s: SparkSession, d: str) -> DataFrame:
    """Messages of each round of the worked example of the largest value: fewer each round, none in the last."""
    ring = G.toy(s, [(1, 4), (2, 9), (3, 2), (4, 7), (5, 5)], [(1, 2), (2, 3), (3, 4), (4, 5), (5, 1), (3, 1)])
    r = A.flood(ring, "value")
    return s.createDataFrame([(x["round"], x["senders"], x["sent"]) for x in r.stats], "round long, changed long, messages long")


def w_pagerank(s: SparkSession, d: str) -> DataFrame:
    """Thirty rounds of ranks: a message an edge and round, and all mass stays where every vertex has out-edges."""
    rows = []
    for name, g in {"flow": G.user_flow(s, d), "trade": G.nation_trade(s, d)}.items():
        r = A.pagerank_run(g, 30)
        rows.append((name, r.rounds, total(r.stats, "sent"), *r.vertices.agg(F.round(F.sum("rank"), 6)).first()))
    return s.createDataFrame(rows, "graph string, rounds long, messages long, mass double")


def w_matching(s: SparkSession, d: str, seeds: tuple = (1, 2)) -> DataFrame:
    """Random maximal matchings beside the largest one (found on the driver, for graphs of at most MOST_EDGES)."""
    g, rows = G.customer_supplier(s, d), []
    pairs = [tuple(r) for r in g.edges.select("src", "dst").limit(MOST_EDGES + 1).collect()]
    if len(pairs) > MOST_EDGES:
        raise ValueError("too many edges for the largest matching on one machine")
    best = largest_matching(pairs)
    for seed in seeds:
        found = B.bipartite_matching(g, seed)[0].persist()
        n, check = found.count(), B.check_matching(g, found).first()
        rows.append((seed, n, 2 * n >= best and n <= best, *(check[c] for c in ("duplicates", "no_edge", "augmentable"))))
        found.unpersist()
    return s.createDataFrame(rows, "seed long, matched long, within_half boolean, duplicates long, no_edge long, augmentable long")


def w_semi(s: SparkSession, d: str, factors: tuple = (0.0, 0.5, 1.0)) -> DataFrame:
    """Semi-clusters of documents by lines, vectors by cosine and users by time, for growing weight of the boundary: the best score of each, and how far scores are from their recomputation."""
    graphs, out = {"documents": G.doc_similarity(s, d), "vectors": G.vector_similarity(s, d)}, None
    for name, g in graphs.items():
        for f in factors:
            found = C.semi_clusters(g, 2, 3, f, 3).persist()
            best = found.where(F.size("members") > 1).agg(F.round(F.max("score"), 6).alias("best"))
            one = M.check_scores(g, found, f).select(F.lit(name).alias("graph"), F.lit(float(f)).alias("factor"), "clusters", F.round("error", 6).alias("error")).crossJoin(best)
            out = one if out is None else out.union(one)
    near = Near(s, d)
    found = near.semi_clusters(2, 3, factors, 3).persist()
    checked = near.check_scores(found, factors)
    for k, f in enumerate(factors):
        best = found.where((F.col("factor") == k) & (F.size("members") > 1)).agg(F.round(F.max("score"), 6).alias("best"))
        one = checked.where(F.col("factor") == k).select(F.lit("users").alias("graph"), F.lit(float(f)).alias("factor"), "clusters", F.round("error", 6).alias("error")).crossJoin(best)
        out = one if out is None else out.union(one)
    return out


def w_mutations(s: SparkSession, d: str) -> DataFrame:
    """Vertices and edges after contraction by source, after all but forest edges go, and after removals and additions."""
    g = G.doc_similarity(s, d)
    docs = G.table(s, d, "documents").select(F.col("doc_id").alias("id"), F.col("source").alias("label"))
    forest = C.spanning_forest(g).select("src", "dst")
    both = forest.union(forest.select("dst", "src"))
    tree = T.apply_mutations(g, T.Mutations(remove_edges=g.edges.select("src", "dst").join(both, ["src", "dst"], "left_anti")))
    flow = G.user_flow(s, d)
    changed = T.apply_mutations(flow, T.Mutations(remove_vertices=flow.vertices.where("id % 10 = 3"), add_vertices=s.createDataFrame([(-1,), (-1,)], "id long"), add_edges=s.createDataFrame([(-1, 0, 5), (-9, 0, 5)], "src long, dst long, w long")))
    rows = [(n, x.vertices.count(), x.edges.count()) for n, x in (("contracted", T.contract(g, docs)), ("forest edges", tree), ("removed and added", changed))]
    return s.createDataFrame(rows, "step string, vertices long, edges long")


def w_missing(s: SparkSession, d: str) -> DataFrame:
    """What each policy makes of messages to pages that do not exist: vertices and edges at the end, messages sent."""
    g, rows = G.page_links(s, d), []
    named = PropertyGraph(g.vertices.select("id", F.lit(1).cast("long").alias("value")), g.edges, g.num_parts)
    sited = lambda gone, ctx: gone.where(F.col("id").startswith("/")).select("id", F.lit(0).cast("long").alias("best"))
    for name, policy in (("drop", "drop"), ("create", "create"), ("prune_edge", "prune_edge"), ("own", sited)):
        r = A.flood(named, "value", True, on_missing=policy)
        rows.append((name, r.vertices.count(), r.edges.count(), total(r.stats, "sent")))
    return s.createDataFrame(rows, "policy string, vertices long, edges long, messages long")


def w_chain(s: SparkSession, d: str) -> DataFrame:
    """Path-shaped graphs: a round a step, at most one vertex awake in each chain."""
    g = G.dialogue_chain(s, d)
    r = A.sssp_run(g, None, sources=F.col("id").endswith(":0"))
    return s.createDataFrame([(r.rounds, total(r.stats, "sent"), max(x["senders"] for x in r.stats))], "rounds long, messages long, most_senders long")


def queries() -> dict:
    return {f.__name__: f for f in (w_tree_sizes, w_lognormal_sizes, w_combiner, w_delta, w_delta_distances, w_delta_trade, w_chained, w_st, w_recovery, w_placement, w_placement_hosts, w_dense, w_partitions, w_profile,
                                    w_max_flood, w_pagerank, w_matching, w_semi, w_mutations, w_missing, w_chain)}
