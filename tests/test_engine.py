import random

import pytest
from pyspark.sql import functions as F

from bsp_graph import graphs as G
from bsp_graph import measures as M
from bsp_graph.algos import clusters as C
from bsp_graph.algos import matching as B
from bsp_graph.algos import programs as A
from bsp_graph.baselines import chained, single_machine as one
from bsp_graph.engine import actor as X
from bsp_graph.engine.checkpoint import CheckpointStore, checkpoint_interval
from bsp_graph.engine.mutations import Mutations, apply_mutations
from bsp_graph.model import PropertyGraph, symmetrize

RING = [(1, 2), (2, 3), (3, 4), (4, 5), (5, 1), (3, 1)]


def rows(df, *cols):
    return {r[cols[0]]: (r[cols[1]] if len(cols) == 2 else tuple(r[c] for c in cols[1:])) for r in df.collect()}


def random_edges(n=25, m=90, seed=3):
    r = random.Random(seed)
    return [(r.randrange(n), r.randrange(n), r.randrange(1, 9)) for _ in range(m)]


def test_max_flood_rounds_and_messages(spark):
    g = G.toy(spark, [(1, 4), (2, 9), (3, 2), (4, 7), (5, 5)], RING)
    r = A.flood(g)
    assert set(rows(r.vertices, "id", "best").values()) == {9}
    assert [s["sent"] for s in r.stats] == [6, 4, 2, 1, 0]
    assert [s["delivered"] for s in r.stats][1:] == [6, 4, 2, 1]


def test_shortest_paths_fixture(spark):
    edges = [(a, b, 1) for a, b in RING] + [(1, 4, 2)]
    g = G.toy(spark, [(i,) for i in range(1, 7)], edges)
    assert rows(A.sssp(g, 1), "id", "dist") == {1: 0, 2: 1, 3: 2, 4: 2, 5: 3, 6: None}
    found = rows(A.sssp_tree(g, 1).vertices, "id", "dist", "parent")
    assert {k: v[1] for k, v in found.items()} == {1: None, 2: 1, 3: 2, 4: 1, 5: 4, 6: None}
    way, visited = A.st_path(g, 1, 5)
    assert [r["id"] for r in way.orderBy("seq").collect()] == [1, 4, 5] and visited <= 5


def test_all_shortest_path_variants_agree(spark):
    e = random_edges()
    g = G.toy(spark, [(i,) for i in range(25)], e)
    want, _ = one.dijkstra(e, 0)
    assert want == one.bellman_ford(e, 0)
    full = {i: want.get(i) for i in range(25)}
    assert rows(A.sssp(g, 0), "id", "dist") == full
    assert rows(A.sssp(g, 0, at_sender=False), "id", "dist") == full
    assert rows(A.delta_stepping(g, 0, 3.0), "id", "dist") == full
    assert rows(chained.chained_sssp(g, 0)[0], "id", "dist") == full
    check = M.verify_sssp(g, A.sssp(g, 0), 0).first()
    assert check["violated"] == 0 and check["unsupported"] == 0


def test_pagerank_fixture_and_reference(spark):
    g = G.toy(spark, [(1,), (2,), (3,)], [(1, 2), (2, 1), (2, 3)])
    got = rows(A.pagerank(g, rounds=1), "id", "rank")
    assert [round(got[i], 6) for i in (1, 2, 3)] == [0.191667, 0.333333, 0.191667]
    want = one.pagerank([1, 2, 3], [(1, 2), (2, 1), (2, 3)], 30)
    got = rows(A.pagerank(g), "id", "rank")
    assert all(abs(got[k] - want[k]) < 1e-12 for k in want)
    assert abs(sum(rows(A.pagerank(g, rounds=10, dangling="spread"), "id", "rank").values()) - 1) < 1e-9


def test_aggregators(spark):
    g = G.toy(spark, [(i, i) for i in range(1, 6)], [(1, 2)])
    assert A.elect(g, "min") == 1 and A.elect(g, "max") == 5
    out, stats = A.dense_sum(g)
    assert set(rows(out, "id", "everyone").values()) == {15} and len(stats) == 2


def test_mutation_order_and_conflict(spark):
    g = G.toy(spark, [(1, 1), (2, 2), (3, 3)], [(1, 2), (2, 3), (3, 1)])
    m = Mutations(
        spark.createDataFrame([(1, 2)], "src long, dst long"), spark.createDataFrame([(2,)], "id long"),
        spark.createDataFrame([(2, 7), (2, 5)], "id long, value long"), spark.createDataFrame([(2, 1), (9, 1)], "src long, dst long"),
    )
    for how, value in (("min", 5), ("max", 7)):
        out = apply_mutations(g, m, add_vertex=how)
        assert rows(out.vertices, "id", "value") == {1: 1, 2: value, 3: 3}
        assert {tuple(r) for r in out.edges.collect()} == {(3, 1), (2, 1)}
    assert 9 in rows(apply_mutations(g, m, new_source="create").vertices, "id", "value")


@pytest.mark.parametrize("policy,n", [("drop", 1), ("create", 2), ("prune_edge", 1)])
def test_missing_destination(spark, policy, n):
    g = G.toy(spark, [(1, 5)], [(1, 99)])
    assert A.flood(g, on_missing=policy).vertices.count() == n


def test_missing_destination_fails(spark):
    with pytest.raises(KeyError):
        A.flood(G.toy(spark, [(1, 5)], [(1, 99)]), on_missing="fail")


def test_matchings(spark):
    r = random.Random(5)
    e = [(2 * r.randrange(12), 2 * r.randrange(9) + 1, r.randrange(1, 7)) for _ in range(40)]
    g = G.toy(spark, [(x,) for x in {x for a in e for x in a[:2]}], e)
    best = one.largest_matching([x[:2] for x in e])
    for m in (B.bipartite_matching(g, 4)[0], B.heavy_matching(g).select("left", "right")):
        assert tuple(B.check_matching(g, m).first()) == (0, 0, 0)
        assert 2 * m.count() >= best


def test_semi_clusters_fixture(spark):
    e = [(1, 2, 1.0), (2, 3, 1.0), (1, 3, 1.0), (3, 4, 0.5)]
    assert C.score(3, 0.5, 3, 0.5) == pytest.approx(0.916667, abs=1e-6)
    assert C.score(3.5, 0, 4, 0.5) == pytest.approx(0.583333, abs=1e-6)
    both = [*e, *((b, a, w) for a, b, w in e)]
    g = PropertyGraph(spark.createDataFrame([(i,) for i in range(1, 5)], "id long"), spark.createDataFrame(both, "src long, dst long, w double"), 3)
    found = C.semi_clusters(g, 4, 3, 0.5, 5)
    assert M.check_scores(g, found, 0.5).first()["error"] < 1e-9
    best = found.where(F.size("members") > 1).orderBy(F.desc("score")).first()
    assert best["members"] == [1, 2, 3]
    local = C.local_semi_clusters(range(1, 5), both, max_clusters=4, max_members=3, factor=0.5, max_rounds=5)
    there = {}
    for r in found.collect():
        there.setdefault(r["id"], []).append(tuple(r["members"]))
    assert {k: sorted(c[0] for c in v) for k, v in local.items()} == {k: sorted(v) for k, v in there.items()}


def test_forest_components_contraction(spark):
    e = [(a, b, w) for a, b, w in random_edges(20, 25, 9) if a != b]
    g = G.toy(spark, [(i,) for i in range(20)], e)
    forest = C.spanning_forest(g)
    assert forest.agg(F.sum("w")).first()[0] == one.kruskal(e)
    both = PropertyGraph(g.vertices, symmetrize(g.edges), 3)
    assert rows(A.components(both), "id", "component") == one.union_find(range(20), [x[:2] for x in e])


def test_actor_runs_as_on_one_machine(spark):
    def step(turn, inbox):
        best = max([turn.value, *inbox])
        if turn.round == 0 or best > turn.value:
            turn.value = best
            turn.send_all(best)
        turn.contribute("top", best)
        turn.sleep()

    a = X.VertexActor(step, {"top": max}, combine=max)
    v = spark.createDataFrame([(1, 4), (2, 9), (3, 2), (4, 7), (5, 5)], "id long, value long")
    e = spark.createDataFrame(RING, "src long, dst long")
    got = rows(X.values(X.run_actor(v, e, a, parts=3), value_type="long"), "id", "value")
    local, rounds = X.run_local({1: 4, 2: 9, 3: 2, 4: 7, 5: 5}, RING, a)
    assert got == local == dict.fromkeys(range(1, 6), 9) and rounds == 4


def test_actor_mutations():
    def step(turn, inbox):
        if turn.round == 0 and turn.vertex.id == 1:
            turn.add_vertex(7, 70)
            turn.add_edge(1, 7)
            turn.remove_vertex(2)
        turn.sleep()

    out, _ = X.run_local({1: 0, 2: 0}, [], X.VertexActor(step))
    assert out == {1: 0, 7: 70}


def test_resume_equals_clean_run(spark, tmp_path):
    e = random_edges()
    g = G.toy(spark, [(i,) for i in range(25)], e)
    clean = rows(A.pagerank(g, rounds=9), "id", "rank")
    store = CheckpointStore(spark, str(tmp_path / "run"), every=2)
    A.pagerank(g, rounds=9, store=store, stop_after=5)
    assert store.rounds() == [2, 4]
    again = rows(A.pagerank(g, rounds=9, store=store, resume=True), "id", "rank")
    assert all(abs(clean[k] - again[k]) < 1e-12 for k in clean)
    assert checkpoint_interval(10, 3600, 5) == 54


def test_min_cut(spark):
    g = G.toy(spark, [(i,) for i in range(1, 7)], [(1, 2, 3), (2, 3, 3), (1, 3, 3), (4, 5, 3), (5, 6, 3), (4, 6, 3), (3, 4, 1)])
    assert C.min_cut(g, 50) == 1


def test_one_exchange_a_round(spark):
    from bsp_graph.engine.program import Ctx, VertexProgram
    from bsp_graph.engine.runner import combined, messages, place
    from bsp_graph.session import reliable, round_settings

    g = G.toy(spark, [(i,) for i in range(25)], random_edges())
    with round_settings(spark, 3):
        v, e = place(g)
        state = reliable(v.withColumn("send", F.lit(True)))
        p = VertexProgram(lambda c: {}, lambda c: {}, lambda c: F.col("w"), "min")
        plan = state.drop("send").join(combined(messages(state, e, p, Ctx(1, 25, 90)), p, 3), "id", "left")._jdf.queryExecution().executedPlan().toString()
    head = plan.split("InMemoryRelation")[0]
    assert "partial_min" in plan and head.count("Exchange") <= 1


def test_workloads_equal_sql(spark):
    import duckdb

    from bsp_graph import queries as Q

    d = "/root/testdata/sf0.001"
    con = duckdb.connect()
    for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "pages", "conversations"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{d}/{t}.parquet'")
    known, sql = Q.queries(), Q.oracles()
    for name in ("max_flood", "dialogue_depth", "label_votes", "w_dense", "w_recovery"):
        got = known[name](spark, d)
        want = con.execute(sql[name]).fetchdf()[sorted(got.columns)]
        rows = lambda x: sorted(map(str, x))
        assert rows(tuple(r[c] for c in sorted(got.columns)) for r in got.collect()) == rows(tuple(x) for x in want.astype(object).values.tolist()), name


def test_formats_round_trip(spark, tmp_path):
    from bsp_graph.sources import formats as S

    g = PropertyGraph(spark.createDataFrame([(1,), (2,), (3,)], "id long"), spark.createDataFrame([(1, 2, 1.5), (1, 3, 2.0), (3, 1, 1.0)], "src long, dst long, w double"))
    want = sorted(map(tuple, g.edges.collect()))
    for reader, writer in ((S.EdgeListReader, S.EdgeListWriter), (S.AdjacencyReader, S.AdjacencyWriter), (S.JsonLinesReader, S.JsonLinesWriter), (S.ParquetReader, S.ParquetWriter)):
        path = str(tmp_path / reader.__name__)
        writer(path).write(g)
        back = reader(path).read(spark)
        assert sorted(map(tuple, back.edges.select("src", "dst", "w").collect())) == want
        assert sorted(r[0] for r in back.vertices.collect()) == [1, 2, 3]
    t = S.TableReader(spark.createDataFrame([(1, 2), (1, 2), (None, 2)], "a long, b long"), "a", "b").read(spark)
    assert [tuple(r) for r in t.edges.collect()] == [(1, 2, 2)]


def test_auction_equals_hungarian(spark):
    r = random.Random(4)
    edges = [(2 * a, 2 * b + 1, r.randint(1, 9)) for a in range(5) for b in range(5) if r.random() < 0.7]
    g = PropertyGraph(spark.createDataFrame([(x,) for x in {e[0] for e in edges} | {e[1] for e in edges}], "id long"), spark.createDataFrame(edges, "src long, dst long, w long"))
    best = {frozenset(): 0}
    for a in {e[0] for e in edges}:
        for used, w in list(best.items()):
            for x, y, v in edges:
                if x == a and y not in used:
                    best[used | {y}] = max(best.get(used | {y}, 0), w + v)
    found = B.auction_matching(g).collect()
    assert sum(x["w"] for x in found) == max(best.values())
    assert len({x["left"] for x in found}) == len({x["right"] for x in found}) == len(found)
