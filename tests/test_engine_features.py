"""Features of the engine one by one, against plain Python or the same run without them."""

import os
import random

import duckdb
import pytest
from pyspark.sql import functions as F

from bsp_graph import engine_queries, graphs as G, measures as M, queries
from bsp_graph.algos import matching as B
from bsp_graph.algos import programs as A
from bsp_graph.algos.relaxed import relaxed_sssp
from bsp_graph.baselines import single_machine as one
from bsp_graph.engine import actor as X
from bsp_graph.engine import placement as P
from bsp_graph.engine.checkpoint import CheckpointStore
from bsp_graph.engine.mutations import Handlers, Mutations, apply_mutations
from bsp_graph.engine.program import Agg, VertexProgram
from bsp_graph.engine.recovery import MessageLog, recover_partitions
from bsp_graph.engine.runner import run, run_recovering
from bsp_graph.engine.status import StatusBoard
from bsp_graph.model import PropertyGraph
from bsp_graph.session import shared_folder

D = "/root/testdata/sf0.001"


def rows(df, *cols):
    return {r[cols[0]]: (r[cols[1]] if len(cols) == 2 else tuple(r[c] for c in cols[1:])) for r in df.collect()}


def random_edges(n=25, m=90, seed=3):
    r = random.Random(seed)
    return [(r.randrange(n), r.randrange(n), r.randrange(1, 9)) for _ in range(m)]


def random_graph(spark, **kw):
    return G.toy(spark, [(i, i) for i in range(25)], random_edges(**kw))


@pytest.fixture(scope="module")
def sql():
    con = duckdb.connect()
    con.execute("SET TimeZone='UTC'")
    for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "pages", "conversations", "embeddings"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{D}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", [*sorted(n for n in engine_queries.queries() if n.startswith("run_")), "semi_pairs", "matching_pairs", "w_missing"])
def test_query_equals_sql(spark, sql, name):
    got = queries.queries()[name](spark, D)
    cols = sorted(got.columns)
    r = sql.execute(queries.oracles()[name])
    at = [[x[0] for x in r.description].index(c) for c in cols]
    show = lambda x: f"{x:.6g}" if isinstance(x, float) else str(x)
    assert sorted(tuple(map(show, x)) for x in got.select(*cols).collect()) == sorted(tuple(show(x[i]) for i in at) for x in r.fetchall())


def test_changed_rows_alone_give_the_same_states(spark):
    g = G.toy(spark, [(i,) for i in range(40)], [(i, i + 1, 1) for i in range(39)] + [(0, 20, 30), (5, 30, 40)])
    whole, apart = (A.sssp_run(g, 0, delta_share=x, delta_from=0) for x in (0.0, 1.0))
    assert rows(whole.vertices, "id", "dist") == rows(apart.vertices, "id", "dist")
    strip = lambda r: [{k: v for k, v in s.items() if k != "seconds"} for s in r.stats]
    assert strip(whole) == strip(apart)


def test_a_run_leaves_no_files_and_no_cached_edges(spark):
    folder = shared_folder(spark).removeprefix("file:")
    held = lambda: (len(os.listdir(folder)), spark.sparkContext._jsc.getPersistentRDDs().size())
    g = G.toy(spark, [(i,) for i in range(30)], [(i, i + 1, 1) for i in range(29)])
    for share in (0.0, 1.0):
        before = held()
        r = A.sssp_run(g, 0, delta_share=share, delta_from=0)
        after = held()
        assert r.rounds == 30 and after[0] - before[0] <= 2 and after[1] == before[1]


@pytest.mark.parametrize("place", [P.hashed(4), P.keyed(3, lambda c: F.floor(c / 5)), P.Placement(2, lambda c: (c % 2))])
def test_placements_change_no_result(spark, place):
    g = random_graph(spark)
    want, _ = one.dijkstra(random_edges(), 0)
    r = A.sssp_run(g, 0, placement=place)
    assert rows(r.vertices, "id", "dist") == {i: want.get(i) for i in range(25)}
    assert all(s["shipped"] >= s["remote"] and s["posted"] >= s["shipped"] for s in r.stats[1:])
    ranks = rows(A.pagerank(g, rounds=5, placement=place), "id", "rank")
    plain = rows(A.pagerank(g, rounds=5), "id", "rank")
    assert all(abs(ranks[k] - plain[k]) < 1e-12 for k in plain)


def test_a_part_has_a_partition_of_its_own(spark):
    for n in (1, 5, 8):
        numbers = P.dealt_to(n)
        df = spark.createDataFrame([(x,) for x in numbers], "x long").select(F.pmod(F.hash("x"), F.lit(n)).alias("p"))
        assert sorted(r["p"] for r in df.collect()) == list(range(n)) and [P._long_hash(x) % n for x in numbers] == list(range(n))


def test_a_placement_by_table_and_missing_ids(spark):
    g = random_graph(spark)
    table = spark.createDataFrame([(i, i % 3) for i in range(20)], "id long, part long")  # the last five by hash
    want = rows(A.flood(g).vertices, "id", "best")
    assert rows(A.flood(g, placement=P.Placement(3, table)).vertices, "id", "best") == want


def test_confined_recovery_by_the_partitions_of_the_run(spark, tmp_path):
    g, place = random_graph(spark), P.hashed(4)
    store, log = CheckpointStore(spark, str(tmp_path / "s"), 3), MessageLog(str(tmp_path / "m"))
    r = A.pagerank_run(g, 9, store=store, log=log, stop_after=8, placement=place)
    part, done = recover_partitions(g, A.pagerank_program(9), store, log, r.aggregates, [1, 2], 8, place)
    inside = rows(r.vertices.where(M.part_of("id", 4).isin(1, 2)), "id", "rank")
    got = rows(part, "id", "rank")
    assert set(got) == set(inside) and all(abs(got[k] - inside[k]) < 1e-12 for k in got)
    assert done["rounds"] == 2 and done["vertices"] == len(inside) and done["resent"] > 0 and done["replayed"] > 0
    # files of the lost senders are not opened: they can go
    for k in range(1, 9):
        for p in (1, 2):
            folder = tmp_path / "m" / f"round={k:06d}" / f"from_part={place.number_of(p)}"
            if folder.exists():
                for f in folder.iterdir():
                    f.unlink()
    again, _ = recover_partitions(g, A.pagerank_program(9), store, log, r.aggregates, [1, 2], 8, place)
    assert rows(again, "id", "rank") == pytest.approx(got)
    free = A.pagerank_program(9)
    free.deterministic = False
    everyone, done = recover_partitions(g, free, store, log, r.aggregates, [1], 8, place)
    assert done["vertices"] == 25 and done["replayed"] == 0 and everyone.count() == 25


def test_edges_that_a_run_cut_stay_cut_when_it_is_resumed(spark, tmp_path):
    v = [(i, 9 - i) for i in range(8)]
    e = [(i, i + 1) for i in range(7)] + [(0, 99), (3, 98)]
    g = G.toy(spark, v, e)
    clean = A.flood(g, on_missing="prune_edge")
    store = CheckpointStore(spark, str(tmp_path / "run"), every=1)
    A.flood(g, on_missing="prune_edge", store=store, stop_after=2)
    again = A.flood(g, on_missing="fail", store=store, resume=True)  # no message to a missing one is left
    assert rows(again.vertices, "id", "best") == rows(clean.vertices, "id", "best")
    assert again.edges.count() == clean.edges.count() == 7 and clean.stats[-1]["vertices"] == 8
    assert len(store.costs) >= 2 and all(c["bytes"] > 0 and c["seconds"] > 0 for c in store.costs)


def test_a_run_that_fails_goes_on(spark, tmp_path):
    g, broken = random_graph(spark), []
    p = A.pagerank_program(8)

    def stop(ctx):
        if ctx.round == 5 and not broken:
            broken.append(ctx.round)
            raise RuntimeError("a lost machine")
        return False

    p.stop = stop
    r = run_recovering(g, p, CheckpointStore(spark, str(tmp_path / "c"), 2), max_rounds=8)
    want = rows(A.pagerank(g, rounds=8), "id", "rank")
    assert broken == [5] and rows(r.vertices, "id", "rank") == pytest.approx(want)


def test_vertices_made_for_messages_count(spark):
    g = G.toy(spark, [(1, 5)], [(1, 99), (1, 98)])
    p = VertexProgram(lambda c: {"best": F.col("value")}, lambda c: {"send": F.lit(c.round == 0)}, lambda c: F.col("best"), "max", default=lambda c: {"best": F.lit(0).cast("long")})
    r = run(g, p, on_missing="create")
    assert r.vertices.count() == 3 and r.stats[-1]["vertices"] == 3
    own = lambda gone, ctx: gone.where("id = 99").select("id", F.col("msg").alias("best"))
    assert rows(run(g, p, on_missing=own).vertices, "id", "best") == {1: 5, 99: 5}


def test_handlers_of_requests(spark):
    g = G.toy(spark, [(1, 1), (2, 2), (3, 3)], [(1, 2), (2, 3), (3, 1)])
    ids = lambda *x: spark.createDataFrame([(i,) for i in x], "id long")
    pairs = lambda *x: spark.createDataFrame(list(x), "src long, dst long")
    made = spark.createDataFrame([(3, 9), (4, 5), (4, 8)], "id long, value long")
    total = lambda df: df.groupBy("id").agg(F.sum("value").alias("value"))
    out = apply_mutations(g, Mutations(add_vertices=made), Handlers(add_vertex=total, old_vertex="replace"))
    assert rows(out.vertices, "id", "value") == {1: 1, 2: 2, 3: 9, 4: 13}
    lost = []
    see = lambda df: lost.extend(tuple(r) for r in df.collect())
    apply_mutations(g, Mutations(remove_edges=pairs((1, 2), (7, 8)), remove_vertices=ids(2, 44)), Handlers(remove_vertex=see, remove_edge=see))
    assert sorted(lost) == [(7, 8), (44,)]
    with pytest.raises(KeyError):
        apply_mutations(g, Mutations(remove_vertices=ids(44)), Handlers(remove_vertex="fail"))
    kept = apply_mutations(g, Mutations(remove_vertices=ids(2)))
    cut = apply_mutations(g, Mutations(remove_vertices=ids(2)), dangling="drop")
    assert sorted(map(tuple, kept.edges.collect())) == [(1, 2), (3, 1)] and sorted(map(tuple, cut.edges.collect())) == [(3, 1)]
    once = apply_mutations(g, Mutations(add_edges=pairs((1, 3), (1, 3))), add_edge=lambda df: df.distinct())
    assert once.edges.count() == 4
    # the removed vertex is missing for the edge that still leads to it
    with pytest.raises(KeyError):
        A.flood(kept, on_missing="fail")


def test_a_program_keeps_its_types_and_names(spark):
    g = random_graph(spark)
    with pytest.raises(TypeError):
        run(g, VertexProgram(lambda c: {"x": F.col("value")}, lambda c: {"x": F.col("x") * 0.5} if c.round else {"send": F.lit(True)}, lambda c: F.col("x"), "min"), max_rounds=2)
    with pytest.raises(ValueError):
        run(g, VertexProgram(lambda c: {"late": F.col("value")}, lambda c: {}, lambda c: F.lit(0), "min"))


def test_negative_weights_end_a_search(spark):
    g = G.toy(spark, [(i,) for i in range(3)], [(0, 1, 1), (1, 2, -5), (2, 1, 1)])
    with pytest.raises(Exception, match="negative weight"):
        A.sssp(g, 0).collect()


def test_sticky_histograms_and_counts(spark):
    g = G.toy(spark, [(i, i) for i in range(6)], [(i, i + 1) for i in range(5)])
    p = VertexProgram(
        lambda c: {"x": F.col("value")}, lambda c: {"send": F.lit(c.round == 0)}, lambda c: F.col("x"), "max",
        {"seen": Agg("histogram", "x", (3,)), "ran": Agg(lambda v: F.count(v), "x"), "different": Agg("distinct", "x")}, {"seen": "histogram", "ran": lambda a, b: a + b})
    r = run(g, p)
    assert [a["seen"] for a in r.aggregates] == [[3, 3], [5, 6]] and [a["ran"] for a in r.aggregates] == [6, 11] and r.aggregates[0]["different"] == 6


def test_matching_phases(spark):
    r = random.Random(8)
    e = [(2 * r.randrange(30), 2 * r.randrange(20) + 1) for _ in range(120)]
    g = G.toy(spark, [(x,) for x in {x for a in e for x in a}], e)
    for seed in (1, 2, 3):
        run_ = B.matching_run(g, seed)
        pairs, cycles = B.bipartite_matching(g, seed)
        assert tuple(B.check_matching(g, pairs).first()) == (0, 0, 0) and cycles == -(-run_.rounds // 4)
        mates = rows(run_.vertices, "id", "mate")
        assert all(mates[m] == v for v, m in mates.items() if m is not None)  # both sides recorded it
        assert run_.aggregates[-1]["matched"] <= pairs.count()
    placed, _ = B.bipartite_matching(g, 1, placement=P.hashed(3))
    assert sorted(map(tuple, placed.collect())) == sorted(map(tuple, B.bipartite_matching(g, 1)[0].collect()))


def test_relaxed_barriers_need_fewer_exchanges(spark):
    chain = [(i, i + 1, 1) for i in range(39)]
    g = G.toy(spark, [(i,) for i in range(40)], chain)
    dist, exchanges = relaxed_sssp(g, 0, placement=P.keyed(4, lambda c: F.floor(c / 10)), sweeps=4)
    assert rows(dist, "id", "dist") == {i: i for i in range(40)} and exchanges < A.sssp_run(g, 0).rounds / 2
    want, _ = one.dijkstra(random_edges(), 0)
    assert rows(relaxed_sssp(random_graph(spark), 0)[0], "id", "dist") == {i: want.get(i) for i in range(25)}


def test_many_sources_read_one_table_of_edges(spark):
    e = random_edges()
    got = {(r["source"], r["id"]): r["dist"] for r in A.multi_source(random_graph(spark), [0, 7, 13]).collect()}
    assert got == {(s, v): d for s in (0, 7, 13) for v, d in one.dijkstra(e, s)[0].items()}


def test_way_on_a_long_chain(spark):
    g = G.toy(spark, [(i,) for i in range(40)], [(i, i + 1, 1) for i in range(39)])
    way, visited = A.st_path(g, 0, 39)
    assert [r["id"] for r in way.orderBy("seq").collect()] == list(range(40)) and visited == 40
    assert A.st_path(g, 39, 0)[0].count() == 0


def test_status_pages(spark, tmp_path):
    r = A.flood(random_graph(spark), status=StatusBoard(spark, str(tmp_path / "board"), "flood"))
    page = (tmp_path / "board" / "index.html").read_text()
    assert f"round {r.rounds}" in page and "<th>senders</th>" in page and (tmp_path / "board" / "rounds.json").exists()
    assert r.stats_table().count() == r.rounds + 1


def pushing_program():
    """A program with requests, parallel edges and aggregates (made here, so that workers get its code)."""
    def pushing(turn, inbox):
        if turn.round == 0:
            turn.send_all(1)
            if turn.vertex.id == 2:
                turn.add_vertex(50, 7)
                turn.add_edge(50, 0, None)
            if turn.vertex.id == 4:
                turn.remove_vertex(5)
                turn.remove_edge(3, 0)
        else:
            turn.value += sum(inbox)
            turn.contribute("got", sum(inbox))
            if turn.vertex.id == 50 and turn.round == 1:
                turn.send_all(100)
        if turn.round == 2 and turn.vertex.id == 0:
            turn.value += 1000 * turn.aggregates.get("got", 0)
        turn.sleep()

    return pushing


@pytest.mark.parametrize("combine", [None, lambda a, b: a + b])
def test_python_programs_equal_one_machine(spark, combine, monkeypatch):
    monkeypatch.setattr(X, "RECEIVERS", 3)
    e = [(a, b) for a, b, _ in random_edges(8, 30, 6)] + [(1, 0), (1, 0), (1, 0)]
    actor = X.VertexActor(pushing_program(), {"got": lambda a, b: a + b}, combine=combine)
    local, _ = X.run_local(dict.fromkeys(range(8), 0), e, actor)
    v = spark.createDataFrame([(i, 0) for i in range(8)], "id long, value long")
    got = rows(X.values(X.run_actor(v, spark.createDataFrame(e, "src long, dst long"), actor, parts=3), value_type="long"), "id", "value")
    assert got == local and 50 in got and 5 not in got


@pytest.mark.parametrize("policy,want", [("drop", {1: 0}), ("create", {1: 0, 9: None}), (lambda key, inbox: 10 * len(inbox), {1: 0, 9: 20})])
def test_python_programs_and_missing_ids(spark, policy, want):
    def step(turn, inbox):
        if turn.round == 0:
            turn.send_all(1)
        turn.sleep()

    actor = X.VertexActor(step, missing=policy)
    e = [(1, 9), (1, 9)]
    assert X.run_local({1: 0}, e, actor)[0] == want
    got = X.run_actor(spark.createDataFrame([(1, 0)], "id long, value long"), spark.createDataFrame(e, "src long, dst long"), actor, parts=2)
    assert rows(X.values(got, value_type="long"), "id", "value") == want


def test_python_programs_shuffle_letters_only(spark):
    """Vertices of a round lie as those of the round before: the join of a round's letters adds one exchange, that of the letters."""
    from bsp_graph.session import reliable, round_settings

    with round_settings(spark, 3):
        state = reliable(spark.range(20).select(F.col("id").cast("string").cast("binary").alias("key"), F.lit(False).alias("asleep"), F.lit(b"").alias("body")).repartition(3, "key").sortWithinPartitions("key"))
        after = reliable(state.withColumn("t", X._turns(X.VertexActor(lambda t, i: None), 0, 1, {})(F.col("key"), F.lit(False), F.col("body"), F.lit(None).cast("array<binary>"))).select("key", "asleep", "body"))
        letters = spark.range(5).select(F.col("id").cast("string").cast("binary").alias("key"), F.lit(b"x").alias("body")).repartition(2)
        joined = after.join(letters.groupBy("key").agg(F.collect_list("body").alias("letters")), "key", "left")
        plan = joined._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning(key") == 1


def test_drive_one_vertex():
    vertex = X.Vertex(1, 0, {2: None, 3: None})
    turn = X.drive_vertex(X.VertexActor(pushing_program()), vertex, [4, 5], number=1)
    assert vertex.value == 9 and vertex.asleep and not turn.outbox and turn.given == [("got", 9)]
    turn = X.drive_vertex(X.VertexActor(pushing_program()), X.Vertex(2, 0, {3: None}, parallel=[(3, None)]), [], number=0)
    assert turn.outbox == [(3, 1), (3, 1)] and len(turn.requests) == 2


def test_checks_of_graphs(spark):
    ring = G.toy(spark, [(i,) for i in range(4)], [(i, (i + 1) % 4, -1) for i in range(4)])
    chain = G.toy(spark, [(i,) for i in range(4)], [(0, 1), (0, 1), (1, 1), (2, 9), (7, 3)])
    assert M.strongly_connected(ring) and not M.strongly_connected(chain)
    assert rows(M.graph_checks(chain), "check", "found") == {"one way": 4, "loops": 1, "parallel": 1, "no source": 1, "no target": 1, "both sides": 1}
    from bsp_graph.model import validate_graph

    assert validate_graph(ring) == {"bad_ids": 0, "edges_without_source": 0, "negative_weights": 4}


def test_fits_and_times():
    slope, r2 = M.loglog_fit([1, 10, 100], [3, 30, 300])
    assert abs(slope - 1) < 1e-9 and abs(r2 - 1) < 1e-9 and M.timed(lambda: 5)[0] == 5
    from bsp_graph.scaling import scaling_table

    table = scaling_table([{"cores": 4, "seconds": 5.0}, {"cores": 1, "seconds": 10.0}])
    assert table[1]["speed_up"] == 2.0 and table[1]["efficiency"] == 0.5


def test_small_pieces_and_blocks_change_nothing(spark, monkeypatch):
    flat = lambda g: sorted(map(tuple, g.edges.select("src", "dst", "w").collect()))
    near, like = flat(G.user_proximity(spark, D)), flat(G.vector_similarity(spark, D))
    monkeypatch.setattr(G, "EVENTS_A_PIECE", 1)
    assert flat(G.user_proximity(spark, D)) == near
    assert flat(G.vector_similarity(spark, D, block=60)) == like and len(like) > 0
