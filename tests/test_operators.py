"""Operators around graphs against SQL, and streams, placements and plans on small inputs."""

import duckdb
import pytest
from pyspark.sql import functions as F

from bsp_graph import graphs as G
from bsp_graph import op_queries as Q
from bsp_graph import queries
from bsp_graph.engine import placement as P
from bsp_graph.functions import scalars as S
from bsp_graph.operators import tables as O
from bsp_graph.plans import inspect as I
from bsp_graph.streaming import edges as E

D = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def sql():
    con = duckdb.connect()
    con.execute("SET TimeZone='UTC'")
    for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "pages", "conversations", "embeddings"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{D}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", sorted(Q.oracles()))
def test_query_equals_sql(spark, sql, name):
    got = Q.queries()[name](spark, D)
    cols = sorted(got.columns)
    r = sql.execute(Q.oracles()[name])
    at = [[x[0] for x in r.description].index(c) for c in cols]
    show = lambda x: f"{x:.6g}" if isinstance(x, float) else str(x)
    assert sorted(tuple(map(show, x)) for x in got.select(*cols).collect()) == sorted(tuple(show(x[i]) for i in at) for x in r.fetchall())


def test_scalars(spark):
    row = spark.range(1).select(
        S.host_of(F.lit("https://a.b/c/d?x=1")).alias("h"), S.path_of(F.lit("https://a.b/c/d?x=1")).alias("p"), S.path_of(F.lit("/only/path")).alias("q"), S.host_of(F.lit("/only/path")).alias("none"),
        S.edge_prop(F.lit('{"k": 7}')).alias("k"), S.edge_prop(F.lit("broken")).alias("bad"), S.add_member(F.array(F.lit(3), F.lit(1)), F.lit(2)).alias("m"),
        S.best_of(F.array(F.array(F.lit(1), F.lit(5)), F.array(F.lit(5), F.lit(4))), 2).alias("best"), S.make_id(F.lit(1), F.lit("x")).alias("id"),
    ).first()
    assert tuple(row) == ("a.b", "/c/d", "/only/path", "", 7, None, [1, 2, 3], [5, 4], "1:x")


def test_edge_sets_and_bipartite(spark):
    a = spark.createDataFrame([(1, 2), (1, 2), (2, 3)], "src long, dst long")
    b = spark.createDataFrame([(1, 2), (4, 5)], "src long, dst long")
    flat = lambda df: sorted(tuple(r) for r in df.collect())
    assert flat(O.edge_union(a, b)) == [(1, 2), (2, 3), (4, 5)] and flat(O.edge_intersect(a, b)) == [(1, 2)]
    assert flat(O.edge_minus(a, b)) == [(2, 3)] and flat(O.edge_minus(a, b, bag=True)) == [(1, 2), (2, 3)]
    assert flat(O.as_bipartite(b)) == [(2, 5), (8, 11)]


def test_frontier_beyond_the_broadcast_bound_is_shuffled(spark):
    g = G.toy(spark, [(i,) for i in range(5)], [(0, 1), (0, 2), (3, 4)])
    ids = g.vertices.where("id < 2")
    small, large = O.frontier_edges(g, ids), O.frontier_edges(g, ids, most_rows=1)
    assert sorted(small.collect()) == sorted(large.collect()) and small.count() == 2
    assert "BroadcastHashJoin" in I.plan_text(small)


def test_adjacency_keeps_hubs_in_chunks(spark):
    g = G.toy(spark, [(i,) for i in range(30)], [(0, i) for i in range(25, 0, -1)] + [(1, 3), (1, 2)])
    got = {(r["id"], r["chunk"]): r["targets"] for r in O.adjacency(g, 10).collect()}
    assert got == {(0, 0): [*range(1, 11)], (0, 1): [*range(11, 21)], (0, 2): [*range(21, 26)], (1, 0): [2, 3]}


def test_lines_of_many_documents_link(spark, tmp_path):
    common, rare = "a line that very many documents hold", "a line that only two documents hold"
    texts = [(i, f"{common}\nown {i}") for i in range(30)] + [(30, rare), (31, f"{rare}\nshort"), (32, f"{rare}x, and no more"), (33, None)]
    spark.createDataFrame(texts, "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    got = {r["id"]: r["component"] for r in queries.doc_components_all(spark, str(tmp_path)).collect()}
    assert got == {i: 0 for i in range(30)} | {30: 30, 31: 30, 32: 32, 33: 33}


def test_doc_components_all_equal_sql(spark, sql):
    want = sorted(sql.execute(queries.oracles()["doc_components_all"]).fetchall())
    assert sorted(map(tuple, queries.doc_components_all(spark, D).select("id", "component").collect())) == want


@pytest.mark.parametrize("name", ["lognormal_check", "lognormal_sssp"])
def test_published_lognormal_graph_equals_sql(spark, sql, name):
    show = lambda x: f"{x:.6g}" if isinstance(x, float) else str(x)
    r = sql.execute(queries.oracles()[name])
    cols = [x[0] for x in r.description]
    got = queries.queries()[name](spark, D).select(*cols).collect()
    assert sorted(tuple(map(show, x)) for x in got) == sorted(tuple(map(show, x)) for x in r.fetchall())
    if name == "lognormal_check":
        assert round(got[0]["theory"], 1) == 127.1


def test_plans(spark):
    df = spark.read.parquet(f"{D}/orders.parquet").where("o_custkey = 3").groupBy("o_orderstatus").agg(F.count(F.lit(1)).alias("n"))
    assert I.count_exchanges(df) == 1 and "EqualTo(o_custkey,3)" in I.pushed_filters(df)[0]
    assert sorted(c.split(":")[0] for c in I.read_columns(df)[0].split(",")) == ["o_custkey", "o_orderstatus"]
    I.register(spark, G.toy(spark, [(1,), (2,)], [(1, 2)]), "t")
    assert spark.sql("SELECT count(*) FROM t_edges JOIN t_vertices ON id = dst").first()[0] == 1


def test_placements(spark):
    # two cliques and a bridge: votes keep a clique together
    pairs = [(a, b) for c in ((0, 1, 2, 3), (10, 11, 12, 13)) for a in c for b in c if a != b] + [(3, 10), (10, 3)]
    g = G.toy(spark, [(i,) for i in (0, 1, 2, 3, 10, 11, 12, 13)], pairs)
    by_label, by_hash = P.cut(g, P.by_label(g, 2)).first(), P.cut(g, P.by_hash(g, 2)).first()
    assert by_label["edges"] == len(pairs) and by_label["cut"] <= by_hash["cut"]
    lumped = g.vertices.select("id", F.lit(0).cast("long").alias("part"))
    anew, changed = P.placed_anew(g, lumped, 4)
    assert changed and P.balance(g, lumped, 4).first()["edge_skew"] == 4.0 and anew.count() == 8
    assert not P.placed_anew(g, P.by_hash(g, 2), 2, most=2.0)[1]


def test_stream_drops_repeats_and_goes_on(spark, tmp_path):
    at = lambda i, m: (i, f"2024-01-01 00:{m:02d}:00", i % 2, "x", 1.0, '{"k": 1}')
    frame = lambda rows: spark.createDataFrame(rows, "event_id long, ts string, user_id long, event_type string, value double, props string").withColumn("ts", F.to_timestamp("ts"))
    frame([at(1, 1), at(2, 2), at(3, 3)]).coalesce(1).write.parquet(f"{tmp_path}/events")
    seen = []
    each = lambda batch, _: seen.extend(r["event_id"] for r in batch.collect())
    E.drain(E.event_stream(spark, f"{tmp_path}/events"), f"{tmp_path}/state", "append", each)
    frame([at(3, 3), at(4, 4)]).coalesce(1).write.mode("append").parquet(f"{tmp_path}/events")
    E.drain(E.event_stream(spark, f"{tmp_path}/events"), f"{tmp_path}/state", "append", each)
    assert sorted(seen) == [1, 2, 3, 4]


@pytest.mark.parametrize("what", ["flow", "windows", "sliding", "sessions", "degrees"])
def test_replay_counts_files_that_are_not_in_time_order(spark, tmp_path, what):
    rows = [(i, i * 60, i % 7, float(i % 5), f'{{"k": {i % 3}}}') for i in range(600)]
    for n, part in enumerate((rows[400:], rows[:200], rows[200:400] + rows[:3])):
        df = spark.createDataFrame(part, "event_id long, at long, user_id long, value double, props string").withColumn("ts", F.timestamp_seconds(F.col("at") + 1_704_067_200)).drop("at")
        df.coalesce(1).write.mode("append" if n else "overwrite").parquet(f"{tmp_path}/events.parquet")
    once = spark.read.parquet(f"{tmp_path}/events.parquet").dropDuplicates(["event_id"])
    want = {
        "flow": lambda: E.pairs_of(once).groupBy("src", "dst").agg(F.count(F.lit(1)).alias("w")),
        "windows": lambda: E.windowed(once), "sliding": lambda: E.windowed(once, "1 hour", "30 minutes"), "sessions": lambda: E.sessions(once),
        "degrees": lambda: once.groupBy(F.col("user_id").alias("id")).agg(F.count(F.lit(1)).alias("events"), F.max("event_id").alias("latest")),
    }[what]()
    assert sorted(map(tuple, E.replay(spark, str(tmp_path), what).collect())) == sorted(map(tuple, want.collect())) != []


def unordered(spark, path):
    """600 events, one a minute, in three files that are not in order of time, three rows twice."""
    rows = [(i, i * 60, i % 7, "error" if i % 11 == 0 else "view", f'{{"k": {i % 3}}}') for i in range(600)]
    for n, part in enumerate((rows[400:], rows[:200], rows[200:400] + rows[:3])):
        df = spark.createDataFrame(part, "event_id long, at long, user_id long, event_type string, props string").withColumn("ts", F.timestamp_seconds(F.col("at") + 1_704_067_200)).drop("at")
        df.coalesce(1).write.mode("append" if n else "overwrite").parquet(f"{path}/events.parquet")
    return rows


def test_late_rows_are_counted(spark, tmp_path):
    unordered(spark, tmp_path)
    r = E.late_rows(spark, str(tmp_path)).first()
    assert r["late"] > 0 and r["kept"] + r["late"] <= 603 and r["kept"] >= 200


def test_mutations_by_batch(spark, tmp_path):
    unordered(spark, tmp_path)
    files = sorted((tmp_path / "events.parquet").glob("*.parquet"), key=lambda f: f.stat().st_mtime_ns)
    edges, seen = set(), set()
    for f in files:
        batch = [r for r in spark.read.parquet(str(f)).collect() if r["event_id"] not in seen]
        seen |= {r["event_id"] for r in batch}
        key = lambda r: (r["user_id"], int(r["props"][6]))
        edges -= {key(r) for r in batch if r["event_type"] == "error"}
        edges |= {key(r) for r in batch if r["event_type"] != "error"}
    assert {tuple(r) for r in E.stream_mutations(spark, str(tmp_path)).collect()} == edges


def test_sources_and_sinks(spark, tmp_path):
    from bsp_graph.sources import formats as S
    from bsp_graph.sources import generated

    g = G.toy(spark, [(1, 1), (2, 2), (3, 3)], [(1, 2, 5), (1, 3, 6), (3, 1, 7)])
    want = sorted(map(tuple, g.edges.collect()))
    S.ParquetWriter(str(tmp_path / "orc"), "orc").write(g)
    assert sorted(map(tuple, S.ParquetReader(str(tmp_path / "orc"), "orc").read(spark).edges.collect())) == want
    name = f"g_{abs(hash(str(tmp_path)))}"
    S.BucketedWriter(name, 2).write(g)
    back = S.CatalogReader(name).read(spark)
    joined = back.vertices.hint("merge").join(back.edges, back.vertices["id"] == back.edges["src"])
    assert I.count_exchanges(joined) == 0 and joined.count() == 3
    for part in ("vertices", "edges"):
        spark.sql(f"DROP TABLE {name}_{part}")
    generated.register(spark)
    load = lambda **o: sorted((r["src"], r["dst"]) for r in spark.read.format("generated_graph").options(**o).load().collect())
    assert load(shape="clique", vertices=4) == [(a, b) for a in range(4) for b in range(4) if a != b]
    assert load(shape="tree", vertices=6, parts=3) == [(0, 1), (0, 2), (1, 3), (1, 4), (2, 5)] and load(shape="ring", vertices=0) == []
    g.edges.repartition(2).write.format("edge_text").mode("append").save(str(tmp_path / "text"))
    assert (tmp_path / "text" / "_SUCCESS").read_text() == "3"
    read = S.EdgeListReader(str(tmp_path / "text" / "part-*.tsv")).read(spark).edges
    assert sorted((r["src"], r["dst"], int(r["w"])) for r in read.collect()) == want
    S.save_result(S.emitted(g.vertices, "value > 1"), str(tmp_path / "out"))
    assert spark.read.parquet(str(tmp_path / "out")).count() == 2


def test_edges_from_a_database(spark, tmp_path):
    from bsp_graph.sources import formats as S

    url = f"jdbc:derby:{tmp_path}/db;create=true"
    spark.createDataFrame([(1, 2, 3), (1, 2, 4), (2, 3, 1)], "a long, b long, v long").write.jdbc(url, "links", properties={"driver": "org.apache.derby.jdbc.EmbeddedDriver"})
    e = S.DatabaseReader(url, "links", "a", "b", "v", column="a", lower=1, upper=3, parts=2).read(spark).edges
    assert sorted(map(tuple, e.collect())) == [(1, 2, 7), (2, 3, 1)]


def test_table_functions(spark):
    from bsp_graph.functions import tables as TF

    TF.register(spark)
    got = spark.sql("SELECT l.* FROM (SELECT '7\t8:2.5 9' AS line) t, LATERAL adjacency_line(t.line) l").collect()
    assert sorted(map(tuple, got)) == [(7, 8, 2.5), (7, 9, 1.0)]


def test_warm_components_equal_cold_ones(spark):
    before = spark.createDataFrame([(i, i) for i in range(6)], "id long, component long")
    one = E.warm_components(before, spark.createDataFrame([(0, 1), (4, 5)], "src long, dst long"), 3)
    two = E.warm_components(one, spark.createDataFrame([(5, 1), (2, 2)], "src long, dst long"), 3)
    assert {r["id"]: r["component"] for r in two.collect()} == {0: 0, 1: 0, 2: 2, 3: 3, 4: 0, 5: 0}
