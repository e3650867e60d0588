"""Queries on users near in time make no table of all pairs, and give what SQL gives on crowded events too."""

import duckdb
import pytest
from pyspark.sql import functions as F

from bsp_graph import graphs as G
from bsp_graph import measures as M
from bsp_graph import queries
from bsp_graph.algos import clusters as C
from bsp_graph.algos import programs as A
from bsp_graph.model import PropertyGraph
from bsp_graph.near import Near

TABLES = ("events", "documents", "embeddings")


@pytest.fixture(scope="module")
def crowded(tmp_path_factory):
    """Events in a twentieth of their time, some at one moment, one user in a third of them, and rows without user or time."""
    to, d = tmp_path_factory.mktemp("crowded"), "/root/testdata/sf0.001"
    con = duckdb.connect()
    con.execute("SET TimeZone='UTC'")
    con.execute(f"""COPY (SELECT * REPLACE (
        CASE WHEN event_id % 97 = 5 THEN NULL WHEN event_id BETWEEN 500 AND 520 THEN TIMESTAMP '2024-01-01 10:00:00' ELSE TIMESTAMP '2024-01-01' + to_microseconds(epoch_us(ts - TIMESTAMP '2024-01-01') // 20) END AS ts,
        CASE WHEN event_id % 89 = 7 THEN NULL WHEN event_id BETWEEN 600 AND 700 THEN 3 ELSE user_id + 20 * (event_id % 4) END AS user_id) FROM '{d}/events.parquet') TO '{to}/events.parquet'""")
    for t in TABLES[1:]:
        con.execute(f"COPY (SELECT * FROM '{d}/{t}.parquet') TO '{to}/{t}.parquet'")
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{to}/{t}.parquet'")
    return str(to), con


def same(spark, crowded, name):
    d, con = crowded
    got = queries.queries()[name](spark, d)
    cols = sorted(got.columns)
    r = con.execute(queries.oracles()[name])
    at = [[x[0] for x in r.description].index(c) for c in cols]
    show = lambda x: f"{x:.6g}" if isinstance(x, float) else str(x)
    want = sorted(tuple(show(x[i]) for i in at) for x in r.fetchall())
    assert sorted(tuple(map(show, x)) for x in got.select(*cols).collect()) == want and want


@pytest.mark.parametrize("name", ["proximity_components", "label_votes", "placement_by_label", "w_placement", "ops_edge_sets", "semi_pairs"])
def test_near_queries_hold_no_pairs(spark, crowded, monkeypatch, name):
    def held(*_, **__):
        raise AssertionError("all pairs are held")

    monkeypatch.setattr(G, "user_proximity", held)
    same(spark, crowded, name)


def test_all_pairs_of_many_vertices(spark):
    """More vertices than a list on the driver was let have, parallel edges, ends that are no vertices, and ids that are texts."""
    ring = spark.range(2100).select((F.col("id") * 3).alias("id"))
    edges = ring.where("id < 60").select(F.col("id").alias("src"), (F.col("id") + 3).alias("dst"), F.lit(2).cast("long").alias("w"))
    edges = edges.union(edges.select("src", "dst", F.lit(1).cast("long"))).union(spark.createDataFrame([(0, 7, 1), (60, 3, 5)], "src long, dst long, w long"))
    got = A.all_pairs(PropertyGraph(ring, edges)).where("dist > 0")
    want = {(3 * a, 3 * b): b - a for a in range(21) for b in range(a + 1, 21)} | {(3 * a, 3 * b): 20 - a + 5 + b - 1 for a in range(1, 21) for b in range(1, a)}
    assert {(r["source"], r["id"]): r["dist"] for r in got.collect()} == want
    text = PropertyGraph(ring.where("id < 9").select(F.col("id").cast("string").alias("id")), edges.select(F.col("src").cast("string").alias("src"), F.col("dst").cast("string").alias("dst"), "w"))
    assert sorted(map(tuple, A.all_pairs(text).collect())) == [("0", "0", 0), ("0", "3", 1), ("0", "6", 2), ("3", "3", 0), ("3", "6", 1), ("6", "6", 0)]


def test_semi_clusters_by_rows(spark):
    """Three rounds for several factors give the clusters and checked scores that the vertex program gives."""
    d, factors = "/root/testdata/sf0.001", (0.0, 0.1, 1.0)
    near, g = Near(spark, d, 1800), G.user_proximity(spark, d, 1800)
    found = near.semi_clusters(2, 3, factors, 3).persist()
    flat = lambda df: sorted((r["id"], r["rank"], tuple(r["members"]), r["inner"], r["boundary"], round(r["score"], 9)) for r in df.collect())
    for f, x in enumerate(factors):
        want = C.semi_clusters(g, 2, 3, x, 3).persist()
        assert flat(found.where(F.col("factor") == f)) == flat(want) and any(len(r["members"]) > 1 for r in want.collect())
        one = near.check_scores(found, factors).where(F.col("factor") == f).first()
        assert (one["clusters"], round(one["error"], 9)) == tuple(round(v, 9) for v in M.check_scores(g, want, x).first())
