"""Searches over packed edges go in the same rounds as the round loop, and make each edge once for any number of runs."""

import random

import pytest
from pyspark.sql import functions as F

from bsp_graph import graphs as G
from bsp_graph import workloads as W
from bsp_graph.algos import programs as A
from bsp_graph.engine import bundles as B
from bsp_graph.engine import placement as P
from bsp_graph.model import PropertyGraph

DATA = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def odd(spark):
    """Weights from 0 to 9, ids from -3 on, targets and sources that are no vertex, loops, and edges that come twice."""
    dice = random.Random(7)
    edges = [(dice.randrange(-3, 60), dice.randrange(-6, 64), dice.randrange(10)) for _ in range(400)]
    v = spark.createDataFrame([(k,) for k in range(-3, 60) if k != 20], "id long")
    return PropertyGraph(v, spark.createDataFrame(edges + edges[:40], "src long, dst long, w long").repartition(3), 3)


def totals(r, names):
    return r.rounds, [tuple(x[n] for n in names) for x in r.stats], sorted(r.vertices.select("id", "dist").collect())


@pytest.mark.parametrize("parts", [1, 4])
def test_same_as_the_round_loop(spark, odd, parts, monkeypatch):
    monkeypatch.setattr(B, "EDGES_A_ROW", 50)
    names, g = ("senders", "sent"), PropertyGraph(odd.vertices, odd.edges, parts)
    b = B.bundled(g)
    assert totals(B.search(b, -3), names) == totals(A.sssp_run(g, -3), names)
    assert totals(B.search(b, -3, at_sender=False), names) == totals(A.sssp_run(g, -3), names)
    b.free()


def test_shipped_under_a_placement(spark):
    g, place = G.lognormal_graph(spark, DATA, "customer", 2.0, 1.0), P.hashed(3)
    b = B.bundled(g)
    for at_sender in (True, False):
        ours, theirs = B.search(b, 0, placement=place, at_sender=at_sender), A.sssp_run(g, 0, placement=place, at_sender=at_sender)
        assert [x["shipped"] for x in ours.stats[:-1]] == [x["shipped"] for x in theirs.stats[1:]]
        assert totals(ours, ("senders", "sent")) == totals(theirs, ("senders", "sent"))
    b.free()


def test_negative_weights_on_the_way_raise(spark):
    v = spark.createDataFrame([(k,) for k in range(4)], "id long")
    for edges, fails in (([(0, 1, 1), (1, 2, -1)], True), ([(0, 1, 1), (3, 2, -1)], False)):
        b = B.bundled(PropertyGraph(v, spark.createDataFrame(edges, "src long, dst long, w long"), 2))
        if fails:
            with pytest.raises(Exception, match="negative weight"):
                B.search(b, 0)
        else:
            assert B.search(b, 0).rounds == 2
        b.free()


def test_other_ids_and_weights_are_left_to_the_round_loop(spark):
    edges = spark.createDataFrame([(0, 1, 1)], "src long, dst long, w long")
    for ids in ([0, 1, 1], [0, 1, None], [0, 10**9], []):
        assert B.bundled(PropertyGraph(spark.createDataFrame([(k,) for k in ids], "id long"), edges, 2)) is None
    v = spark.createDataFrame([(0,), (1,)], "id long")
    assert B.bundled(PropertyGraph(v, edges.withColumn("w", F.col("w").cast("double")), 2)) is None
    assert B.bundled(PropertyGraph(v.select(F.col("id").cast("string")), edges, 2)) is None


def test_partitions_make_the_edges_once(spark, monkeypatch):
    """Four searches made and dealt the rows of the edges four times, which took too long on many edges."""
    made, of = [], B.Bundles.__init__
    monkeypatch.setattr(B.Bundles, "__init__", lambda self, *a: (made.append(1), of(self, *a))[1])
    monkeypatch.setattr(A, "sssp_run", lambda *a, **k: pytest.fail("the search goes over rows of edges"))
    rows = [tuple(r) for r in W.w_partitions(spark, DATA).collect()]
    assert len(made) == 1 and [r[0] for r in rows] == [1, 4, 12, 48] and len({r[1:] for r in rows}) == 1


def test_relaxed_and_chained(spark, odd):
    from bsp_graph.algos.relaxed import relaxed_sssp
    from bsp_graph.baselines import chained

    b = B.bundled(odd)
    want = sorted(A.sssp(odd, -3).collect())
    far, exchanges = relaxed_sssp(odd, -3, placement=P.hashed(3))
    ours = B.search(b, -3, placement=P.hashed(3), sweeps=2)
    assert sorted(far.collect()) == sorted(ours.vertices.select("id", "dist").collect()) == want and ours.rounds == exchanges
    # the chained stages of rows make vertices of targets, so only targets that are vertices
    g = G.lognormal_graph(spark, DATA, "customer", 2.0, 1.0)
    rows, k, moved = chained.chained_sssp(g, 0)
    c = B.bundled(g)
    dist, rounds, packed = chained.chained_packed(c, 0)
    assert (rounds, packed) == (k, moved) and sorted(dist.collect()) == sorted(rows.select("id", F.col("dist").cast("long")).collect())
    for x in (b, c):
        x.free()


def test_variants_make_the_edges_once(spark, monkeypatch):
    from bsp_graph import report

    made, of = [], B.Bundles.__init__
    monkeypatch.setattr(B.Bundles, "__init__", lambda self, *a: (made.append(1), of(self, *a))[1])
    monkeypatch.setattr(A, "sssp_run", lambda *a, **k: pytest.fail("the search goes over rows of edges"))
    rows = {r["variant"]: r for r in report.report_variants(spark, DATA).collect()}
    assert len(made) == 1 and len(rows) == 10 and rows["combiner"]["moved"] < rows["no combiner"]["moved"] and len({r["rounds"] for n, r in rows.items() if "partitions" in n}) == 1
