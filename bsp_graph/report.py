"""Seconds of the experiments: `python -m bsp_graph.report DIR [cores]` prints a JSON line a run, and fits.

Start-up, reading, placing of the input and checks of results are outside of the seconds, and a first run warms the JVM.
The queries `report_*` give the same tables; seconds differ from run to run, so SQL has nothing to compare them with.
"""

from __future__ import annotations

import inspect
import json
import sys
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import graphs as G
from . import measures as M
from . import workloads as W
from .algos import programs as A
from .algos import matching as B
from .algos.relaxed import relaxed_sssp
from .baselines import chained
from .engine import placement as P
from .engine.bundles import bundled, search
from .engine.checkpoint import CheckpointStore
from .engine.runner import total
from .model import PropertyGraph
from .session import shared_folder


def held(g: PropertyGraph) -> tuple[PropertyGraph, int, int]:
    """The graph in memory, with its numbers of vertices and edges."""
    g = PropertyGraph(g.vertices.persist(), g.edges.persist(), g.num_parts)
    return g, g.vertices.count(), g.edges.count()


def dropped(g: PropertyGraph) -> None:
    g.vertices.unpersist()
    g.edges.unpersist()


_SIZES = "graph string, vertices long, edges long, rounds long, seconds double, per_second long"


def report_sizes(s: SparkSession, d: str, lognormal: tuple = ("supplier", "customer")) -> DataFrame:
    """Searches over trees and log-normal graphs (mu 4, sigma 1.3) of growing size: seconds, vertices or edges a second."""
    rows = []
    graphs = [(f"tree {n}", lambda n=n: G.order_tree(s, d, n)) for n in W.TREES] + [(f"lognormal {n}", lambda n=n: G.lognormal_graph(s, d, n, W.MU, W.SIGMA)) for n in lognormal]
    A.sssp_run(G.order_tree(s, d, "supplier"), 0)
    for name, make in graphs:
        g, v, e = held(make())
        r = A.sssp_run(g, 0)
        rows.append((name, v, e, r.rounds, round(r.seconds, 3), round((v if name.startswith("tree") else e) / r.seconds)))
        dropped(g)
    return s.createDataFrame(rows, _SIZES)


def fits(sizes: DataFrame) -> list[dict]:
    """Slope and R squared of seconds against vertices, on logarithmic scales, by family of graphs."""
    out = []
    rows = sizes.collect()
    for family in ("tree", "lognormal"):
        of = sorted((r["vertices"], r["seconds"]) for r in rows if r["graph"].startswith(family))
        if len(of) > 1:
            slope, r2 = M.loglog_fit([x for x, _ in of], [y for _, y in of])
            out.append({"family": family, "slope": round(slope, 3), "r_squared": round(r2, 3)})
    return out


def _variants_by_rows(g: PropertyGraph, rows: list, note) -> None:
    """The variants by the round loop, for graphs that are not packed."""
    g, _, _ = held(g)
    A.sssp_run(g, 0)
    note("combiner", A.sssp_run(g, 0))
    note("no combiner", A.sssp_run(g, 0, at_sender=False))
    note("placed by hash, combined", A.sssp_run(g, 0, placement=P.hashed(g.num_parts)))
    note("placed by hash, not combined", A.sssp_run(g, 0, placement=P.hashed(g.num_parts), at_sender=False))
    for n in (1, 4, 12, 48):
        note(f"{n} partitions", A.sssp_run(PropertyGraph(g.vertices, g.edges, n), 0))
    (_, exchanges), took = M.timed(relaxed_sssp, g, 0)
    rows.append(("relaxed barriers", round(took, 3), exchanges, 0))
    (_, k, moved), took = M.timed(chained.chained_sssp, g, 0)
    rows.append(("chained stages", round(took, 3), k, moved))
    dropped(g)


def report_variants(s: SparkSession, d: str) -> DataFrame:
    """The same search in variants: seconds, rounds, and messages sent or rows moved."""
    g, rows = G.lognormal_graph(s, d, "customer", W.MU, W.SIGMA), []

    def note(name, r):
        rows.append((name, round(r.seconds, 3), r.rounds, sum(x.get("shipped", x["sent"]) for x in r.stats)))

    if packed := bundled(g, a_row=250_000):  # short rows, as tasks of the chained stages hold them
        # edges are made once; each way to deal them is laid out once
        plain, placed = packed.layout(), packed.layout(placement=P.hashed(g.num_parts))
        search(packed, 0, layout=plain)
        note("combiner", search(packed, 0, layout=plain))
        note("no combiner", search(packed, 0, layout=plain, at_sender=False))
        plain.free()
        note("placed by hash, combined", search(packed, 0, layout=placed))
        note("placed by hash, not combined", search(packed, 0, layout=placed, at_sender=False))
        relaxed = search(packed, 0, layout=placed, sweeps=2)
        placed.free()
        for n in (1, 4, 12, 48):
            at = packed.layout(n)
            note(f"{n} partitions", search(packed, 0, layout=at))
            at.free()
        rows.append(("relaxed barriers", round(relaxed.seconds, 3), relaxed.rounds, 0))
        (_, k, moved), took = M.timed(chained.chained_packed, packed, 0)
        rows.append(("chained stages", round(took, 3), k, moved))
        packed.free()
    else:
        _variants_by_rows(g, rows, note)
    return s.createDataFrame(rows, "variant string, seconds double, rounds long, moved long")


def report_checkpoints(s: SparkSession, d: str) -> DataFrame:
    """What checkpoints cost: ranks of ten rounds with one every so many rounds; seconds of the run and of checkpoints, and their bytes."""
    g, _, _ = held(G.user_flow(s, d))
    A.pagerank_run(g, 3)
    rows = []
    for every in (0, 5, 1):
        store = CheckpointStore(s, f"{shared_folder(s)}/cost-{uuid.uuid4().hex}", every) if every else None
        r = A.pagerank_run(g, 10, store=store)
        costs = store.costs if store else []
        rows.append((every, len(costs), round(r.seconds, 3), round(float(sum(c["seconds"] for c in costs)), 3), sum(c["bytes"] for c in costs)))
    dropped(g)
    return s.createDataFrame(rows, "every long, taken long, seconds double, checkpoint_seconds double, bytes long")


def report_effort(s: SparkSession, d: str) -> DataFrame:
    """Lines of code of each algorithm, without blank lines and docstrings."""
    rows = []
    for f in (A.flood, A.sssp_run, A.sssp_tree, A.delta_run, A.pagerank_program, A.dense_sum, B.matching_program, B.auction_matching):
        code = inspect.getsource(f).replace(inspect.getdoc(f) or "\0", "")
        rows.append((f.__name__, sum(bool(x.strip()) and x.strip() != '"""' for x in code.splitlines())))
    return s.createDataFrame(rows, "program string, lines long")


def queries() -> dict:
    return {f.__name__: f for f in (report_sizes, report_variants, report_checkpoints, report_effort)}


def main(args: list[str]) -> None:
    cores = args[1] if len(args) > 1 else "8"
    spark = (
        SparkSession.builder.master(f"local[{cores}]").config("spark.sql.shuffle.partitions", cores).config("spark.driver.memory", "12g").config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false").config("spark.python.sql.dataFrameDebugging.enabled", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    sizes = report_sizes(spark, args[0], ("supplier", "customer", "orders"))
    for df in (sizes, report_variants(spark, args[0]), report_checkpoints(spark, args[0]), report_effort(spark, args[0])):
        for r in df.collect():
            print(json.dumps(r.asDict()), flush=True)
    for r in fits(sizes):
        print(json.dumps(r))


if __name__ == "__main__":
    main(sys.argv[1:])
