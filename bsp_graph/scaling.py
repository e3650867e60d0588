"""Speed-up by workers: the same search in one process for each number of cores.

`python -m bsp_graph.scaling DIR [cores ...]` prints a JSON line a run and the table. Start-up, reading and placing are
outside of the seconds, as is a first run that warms the JVM.
"""

from __future__ import annotations

import json
import subprocess
import sys
import time


def one(sf_dir: str, cores: int, parts_a_core: int = 3) -> dict:
    """One run, in this process, over local[cores]."""
    from pyspark.sql import SparkSession

    from . import graphs as G
    from .algos import programs as A
    from .model import PropertyGraph

    spark = (
        SparkSession.builder.master(f"local[{cores}]").config("spark.sql.shuffle.partitions", str(parts_a_core * cores)).config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.python.sql.dataFrameDebugging.enabled", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    g = G.order_tree(spark, sf_dir)
    g = PropertyGraph(g.vertices.persist(), g.edges.persist(), parts_a_core * cores)
    n, _ = g.vertices.count(), g.edges.count()
    A.sssp_run(g, 0)
    began = time.perf_counter()
    r = A.sssp_run(g, 0)
    took = time.perf_counter() - began
    return {"cores": cores, "vertices": n, "rounds": r.rounds, "seconds": round(took, 2), "vertices_a_second": round(n / took)}


def scaling_table(runs: list[dict]) -> list[dict]:
    """Speed-up over the run with the fewest cores, and its share of the ideal."""
    runs = sorted(runs, key=lambda r: r["cores"])
    base = runs[0]
    return [r | {"speed_up": round(base["seconds"] / r["seconds"], 2), "efficiency": round(base["seconds"] / r["seconds"] * base["cores"] / r["cores"], 2)} for r in runs]


def main(args: list[str]) -> None:
    if args[0] == "--one":
        print(json.dumps(one(args[1], int(args[2]))))
        return
    runs = []
    for cores in args[1:] or ["1", "2", "4", "8"]:
        out = subprocess.run([sys.executable, "-m", __package__ + ".scaling", "--one", args[0], cores], check=True, capture_output=True, text=True)
        runs.append(json.loads(out.stdout.strip().splitlines()[-1]))
    for row in scaling_table(runs):
        print(json.dumps(row))


if __name__ == "__main__":
    main(sys.argv[1:])
