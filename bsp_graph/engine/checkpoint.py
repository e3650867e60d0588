"""Checkpoints of rounds, resumption, and how often to take them."""

from __future__ import annotations

import json
import math
from collections.abc import Callable
from time import perf_counter

from pyspark.sql import DataFrame, SparkSession


def checkpoint_interval(cost_s: float, mttf_s: float, round_s: float) -> int:
    """Rounds between checkpoints: the first-order optimum, the square root of twice cost times mean time to failure."""
    return max(1, round(math.sqrt(2 * cost_s * mttf_s) / round_s))


class CheckpointStore:
    """State of every k-th round as Parquet under `path`, and edges if the run changed them; the manifest of a round is written last and completes it."""

    def __init__(self, spark: SparkSession, path: str, every: int = 5):
        self.path, self.every, self.spark = path.rstrip("/"), every, spark
        #: Seconds and bytes of every checkpoint taken.
        self.costs: list[dict] = []

    def _fs(self, path: str):
        p = self.spark._jvm.org.apache.hadoop.fs.Path(path)
        return p.getFileSystem(self.spark._jsc.hadoopConfiguration()), p

    def _folder(self, round: int) -> str:
        return f"{self.path}/round={round:06d}"

    def offer(self, state: Callable[[], DataFrame], ctx, stats, aggregates, sticky, edges: DataFrame | None = None) -> None:
        """Takes a checkpoint if it is the round for one. `edges` (id, dst, ...) are given once they differ from the graph's."""
        if ctx.round % self.every:
            return
        t = perf_counter()
        folder = self._folder(ctx.round)
        state().write.mode("overwrite").parquet(f"{folder}/state")
        if edges is not None:
            edges.drop("part", "to_part").write.mode("overwrite").parquet(f"{folder}/edges")
        note = {"round": ctx.round, "vertices": ctx.num_vertices, "edges": ctx.num_edges, "phase": ctx.phase, "agg": ctx.agg, "stats": stats, "aggregates": aggregates, "sticky": sticky, "own_edges": edges is not None}
        self.spark.createDataFrame([(json.dumps(note),)], "note string").coalesce(1).write.mode("overwrite").text(f"{folder}/manifest")
        fs, p = self._fs(folder)
        self.costs.append({"round": ctx.round, "seconds": perf_counter() - t, "bytes": fs.getContentSummary(p).getLength()})

    def rounds(self) -> list[int]:
        fs, p = self._fs(self.path)
        if not fs.exists(p):
            return []
        names = [s.getPath().getName() for s in fs.listStatus(p)]
        done = [n for n in names if n.startswith("round=") and self._fs(f"{self.path}/{n}/manifest/_SUCCESS")[0].exists(self._fs(f"{self.path}/{n}/manifest/_SUCCESS")[1])]
        return sorted(int(n[6:]) for n in done)

    def latest(self) -> dict | None:
        rounds = self.rounds()
        if not rounds:
            return None
        return json.loads(self.spark.read.text(f"{self._folder(rounds[-1])}/manifest").first()[0])

    def load(self, spark: SparkSession, saved: dict) -> DataFrame:
        return spark.read.parquet(f"{self._folder(saved['round'])}/state")

    def load_edges(self, spark: SparkSession, saved: dict) -> DataFrame | None:
        """The edges of that round if they differ from the graph's."""
        return spark.read.parquet(f"{self._folder(saved['round'])}/edges") if saved["own_edges"] else None
