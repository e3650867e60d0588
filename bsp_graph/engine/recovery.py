"""Confined recovery: only lost partitions of a run are computed again, from logged messages of the others."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import PropertyGraph
from ..session import forget, reliable, round_settings
from .checkpoint import CheckpointStore
from .placement import Placement
from .program import Ctx, VertexProgram
from .runner import Placed, advance, combined, messages, place, run


class MessageLog:
    """Messages of each round (src, dst, m) as Parquet under `path`, in a folder for each partition that sent them.

    Where the program combines, what is logged is combined within the sender's partition already.
    """

    def __init__(self, path: str):
        self.path = path.rstrip("/")

    def keep(self, sent: DataFrame, round: int, home: Placed) -> DataFrame:
        if home.placement is None:
            raise ValueError("a log by partitions needs a placement")
        sent.withColumn("from_part", F.col("part")).write.mode("overwrite").partitionBy("from_part").parquet(f"{self.path}/round={round:06d}")
        # What was written lies by sender no more, so the round goes on from the rows themselves.
        return sent

    def read(self, spark: SparkSession, round: int, but: list[int]) -> DataFrame:
        """Messages of a round from all partitions but some; the files of those are not opened."""
        return spark.read.parquet(f"{self.path}/round={round:06d}").where(~F.col("from_part").isin(but)).drop("from_part")


def recover_partitions(g: PropertyGraph, program: VertexProgram, store: CheckpointStore, log: MessageLog, aggregates: list[dict], lost: list[int], upto: int, placement: Placement) -> tuple[DataFrame, dict]:
    """(state after round `upto` of the vertices in the `lost` parts, counts of what was done again).

    Starts from the latest checkpoint. A round reads what healthy partitions sent from the log and computes again what the
    lost ones send; `aggregates` are those of the run, which its coordinator still has. A program that is not deterministic
    would send otherwise than before, so all partitions go on from the checkpoint instead.
    """
    spark = g.vertices.sparkSession
    saved = store.latest()
    if saved is None:
        raise ValueError("no checkpoint to start from")
    rounds = upto - saved["round"]
    if not program.deterministic:
        again = run(g, program, store=store, resume=True, stop_after=upto, placement=placement)
        return again.vertices, {"rounds": rounds, "vertices": again.stats[-1]["vertices"], "resent": sum(s["sent"] for s in again.stats[-rounds - 1 : -1]), "replayed": 0}
    seen = {a["round"]: {k: v for k, v in a.items() if k != "round"} for a in aggregates}
    numbers = [placement.number_of(p) for p in lost]
    resent = replayed = 0
    with round_settings(spark, placement.parts):
        _, home = place(g, placement)
        if (kept := store.load_edges(spark, saved)) is not None:
            home.edges.unpersist()
            home = home.in_place(kept, home.edges.storageLevel)
        keys = home.keys
        mine = Placed(home.edges.where(F.col("part").isin(numbers)), home.num_parts, placement)
        state = reliable(home.rows(store.load(spark, saved)).where(F.col("part").isin(numbers)).sortWithinPartitions(*keys))
        vertices = state.count()
        ctx = Ctx(saved["round"], saved["vertices"], saved["edges"], saved["agg"], saved["phase"])
        names = list(program.initial(ctx))
        while ctx.round < upto:
            ctx.round += 1
            if program.master is not None:
                program.master(ctx)
            ours = reliable(messages(state, mine, program, ctx))
            inside = ours.where(F.col("to_part").isin(numbers))
            others = reliable(log.read(spark, ctx.round, numbers).where(F.col("to_part").isin(numbers)).select(*ours.columns))
            resent, replayed = resent + ours.count(), replayed + others.count()
            inbox = combined(inside.unionByName(others).repartition(home.num_parts, "part"), program, home)
            old, state = state, reliable(advance(state, inbox, program, ctx, names, keys))
            for df in (old, ours, others):
                forget(df)
            ctx.agg = seen[ctx.round]
        home.edges.unpersist()
        return state.select("id", "out_degree", *names), {"rounds": rounds, "vertices": vertices, "resent": resent, "replayed": replayed}
