"""Relaxed barriers: several relaxations within a partition between two exchanges, for programs whose values only fall."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..engine.placement import Placement, hashed
from ..engine.runner import place
from ..model import PropertyGraph
from ..session import forget, reliable, round_settings


def relaxed_sssp(g: PropertyGraph, source, weight: str | None = "w", placement: Placement | None = None, sweeps: int = 2, max_rounds: int = 100_000) -> tuple[DataFrame, int]:
    """((id, dist), exchanges): shortest paths; messages to the sender's own partition are read `sweeps` times before others are sent.

    The sweeps need no exchange, as rows and edges of a part lie together; a round is still one plan and one exchange.
    """
    placement = placement or hashed(g.num_parts)
    spark = g.vertices.sparkSession
    kind = dict(g.edges.dtypes)[weight] if weight else "bigint"
    step = F.col(weight) if weight else F.lit(1).cast("long")
    with round_settings(spark, placement.parts):
        vertices, home = place(g, placement)
        own = home.edges.where("part = to_part")
        begin = F.when(F.col("id") == F.lit(source), F.lit(0)).cast(kind)
        state = reliable(vertices.select("part", "id", begin.alias("dist"), begin.isNotNull().alias("news")))
        rounds = 0
        while rounds < max_rounds:
            rounds += 1
            now = state.withColumn("changed", F.col("news"))
            for _ in range(sweeps):
                inside = now.where("news").join(own, ["part", "id"]).select("part", F.col("dst").alias("id"), (F.col("dist") + step).cast(kind).alias("m")).groupBy("part", "id").agg(F.min("m").alias("m"))
                better = F.col("m").isNotNull() & (F.col("dist").isNull() | (F.col("m") < F.col("dist")))
                now = now.join(inside, ["part", "id"], "left").select("part", "id", F.when(better, F.col("m")).otherwise(F.col("dist")).alias("dist"), better.alias("news"), (F.col("changed") | better).alias("changed"))
            now = reliable(now)
            sent = now.where("changed").join(home.edges, ["part", "id"]).groupBy("part", "to_part", "dst").agg(F.min((F.col("dist") + step).cast(kind)).alias("m"))
            inbox = sent.repartition(home.num_parts, "to_part").groupBy(F.col("to_part").alias("part"), F.col("dst").alias("id")).agg(F.min("m").alias("m"))
            better = F.col("m").isNotNull() & (F.col("dist").isNull() | (F.col("m") < F.col("dist")))
            after = reliable(now.drop("news", "changed").join(inbox, ["part", "id"], "left").select("part", "id", F.when(better, F.col("m")).otherwise(F.col("dist")).alias("dist"), better.alias("news")))
            for df in (state, now):
                forget(df)
            state = after
            if not state.where("news").limit(1).count():
                break
        home.edges.unpersist()
        return state.select("id", "dist"), rounds
