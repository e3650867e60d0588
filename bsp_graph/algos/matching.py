"""Bipartite matchings: a vertex program of four phases, heaviest free edges, and an auction."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..engine.program import Agg, Ctx, VertexProgram
from ..engine.runner import RunResult, run
from ..model import PropertyGraph
from ..session import reliable


def chance(seed: int, cycle: int, *ids):
    """Random order from the seed, the cycle and the ids, whatever the partitioning."""
    return F.md5(F.concat_ws(":", F.lit(f"{seed}:{cycle}"), *[F.col(c).cast("string") for c in ids]).cast("binary"))


def matching_program(seed: int) -> VertexProgram:
    """Cycles of ask, grant, accept and record over edges that go both ways; `left` tells the sides, `mate` is the result.

    A free left vertex asks all its neighbours; a free right one grants one request at random and denies the others; a
    left vertex accepts one grant at random; its neighbour records it. Grants and denials go along the right vertex's
    edges as one message each, of which the combiner keeps the least, grants first: a left vertex that was only denied
    asks again next cycle, and one that gets no answer, as all its neighbours are taken, is done.
    """
    def chance_of(ctx: Ctx, a: str, b: str) -> Column:
        return chance(seed, ctx.round, a, b)

    def compute(ctx: Ctx):
        phase, left, free = ctx.round % 4, F.col("left"), F.col("mate").isNull()
        if phase == 0:  # ask
            again = left & free & (F.lit(True) if ctx.round == 0 else F.col("open"))
            return {"send": again, "open": F.lit(False), "pick": F.lit(None).cast("long")}
        if phase == 1:  # grant or deny
            right = ~left & free & F.col("got")
            return {"pick": F.when(right, F.col("msg.id")), "send": right}
        if phase == 2:  # accept
            answered = left & free & F.col("got")
            granted, denied = answered & ~F.col("msg.no"), answered & F.col("msg.no")
            return {"pick": F.when(granted, F.col("msg.id")), "mate": F.when(granted, F.col("msg.id")).otherwise(F.col("mate")), "open": F.coalesce(denied, F.lit(False)), "send": granted, "halt": ~F.coalesce(denied, F.lit(False))}
        recorded = ~left & F.col("got") & free  # record
        return {"mate": F.when(recorded, F.col("msg.id")).otherwise(F.col("mate")), "halt": ~(left & F.col("open"))}

    def message(ctx: Ctx):
        # sent in the phase before
        said = (ctx.round - 1) % 4
        no = F.col("pick") != F.col("dst") if said == 1 else F.lit(False)
        return F.struct(no.alias("no"), chance_of(ctx, "id", "dst").alias("order"), F.col("id").alias("id"))

    return VertexProgram(
        lambda ctx: {"left": F.col("left"), "mate": F.lit(None).cast("long"), "pick": F.lit(None).cast("long"), "open": F.lit(False)}, compute, message, "min",
        {"matched": Agg("count", F.when(F.col("left"), F.col("mate")))}, edge_filter=lambda ctx: F.col("pick") == F.col("dst") if (ctx.round - 1) % 4 == 2 else F.lit(True),
    )


def matching_run(g: PropertyGraph, seed: int = 1, **options) -> RunResult:
    """The program over edges src (left) to dst (right)."""
    e = g.edges.select("src", "dst").distinct()
    left = g.edges.select(F.col("src").alias("id"), F.lit(True).alias("left")).distinct()
    v = g.vertices.select("id").join(left, "id", "left").select("id", F.coalesce("left", F.lit(False)).alias("left"))
    return run(PropertyGraph(v, e.union(e.select("dst", "src")), g.num_parts), matching_program(seed), **options)


def bipartite_matching(g: PropertyGraph, seed: int = 1, **options) -> tuple[DataFrame, int]:
    """((left, right), cycles): a maximal matching of edges src (left) to dst (right)."""
    r = matching_run(g, seed, **options)
    return r.vertices.where("left AND mate IS NOT NULL").select(F.col("id").alias("left"), F.col("mate").alias("right")), -(-r.rounds // 4)


def heavy_matching(g: PropertyGraph, weight: str = "w") -> DataFrame:
    """(left, right, w): edges that are the heaviest free one at both ends, until none is left; at least half the best weight."""
    edges = reliable(g.edges.groupBy(F.col("src").alias("left"), F.col("dst").alias("right")).agg(F.max(weight).alias("w")))
    matched = None
    while edges.limit(1).count():
        order = F.struct(F.col("w"), (-F.col("left")).alias("l"), (-F.col("right")).alias("r"))
        at_left = edges.groupBy("left").agg(F.max(order).alias("o"))
        at_right = edges.groupBy("right").agg(F.max(order).alias("o2"))
        e = edges.withColumn("me", order)
        best = reliable(e.join(at_left, "left").join(at_right, "right").where("me = o AND me = o2").select("left", "right", "w"))
        matched = best if matched is None else matched.union(best)
        edges = reliable(edges.join(best.select("left"), "left", "left_anti").join(best.select("right"), "right", "left_anti").select("left", "right", "w"))
    return matched if matched is not None else edges


def auction_matching(g: PropertyGraph, eps: float | None = None, weight: str = "w", max_rounds: int = 10_000) -> DataFrame:
    """(left, right, w): weight within eps for each matched vertex of the largest; exact for whole weights if eps is below 1 / lefts.

    Every free left vertex bids for the right one of largest weight less price, raising the price by its margin over the
    second choice (or over staying free) and eps; a right vertex goes to the highest bid.
    """
    spark = g.vertices.sparkSession
    edges = reliable(g.edges.groupBy(F.col("src").alias("left"), F.col("dst").alias("right")).agg(F.max(weight).cast("double").alias("w")))
    lefts = edges.select("left").distinct().count()
    eps = eps or 1.0 / (lefts + 1)
    owners = spark.createDataFrame([], "right long, left long, price double")
    for _ in range(max_rounds):
        priced = edges.join(owners.select("right", "price"), "right", "left").withColumn("gain", F.col("w") - F.coalesce("price", F.lit(0.0)))
        free = priced.join(owners.select("left"), "left", "left_anti").where("gain > 0")
        # the best two of each left vertex: Spark's group limit keeps no more of them in a task
        place = F.row_number().over(Window.partitionBy("left").orderBy(F.desc("gain"), "right"))
        best = F.when(F.col("place") == 1, F.struct("right", "gain", F.coalesce("price", F.lit(0.0)).alias("price")))
        top = free.withColumn("place", place).where("place <= 2").groupBy("left").agg(F.max(best).alias("a"), F.max(F.when(F.col("place") == 2, F.col("gain"))).alias("b"))
        bids = top.select("left", "a.right", (F.col("a.price") + F.col("a.gain") - F.greatest(F.lit(0.0), F.coalesce("b", F.lit(0.0))) + eps).alias("bid"))
        won = reliable(bids.groupBy("right").agg(F.max_by("left", F.struct("bid", (-F.col("left")).alias("l"))).alias("left"), F.max("bid").alias("price")))
        if not won.limit(1).count():
            break
        owners = reliable(owners.join(won.select("right"), "right", "left_anti").select("right", "left", "price").unionByName(won))
    return owners.join(edges, ["left", "right"]).select("left", "right", "w")


def check_matching(g: PropertyGraph, matching: DataFrame) -> DataFrame:
    """One row: vertices matched twice, matched pairs that are no edge, edges with both ends free."""
    spark = g.vertices.sparkSession
    e = g.edges.select(F.col("src").alias("left"), F.col("dst").alias("right")).distinct()
    twice = lambda c: matching.groupBy(c).count().where("count > 1").agg(F.count(F.lit(1)).alias("n"))
    none = matching.select("left", "right").join(e, ["left", "right"], "left_anti").agg(F.count(F.lit(1)).alias("no_edge"))
    open_ = e.join(matching.select("left"), "left", "left_anti").join(matching.select("right"), "right", "left_anti").agg(F.count(F.lit(1)).alias("augmentable"))
    dup = twice("left").union(twice("right")).agg(F.sum("n").cast("long").alias("duplicates"))
    return dup.crossJoin(none).crossJoin(open_).select("duplicates", "no_edge", "augmentable")
