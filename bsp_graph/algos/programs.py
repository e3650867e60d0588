"""Algorithms as declarative vertex programs."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..engine.packed import Packed, in_blocks, numbered
from ..engine.program import Agg, Ctx, VertexProgram
from ..engine.runner import RunResult, run
from ..model import PropertyGraph
from ..session import forget, reliable, round_settings


def _weight(g: PropertyGraph, weight: str | None, validate: bool = True) -> Column:
    """The weight of an edge; a negative one on the way of a search stops it, as the search might have no end."""
    if not weight:
        return F.lit(1).cast("long")
    w = F.col(weight)
    return F.when(w < 0, F.raise_error(F.lit("negative weight"))).otherwise(w) if validate else w


def _weight_type(g: PropertyGraph, weight: str | None) -> str:
    return dict(g.edges.dtypes)[weight] if weight else "bigint"


def flood(g: PropertyGraph, column: str = "value", largest: bool = True, **options) -> RunResult:
    """Every vertex learns the extreme value among the vertices that reach it; only changes are relayed."""
    better = (lambda m, v: m > v) if largest else (lambda m, v: m < v)

    def compute(ctx: Ctx):
        if ctx.round == 0:
            return {"send": F.lit(True)}
        news = F.col("got") & (F.col("best").isNull() | better(F.col("msg"), F.col("best")))
        return {"best": F.when(news, F.col("msg")).otherwise(F.col("best")), "send": news}

    kind = dict(g.vertices.dtypes)[column]
    p = VertexProgram(lambda ctx: {"best": F.col(column)}, compute, lambda ctx: F.col("best"), "max" if largest else "min", default=lambda ctx: {"best": F.lit(None).cast(kind)})
    return run(g, p, **options)


def max_value(g: PropertyGraph, column: str = "value", **options) -> DataFrame:
    return flood(g, column, True, **options).vertices.select("id", F.col("best").alias("value"))


def components(g: PropertyGraph, **options) -> DataFrame:
    """(id, component): the least id of the component; edges must go both ways."""
    named = PropertyGraph(g.vertices.select("id", F.col("id").alias("own")), g.edges, g.num_parts)
    return flood(named, "own", False, **options).vertices.select("id", F.col("best").alias("component"))


def elect(g: PropertyGraph, kind: str = "min") -> int:
    """An aggregator over all ids chooses one vertex, known to all in the next round."""
    p = VertexProgram(lambda ctx: {"own": F.col("id")}, lambda ctx: {}, lambda ctx: F.lit(0), "min", {"chosen": Agg(kind, "own")})
    return run(g, p, max_rounds=0).aggregates[0]["chosen"]


def sssp_run(g: PropertyGraph, source, weight: str | None = "w", at_sender: bool = True, sources: Column | list | None = None, validate: bool = True, **options) -> RunResult:
    """`sources`: several ids, or a condition on the vertices; distances are then those from the nearest. `validate`: a negative weight on the way raises."""
    kind = _weight_type(g, weight)
    begin = sources if isinstance(sources, Column) else F.col("id").isin(*(sources or [source]))

    def compute(ctx: Ctx):
        if ctx.round == 0:
            return {"send": F.col("dist").isNotNull()}
        news = F.col("got") & (F.col("dist").isNull() | (F.col("msg") < F.col("dist")))
        return {"dist": F.when(news, F.col("msg")).otherwise(F.col("dist")), "send": news}

    p = VertexProgram(
        lambda ctx: {"dist": F.when(begin, F.lit(0)).cast(kind)}, compute, lambda ctx: (F.col("dist") + _weight(g, weight, validate)).cast(kind), "min",
        {"improved": lambda ran: F.count_if("send")},
    )
    return run(g, p, at_sender=at_sender, **options)


def sssp(g: PropertyGraph, source, weight: str | None = "w", **options) -> DataFrame:
    """(id, dist); null where unreachable. Weights must not be negative."""
    return sssp_run(g, source, weight, **options).vertices.select("id", "dist")


def multi_source(g: PropertyGraph, sources: list | DataFrame, weight: str | None = "w", max_rounds: int = 100_000) -> DataFrame:
    """(source, id, dist) of several searches at once; only reached pairs are held, and all searches read one table of edges."""
    spark = g.vertices.sparkSession
    kind = _weight_type(g, weight)
    with round_settings(spark, g.num_parts):
        edges = g.edges.select(F.col("src").alias("id"), "dst", _weight(g, weight).alias("w")).repartition(g.num_parts, "id").sortWithinPartitions("id").persist()
        known = dict(g.vertices.dtypes)["id"]
        begin = (sources if isinstance(sources, DataFrame) else spark.createDataFrame([(x,) for x in sources], f"id {known}")).distinct().join(g.vertices.select("id"), "id", "left_semi")
        found = reliable(begin.select("id", F.col("id").alias("source"), F.lit(0).cast(kind).alias("dist")))
        news = found
        for _ in range(max_rounds):
            offers = news.join(edges, "id").select(F.col("dst").alias("id"), "source", (F.col("dist") + F.col("w")).cast(kind).alias("offer"))
            best = offers.groupBy("id", "source").agg(F.min("offer").alias("offer")).join(g.vertices.select("id"), "id", "left_semi")
            better = reliable(best.join(found, ["id", "source"], "left").where("dist IS NULL OR offer < dist").select("id", "source", F.col("offer").alias("dist")))
            if not better.limit(1).count():
                break
            old, last = found, news
            found = reliable(found.unionByName(better).groupBy("id", "source").agg(F.min("dist").alias("dist")))
            news = better
            for df in {id(x): x for x in (old, last)}.values():
                forget(df)
        edges.unpersist()
        return found.select("source", "id", "dist")


#: Edges times sources that a task of all pairs has about.
PAIRS_A_BLOCK = 50_000_000


def all_pairs(g: PropertyGraph, weight: str | None = "w") -> DataFrame:
    """(source, id, dist) from every vertex to those it reaches.

    A task has a block of sources and all edges (16 bytes each): distances are as many as the square of the vertices, so
    they are made source by source and not held. Ids that are no numbers are searched from by `multi_source`.
    """
    spark, kind, known = g.vertices.sparkSession, _weight_type(g, weight), dict(g.vertices.dtypes)["id"]
    if known not in ("bigint", "int") or kind not in ("bigint", "int", "double"):
        return multi_source(g, g.vertices.select("id").where("id IS NOT NULL"), weight)
    ids, n = numbered(g.vertices)
    a, b = ids.select(F.col("id").alias("src"), F.col("k").alias("a")), ids.select(F.col("id").alias("dst"), F.col("k").alias("b"))
    best = g.edges.select("src", "dst", _weight(g, weight).cast(kind).alias("w")).where("w IS NOT NULL").groupBy("src", "dst").agg(F.min("w").alias("w"))
    edges = Packed("edges", best.join(a, "src").join(b, "dst").select("a", "b", "w"))
    blocks = max(1, min(n, max(spark.sparkContext.defaultParallelism, -(-n * g.edges.count() // PAIRS_A_BLOCK))))

    def work(block: int, read: dict):
        e, named = read["edges"], np.empty(n, np.int64)
        named[read["ids"]["k"]] = read["ids"]["id"]
        order = np.argsort(e["a"], kind="stable")
        to, w, starts = e["b"][order], e["w"][order], np.searchsorted(e["a"][order], np.arange(n + 1))
        far = np.inf if w.dtype.kind == "f" else np.iinfo(w.dtype).max
        for source in range(n * block // blocks, n * (block + 1) // blocks):
            dist = np.full(n, far, w.dtype)
            dist[source] = 0
            news = np.array([source])
            while len(news):
                size = starts[news + 1] - starts[news]
                at = np.repeat(starts[news] - np.cumsum(size) + size, size) + np.arange(size.sum())
                offer, end = np.repeat(dist[news], size) + w[at], to[at]
                better = offer < dist[end]
                end, offer = end[better], offer[better]
                np.minimum.at(dist, end, offer)
                changed = np.zeros(n, bool)
                changed[end] = True
                news = np.nonzero(changed)[0]
            reached = np.nonzero(dist < far)[0]
            yield [np.full(len(reached), named[source]), named[reached], dist[reached]]

    return in_blocks(spark, blocks, [edges, Packed("ids", ids.select("k", "id"))], work, f"source {known}, id {known}, dist {kind}")


def sssp_tree(g: PropertyGraph, source, weight: str | None = "w", target=None, **options) -> RunResult:
    """dist and parent (the least among equals). With a target, vertices not better than the best way to it stay still."""
    kind = _weight_type(g, weight)

    def compute(ctx: Ctx):
        if ctx.round == 0:
            return {"send": F.col("dist").isNotNull()}
        m = F.col("msg")
        news = F.col("got") & (F.col("dist").isNull() | (m["d"] < F.col("dist")))
        tie = F.col("got") & (m["d"] == F.col("dist")) & (m["p"] < F.col("parent"))
        best = ctx.agg.get("best") if target is not None else None
        go = news & (m["d"] < F.lit(best)) if best is not None else news
        take = (go | tie) if best is not None else (news | tie)
        return {"dist": F.when(go, m["d"]).otherwise(F.col("dist")), "parent": F.when(take, m["p"]).otherwise(F.col("parent")), "send": go}

    p = VertexProgram(
        lambda ctx: {"dist": F.when(F.col("id") == F.lit(source), F.lit(0)).cast(kind), "parent": F.lit(None).cast("long")}, compute,
        lambda ctx: F.struct((F.col("dist") + _weight(g, weight)).cast(kind).alias("d"), F.col("id").alias("p")), "min",
        {"best": lambda ran: F.min(F.when(F.col("id") == F.lit(target), F.col("dist")))} if target is not None else {},
        {"best": "min"} if target is not None else {},
    )
    return run(g, p, **options)


def st_path(g: PropertyGraph, source, target, weight: str | None = "w") -> tuple[DataFrame, int]:
    """((seq, id, dist) of a shortest way, vertices visited).

    The way is walked back by doubling: with the ancestors 1, 2, 4 ... steps up, each pass over the tree doubles what is known of it.
    """
    found = reliable(sssp_tree(g, source, weight, target).vertices.where("dist IS NOT NULL").select("id", "dist", "parent"))
    visited = found.count()
    way = found.where(F.col("id") == F.lit(target)).select("id")
    up = found.where("parent IS NOT NULL").select("id", F.col("parent").alias("up"))
    n = way.count()
    while n:
        way = reliable(way.union(way.join(up, "id").select("up")).distinct())
        if (more := way.count()) == n:
            break
        n = more
        up = reliable(up.join(up.select(F.col("id").alias("up"), F.col("up").alias("further")), "up").select("id", F.col("further").alias("up")))
    rows = found.join(way, "id")
    return rows.select((F.row_number().over(Window.orderBy("dist", F.col("id") != F.lit(source))) - 1).cast("long").alias("seq"), "id", "dist"), visited


def pagerank_program(rounds: int | None = 30, damping: float = 0.85, tol: float | None = None, norm: str = "l1", dangling: str = "lose") -> VertexProgram:
    def compute(ctx: Ctx):
        last = rounds is not None and tol is None and ctx.round >= rounds
        if ctx.round == 0:
            return {"send": F.lit(True), "halt": F.lit(False)}
        lost = damping * (ctx.agg.get("loose") or 0.0) / ctx.num_vertices if dangling == "spread" else 0.0
        rank = F.lit((1 - damping) / ctx.num_vertices + lost) + damping * F.coalesce("msg", F.lit(0.0))
        return {"rank": rank, "delta": F.abs(rank - F.col("rank")), "send": F.lit(not last), "halt": F.lit(last)}

    return VertexProgram(
        lambda ctx: {"rank": F.lit(1.0 / max(1, ctx.num_vertices)), "delta": F.lit(None).cast("double")}, compute, lambda ctx: F.col("rank") / F.col("out_degree"), "sum",
        {"change": Agg("sum" if norm == "l1" else "max", "delta"), "loose": Agg("sum", F.when(F.col("out_degree") == 0, F.col("rank")))},
        stop=(lambda ctx: ctx.agg.get("change") is not None and ctx.agg["change"] < tol) if tol is not None else None,
    )


def pagerank_run(g: PropertyGraph, rounds: int | None = 30, damping: float = 0.85, tol: float | None = None, norm: str = "l1", dangling: str = "lose", max_rounds: int = 200, **options) -> RunResult:
    p = pagerank_program(rounds, damping, tol, norm, dangling)
    return run(g, p, max_rounds=max_rounds if tol is not None else rounds, **options)


def pagerank(g: PropertyGraph, **options) -> DataFrame:
    return pagerank_run(g, **options).vertices.select("id", "rank")


def delta_run(g: PropertyGraph, source, delta: float, weight: str = "w", **options) -> RunResult:
    """Buckets of width delta: an aggregator finds the least bucket with work, its light edges go first, heavy ones once."""
    kind = _weight_type(g, weight)
    bucket = lambda d: F.floor(d / F.lit(float(delta))).cast("long")

    def compute(ctx: Ctx):
        news = F.col("got") & (F.col("dist").isNull() | (F.col("msg") < F.col("dist"))) if ctx.round else F.lit(False)
        dist = F.when(news, F.col("msg")).otherwise(F.col("dist")) if ctx.round else F.col("dist")
        light = (news | F.col("light")) if ctx.round else F.col("light")
        low, high = ctx.agg.get("light"), ctx.agg.get("heavy")
        if low is not None and (high is None or low <= high):
            go, heavy_phase = light & (bucket(dist) == low), False
        elif high is not None:
            go, heavy_phase = F.col("heavy") & ~light & (bucket(dist) == high), True
        else:
            go, heavy_phase = F.lit(False), False
        new_light = light & ~go if not heavy_phase else light
        new_heavy = (F.col("heavy") | go) if not heavy_phase else (F.col("heavy") & ~go)
        return {"dist": dist, "light": new_light, "heavy": new_heavy, "by_heavy": F.lit(heavy_phase), "send": go, "halt": ~(new_light | new_heavy)}

    p = VertexProgram(
        lambda ctx: {"dist": F.when(F.col("id") == F.lit(source), F.lit(0)).cast(kind), "light": F.col("id") == F.lit(source), "heavy": F.lit(False), "by_heavy": F.lit(False)},
        compute, lambda ctx: (F.col("dist") + F.col(weight)).cast(kind), "min",
        {"light": lambda ran: F.min(F.when(F.col("light"), bucket(F.col("dist")))), "heavy": lambda ran: F.min(F.when(F.col("heavy"), bucket(F.col("dist"))))},  # work that waits, whoever ran
        edge_filter=lambda ctx: F.when(F.col("by_heavy"), F.col(weight) > delta).otherwise(F.col(weight) <= delta),
    )
    return run(g, p, **options)


def delta_stepping(g: PropertyGraph, source, delta: float, weight: str = "w", **options) -> DataFrame:
    return delta_run(g, source, delta, weight, **options).vertices.select("id", "dist")


def dense_sum(g: PropertyGraph, column: str = "value") -> tuple[DataFrame, list[dict]]:
    """Every vertex learns the sum over all, by one aggregator instead of a message a pair."""
    p = VertexProgram(
        lambda ctx: {"value": F.col(column), "everyone": F.lit(None).cast(dict(g.vertices.dtypes)[column])},
        lambda ctx: {"halt": F.lit(ctx.round > 0)} | ({"everyone": F.lit(ctx.agg.get("all"))} if ctx.round else {}),
        lambda ctx: F.lit(0), "min", {"all": Agg("sum", "value")},
    )
    r = run(g, p)
    return r.vertices.select("id", "everyone"), r.stats


def dense_messages(g: PropertyGraph, column: str = "value") -> RunResult:
    """The same by a message a pair, to ids that are implied and not stored as edges; ids are 0 to n - 1."""
    def compute(ctx: Ctx):
        return {"send": F.lit(True)} if ctx.round == 0 else {"everyone": F.col("msg")}

    kind = dict(g.vertices.dtypes)[column]
    p = VertexProgram(
        lambda ctx: {"value": F.col(column), "everyone": F.lit(None).cast(kind)}, compute, lambda ctx: F.col("value"), lambda m: F.sum(m).cast(kind), along=False,
        send_to=lambda ctx: F.transform(F.sequence(F.lit(0), F.lit(ctx.num_vertices - 1)), lambda i: F.struct(i.cast("long").alias("dst"), F.col("value").alias("m"))),
    )
    return run(g, p)
