"""What a run costs, and how good its result is."""

from __future__ import annotations

import math
from time import perf_counter

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .model import PropertyGraph, out_degrees


def timed(f, *args, **kw):
    t = perf_counter()
    out = f(*args, **kw)
    return out, perf_counter() - t


def part_of(c, n: int):
    """A placement that any engine can recompute: 32 bits of the id's MD5, modulo n."""
    col = F.col(c) if isinstance(c, str) else c
    return F.pmod(F.conv(F.substring(F.md5(col.cast("string").cast("binary")), 1, 8), 16, 10).cast("long"), F.lit(n))


def combiner_ratio(g: PropertyGraph, n: int = 8) -> DataFrame:
    """Messages sent over messages shipped, if all edges carry one and each of n senders combines by target."""
    e = g.edges.select(part_of("src", n).alias("p"), "dst")
    shipped = e.groupBy("p", "dst").agg(F.count(F.lit(1)).alias("c"))
    return shipped.agg(F.sum("c").cast("long").alias("sent"), F.count(F.lit(1)).alias("shipped")).select("sent", "shipped", F.round(F.col("sent") / F.col("shipped"), 6).alias("ratio"))


def cut_share(g: PropertyGraph, src_part, dst_part) -> DataFrame:
    e = g.edges.select((src_part != dst_part).cast("long").alias("cut"))
    return e.agg(F.count(F.lit(1)).alias("edges"), F.sum("cut").cast("long").alias("cut"))


def skew(g: PropertyGraph, n: int = 8) -> DataFrame:
    """Largest over mean number of edges in a partition."""
    by = g.edges.groupBy(part_of("src", n).alias("p")).agg(F.count(F.lit(1)).alias("c"))
    return by.agg(F.max("c").alias("most"), F.sum("c").cast("long").alias("edges")).select("most", "edges", F.round(F.col("most") * n / F.col("edges"), 6).alias("skew"))


def degree_histogram(g: PropertyGraph) -> DataFrame:
    """Vertices by out-degree class: 0, or 1 + floor(log2 d)."""
    bucket = F.when(F.col("out_degree") == 0, 0).otherwise(1 + F.floor(F.log2(F.col("out_degree").cast("double") + 1e-9))).cast("long")
    return out_degrees(g).groupBy(bucket.alias("class")).agg(F.count(F.lit(1)).alias("vertices"))


def graph_profile(g: PropertyGraph) -> DataFrame:
    d = out_degrees(g)
    return d.agg(F.count(F.lit(1)).alias("vertices"), F.sum("out_degree").cast("long").alias("edges"), F.min("out_degree").alias("least"), F.max("out_degree").alias("most"), F.round(F.avg("out_degree"), 6).alias("mean"))


def degree_check(g: PropertyGraph, mu: float, sigma: float) -> DataFrame:
    """Mean out-degree of a generated graph beside the theory's exp(mu + sigma^2 / 2)."""
    return graph_profile(g).select("vertices", "edges", "most", "mean", F.round(F.lit(math.exp(mu + sigma * sigma / 2)), 6).alias("theory"))


def verify_sssp(g: PropertyGraph, dist: DataFrame, source, weight: str = "w") -> DataFrame:
    """Edges that a distance violates, and reached vertices (other than the source) without a tight edge; both must be 0."""
    a = dist.select(F.col("id").alias("src"), F.col("dist").alias("da"))
    b = dist.select(F.col("id").alias("dst"), F.col("dist").alias("db"))
    e = g.edges.select("src", "dst", (F.col(weight) if weight in g.edges.columns else F.lit(1)).alias("w")).join(a.where("da IS NOT NULL"), "src").join(b, "dst")
    broken = e.where("db IS NULL OR db > da + w").agg(F.count(F.lit(1)).alias("violated"))
    tight = e.where("db = da + w").select(F.col("dst").alias("id")).distinct()
    loose = dist.where("dist IS NOT NULL").where(F.col("id") != F.lit(source)).join(tight, "id", "left_anti").agg(F.count(F.lit(1)).alias("unsupported"))
    return broken.crossJoin(loose)


def rank_error(a: DataFrame, b: DataFrame) -> DataFrame:
    d = F.abs(F.col("rank") - F.col("other"))
    return a.join(b.withColumnRenamed("rank", "other"), "id").agg(F.sum(d).alias("l1"), F.max(d).alias("most"), F.sum("rank").alias("mass"))


def loglog_fit(sizes: list[float], seconds: list[float]) -> tuple[float, float]:
    """Slope and R squared of time against size on logarithmic scales."""
    x, y = [math.log(s) for s in sizes], [math.log(s) for s in seconds]
    mx, my = sum(x) / len(x), sum(y) / len(y)
    sxy = sum((a - mx) * (b - my) for a, b in zip(x, y))
    sxx, syy = sum((a - mx) ** 2 for a in x), sum((b - my) ** 2 for b in y)
    return sxy / sxx, sxy * sxy / (sxx * syy) if syy else 1.0


def check_scores(g: PropertyGraph, found: DataFrame, factor: float) -> DataFrame:
    """Largest difference between semi-cluster scores and their recomputation from the edges."""
    from .algos.clusters import semi_cluster_score

    c = found.select("members", "score").distinct().withColumn("c", F.xxhash64("members"))
    m = c.select("c", "members", F.explode("members").alias("src"))
    e = m.join(g.edges.select("src", "dst", F.col("w").cast("double").alias("w")), "src").withColumn("in", F.array_contains("members", F.col("dst")))
    sums = e.groupBy("c").agg((F.sum(F.when(F.col("in"), F.col("w")).otherwise(0.0)) / 2).alias("inner"), F.sum(F.when(~F.col("in"), F.col("w")).otherwise(0.0)).alias("boundary"))
    again = semi_cluster_score(F.coalesce("inner", F.lit(0.0)), F.coalesce("boundary", F.lit(0.0)), F.size("members"), factor)
    return c.join(sums, "c", "left").select(F.abs(F.col("score") - again).alias("d")).agg(F.count(F.lit(1)).alias("clusters"), F.max("d").alias("error"))


def graph_checks(g: PropertyGraph) -> DataFrame:
    """(check, found) of what algorithms may ask of a graph: edges without their reverse, loops, further parallel edges, edges without a source or a target vertex, vertices with edges both in and out (a bipartite graph of lefts and rights has none)."""
    e, ids = g.edges.select("src", "dst"), g.vertices.select("id")
    n = lambda df, what: df.agg(F.count(F.lit(1)).alias("found")).select(F.lit(what).alias("check"), "found")
    back = e.select(F.col("dst").alias("src"), F.col("src").alias("dst"))
    both = e.select(F.col("src").alias("id")).distinct().join(e.select(F.col("dst").alias("id")), "id", "left_semi")
    parts = [
        n(e.join(back, ["src", "dst"], "left_anti"), "one way"), n(e.where("src = dst"), "loops"),
        e.groupBy("src", "dst").count().agg(F.coalesce(F.sum(F.col("count") - 1), F.lit(0)).alias("found")).select(F.lit("parallel").alias("check"), "found"),
        n(e.join(ids.withColumnRenamed("id", "src"), "src", "left_anti"), "no source"), n(e.join(ids.withColumnRenamed("id", "dst"), "dst", "left_anti"), "no target"), n(both, "both sides"),
    ]
    out = parts[0]
    for p in parts[1:]:
        out = out.union(p)
    return out.select("check", F.col("found").cast("long").alias("found"))


def strongly_connected(g: PropertyGraph) -> bool:
    """Whether every vertex reaches every other: one of them reaches all, along the edges and against them."""
    from .algos.programs import sssp
    from .model import reverse

    first = g.vertices.agg(F.min("id")).first()[0]
    return first is None or all(sssp(x, first, None).where("dist IS NULL").limit(1).count() == 0 for x in (g, reverse(g)))
