"""Graphs built from the given tables."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .model import PropertyGraph, from_edges, symmetrize
from .session import reliable

#: Events of one bucket of time that one task pairs with those before them.
EVENTS_A_PIECE = 5_000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def parts_of(spark: SparkSession, a_core: int = 1) -> int:
    """Partitions of the loop: `a_core` a core, at most three for each shuffle partition of the session."""
    return max(1, min(a_core * spark.sparkContext.defaultParallelism, 3 * int(spark.conf.get("spark.sql.shuffle.partitions"))))


def heap_tree(ids: DataFrame, n: int, parts: int = 0) -> PropertyGraph:
    """Binary tree over dense ids 0..n-1: k leads to 2k+1 and 2k+2."""
    v = ids.select(F.col(ids.columns[0]).cast("long").alias("id"))
    e = v.select(F.col("id").alias("src"), F.explode(F.array(2 * F.col("id") + 1, 2 * F.col("id") + 2)).alias("dst")).where(F.col("dst") < n)
    return PropertyGraph(v, e.withColumn("w", F.lit(1).cast("long")), parts)


_DENSE = {"orders": "o_orderkey", "supplier": "s_suppkey", "customer": "c_custkey", "part": "p_partkey"}


def order_tree(spark: SparkSession, sf_dir: str, name: str = "orders") -> PropertyGraph:
    if name == "lineitem":
        n = table(spark, sf_dir, name).count()
        return heap_tree(spark.range(n), n, parts_of(spark))
    ids = table(spark, sf_dir, name).select(_DENSE[name])
    return heap_tree(ids, ids.count(), parts_of(spark))


def hash_unit(text: Column, piece: int = 0) -> Column:
    """A number in (0, 1) from 32 bits of the MD5 of a text; the same in any engine."""
    return (F.conv(F.substring(F.md5(text.cast("binary")), 1 + 8 * piece, 8), 16, 10).cast("double") + 0.5) / float(1 << 32)


def lognormal_degree(key: Column, mu: float, sigma: float, seed: int = 42) -> Column:
    """Out-degree floor(exp(mu + sigma z)), z standard normal by Box and Muller."""
    text = F.concat(F.lit(f"{seed}:"), key.cast("string"))
    z = F.sqrt(-2 * F.log(hash_unit(text))) * F.cos(2 * F.lit(3.141592653589793) * hash_unit(text, 1))
    return F.floor(F.exp(mu + sigma * z)).cast("long")


def lognormal_graph(spark: SparkSession, sf_dir: str, name: str = "customer", mu: float = 1.0, sigma: float = 1.0, seed: int = 42) -> PropertyGraph:
    ids = table(spark, sf_dir, name).select(F.col(_DENSE[name]).cast("long").alias("id"))
    n = ids.count()
    # a row becomes many edges, so that a file of few tasks is dealt first
    d = ids.repartition(4 * parts_of(spark)).withColumn("d", lognormal_degree(F.col("id"), mu, sigma, seed)).where("d > 0")
    j = d.select(F.col("id").alias("src"), F.explode(F.sequence(F.lit(1).cast("long"), F.col("d"))).alias("j"))
    text = F.concat(F.lit(f"{seed}:"), F.col("src").cast("string"), F.lit(":"), F.col("j").cast("string"))
    dst = F.pmod(F.conv(F.substring(F.md5(text.cast("binary")), 1, 8), 16, 10).cast("long"), F.lit(n))
    return PropertyGraph(ids, j.select("src", dst.alias("dst"), F.lit(1).cast("long").alias("w")), parts_of(spark))


def user_flow(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    """User of an event to user of the next event; weight is the number of times.

    Events are dealt by ranges of time, so a busy day is many tasks. A task pairs its own neighbours and leaves its first
    and last user, of which the driver joins neighbouring ones: two rows a task.
    """
    e = table(spark, sf_dir, "events").select("ts", "event_id", "user_id")
    order = F.col("ts").asc_nulls_last(), F.col("event_id").asc_nulls_last()
    dealt = e.repartitionByRange(*order).sortWithinPartitions(*order).select(F.col("user_id").cast("long").alias("user"), F.spark_partition_id().alias("part"))
    schema = pa.schema([("src", pa.int64()), ("dst", pa.int64()), ("part", pa.int32())])

    def neighbours(batches):
        first = last = part = None
        for b in batches:
            if not b.num_rows:
                continue
            users, part = b.column(0), b.column(1)[0].as_py()
            before = pa.concat_arrays([pa.array([last], pa.int64()), users.slice(0, len(users) - 1)])
            skip = 1 if first is None else 0
            first = users[0].as_py() if first is None else first
            last = users[len(users) - 1].as_py()
            n = len(users) - skip
            yield pa.RecordBatch.from_arrays([before.slice(skip), users.slice(skip), pa.nulls(n, pa.int32())], schema=schema)
        if first is not None:
            yield pa.RecordBatch.from_arrays([pa.array([first], pa.int64()), pa.array([last], pa.int64()), pa.array([part], pa.int32())], schema=schema)

    found = reliable(dealt.mapInArrow(neighbours, "src long, dst long, part int"))
    ends = sorted(found.where("part IS NOT NULL").collect(), key=lambda r: r["part"])
    across = spark.createDataFrame([(a["dst"], b["src"]) for a, b in zip(ends, ends[1:])], "src long, dst long")
    pairs = found.where("part IS NULL").select("src", "dst").union(across).where("src != dst").groupBy("src", "dst").agg(F.count(F.lit(1)).alias("w"))
    return PropertyGraph(e.select(F.col("user_id").alias("id")).distinct(), pairs, parts_of(spark))


def customer_supplier(spark: SparkSession, sf_dir: str, least: int = 3) -> PropertyGraph:
    """Bipartite: customers 2k, suppliers 2k+1; weight is the number of lines, at least `least`."""
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey").join(table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey"), "l_orderkey")
    e = lines.groupBy((2 * F.col("o_custkey")).alias("src"), (2 * F.col("l_suppkey") + 1).alias("dst")).agg(F.count(F.lit(1)).alias("w")).where(F.col("w") >= least)
    return from_edges(e, parts_of(spark))


def part_supplier(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    e = table(spark, sf_dir, "lineitem").select((2 * F.col("l_partkey")).alias("src"), (2 * F.col("l_suppkey") + 1).alias("dst")).distinct()
    return from_edges(e.withColumn("w", F.lit(1).cast("long")), parts_of(spark))


def _doc_lines(docs: DataFrame) -> DataFrame:
    """(doc_id, line) of the different lines of more than 20 characters; a line is its SHA-256, as lines can be long."""
    lines = docs.select("doc_id", F.explode(F.split("text", "\n")).alias("line")).select("doc_id", F.trim("line").alias("line")).where(F.length("line") > 20)
    return lines.select("doc_id", F.sha2("line", 256).alias("line")).distinct()


def doc_similarity(spark: SparkSession, sf_dir: str, most: int = 20) -> PropertyGraph:
    """Documents that share a line of more than 20 characters which 2 to `most` documents hold; weight is the shared lines.

    Lines are counted first, and only those within the bound are gathered. `doc_links` has no such bound.
    """
    docs = table(spark, sf_dir, "documents")
    lines = _doc_lines(docs)
    some = lines.groupBy("line").agg(F.count(F.lit(1)).alias("n")).where(F.col("n").between(2, most)).select("line")
    held = lines.join(some, "line", "left_semi").groupBy("line").agg(F.collect_list("doc_id").alias("ids"))
    pairs = held.select(F.explode("ids").alias("src"), "ids").select("src", F.explode("ids").alias("dst")).where("src < dst").groupBy("src", "dst").agg(F.count(F.lit(1)).alias("w"))
    return PropertyGraph(docs.select(F.col("doc_id").alias("id")), symmetrize(pairs), parts_of(spark))


def doc_links(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    """Documents linked to the least document with which they share a line of more than 20 characters, however many hold it.

    The components are those of all pairs that share a line; a line of n documents gives n - 1 links.
    """
    docs = table(spark, sf_dir, "documents")
    lines = _doc_lines(docs)
    least = lines.groupBy("line").agg(F.min("doc_id").alias("src"), F.count(F.lit(1)).alias("n")).where("n > 1").select("line", "src")
    pairs = lines.join(least, "line").where("doc_id != src").groupBy("src", F.col("doc_id").alias("dst")).agg(F.count(F.lit(1)).alias("w"))
    return PropertyGraph(docs.select(F.col("doc_id").alias("id")), symmetrize(pairs), parts_of(spark))


def vector_similarity(spark: SparkSession, sf_dir: str, least: float = 0.3, block: int = 2_000, digits: int = 9) -> PropertyGraph:
    """Vectors with a cosine above `least`, exactly: every pair of blocks of about `block` vectors is one product in one task.

    The work grows with the square of the vectors, spread evenly; a task holds two blocks, whatever their number.
    """
    e = table(spark, sf_dir, "embeddings").where("embedding IS NOT NULL").select(F.col("vec_id").cast("long").alias("id"), F.col("embedding").cast("array<double>").alias("x"))
    blocks = max(1, -(-e.count() // block))
    v = e.withColumn("b", F.pmod(F.xxhash64("id"), F.lit(blocks)).cast("int"))
    others = F.sequence(F.lit(0), F.lit(blocks - 1))
    dealt = v.select("id", "x", "b", F.explode(others).alias("o")).select("id", "x", "b", F.least("b", "o").alias("lo"), F.greatest("b", "o").alias("hi"))
    schema = pa.schema([("src", pa.int64()), ("dst", pa.int64()), ("w", pa.float64())])

    def product(key: tuple, t: pa.Table) -> pa.Table:
        import numpy as np

        ids, at = t.column("id").to_numpy(), t.column("b").to_numpy()
        x = np.array(t.column("x").to_pylist(), float).reshape(len(ids), -1)
        x /= np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-300)
        lo, hi = (np.nonzero(at == k.as_py())[0] for k in key)
        cosine = np.round(x[lo] @ x[hi].T, digits)
        i, j = np.nonzero(cosine > least)
        a, b, w = ids[lo[i]], ids[hi[j]], cosine[i, j]
        keep = a != b
        a, b, w = a[keep], b[keep], w[keep]
        if key[0].as_py() != key[1].as_py():  # one block with itself has both directions already
            a, b, w = np.concatenate([a, b]), np.concatenate([b, a]), np.concatenate([w, w])
        return pa.table([pa.array(a), pa.array(b), pa.array(w)], schema=schema)

    pairs = reliable(dealt.groupBy("lo", "hi").applyInArrow(product, "src long, dst long, w double"))
    return PropertyGraph(e.select("id"), pairs, parts_of(spark))


def page_links(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    """Page address to each target path; the targets are no pages."""
    p = table(spark, sf_dir, "pages")
    e = p.select(F.col("url").alias("src"), F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1)).alias("dst"))
    return PropertyGraph(p.select(F.col("url").alias("id")).distinct(), e, parts_of(spark))


def user_proximity(spark: SparkSession, sf_dir: str, seconds: int = 60) -> PropertyGraph:
    """Users with events within `seconds` of each other; weight is the number of such pairs of events."""
    e = table(spark, sf_dir, "events").select("user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"), F.xxhash64("event_id").alias("h"))
    width = seconds * 1_000_000
    bucket = F.floor(F.col("us") / width)
    # A busy bucket is dealt over pieces on one side and repeated for them on the other.
    busiest = e.groupBy(bucket.alias("b")).agg(F.count(F.lit(1)).alias("n")).agg(F.max("n")).first()[0] or 0
    pieces = max(1, -(-busiest // EVENTS_A_PIECE))
    a = e.select(F.col("user_id").alias("a"), F.col("us").alias("ta"), bucket.alias("b"), F.pmod("h", F.lit(pieces)).alias("piece"))
    b = e.select(F.col("user_id").alias("c"), F.col("us").alias("tb"), F.explode(F.array(bucket, bucket + 1)).alias("b"))
    b = b.withColumn("piece", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(pieces - 1).cast("long"))))
    # an event meets those before it in its own bucket and in the one before; equal times in either order count once
    near = a.join(b, ["b", "piece"]).where((F.col("tb") <= F.col("ta")) & (F.col("ta") - F.col("tb") <= width) & (F.col("a") != F.col("c")))
    near = near.where((F.col("tb") < F.col("ta")) | (F.col("a") < F.col("c")))
    pairs = near.groupBy(F.least("a", "c").alias("src"), F.greatest("a", "c").alias("dst")).agg(F.count(F.lit(1)).alias("w"))
    return PropertyGraph(e.select(F.col("user_id").alias("id")).distinct(), symmetrize(pairs), parts_of(spark))


def near_links(spark: SparkSession, sf_dir: str, seconds: int = 60) -> PropertyGraph:
    """Users of events that follow each other within `seconds`: the components are those of `user_proximity`.

    Of two events near in time all between them are near, too, so each event's link to the next one is enough: an edge an
    event at most, where all pairs grow with the square of the events a minute.
    """
    e = table(spark, sf_dir, "events").select(F.col("user_id").alias("user"), F.unix_micros(F.col("ts").cast("timestamp")).alias("us")).where("us IS NOT NULL AND user IS NOT NULL")
    # in order by ranges of time; the first and the last event of a range are joined on the driver, two rows a range
    dealt = reliable(e.repartitionByRange("us", "user").sortWithinPartitions("us", "user").withColumn("part", F.spark_partition_id()))
    w = Window.partitionBy("part").orderBy("us", "user")
    after = dealt.withColumn("next", F.lead("user").over(w)).withColumn("then", F.lead("us").over(w))
    width = F.lit(seconds * 1_000_000)
    inside = after.where(F.col("then") - F.col("us") <= width).select(F.col("user").alias("src"), F.col("next").alias("dst"))
    one = F.struct("us", "user")
    ends = sorted(dealt.groupBy("part").agg(F.min(one).alias("first"), F.max(one).alias("last")).collect(), key=lambda r: r["part"])
    across = [(a["last"]["user"], b["first"]["user"]) for a, b in zip(ends, ends[1:]) if b["first"]["us"] - a["last"]["us"] <= seconds * 1_000_000]
    pairs = inside.union(spark.createDataFrame(across, "src long, dst long")).groupBy("src", "dst").agg(F.count(F.lit(1)).alias("w"))
    return PropertyGraph(table(spark, sf_dir, "events").select(F.col("user_id").alias("id")).distinct(), symmetrize(pairs), parts_of(spark))


def dialogue_chain(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    c = table(spark, sf_dir, "conversations").select("conv_id", "turn").distinct()
    name = lambda t: F.concat_ws(":", F.col("conv_id").cast("string"), t.cast("string"))
    nxt = c.select("conv_id", (F.col("turn") - 1).alias("turn"))
    e = c.join(nxt, ["conv_id", "turn"]).select(name(F.col("turn")).alias("src"), name(F.col("turn") + 1).alias("dst"), F.lit(1).cast("long").alias("w"))
    return PropertyGraph(c.select(name(F.col("turn")).alias("id")), e, parts_of(spark))


def nation_trade(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    """Customer's nation to supplier's nation; weight is the revenue."""
    t = lambda n: table(spark, sf_dir, n)
    lines = t("lineitem").select("l_orderkey", "l_suppkey", (F.col("l_extendedprice") * (1 - F.col("l_discount"))).alias("v"))
    e = (
        lines.join(t("orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey"), "l_orderkey")
        .join(t("customer").select(F.col("c_custkey").alias("o_custkey"), F.col("c_nationkey").cast("long").alias("src")), "o_custkey")
        .join(t("supplier").select(F.col("s_suppkey").alias("l_suppkey"), F.col("s_nationkey").cast("long").alias("dst")), "l_suppkey")
        .groupBy("src", "dst").agg(F.sum("v").alias("w"))
    )
    return PropertyGraph(t("nation").select(F.col("n_nationkey").cast("long").alias("id"), F.col("n_regionkey").alias("region")), e, parts_of(spark))


def toy(spark: SparkSession, vertices: list[tuple], edges: list[tuple], value: str = "value", parts: int = 3) -> PropertyGraph:
    v = spark.createDataFrame(vertices, f"id long, {value} long" if len(vertices[0]) > 1 else "id long")
    return PropertyGraph(v, spark.createDataFrame(edges, "src long, dst long, w long" if edges and len(edges[0]) > 2 else "src long, dst long"), parts)
