"""Graph algorithms as chained stages that pass the whole graph state through storage each round."""

from __future__ import annotations

import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from ..engine.bundles import FAR, ROWS_A_BATCH, Bundles, _batch, _edges_of, _read, _rows, _slots, _write
from ..engine.placement import Placement, dealt_to
from ..model import PropertyGraph
from ..session import round_settings, shared_folder


def _packed(g: PropertyGraph, first, weight: bool) -> DataFrame:
    w = F.col("w").cast("double") if weight and "w" in g.edges.columns else F.lit(1.0)
    out = g.edges.groupBy(F.col("src").alias("id")).agg(F.collect_list(F.struct("dst", w.alias("w"))).alias("out"))
    return g.vertices.select("id", first.alias("value")).join(out, "id", "left")


def _through_storage(df: DataFrame, folder: str, k: int) -> DataFrame:
    df.write.parquet(f"{folder}/{k}")
    return df.sparkSession.read.parquet(f"{folder}/{k}")


def _folder(spark: SparkSession) -> str:
    return f"{shared_folder(spark)}/chained-{uuid.uuid4().hex}"


def chained_sssp(g: PropertyGraph, source) -> tuple[DataFrame, int, int]:
    """((id, dist), rounds, values, edges and offers moved): every round ships them together."""
    spark = g.vertices.sparkSession
    folder, k, moved = _folder(spark), 0, 0
    state = _through_storage(_packed(g, F.when(F.col("id") == F.lit(source), F.lit(0.0)), True), folder, k)
    while True:
        k += 1
        offers = state.where("value IS NOT NULL").select(F.explode("out").alias("e"), "value").select(F.col("e.dst").alias("id"), (F.col("value") + F.col("e.w")).alias("offer"))
        own = state.select("id", "value", "out", F.lit(None).cast("double").alias("offer"))
        seen = Observation()
        mixed = own.unionByName(offers, allowMissingColumns=True).observe(seen, F.count(F.lit(1)).alias("rows"), F.coalesce(F.sum(F.when(F.col("out").isNotNull(), F.size("out"))), F.lit(0)).alias("edges"))
        after = mixed.groupBy("id").agg(F.min("value").alias("old"), F.first("out", True).alias("out"), F.least(F.min("value"), F.min("offer")).alias("value"))
        state = _through_storage(after, folder, k)
        moved += seen.get["rows"] + seen.get["edges"]
        if not state.where("value IS NOT NULL AND (old IS NULL OR value < old)").limit(1).count():
            return state.select("id", F.col("value").alias("dist")), k, moved


_CHAIN = "part long, k binary, value binary, size binary, t binary, w binary, rows long, edges long, better long"


def chained_packed(b: Bundles, source: int, parts: int = 0) -> tuple[DataFrame, int, int]:
    """As `chained_sssp`, over packed edges: values, edges and offers still go through an exchange and storage together each round.

    Offers of a task are counted one by one and combined before the exchange; a task holds the rows of its partition.
    """
    spark, size, low = b.rows.sparkSession, b.size, b.low
    parts = parts or 4 * b.graph.num_parts  # more than cores, as tasks hold their rows
    layout = b.layout(placement=Placement(parts, lambda c: F.pmod(c - low, F.lit(parts)).cast("int")))
    numbers, folder = dealt_to(parts), _folder(spark)

    def begin(batches):
        for r in _rows(batches):
            if r["seq"] == 0:  # all vertices, so that those without edges are there
                k = np.flatnonzero(np.frombuffer(r["owner"], np.int16) == numbers.index(r["part"]))
                n, t, w, own = _write(np.zeros(len(k), int)), _write(k[:0]), _write(k[:0]), len(k)
            else:
                k, n, t, w, own = _read(r["k"]), r["size"], r["t"], r["w"], 0
            yield _batch(_CHAIN, [(r["part"], _write(k), _write(np.where(k + low == source, 0, FAR)), n, t, w, own, 0, 0)])

    def offer(batches):
        best, offers = np.full(size + 1, FAR), 0
        for r in _rows(batches):
            yield _batch(_CHAIN, [(r["part"], *(r[c] for c in ("k", "value", "size", "t", "w")), r["rows"], 0, 0)])
            value, n = _read(r["value"]), _read(r["size"])
            chosen = np.flatnonzero(value < FAR)
            if len(chosen) and (at := _edges_of(n, chosen)).size:
                offers += len(at)
                np.minimum.at(best, _read(r["t"])[at], np.repeat(value[chosen], n[chosen]) + _read(r["w"])[at])
        to = np.flatnonzero(best[:-1] < FAR)
        for p, number in enumerate(numbers):
            k = to[to % parts == p]
            if len(k) or not p:
                yield _batch(_CHAIN, [(number, _write(k), _write(best[k]), None, None, None, 0 if p else offers, 0, 0)])

    def fold(batches):
        best, own, moved = np.full(size, FAR), [], 0
        for r in _rows(batches):
            if r["size"] is not None:
                own.append(r)
            else:
                k, moved = _read(r["k"]), moved + r["rows"]
                best[k] = np.minimum(best[k], _read(r["value"]))
        for r in own:
            k, value = _read(r["k"]), _read(r["value"])
            edges, better = len(_read(r["t"])), int((best[k] < value).sum()) if r["rows"] else 0
            yield _batch(_CHAIN, [(r["part"], r["k"], _write(np.minimum(value, best[k])), r["size"], r["t"], r["w"], r["rows"], edges, better)])
        yield _batch(_CHAIN, [(numbers[0], None, None, None, None, None, -moved, 0, 0)])

    def unpack(batches):
        for r in _rows(batches):
            value = _read(r["value"])
            yield pa.RecordBatch.from_arrays([pa.array(_read(r["k"]).astype(np.int64) + low), pa.array(value, pa.int64(), mask=value == FAR)], names=["id", "dist"])

    k, moved = 0, 0
    with round_settings(spark, _slots(parts), ROWS_A_BATCH):
        state = _through_storage(layout.placed.select("part", "seq", "owner", "k", "size", "t", "w").mapInArrow(begin, _CHAIN), folder, k)
        layout.free()
        while True:
            k += 1
            after = state.where("k IS NOT NULL").mapInArrow(offer, _CHAIN).repartition(_slots(parts), "part").mapInArrow(fold, _CHAIN)
            state = _through_storage(after, folder, k)
            path = spark._jvm.org.apache.hadoop.fs.Path(f"{folder}/{k - 1}")
            path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)
            # rows of vertices, offers (noted as negative rows) and edges
            rows, better = state.agg(F.sum(F.abs("rows") + F.col("edges")), F.sum("better")).first()
            moved += rows
            if not better:
                return state.where("rows > 0").select("k", "value").mapInArrow(unpack, "id long, dist long"), k, moved


def chained_pagerank(g: PropertyGraph, rounds: int = 30, damping: float = 0.85) -> DataFrame:
    spark = g.vertices.sparkSession
    n, folder = g.vertices.count(), _folder(spark)
    state = _through_storage(_packed(g, F.lit(1.0 / n), False), folder, 0)
    for k in range(1, rounds + 1):
        parts = state.where("out IS NOT NULL").select(F.explode("out").alias("e"), (F.col("value") / F.size("out")).alias("part")).select(F.col("e.dst").alias("id"), "part")
        mixed = state.select("id", "out", F.lit(True).alias("own")).unionByName(parts, allowMissingColumns=True)
        after = mixed.groupBy("id").agg(F.first("out", True).alias("out"), F.bool_or("own").alias("own"), F.sum("part").alias("got")).where("own")
        state = _through_storage(after.select("id", (F.lit((1 - damping) / n) + damping * F.coalesce("got", F.lit(0.0))).alias("value"), "out"), folder, k)
    return state.select("id", F.col("value").alias("rank"))


def recursive_sssp(spark: SparkSession, g: PropertyGraph, source: int, max_rounds: int = 60) -> DataFrame:
    """Breadth-first distances by a recursive query: all walks of up to `max_rounds` steps; for trees and small graphs."""
    name = f"edges_{uuid.uuid4().hex[:8]}"
    g.edges.createOrReplaceTempView(name)
    return spark.sql(f"""
        WITH RECURSIVE walk(id, dist) MAX RECURSION LEVEL {max_rounds} AS (
          SELECT CAST({source} AS BIGINT), CAST(0 AS BIGINT)
          UNION ALL SELECT e.dst, w.dist + 1 FROM walk w JOIN {name} e ON e.src = w.id)
        SELECT id, min(dist) AS dist FROM walk GROUP BY id""")
