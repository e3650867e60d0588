"""Graphs that grow by a stream of events.

A file stream of `events` gives edges, windows and per-vertex state. An edge joins two users whose events carry the same
`k` within an hour: each event leads from the first user seen with its (k, hour) to its own. Runs read all that is there
and stop (`availableNow`), so that they can be compared with the batch; with another trigger they go on.
"""

from __future__ import annotations

import json
import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..engine.mutations import Handlers, Mutations, apply_mutations
from ..functions.scalars import edge_prop
from ..model import PropertyGraph
from ..session import forget, reliable, shared_folder

#: What the batch equals in SQL: the pairs of `pairs_of`.
SQL_PAIRS = """pairs AS (SELECT a.user_id AS src, b.user_id AS dst FROM (
  SELECT k, h, arg_min(user_id, event_id) AS user_id FROM (SELECT *, json_extract_string(props, '$.k')::BIGINT AS k, epoch_us(ts) // 3600000000 AS h FROM events) GROUP BY 1, 2) a
  JOIN (SELECT *, json_extract_string(props, '$.k')::BIGINT AS k, epoch_us(ts) // 3600000000 AS h FROM events) b ON a.k = b.k AND a.h = b.h AND a.user_id <> b.user_id)"""


def event_stream(spark: SparkSession, path: str, files_a_batch: int = 1, late: str | None = "10 minutes") -> DataFrame:
    """Events as they arrive, once each: repeated ids within the watermark are dropped, and so are rows older than it.

    Without `late`, ids are kept as state for good and rows count whenever they come, whatever the order of the files.
    """
    types = dict(spark.read.parquet(path).dtypes)
    raw = spark.readStream.schema(", ".join(f"{c} {t}" for c, t in types.items())).option("maxFilesPerTrigger", files_a_batch)
    if path.rsplit("/", 1)[-1] in (f.rsplit("/", 1)[-1] for f in spark.read.parquet(path).inputFiles()):
        # a lone file is read by way of its folder, as the source wants one
        path, name = path.rsplit("/", 1)
        raw = raw.option("pathGlobFilter", name)
    e = raw.parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))
    return e.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"]) if late else e.dropDuplicates(["event_id"])


def pairs_of(events: DataFrame, *more: str) -> DataFrame:
    """(src, dst) of a set of events: the first user of a (k, hour) to each other event's user; with further columns of that event."""
    e = events.select("event_id", "user_id", edge_prop(F.col("props")).alias("k"), F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 3_600_000_000).alias("h"), *more).where("k IS NOT NULL")
    first = e.groupBy("k", "h").agg(F.min_by("user_id", "event_id").alias("src"))
    return e.join(first, ["k", "h"]).where("src != user_id").select("src", F.col("user_id").alias("dst"), *more)


def windowed(events: DataFrame, length: str = "1 hour", slide: str | None = None) -> DataFrame:
    """Windows by user, side by side or sliding, in a stream or not."""
    w = events.groupBy("user_id", F.window("ts", length, slide)).agg(F.count(F.lit(1)).alias("events"), F.sum("value").alias("total"))
    return w.select("user_id", F.unix_micros("window.start").alias("start_us"), "events", F.round("total", 4).alias("total"))


def sessions(events: DataFrame, gap: str = "240 minutes") -> DataFrame:
    """Sessions by user: events less than `gap` apart, in a stream or not."""
    w = events.groupBy("user_id", F.session_window("ts", gap)).agg(F.count(F.lit(1)).alias("events"))
    return w.select("user_id", F.unix_micros("session_window.start").alias("start_us"), F.unix_micros("session_window.end").alias("end_us"), "events")


_STATE = T.StructType([T.StructField("events", T.LongType()), T.StructField("latest", T.LongType())])
_OUT = T.StructType([T.StructField("id", T.LongType()), *_STATE.fields])


def _tally(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
    n, latest = state.get if state.exists else (0, -1)
    for f in frames:
        n, latest = n + len(f), max(latest, int(f["event_id"].max()))
    state.update((n, latest))
    yield pd.DataFrame({"id": [key[0]], "events": [n], "latest": [latest]})


def activity(events: DataFrame) -> DataFrame:
    """Running number of events and latest event of each vertex, kept as keyed state; one row a vertex and batch."""
    return events.select("user_id", "event_id").groupBy("user_id").applyInPandasWithState(_tally, _OUT, _STATE, "update", GroupStateTimeout.NoTimeout)


def _folder(spark: SparkSession) -> str:
    return f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"


def drain(stream: DataFrame, folder: str, mode: str, each) -> int:
    """Hands every batch to `each(batch, number)` until all input there is has been read; the rows that came too late, by the watermark."""
    q = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{folder}/offsets").trigger(availableNow=True).foreachBatch(each).start()
    q.awaitTermination()
    return sum(op["numRowsDroppedByWatermark"] for p in map(json.loads, (x.json for x in q.recentProgress)) for op in p["stateOperators"])


def replay(spark: SparkSession, sf_dir: str, what: str) -> DataFrame:
    """Reads `events` as a stream of one file a batch, in any order of time, and gives the result at its end.

    flow      edge weights: every batch's events are kept, the pairs are of all that were kept
    windows   hourly windows, sliding: hourly ones every half an hour; both updated by each batch, the last update counts
    sessions  sessions, given anew by each batch; the last batch's count
    degrees   per-vertex state, the last row of each vertex
    """
    path, folder = f"{sf_dir}/events.parquet", _folder(spark)
    stream = event_stream(spark, path, late=None)

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{folder}/rows/batch={number}")  # a repeated batch replaces itself

    def read() -> DataFrame:
        return spark.read.parquet(f"{folder}/rows")

    if what == "degrees":
        drain(activity(stream), folder, "update", keep)
        return read().groupBy("id").agg(F.max("events").alias("events"), F.max("latest").alias("latest"))
    if what in ("windows", "sliding"):
        drain(windowed(stream, "1 hour", "30 minutes" if what == "sliding" else None), folder, "update", keep)
        last = read().groupBy("user_id", "start_us").agg(F.max_by(F.struct("events", "total"), "batch").alias("x"))
        return last.select("user_id", "start_us", "x.events", "x.total")
    if what == "sessions":
        drain(sessions(stream), folder, "complete", keep)
        rows = read()
        return rows.join(rows.agg(F.max("batch").alias("batch")), "batch").drop("batch")
    drain(stream, folder, "append", keep)
    return pairs_of(read().drop("batch")).groupBy("src", "dst").agg(F.count(F.lit(1)).alias("w"))


def late_rows(spark: SparkSession, sf_dir: str, late: str = "10 minutes") -> DataFrame:
    """(kept, late): events of a stream with a watermark, and rows older than it, which it drops but counts."""
    folder, kept = _folder(spark), []
    dropped = drain(event_stream(spark, f"{sf_dir}/events.parquet", late=late), folder, "append", lambda batch, _: kept.append(batch.count()))
    return spark.createDataFrame([(sum(kept), dropped)], "kept long, late long")


def stream_mutations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Edges (user, k) after all batches: a batch's errors remove edges, then its other events add them, once each.

    Every batch is a set of requests to the graph so far, which is written anew beside the old one.
    """
    folder = _folder(spark)
    empty = spark.createDataFrame([], "src long, dst long")
    users = spark.createDataFrame([], "id long")
    at = {"path": None}

    def apply(batch: DataFrame, number: int) -> None:
        e = batch.select(F.col("user_id").alias("src"), edge_prop(F.col("props")).alias("dst"), "event_type").where("dst IS NOT NULL").persist()
        edges = spark.read.parquet(at["path"]) if at["path"] else empty
        g = PropertyGraph(users, edges)
        add = e.where("event_type != 'error'").select("src", "dst").distinct().join(edges, ["src", "dst"], "left_anti")
        asked = Mutations(remove_edges=e.where("event_type = 'error'").select("src", "dst"), add_edges=add)
        # removals come first, so an edge that is there, is removed and asked for again comes back
        again = e.where("event_type != 'error'").select("src", "dst").distinct().join(asked.remove_edges.distinct(), ["src", "dst"], "left_semi").join(edges, ["src", "dst"], "left_semi")
        asked.add_edges = add.union(again)
        out = apply_mutations(g, asked, Handlers(new_source="create", add_edge="min"))
        path = f"{folder}/edges/{number}"
        out.edges.write.mode("overwrite").parquet(path)
        at["path"] = path
        e.unpersist()

    drain(event_stream(spark, f"{sf_dir}/events.parquet", late=None), folder, "append", apply)
    return spark.read.parquet(at["path"]) if at["path"] else empty


def warm_components(before: DataFrame, added: DataFrame, parts: int = 0) -> DataFrame:
    """(id, component) after edges came, from the components before: only the components that new edges touch meet.

    Edges are only added, so components only merge: the new edges, between old components, are a small graph of their own.
    """
    from ..algos.programs import components

    at = lambda c, n: before.select(F.col("id").alias(c), F.col("component").alias(n))
    between = added.join(at("src", "a"), "src").join(at("dst", "b"), "dst").where("a != b").select(F.col("a").alias("src"), F.col("b").alias("dst")).distinct()
    both = between.union(between.select("dst", "src")).distinct()
    g = PropertyGraph(both.select(F.col("src").alias("id")).distinct(), both, parts)
    merged = components(g).select(F.col("id").alias("component"), F.col("component").alias("now"))
    return before.join(merged, "component", "left").select("id", F.coalesce("now", "component").alias("component"))


def incremental_components(spark: SparkSession, sf_dir: str, slices: int = 3) -> DataFrame:
    """Components kept up to date over slices of the events' time, each from the state before it."""
    e = spark.read.parquet(f"{sf_dir}/events.parquet")
    edges = reliable(pairs_of(e, "ts").select("src", "dst", F.unix_micros(F.col("ts").cast("timestamp")).alias("us")))
    first, last = edges.agg(F.min("us"), F.max("us")).first()
    state = reliable(e.select(F.col("user_id").alias("id")).distinct().withColumn("component", F.col("id")))
    if first is None:
        return state
    slice_of = F.floor((F.col("us") - first) * slices / F.lit(last - first + 1))
    for i in range(slices):
        old, state = state, reliable(warm_components(state, edges.where(slice_of == i).select("src", "dst").distinct()))
        forget(old)
    return state
