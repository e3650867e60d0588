"""Exact deduplication by a stateful stream.

The documents flow through a file stream; its keyed state, held in an embedded store on the executors' disks and kept in
the shared checkpoint folder, never expires. Per digest it has the number of rows, the stable identifier of the row that
stays (the largest) and a locator of that row's content (file and row number). A digest met more than once is a hit;
for every hit the full bytes are compared with those at the locator, and rows that only share the digest form groups of
their own. Only DataFrame operations run, also for the state, which is read back as a table.

Skew: the text of a group is compared in slices (file rows dealt by a salt; the kept text is copied once a slice), so a
group of any size is spread over tasks. Only the texts of groups with hits are compared.

Defined cases: null text counts as empty, and empty texts equal each other; the row without id stays only if all of its
group lack one; repeated rows count each; an empty table gives an empty result; further columns are ignored.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import cut, shared_dir, text_or_empty

#: Rows of one group that one slice compares.
SLICE = 256
#: The embedded store; without room set aside in advance, which would cost megabytes a partition however few its keys.
STORE = {
    "spark.sql.streaming.stateStore.providerClass": "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider",
    "spark.sql.streaming.stateStore.rocksdb.allowFAllocate": "false",
}


def _is_dir(spark: SparkSession, path: str) -> bool:
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(p).isDirectory()


def _located(df: DataFrame, digest_chars: int) -> DataFrame:
    sha = F.sha2(text_or_empty(df), 256)
    return df.select(
        "doc_id", sha.alias("text_sha256"), F.substring(sha, 1, digest_chars).alias("digest"),
        F.col("_metadata.file_path").alias("file"), F.col("_metadata.row_index").alias("row"), text_or_empty(df).alias("body"),
    )


def absorb(spark: SparkSession, path: str, state_dir: str, digest_chars: int = 64, bytes_a_batch: int = 64 << 30) -> DataFrame:
    """Runs the stream over all files not seen by `state_dir` so far; returns the state as (digest, n, keeper)."""
    schema = spark.read.parquet(path).schema
    source = spark.readStream.schema(schema).option("maxBytesPerTrigger", str(bytes_a_batch))
    folder, _, name = path.rstrip("/").rpartition("/")
    rows = source.parquet(path) if _is_dir(spark, path) else source.option("pathGlobFilter", name).parquet(folder)
    keyed = (
        _located(rows, digest_chars)
        .groupBy("digest").agg(F.count(F.lit(1)).alias("n"), F.max(F.struct("doc_id", "file", "row")).alias("keeper"))
    )
    before = {k: spark.conf.get(k, None) for k in STORE}
    for k, v in STORE.items():
        spark.conf.set(k, v)
    try:
        query = keyed.writeStream.format("noop").outputMode("update").option("checkpointLocation", state_dir).trigger(availableNow=True).start()
        query.awaitTermination()
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)
    state = spark.read.format("statestore").load(state_dir)
    count, keeper = state.schema["value"].dataType.names[:2]
    return state.select(F.col("key.digest").alias("digest"), F.col(f"value.`{count}`").alias("n"), F.col(f"value.`{keeper}`").alias("keeper"))


def exact_groups(spark: SparkSession, path: str, state_dir: str | None = None, digest_chars: int = 64) -> DataFrame:
    """doc_id, keep_id, group_size, kept, text_sha256 of every row of the table at `path`."""
    state_dir = state_dir or f"{shared_dir(spark)}/dedup-state-{uuid.uuid4().hex}"
    docs = _located(spark.read.parquet(path), digest_chars)
    if not spark.read.parquet(path).select(F.lit(1)).limit(1).count():
        return docs.select("doc_id", F.col("doc_id").alias("keep_id"), F.lit(1).cast("long").alias("group_size"), F.lit(True).alias("kept"), "text_sha256")
    state = absorb(spark, path, state_dir, digest_chars)
    rows = cut(
        docs.drop("body").join(state, "digest").select(
            "doc_id", "text_sha256", "digest", "file", "row", "n", "keeper",
            ((F.col("file") == F.col("keeper.file")) & (F.col("row") == F.col("keeper.row"))).alias("kept"),
        )
    )
    differing = _byte_check(docs, rows)
    plain = rows.select("doc_id", F.col("keeper.doc_id").alias("keep_id"), F.col("n").alias("group_size"), "kept", "text_sha256")
    if differing.limit(1).count() == 0:
        return plain
    return _split(docs, rows)


def _byte_check(docs: DataFrame, rows: DataFrame) -> DataFrame:
    """Rows of groups with hits whose bytes differ from those of the row that stays."""
    slices = F.ceil(F.col("n") / SLICE).cast("int")
    hits = rows.where("n > 1").select("digest", "file", "row", "kept", slices.alias("slices"), F.pmod(F.xxhash64("file", "row"), slices).cast("int").alias("slice"))
    texts = docs.select("file", "row", "body").join(hits, ["file", "row"])
    stays = texts.where("kept").select("digest", F.explode(F.sequence(F.lit(0), F.col("slices") - 1)).alias("slice"), F.col("body").alias("kept_body"))
    others = texts.where("NOT kept").select("digest", "slice", "file", "row", "body")
    return others.join(stays, ["digest", "slice"]).where("body != kept_body").select("file", "row")


def _split(docs: DataFrame, rows: DataFrame) -> DataFrame:
    """Groups by digest and full bytes, for digests that differing texts share."""
    bodies = docs.select("file", "row", "body").join(rows.select("doc_id", "text_sha256", "digest", "file", "row"), ["file", "row"])
    best = bodies.groupBy("digest", "body").agg(F.count(F.lit(1)).alias("group_size"), F.max(F.struct("doc_id", "file", "row")).alias("k"))
    return bodies.join(best, ["digest", "body"]).select(
        "doc_id", F.col("k.doc_id").alias("keep_id"), "group_size",
        ((F.col("file") == F.col("k.file")) & (F.col("row") == F.col("k.row"))).alias("kept"), "text_sha256",
    )
