"""Helpers that the training-data operators share."""

from __future__ import annotations

import tempfile
from collections.abc import Callable, Iterable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Texts are handed to Python code in groups of about this many characters, so that token lists stay small.
GROUP_CHARS = 1_000_000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def fresh(df: DataFrame, *names: str) -> list[str]:
    """The names, lengthened where `df` has a column of that name in either case."""
    taken, out = {c.lower() for c in df.columns}, []
    for n in names:
        while n.lower() in taken:
            n += "_"
        taken.add(n.lower())
        out.append(n)
    return out


def columns_of(df: DataFrame, names: list[str] | None = None) -> list[Column]:
    """Columns by their names, whatever signs these hold."""
    return [F.col("`" + c.replace("`", "``") + "`") for c in (names if names is not None else df.columns)]


def shared_dir(spark: SparkSession) -> str:
    """Folder that all executors share; one of our own only if the session names none and runs on one machine (tests)."""
    sc = spark.sparkContext
    named = spark.conf.get("spark.checkpoint.dir", None) or sc.getConf().get("spark.checkpoint.dir", None)
    if named:
        if not sc._jsc.sc().getCheckpointDir().isDefined():
            sc.setCheckpointDir(named)
        return named
    if not sc._jsc.sc().getCheckpointDir().isDefined():
        if not sc.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="corpus-ops-"))
    return sc._jsc.sc().getCheckpointDir().get()


def cut(df: DataFrame) -> DataFrame:
    """Writes the rows to the shared checkpoint folder and goes on from there."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def crc_mod(doc_id: str, n: int) -> Column:
    return F.crc32(F.col(doc_id).cast("string").cast("binary")) % n


def text_or_empty(df: DataFrame, text: str = "text") -> Column:
    return F.coalesce(F.col(text), F.lit("")) if text in df.columns else F.lit("")


def groups(texts: list[str | None], most: int = GROUP_CHARS) -> Iterator[tuple[int, int]]:
    """Ranges of consecutive texts of about `most` characters (a longer text stands alone)."""
    start = chars = 0
    for i, t in enumerate(texts):
        n = len(t or "")
        if i > start and chars + n > most:
            yield start, i
            start, chars = i, 0
        chars += n
    if start < len(texts):
        yield start, len(texts)


def append(df: DataFrame, make: Callable[[], Callable[[list[str | None]], list[list]]], fields: list[T.StructField], text: str = "text", chars: int = GROUP_CHARS) -> DataFrame:
    """Adds columns computed from `text` by Python code; input columns of the same names give way.

    `make` runs once in each task and returns the function from a list of texts to the lists of new values.
    """
    new = {f.name.lower() for f in fields}
    df = df.select(*columns_of(df, [c for c in df.columns if c.lower() not in new]))
    schema = T.StructType([*df.schema.fields, *fields])
    from pyspark.sql.pandas.types import to_arrow_schema

    arrow = to_arrow_schema(schema)
    at = df.columns.index(text)

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        function = make()
        for batch in batches:
            texts = batch.column(at).to_pylist()
            for a, b in groups(texts, chars):
                values = function(texts[a:b])
                part = batch.slice(a, b - a)
                yield pa.RecordBatch.from_arrays(
                    [*(c.cast(f.type) for c, f in zip(part.columns, arrow)), *(pa.array(v, f.type) for v, f in zip(values, list(arrow)[len(part.columns):]))],
                    schema=arrow,
                )

    # Spark's own wrapper reads a point in a name as that of a field, so the function gets plain names.
    return df.toDF(*[f"c{i}" for i in range(len(df.columns))]).mapInArrow(run, schema)


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, keep: Column, rows: int) -> list[tuple[str, int]]:
    """(text, label) of at most `rows` labelled documents, those least by a hash of their id, with their whole texts.

    Of several texts under one id the least counts, of several labels the largest.
    """
    chosen = (
        labels.where(F.col("doc_id").isNotNull() & F.col(label).isNotNull()).where(keep)
        .groupBy("doc_id").agg(F.max(label).cast("int").alias("y"))
        .orderBy(F.xxhash64("doc_id"), "doc_id").limit(rows).collect()
    )
    wanted = {r["doc_id"]: r["y"] for r in chosen}
    if not wanted:
        return []
    found = docs.where(F.col("doc_id").isin(list(wanted)) & F.col("text").isNotNull()).groupBy("doc_id").agg(F.min("text").alias("text")).collect()
    return [(r["text"], wanted[r["doc_id"]]) for r in sorted(found, key=lambda r: r["doc_id"])]


def spread_join(rows: DataFrame, found: DataFrame, key: str, counts: DataFrame, share: int = 500, pieces: int = 64) -> DataFrame:
    """`rows` left-joined on `key` with `found` (one row a key), where a few keys may hold most rows.

    `counts` has (key, n). Keys with more than one `share`-th of all rows are `share` at most, whatever the table's size:
    their rows are dealt over `pieces`, and their rows of `found` are repeated for each piece.
    """
    total = counts.agg(F.sum("n")).first()[0] or 0
    hot = [r[0] for r in counts.where(F.col("n") * share > total).where("n > 1000").select(key).collect()]
    if not hot:
        return rows.join(found, key, "left")
    (piece,) = fresh(rows.join(found, key), "piece")
    is_hot = F.coalesce(F.col(key).isin(hot), F.lit(False))
    dealt = rows.withColumn(piece, F.when(is_hot, F.pmod(F.xxhash64(*columns_of(rows)), F.lit(pieces))).otherwise(0).cast("int"))
    every = found.withColumn(piece, F.explode(F.when(is_hot, F.sequence(F.lit(0), F.lit(pieces - 1))).otherwise(F.array(F.lit(0)))))
    return dealt.join(every, [key, piece], "left").drop(piece)


def fit_logistic(x, y, rounds: int = 400, l2=1e-3, prior=0.0):
    """Weights and bias of a logistic regression by Newton steps; `l2` is the strength with which they are held to `prior`, one for all or one each."""
    import numpy as np

    x = np.hstack([np.asarray(x, float), np.ones((len(x), 1))])
    y = np.asarray(y, float)
    prior = np.broadcast_to(np.asarray(prior, float), x.shape[1])
    l2 = np.broadcast_to(np.asarray(l2, float), x.shape[1])
    w = prior.copy()
    for _ in range(min(rounds, 30)):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        g = x.T @ (p - y) / len(y) + l2 * (w - prior)
        h = (x * (p * (1 - p) + 1e-9)[:, None]).T @ x / len(y) + np.diag(l2)
        step = np.linalg.solve(h, g)
        w -= step
        if abs(step).max() < 1e-8:
            break
    return w
