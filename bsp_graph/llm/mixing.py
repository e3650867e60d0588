"""Mixing sources to target weights by pivotal dependent rounding.

A source's target over its size is the expected number of copies of each of its documents. The integer part is taken as
it is; fractions are rounded in pairs: of two fractions, mass moves at random from one to the other until one of them is
0 or 1 and the other carries the rest. Mass is measured in words, so every move keeps the words that the source takes, and
each document's expected copies too.

The largest documents of a source, those above its LARGE-th part (fewer than LARGE of them), come first, one by one in
falling size, each paired with all that are left, which share one fraction: what it gains they lose together. The others
stand in order of size and are dealt into groups of GROUP neighbours. Every group is rounded in one pass and leaves one
residual document; residuals of a source meet in a reduction tree of fan-in 16. The last document left with a fraction
goes to the nearer whole number: that is all by which a source misses its target, half a small document, or, where one
document outweighs all others, what these cannot balance.

The place of a document in that order is counted exactly, from range partitions and the number of rows before each, so
groups are alike in size however large a source is, and a task holds one row at a time. Chance comes from hashes of the
rows and the seed, not from the layout of the run.

Defined cases: null text has size 0, and documents of size 0 take no words; a null source comes last and counts as a
source; rows equal in id, source and text are decided together; further columns pass through in `repeated`, whatever their
names; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterable, Iterator
from itertools import batched

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import columns_of, cut, fresh, text_or_empty

#: Weights by place of the source in code point order, repeating.
WEIGHTS = (5, 2, 1)
SHARE, MOST_COPIES = 1.5, 2.0
#: The table of sources goes to the driver; more sources than this are refused.
MAX_SOURCES = 1_000_000
FAN_IN, GROUP, LARGE = 16, 1024, 1024
#: A table of sources of at most this many rows is sent to all tasks.
BROADCAST_SOURCES = 100_000
_WORD = r"[^\x20\x09-\x0D]+"


def source_targets(sizes: dict[str | None, int], weights=WEIGHTS, share: float = SHARE, most: float = MOST_COPIES) -> dict[str | None, float]:
    """Words wanted of each source: by weight, at most `most` times its size, the excess shared again by weight."""
    names = sorted((s for s in sizes if s is not None)) + ([None] if None in sizes else [])
    weight = {s: weights[i % len(weights)] for i, s in enumerate(names)}
    left, free, target = share * sum(sizes.values()), list(names), {}
    while free:
        unit = left / sum(weight[s] for s in free)
        full = [s for s in free if unit * weight[s] > most * sizes[s]]
        if not full:
            return target | {s: unit * weight[s] for s in free}
        for s in full:
            target[s] = most * sizes[s]
            left -= target[s]
        free = [s for s in free if s not in target]
    return target


def _chance(*parts) -> float:
    return int.from_bytes(hashlib.blake2b("|".join(map(str, parts)).encode(), digest_size=8).digest(), "big") / 2**64


def pair(p: float, q: float, u: float, a: float = 1.0, b: float = 1.0) -> tuple[float, float]:
    """Moves mass between two fractions of weights a and b until one is 0 or 1; a p + b q and both expectations stay."""
    gain, loss = min((1 - p) * a, q * b), min(p * a, (1 - q) * b)
    if u * (gain + loss) < loss:
        return _whole(p + gain / a), _whole(q - gain / b)
    return _whole(p - loss / a), _whole(q + loss / b)


def _whole(p: float) -> float:
    return 0.0 if p < 1e-9 else 1.0 if p > 1 - 1e-9 else p


_COLUMNS = ("source", "g", "place", "rid", "size", "frac")
_SCHEMA = "source string, g long, place long, rid long, size long, frac double, done boolean"
_ARROW = pa.schema([("source", pa.string()), *((c, pa.int64()) for c in ("g", "place", "rid", "size")), ("frac", pa.float64()), ("done", pa.bool_())])


def round_rows(rows: Iterable[tuple], seed: int) -> Iterator[tuple]:
    """Rounds rows (source, g, place, rid, size, frac) that come group by group; leaves one row a group undone."""
    carry = None
    for row in rows:
        if carry is None or carry[:2] != row[:2]:
            if carry is not None:
                yield (*carry, False)
            carry = row
            continue
        p, q = pair(carry[5], row[5], _chance(seed, carry[3], carry[4], row[3], row[4]), carry[4], row[4])
        if p in (0.0, 1.0):
            yield (*carry[:5], p, True)
            carry = (*row[:5], q)
        else:
            yield (*row[:5], q, True)
            carry = (*carry[:5], p)
    if carry is not None:
        yield (*carry, False)


def _task(seed: int):
    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = (r for b in batches for r in zip(*(c.to_pylist() for c in b.columns)))
        for out in batched(round_rows(rows, seed), 10_000):
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out), _ARROW)], schema=_ARROW)

    return run


def _level(rows: DataFrame, seed: int, span: int) -> DataFrame:
    """One pass over groups of rows whose places lie in one stretch of `span`."""
    dealt = rows.withColumn("g", F.floor(F.col("place") / span).cast("long")).repartition("source", "g")
    return cut(dealt.sortWithinPartitions("source", "g", "place").select(*_COLUMNS).mapInArrow(_task(seed), _SCHEMA))


def placed(fractions: DataFrame) -> DataFrame:
    """Rows with their place within the source, from 0, by falling size and then by rid."""
    falling = (-F.col("size")).alias("falling")
    order = ("source", "falling", "rid")
    dealt = fractions.select("source", "rid", "size", "frac", falling).repartitionByRange(*order).sortWithinPartitions(*order)
    number = F.monotonically_increasing_id()  # the range above, the row's number in it below
    dealt = cut(dealt.withColumns({"part": F.shiftright(number, 33), "row": number.bitwiseAND((1 << 33) - 1)}))
    # One row for each source and range that holds some of it: no more than there are sources and ranges.
    runs = dealt.groupBy("source", "part").agg(F.count(F.lit(1)).alias("n"), F.min("row").alias("first"))
    earlier = F.sum("n").over(Window.partitionBy("source").orderBy("part")) - F.col("n")
    runs = cut(runs.select(F.col("source").alias("of"), F.col("part").alias("at"), (earlier - F.col("first")).alias("shift")))
    small = runs.limit(BROADCAST_SOURCES + 1).count() <= BROADCAST_SOURCES
    joined = dealt.join(F.broadcast(runs) if small else runs, F.col("source").eqNullSafe(F.col("of")) & (F.col("part") == F.col("at")))
    return joined.select("source", "rid", "size", "frac", (F.col("row") + F.col("shift")).alias("place"))


def dependent_rounding(fractions: DataFrame, seed: int = 17) -> DataFrame:
    """(rid, copy 0 or 1) for rows (source, rid, size, frac): rid unique, size above 0, 0 < frac < 1."""
    span, depth = GROUP, 0
    level = _level(placed(fractions), seed, span)
    copy = F.col("frac").cast("long").alias("copy")
    done = level.where("done").select("rid", copy)
    left = level.where("NOT done").drop("done")
    while (left.groupBy("source").count().agg(F.max("count")).first()[0] or 0) > 1:
        span, depth = span * FAN_IN, depth + 1
        step = _level(left.drop("g"), seed + depth, span)
        done = done.unionByName(step.where("done").select("rid", copy))
        left = step.where("NOT done").drop("done")
    return done.unionByName(left.select("rid", (F.col("frac") >= 0.5).cast("long").alias("copy")))


def one_by_one(rows: list[tuple[int, int]], frac: float, words: int, seed: int) -> tuple[list[float], float]:
    """Copies of documents (size, rid), each paired with all that follow and the rest of `words`; and the fraction left to that rest."""
    out, p = [], frac
    for size, rid in rows:
        words -= size
        if p in (0.0, 1.0):
            out.append(p)
            continue
        if words > 0:
            own, p = pair(p, p, _chance(seed, rid, size), size, words)
        else:
            own = p
        out.append(own if own in (0.0, 1.0) else float(own >= 0.5))
    return out, p


def _large(draw: DataFrame, seed: int) -> DataFrame:
    """(source, rid, copy, rest) of the largest documents (source, rid, size, frac, words); `rest` is for a row without rid."""
    schema = pa.schema([("source", pa.string()), ("rid", pa.int64()), ("copy", pa.int64()), ("rest", pa.float64())])

    def run(t: pa.Table) -> pa.Table:
        rows = sorted(zip(*(t.column(c).to_pylist() for c in ("size", "rid"))), reverse=True)
        copies, rest = one_by_one(rows, t.column("frac")[0].as_py(), t.column("words")[0].as_py(), seed)
        source = t.column("source")[0].as_py()
        return pa.table([pa.array([source] * (len(rows) + 1), pa.string()), pa.array([r for _, r in rows] + [None], pa.int64()), pa.array([int(c) for c in copies] + [None], pa.int64()), pa.array([None] * len(rows) + [rest], pa.float64())], schema=schema)

    return cut(draw.groupBy("source").applyInArrow(run, "source string, rid long, copy long, rest double"))


def rounded(draw: DataFrame, sources: int, seed: int = 17) -> DataFrame:
    """(rid, copy 0 or 1) for rows (source, rid, size, frac) of so many sources; frac is one for all of a source."""
    near = lambda df: F.broadcast(df) if sources <= BROADCAST_SOURCES else df
    words = draw.groupBy("source").agg(F.sum("size").alias("words")).withColumnRenamed("source", "of")
    sized = cut(draw.join(near(words), F.col("source").eqNullSafe(F.col("of"))).drop("of").withColumn("large", F.col("size") * LARGE > F.col("words")))
    large = _large(sized.where("large"), seed)
    rest = large.where("rid IS NULL").select(F.col("source").alias("of"), "rest")
    small = sized.where("NOT large").join(near(rest), F.col("source").eqNullSafe(F.col("of")), "left").select("source", "rid", "size", F.coalesce("rest", "frac").alias("frac"))
    whole = F.col("frac").isin(0.0, 1.0)
    out = large.where("rid IS NOT NULL").select("rid", "copy").unionByName(small.where(whole).select("rid", F.col("frac").cast("long").alias("copy")))
    return out.unionByName(dependent_rounding(small.where(~whole), seed))


def row_id(docs: DataFrame):
    """What is decided together: rows equal in id, source and text (their 64-bit hash)."""
    return F.xxhash64(*[docs[c] for c in ("doc_id", "source", "text") if c in docs.columns])


def mix(docs: DataFrame, seed: int = 17) -> DataFrame:
    """(doc_id, rid, size, source_size, target, copies) of every row."""
    source = F.col("source") if "source" in docs.columns else F.lit(None).cast("string")
    rows = cut(docs.select("doc_id", source.alias("source"), F.regexp_count(text_or_empty(docs), F.lit(_WORD)).cast("long").alias("size"), row_id(docs).alias("rid")))
    totals = rows.groupBy("source").agg(F.sum("size").alias("source_size")).limit(MAX_SOURCES + 1).collect()
    if len(totals) > MAX_SOURCES:
        raise ValueError("too many sources")
    sizes = {r[0]: r[1] for r in totals}
    wanted = docs.sparkSession.createDataFrame(
        [(s, sizes[s], float(t), t / sizes[s] if sizes[s] else 0.0) for s, t in source_targets(sizes).items()],
        "name string, source_size long, target double, rate double",
    )
    rows = rows.join(F.broadcast(wanted) if len(sizes) <= BROADCAST_SOURCES else wanted, rows["source"].eqNullSafe(wanted["name"])).drop("name")
    whole = F.floor(F.col("rate") + 1e-12).cast("long")
    rows = rows.withColumn("base", whole).withColumn("frac", F.greatest(F.lit(0.0), F.col("rate") - whole))
    draw = (
        rows.where("size > 0 AND frac > 1e-9").groupBy("source", "rid").agg(F.sum("size").alias("size"), F.max("frac").alias("frac"))
    )
    copies = rounded(draw, len(sizes), seed).withColumnRenamed("rid", "drawn")
    return rows.join(copies, F.col("rid") == F.col("drawn"), "left").select(
        "doc_id", "rid", "size", "source_size", "target", (F.col("base") + F.coalesce("copy", F.lit(0))).cast("long").alias("copies")
    )


def taken(docs: DataFrame, seed: int = 17) -> DataFrame:
    return mix(docs, seed).select("doc_id", "size", "source_size", "target", (F.col("size") * F.col("copies")).alias("taken"))


def repeated(docs: DataFrame, seed: int = 17) -> DataFrame:
    """The mix itself: every row of `docs` as many times as it is taken, with all its columns."""
    rid, drawn, copies, number = fresh(docs, "rid", "drawn", "copies", "number")
    taken = cut(mix(docs, seed).where("copies > 0").groupBy("rid").agg(F.max("copies").cast("int").alias("copies"))).toDF(drawn, copies)
    joined = docs.withColumn(rid, row_id(docs)).join(taken.hint("shuffle_hash"), F.col(rid) == F.col(drawn))
    return joined.withColumn(number, F.explode(F.sequence(F.lit(1), F.col(copies)))).select(*columns_of(docs))
