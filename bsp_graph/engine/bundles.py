"""Searches over packed edges, for graphs with many edges a vertex.

The edges lie in the shared folder once, as rows of packed columns by source (4 bytes an edge, and its weight where weights
differ), and serve any number of runs. A run deals them over its partitions and goes on in the rounds of `runner.run`: each
partition sends along the edges of its vertices with news, combines what it sends to one vertex, and ships it to the
receiver's partition. A task reads its edges as a stream and holds the graph's vertices (up to 20 bytes each), not its edges.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass
from time import perf_counter

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import PropertyGraph
from ..session import forget, reliable, round_settings
from .placement import Placement, dealt_to
from .runner import RunResult

#: Edges of a packed row, rows of a batch on their way to Python, and edges of a batch before they are packed.
EDGES_A_ROW, ROWS_A_BATCH, EDGES_A_BATCH = 1_000_000, 8, 100_000
#: Ids may be spread over so many times their number.
SPREAD = 4
#: The distance of vertices not reached, and the partition of ids without a vertex.
FAR, NOBODY = np.iinfo(np.int64).max, np.iinfo(np.int16).max
_KINDS = ("<u1", "<u2", "<i4", "<i8")
_BUNDLE = "k binary, size binary, t binary, w binary"
_STATE = "part long, own boolean, k binary, m binary, news binary, vertices long, senders long, sent long, shipped long"


def _write(a: np.ndarray) -> bytes:
    """Whole numbers in the narrowest type that holds them; one number where all are equal."""
    low, high = (int(a.min()), int(a.max())) if len(a) else (0, 0)
    kind = next(i for i, t in enumerate(_KINDS) if np.iinfo(t).min <= low and high <= np.iinfo(t).max)
    return np.array([kind, len(a)], "<i8").tobytes() + (a[:1] if low == high else a).astype(_KINDS[kind]).tobytes()


def _read(data: bytes) -> np.ndarray:
    kind, n = np.frombuffer(data, "<i8", 2)
    a = np.frombuffer(data, _KINDS[kind], offset=16)
    return a if len(a) == n else np.broadcast_to(a, n)


def _slots(parts: int) -> int:
    """Spark's partitions: rows in a single one do not count as dealt by their part, and would be dealt again each round."""
    return max(2, parts)


def _rows(batches: Iterable[pa.RecordBatch]) -> Iterator[dict]:
    for b in batches:
        for i in range(b.num_rows):
            yield {n: c[i].as_py() for n, c in zip(b.schema.names, b.columns)}


def _batch(ddl: str, rows: list[tuple]) -> pa.RecordBatch:
    kinds = {"binary": pa.binary(), "long": pa.int64(), "boolean": pa.bool_()}
    fields = [pa.field(n, kinds[t]) for n, t in (c.split() for c in ddl.split(", "))]
    return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows), fields)], schema=pa.schema(fields))


def _edges_of(size: np.ndarray, chosen: np.ndarray) -> np.ndarray:
    """Places of the edges of the chosen sources, in their order."""
    n = size[chosen].astype(np.int64)
    return np.repeat((np.cumsum(size, dtype=np.int64) - size)[chosen] - np.cumsum(n) + n, n) + np.arange(n.sum())


def _bundle(batches: Iterable[pa.RecordBatch], a_row: int) -> Iterator[pa.RecordBatch]:
    """Packed rows of the edges (k, t, w), those of a source together."""
    held, n = [], 0

    def packed():
        k, t, w = (np.concatenate(c) for c in zip(*held))
        if (k[1:] < k[:-1]).any():
            order = np.argsort(k, kind="stable")
            k, t, w = k[order], t[order], w[order]
        starts = np.flatnonzero(np.concatenate([[True], k[1:] != k[:-1]]))
        return _batch(_BUNDLE, [(_write(k[starts]), _write(np.diff(np.append(starts, len(k)))), _write(t), _write(w))])

    for b in batches:
        if b.num_rows:
            held.append([c.to_numpy() for c in b.columns])
            n += b.num_rows
        if n >= a_row:
            yield packed()
            held, n = [], 0
    if n:
        yield packed()


@dataclass
class Layout:
    """Edges dealt over partitions."""

    parts: int
    placed: DataFrame

    def free(self) -> None:
        forget(self.placed)


class Bundles:
    """The edges of a graph whose ids are whole numbers, each once, close to dense; the weights are whole numbers, too."""

    def __init__(self, g: PropertyGraph, low: int, high: int, weight: str | None, a_row: int):
        self.graph, self.low, self.size = g, low, high - low + 1
        spark, inside = g.vertices.sparkSession, lambda c: F.col(c).between(low, high)
        w = F.col(weight).cast("long") if weight else F.lit(1).cast("long")
        # an edge to no vertex, or without a weight, has a message that nobody reads
        to = F.when(inside("dst") & w.isNotNull(), (F.col("dst") - low).cast("int")).otherwise(-1)
        edges = g.edges.where(inside("src")).select((F.col("src") - low).cast("int").alias("k"), to.alias("t"), F.coalesce(w, F.lit(0)).alias("w"))
        with round_settings(spark, g.num_parts, EDGES_A_BATCH):
            self.rows = reliable(edges.mapInArrow(lambda batches: _bundle(batches, a_row), _BUNDLE))

    def owners(self, parts: int, placement: Placement | None) -> DataFrame:
        """One row: the partition of each vertex by its number; by the hash that deals rows without a placement."""
        size = self.size
        if placement is None:
            at = self.graph.vertices.select("id", F.pmod(F.hash("id"), F.lit(parts)).alias("part"))
        elif callable(placement.of):
            at = self.graph.vertices.select("id", placement.of(F.col("id")).alias("part"))
        else:
            raise ValueError("packed edges are placed by a function of the id")

        def dense(batches):
            out = np.full(size, NOBODY, np.int16)
            for b in batches:
                out[b.column(0).to_numpy()] = b.column(1).to_numpy()
            yield _batch("owner binary", [(out.tobytes(),)])

        with round_settings(at.sparkSession, 1, EDGES_A_BATCH):
            return reliable(at.select((F.col("id") - self.low).cast("int"), F.col("part").cast("int")).coalesce(1).mapInArrow(dense, "owner binary"))

    def placed(self, parts: int, owners: DataFrame) -> DataFrame:
        """(part, seq, owner, packed edges) in their partitions: first a row with the partitions of all vertices, then the edges."""
        numbers = dealt_to(parts)
        ddl = f"part long, {_BUNDLE}"

        def split(batches):
            for r in _rows(batches):
                k, size, t, w = (_read(r[c]) for c in ("k", "size", "t", "w"))
                of = np.frombuffer(r["owner"], np.int16)[k]
                for p in np.unique(of):
                    if p != NOBODY:
                        mine = np.flatnonzero(of == p)
                        at = slice(None) if len(mine) == len(k) else _edges_of(size, mine)
                        yield _batch(ddl, [(numbers[p], _write(k[mine]), _write(size[mine]), _write(t[at]), _write(w[at]))])

        edges = self.rows.hint("shuffle_replicate_nl").crossJoin(owners).mapInArrow(split, ddl)
        edges = edges.withColumn("seq", F.monotonically_increasing_id() + 1).withColumn("owner", F.lit(None).cast("binary"))
        first = owners.hint("shuffle_replicate_nl").crossJoin(self.rows.sparkSession.range(parts).select(F.element_at(F.array(*[F.lit(x).cast("long") for x in numbers]), F.col("id").cast("int") + 1).alias("part")))
        first = first.withColumn("seq", F.lit(0).cast("long"))
        return reliable(first.unionByName(edges, allowMissingColumns=True).repartition(_slots(parts), "part").sortWithinPartitions("part", "seq"))

    def layout(self, parts: int = 0, placement: Placement | None = None) -> Layout:
        """The edges in their partitions, for any number of runs."""
        parts = placement.parts if placement else parts or self.graph.num_parts
        if parts >= NOBODY:
            raise ValueError(f"packed edges lie in less than {NOBODY} partitions")
        with round_settings(self.rows.sparkSession, _slots(parts), ROWS_A_BATCH):
            owners = self.owners(parts, placement)
            placed = self.placed(parts, owners)
        forget(owners)
        return Layout(parts, placed)

    def free(self) -> None:
        forget(self.rows)


def bundled(g: PropertyGraph, weight: str | None = "w", a_row: int = 0) -> Bundles | None:
    """The packed edges of a graph, or None where its ids or weights do not allow it."""
    whole = ("bigint", "int", "smallint", "tinyint")
    if any(dict(df.dtypes)[c] not in whole for df, c in ((g.vertices, "id"), (g.edges, "src"), (g.edges, "dst"), *([(g.edges, weight)] if weight else []))):
        return None
    low, high, n, different = g.vertices.agg(F.min("id"), F.max("id"), F.count(F.lit(1)), F.count_distinct("id")).first()
    if low is None or n != different or high - low >= min(SPREAD * n, (1 << 31) - 1):
        return None
    return Bundles(g, low, high, weight, a_row or EDGES_A_ROW)


class _Sender:
    """A partition in a round: what its vertices with news send."""

    def __init__(self, row: dict, numbers: list[int], at_sender: bool, sweeps: int):
        self.part, self.numbers, self.at_sender, self.sweeps, self.held = row["part"], numbers, at_sender, sweeps, []
        self.owner, self.state = np.frombuffer(row["owner"], np.int16), (row["own_k"], row["own_m"])
        self.dist = np.full(len(self.owner), FAR)
        news = np.frombuffer(row["news"], bool)
        self.dist[_read(row["own_k"])[news]] = _read(row["own_m"])[news]
        self.last = int(_read(row["own_m"])[news].max()) if news.any() else None
        # messages to no vertex have the last place
        self.best = np.full(len(self.owner) + 1, FAR) if at_sender else None
        self.sent = self.shipped = 0

    def send(self, row: dict) -> Iterator[tuple]:
        k, size = _read(row["k"]), _read(row["size"])
        now = self.dist[k]
        chosen = np.flatnonzero(now < FAR)
        if not len(chosen):
            return
        at = slice(None) if len(chosen) == len(k) else _edges_of(size, chosen)
        t, w = _read(row["t"])[at], _read(row["w"])[at]
        self.sent += len(t)
        if int(w.min()) < 0:
            raise ValueError("negative weight")
        if self.last > FAR - 1 - int(w.max()):
            raise OverflowError("a distance beyond 64 bits")
        m = np.repeat(now[chosen], size[chosen]) + w
        if self.at_sender:
            np.minimum.at(self.best, t, m)
        else:
            yield from self.ship(t, m)

    def sweep(self) -> None:
        """Messages within the partition are read first, so many times; all whose distance fell then send. The edges are held for that."""
        k, all_, p = _read(self.state[0]), _read(self.state[1]).astype(np.int64), self.numbers.index(self.part)
        news, dist = self.dist, np.full(len(self.owner), FAR)
        dist[k] = all_
        changed = news < FAR
        for _ in range(self.sweeps):
            best = np.full(len(self.owner) + 1, FAR)
            for row in self.held:
                own, size = _read(row["k"]), _read(row["size"])
                chosen = np.flatnonzero(news[own] < FAR)
                if len(chosen):
                    at = _edges_of(size, chosen)
                    t, w = _read(row["t"])[at], _read(row["w"])[at]
                    inside = (t >= 0) & (self.owner[t] == p)
                    np.minimum.at(best, t[inside], (np.repeat(news[own[chosen]], size[chosen]) + w)[inside])
            better = best[:-1] < dist
            dist = np.where(better, best[:-1], dist)
            news, changed = np.where(better, dist, FAR), changed | better
        self.dist, self.state = np.where(changed, dist, FAR), (self.state[0], _write(dist[k]))
        self.last = int(dist[changed].max()) if changed.any() else None

    def ship(self, t: np.ndarray, m: np.ndarray) -> Iterator[tuple]:
        of = np.where(t < 0, np.int16(NOBODY), self.owner[t])
        order = np.argsort(of, kind="stable")
        ends = np.searchsorted(of[order], np.arange(len(self.numbers) + 1))
        for p, number in enumerate(self.numbers):
            to = order[ends[p]:ends[p + 1]]
            if len(to):
                self.shipped += len(to)
                k = t[to]
                # combined ones are in order of their receivers, and their steps take less room
                yield number, False, _write(np.diff(k, prepend=k.dtype.type(0)) if self.at_sender else k), _write(m[to]), None, 0, 0, 0, 0

    def end(self) -> Iterator[tuple]:
        if self.held:
            self.sweep()
            for row in self.held:
                yield from self.send(row)
        if self.at_sender:
            t = np.flatnonzero(self.best[:-1] < FAR)
            yield from self.ship(t.astype(np.int32), self.best[t])
        yield self.part, False, None, None, None, 0, 0, self.sent, self.shipped
        yield self.part, True, *self.state, None, 0, 0, 0, 0


def search(b: Bundles, source: int, parts: int = 0, at_sender: bool = True, placement: Placement | None = None, max_rounds: int = 100_000, layout: Layout | None = None, sweeps: int = 0) -> RunResult:
    """Shortest paths from a vertex over packed edges, as `programs.sssp_run`: the same rounds and messages sent, but that a message without a weight wakes nobody.

    The totals of a round are its vertices, those that send (`senders`), the messages along their edges (`sent`), and what
    is left of those after combining in the sender's partition (`shipped`; all that have a receiver without combining).
    `layout`: edges dealt before, that stay. `sweeps`: relaxed barriers as in `relaxed.relaxed_sssp`.
    """
    spark, low, size, began = b.rows.sparkSession, b.low, b.size, perf_counter()
    at = layout or b.layout(parts, placement)
    parts, placed = at.parts, at.placed
    numbers = dealt_to(parts)

    def begin(batches):
        for r in _rows(batches):
            k = np.flatnonzero(np.frombuffer(r["owner"], np.int16) == numbers.index(r["part"]))
            dist = np.where(k + low == source, 0, FAR)
            news = dist < FAR
            yield _batch(_STATE, [(r["part"], True, _write(k), _write(dist), news.tobytes(), len(k), int(news.sum()), 0, 0)])

    def relax(batches):
        one = None
        for r in _rows(batches):
            if r["seq"] == 0:
                if one is not None:
                    yield from (_batch(_STATE, [x]) for x in one.end())
                one = _Sender(r, numbers, at_sender, sweeps)
            elif sweeps and one.last is not None:
                one.held.append(r)
            elif one.last is not None:
                yield from (_batch(_STATE, [x]) for x in one.send(r))
        if one is not None:
            yield from (_batch(_STATE, [x]) for x in one.end())

    def fold(batches):
        own, best, sent, shipped = None, np.full(size, FAR), 0, 0
        for r in _rows(batches):
            if r["own"]:
                own = r
                continue
            sent, shipped = sent + r["sent"], shipped + r["shipped"]
            if r["k"] is not None:
                k, m = _read(r["k"]), _read(r["m"])
                if at_sender:  # each receiver once
                    k = np.cumsum(k, dtype=np.int64)
                    best[k] = np.minimum(best[k], m)
                else:
                    np.minimum.at(best, k, m)
        if own is not None:
            k, dist = _read(own["k"]), _read(own["m"])
            news = best[k] < dist
            yield _batch(_STATE, [(own["part"], True, own["k"], _write(np.where(news, best[k], dist)), news.tobytes(), len(k), int(news.sum()), sent, shipped)])

    def unpack(batches):
        for r in _rows(batches):
            dist = _read(r["m"])
            yield pa.RecordBatch.from_arrays([pa.array(_read(r["k"]).astype(np.int64) + low), pa.array(dist, pa.int64(), mask=dist == FAR)], names=["id", "dist"])

    stats: list[dict] = []

    def note(state: DataFrame, t: float) -> dict:
        vertices, senders, sent, shipped = state.agg(*[F.sum(c) for c in ("vertices", "senders", "sent", "shipped")]).first()
        if stats:
            stats[-1] |= {"sent": sent, "shipped": shipped}
        stats.append({"round": len(stats), "vertices": vertices, "senders": senders, "sent": 0, "shipped": 0, "seconds": round(perf_counter() - t, 4)})
        return stats[-1]

    with round_settings(spark, _slots(parts), ROWS_A_BATCH):
        t = perf_counter()
        state = reliable(placed.where("seq = 0").select("part", "owner").mapInArrow(begin, _STATE))
        row = note(state, t)
        while row["senders"] and len(stats) <= max_rounds:
            t = perf_counter()
            news = state.select("part", F.lit(0).cast("long").alias("seq"), F.col("k").alias("own_k"), F.col("m").alias("own_m"), "news")
            news = news.repartition(_slots(parts), "part")
            sent = placed.join(news, ["part", "seq"], "left").mapInArrow(relax, _STATE)
            old, state = state, reliable(sent.repartition(_slots(parts), "part").mapInArrow(fold, _STATE))
            row = note(state, t)
            forget(old)
        if layout is None:
            at.free()
    return RunResult(state.mapInArrow(unpack, "id long, dist long"), len(stats) - 1, stats, seconds=perf_counter() - began)
