"""Placement: which partition holds a vertex with its out-edges.

A placement is a function of the id, or a table (id, part) such as one made from labels. The round loop runs under any of
them (`run(..., placement=...)`); `cut` and `balance` measure one without a run.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.scalars import host_of
from ..measures import part_of
from ..model import PropertyGraph

_MASK = 0xFFFFFFFF


def _long_hash(x: int) -> int:
    """Spark's hash of a long, by which it deals rows."""
    turn = lambda v, r: ((v << r) | (v >> (32 - r))) & _MASK
    h = 42
    for k in (x & _MASK, (x >> 32) & _MASK):
        k = turn(k * 0xCC9E2D51 & _MASK, 15) * 0x1B873593 & _MASK
        h = (turn(h ^ k, 13) * 5 + 0xE6546B64) & _MASK
    h ^= 8
    h = (h ^ (h >> 16)) * 0x85EBCA6B & _MASK
    h = (h ^ (h >> 13)) * 0xC2B2AE35 & _MASK
    h ^= h >> 16
    return h - (1 << 32) if h >> 31 else h


def dealt_to(n: int) -> list[int]:
    """For each of n partitions the least number that Spark deals to it, so that a part has a partition of its own."""
    out: dict[int, int] = {}
    x = 0
    while len(out) < n:
        out.setdefault(_long_hash(x) % n, x)
        x += 1
    return [out[p] for p in range(n)]


@dataclass
class Placement:
    """`parts` partitions; `of` is a function from the id to a number from 0 to parts - 1, or a table (id, part).

    Ids that a table lacks are placed by the hash of the id.
    """

    parts: int
    of: Callable[[Column], Column] | DataFrame

    def __post_init__(self):
        self.numbers = dealt_to(self.parts)

    def _dealt(self, part: Column) -> Column:
        return F.element_at(F.array(*[F.lit(x).cast("long") for x in self.numbers]), part.cast("int") + 1)

    def placed(self, rows: DataFrame, by: str, name: str) -> DataFrame:
        """`rows` with the column `name`, the number that deals the id in column `by` to its partition."""
        if callable(self.of):
            return rows.withColumn(name, self._dealt(self.of(F.col(by))))
        table = self.of.select(F.col("id").alias("id_of_part"), F.col("part").alias("part_of_id"))
        known = F.coalesce("part_of_id", part_of(by, self.parts))
        return rows.join(table, F.col(by) == F.col("id_of_part"), "left").withColumn(name, self._dealt(known)).drop("id_of_part", "part_of_id")

    def number_of(self, part: int) -> int:
        return self.numbers[part]


def hashed(n: int) -> Placement:
    """By the MD5 of the id, which any engine can compute again."""
    return Placement(n, lambda c: part_of(c, n))


def by_hash(g: PropertyGraph, n: int) -> DataFrame:
    return g.vertices.select("id", part_of("id", n).alias("part"))


def by_key(g: PropertyGraph, n: int, key: Callable[[Column], Column]) -> DataFrame:
    """Vertices of equal key share a partition."""
    return g.vertices.select("id", part_of(key(F.col("id")), n).alias("part"))


def keyed(n: int, key: Callable[[Column], Column]) -> Placement:
    return Placement(n, lambda c: part_of(key(c), n))


def by_host(g: PropertyGraph, n: int) -> DataFrame:
    """Pages of one site share a partition."""
    return by_key(g, n, host_of)


def by_label(g: PropertyGraph, n: int, rounds: int = 2) -> DataFrame:
    """Neighbourhoods found by votes share a partition; one too large for a partition is dealt by hash instead."""
    from ..algos.clusters import label_propagation

    return label_parts(label_propagation(g, rounds), n)


def label_parts(labels: DataFrame, n: int) -> DataFrame:
    sizes = labels.groupBy("label").agg(F.count(F.lit(1)).alias("size"))
    room = labels.agg(F.ceil(F.count(F.lit(1)) / F.lit(n)).alias("room"))
    big = sizes.join(F.broadcast(room)).where("size > room").select("label", F.lit(True).alias("big"))
    return labels.join(big, "label", "left").select("id", F.when(F.col("big"), part_of("id", n)).otherwise(part_of("label", n)).alias("part"))


def cut(g: PropertyGraph, placed: DataFrame) -> DataFrame:
    """(edges, cut): edges whose ends are in different partitions; targets without a vertex count as elsewhere."""
    a = placed.select(F.col("id").alias("src"), F.col("part").alias("a"))
    b = placed.select(F.col("id").alias("dst"), F.col("part").alias("b"))
    away = (~F.col("a").eqNullSafe(F.col("b"))).cast("long")
    return g.edges.select("src", "dst").join(a, "src").join(b, "dst", "left").agg(F.count(F.lit(1)).alias("edges"), F.coalesce(F.sum(away), F.lit(0)).cast("long").alias("cut"))


def balance(g: PropertyGraph, placed: DataFrame, n: int) -> DataFrame:
    """Largest partition over the mean, of vertices and of edges."""
    return degree_balance(g.edges.groupBy(F.col("src").alias("id")).agg(F.count(F.lit(1)).alias("d")), placed, n)


def degree_balance(d: DataFrame, placed: DataFrame, n: int) -> DataFrame:
    """The same from the numbers of edges (id, d)."""
    by = placed.join(d, "id", "left").groupBy("part").agg(F.count(F.lit(1)).alias("v"), F.sum(F.coalesce("d", F.lit(0))).alias("e"))
    ratio = lambda c: F.round(F.max(c) * n / F.sum(c), 6)
    return by.agg(ratio("v").alias("vertex_skew"), ratio("e").alias("edge_skew"))


def placed_anew(g: PropertyGraph, placed: DataFrame, n: int, most: float = 2.0) -> tuple[DataFrame, bool]:
    """The placement, or one by hash if its edges are skewed beyond `most` times the mean; and whether it changed."""
    if (balance(g, placed, n).first()["edge_skew"] or 0) <= most:
        return placed, False
    return by_hash(g, n), True
