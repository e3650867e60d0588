"""Relational operators around graphs: selections, joins, windows, groupings and sets over vertices, edges and events.

Each is one declarative plan. What a task gathers is bounded by the answer (`k` rows, one row a group), never by a group.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..model import PropertyGraph, out_degrees
from ..session import reliable


def with_out_degree(g: PropertyGraph) -> PropertyGraph:
    return PropertyGraph(g.vertices.join(out_degrees(g), "id"), g.edges, g.num_parts)


def induced(g: PropertyGraph, ids: DataFrame) -> PropertyGraph:
    """The vertices of `ids` (one column) and the edges between them."""
    kept = ids.toDF("id").distinct()
    e = g.edges.join(kept.withColumnRenamed("id", "src"), "src", "left_semi").join(kept.withColumnRenamed("id", "dst"), "dst", "left_semi")
    return PropertyGraph(g.vertices.join(kept, "id", "left_semi"), e.select(*g.edges.columns), g.num_parts)


def as_bipartite(edges: DataFrame) -> DataFrame:
    """Two sides with disjoint ids: lefts even, rights odd."""
    others = [c for c in edges.columns if c not in ("src", "dst")]
    return edges.select((2 * F.col("src")).alias("src"), (2 * F.col("dst") + 1).alias("dst"), *others)


def triplets_full(g: PropertyGraph) -> DataFrame:
    """Every edge with the values of both ends, prefixed src_ and dst_."""
    names = [c for c in g.vertices.columns if c != "id"]
    side = lambda s: g.vertices.select(F.col("id").alias(s), *[F.col(c).alias(f"{s}_{c}") for c in names])
    return g.edges.join(side("src"), "src").join(side("dst"), "dst")


def frontier_edges(g: PropertyGraph, ids: DataFrame, most_rows: int = 1_000_000) -> DataFrame:
    """Out-edges of a frontier. It is broadcast if it has at most `most_rows` rows, else joined by a shuffle."""
    one = ids.toDF("src").distinct()
    small = one.limit(most_rows + 1).count() <= most_rows
    return g.edges.join(F.broadcast(one) if small else one, "src", "left_semi")


def missing_targets(g: PropertyGraph) -> DataFrame:
    """Ids that edges lead to without a vertex."""
    return g.edges.select(F.col("dst").alias("id")).distinct().join(g.vertices.select("id"), "id", "left_anti")


def top_per_vertex(rows: DataFrame, by: str, k: int, *order: Column) -> DataFrame:
    """The first k rows of each vertex; the limit is pushed below the exchange by Spark's window group limit."""
    return rows.withColumn("place", F.row_number().over(Window.partitionBy(by).orderBy(*order))).where(F.col("place") <= k)


def best_by(rows: DataFrame, by: str, value: str, of: str) -> DataFrame:
    """The `value` with the largest `of`, the least value of equals; partial aggregation keeps one row a group and task."""
    best = F.min_by(value, F.struct((-F.col(of)).alias("a"), F.col(value).alias("b")))
    return rows.groupBy(by).agg(best.alias(value), F.max(of).alias(of))


def as_of(left: DataFrame, right: DataFrame, by: str, ts: str, value: str) -> DataFrame:
    """Each row of `left` with the last `value` of `right` at its time or before, by `by`: one union, one sort, no join.

    Keys with very many rows make one long window, which Spark spills; rows of equal time in `right` come first, the
    largest value last.
    """
    cols = [c for c in left.columns]
    kind = dict(right.dtypes)[value]
    a = left.select(*cols, F.lit(None).cast(kind).alias("seen"), F.lit(1).alias("late"))
    b = right.select(*[F.col(c).alias(c) if c in (by, ts) else F.lit(None).cast(dict(left.dtypes)[c]).alias(c) for c in cols], F.col(value).alias("seen"), F.lit(0).alias("late"))
    w = Window.partitionBy(by).orderBy(ts, "late", "seen").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return a.unionByName(b).withColumn(value, F.last("seen", ignorenulls=True).over(w)).where("late = 1").select(*cols, value)


def next_event(events: DataFrame, by: str = "user_id") -> DataFrame:
    """Each event with the next and the previous one of the same user."""
    w = Window.partitionBy(by).orderBy("ts", "event_id")
    return events.select("event_id", by, F.lag("event_id").over(w).alias("before"), F.lead("event_id").over(w).alias("after"))


def range_activity(events: DataFrame, seconds: int, by: str = "user_id") -> DataFrame:
    """Number and sum of a user's events in the `seconds` up to each one."""
    e = events.withColumn("us", F.unix_micros(F.col("ts").cast("timestamp")))
    w = Window.partitionBy(by).orderBy("us").rangeBetween(-seconds * 1_000_000, 0)
    return e.select("event_id", by, F.count(F.lit(1)).over(w).alias("events"), F.round(F.sum("value").over(w), 4).alias("total"))


def running_share(ranks: DataFrame, group: str, value: str) -> DataFrame:
    """Running share of a value within its group, largest first."""
    w = Window.partitionBy(group).orderBy(F.col(value).desc(), "id")
    return ranks.select("id", group, F.round(F.sum(value).over(w.rowsBetween(Window.unboundedPreceding, 0)) / F.sum(value).over(Window.partitionBy(group)), 6).alias("share"))


def cube_of(rows: DataFrame, keys: list[str], value: str) -> DataFrame:
    """Sums over all subsets of the keys; `level` names the subset (bit set: key left out)."""
    return rows.cube(*keys).agg(F.grouping_id(*keys).cast("long").alias("level"), F.round(F.sum(value), 2).alias("total"), F.count(F.lit(1)).alias("rows")).select(*keys, "level", "total", "rows")


def rollup_of(rows: DataFrame, keys: list[str]) -> DataFrame:
    return rows.rollup(*keys).agg(F.grouping_id(*keys).cast("long").alias("level"), F.count(F.lit(1)).alias("rows")).select(*keys, "level", "rows")


def edge_union(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.select("src", "dst").union(b.select("src", "dst")).distinct()


def edge_intersect(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.select("src", "dst").intersect(b.select("src", "dst"))


def edge_minus(a: DataFrame, b: DataFrame, bag: bool = False) -> DataFrame:
    x, y = a.select("src", "dst"), b.select("src", "dst")
    return x.exceptAll(y) if bag else x.subtract(y)


def sample_vertices(g: PropertyGraph, share: float, seed: int = 42) -> DataFrame:
    """A sample by the hash of the id: the same vertices in every run and for every layout."""
    from ..functions.scalars import random_unit

    return g.vertices.where(random_unit(seed, 0, F.col("id")) < share)


def adjacency(g: PropertyGraph, most: int) -> DataFrame:
    """Targets of each vertex as sorted lists of at most `most`: (id, chunk, targets), chunks numbered from 0 in the order of targets.

    Targets are numbered by range partitions of all edges, so no task holds all edges of a hub.
    """
    e = g.edges.select("src", "dst")
    hubs = out_degrees(g).where(F.col("out_degree") > most).select(F.col("id").alias("src"))
    lists = lambda df: df.groupBy(F.col("src").alias("id"), "chunk").agg(F.array_sort(F.collect_list("dst")).alias("targets"))
    small = lists(e.join(hubs, "src", "left_anti").withColumn("chunk", F.lit(0).cast("long")))
    # Rows of a hub in each range, and before it, give every row its place.
    large = reliable(e.join(hubs, "src", "left_semi").repartitionByRange("src", "dst").sortWithinPartitions("src", "dst").withColumn("part", F.spark_partition_id()))
    before = large.groupBy("src", "part").agg(F.count(F.lit(1)).alias("n"))
    before = before.withColumn("before", F.sum("n").over(Window.partitionBy("src").orderBy("part")) - F.col("n")).drop("n")
    own = F.row_number().over(Window.partitionBy("src", "part").orderBy("dst")) - 1
    placed = large.withColumn("own", own).join(before, ["src", "part"])
    return small.unionByName(lists(placed.select("src", "dst", F.floor((F.col("own") + F.col("before")) / most).cast("long").alias("chunk"))))


def value_profile(rows: DataFrame, value: str) -> DataFrame:
    return rows.agg(F.count(value).alias("n"), F.countDistinct(value).alias("different"), F.min(value).alias("least"), F.max(value).alias("most"), F.round(F.avg(value), 4).alias("mean"))


def session_counts(events: DataFrame, minutes: int, by: str = "user_id") -> DataFrame:
    """Sessions: events of a user less than `minutes` apart."""
    s = events.groupBy(by, F.session_window("ts", f"{minutes} minutes")).agg(F.count(F.lit(1)).alias("events"))
    return s.groupBy(by).agg(F.count(F.lit(1)).alias("sessions"), F.max("events").alias("longest"))
