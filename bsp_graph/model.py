"""Property graphs: vertices (id, values ...) and directed edges (src, dst, values ...)."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass
class PropertyGraph:
    vertices: DataFrame
    edges: DataFrame
    num_parts: int = 0

    def __post_init__(self):
        self.num_parts = self.num_parts or int(self.vertices.sparkSession.conf.get("spark.sql.shuffle.partitions"))


def from_edges(edges: DataFrame, num_parts: int = 0) -> PropertyGraph:
    """The vertices are the ends of the edges."""
    ends = edges.select(F.col("src").alias("id")).union(edges.select("dst")).distinct()
    return PropertyGraph(ends, edges, num_parts)


def reverse(g: PropertyGraph) -> PropertyGraph:
    others = [c for c in g.edges.columns if c not in ("src", "dst")]
    return PropertyGraph(g.vertices, g.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), *others), g.num_parts)


def symmetrize(edges: DataFrame, weight: str = "w") -> DataFrame:
    """Both directions of every edge; weights of equal pairs are added."""
    has = weight in edges.columns
    w = F.col(weight) if has else F.lit(1)
    both = edges.select("src", "dst", w.alias("w")).union(edges.select("dst", "src", w.alias("w")))
    return both.where("src != dst").groupBy("src", "dst").agg(F.sum("w").alias("w"))


def dedupe_edges(edges: DataFrame, how: str = "sum") -> DataFrame:
    agg = {"sum": F.sum, "min": F.min, "max": F.max}[how]
    return edges.groupBy("src", "dst").agg(agg("w").alias("w"))


def drop_loops(edges: DataFrame) -> DataFrame:
    return edges.where("src != dst")


def prune_dangling(g: PropertyGraph) -> PropertyGraph:
    kept = g.edges.join(g.vertices.select(F.col("id").alias("dst")), "dst", "left_semi").select(*g.edges.columns)
    return PropertyGraph(g.vertices, kept, g.num_parts)


def subgraph(g: PropertyGraph, vertex: str | None = None, edge: str | None = None) -> PropertyGraph:
    """Vertices and edges that satisfy the predicates; edges keep both ends inside."""
    v = g.vertices.where(vertex) if vertex else g.vertices
    e = g.edges.where(edge) if edge else g.edges
    ids = v.select("id")
    e = e.join(ids.withColumnRenamed("id", "src"), "src", "left_semi").join(ids.withColumnRenamed("id", "dst"), "dst", "left_semi")
    return PropertyGraph(v, e.select(*g.edges.columns), g.num_parts)


def out_degrees(g: PropertyGraph) -> DataFrame:
    d = g.edges.groupBy(F.col("src").alias("id")).agg(F.count(F.lit(1)).alias("out_degree"))
    return g.vertices.select("id").join(d, "id", "left").select("id", F.coalesce("out_degree", F.lit(0)).alias("out_degree"))


def triplets(g: PropertyGraph) -> DataFrame:
    """Every edge with the values of its source."""
    return g.edges.join(g.vertices.withColumnRenamed("id", "src"), "src")


def validate_graph(g: PropertyGraph) -> dict[str, int]:
    """Counts of what a graph must not have: null or repeated ids, edges without a source vertex, negative weights."""
    repeated = g.vertices.groupBy("id").count().where("count > 1 OR id IS NULL").count()
    orphans = g.edges.join(g.vertices.select(F.col("id").alias("src")), "src", "left_anti").count()
    negative = g.edges.where("w < 0").count() if "w" in g.edges.columns else 0
    return {"bad_ids": repeated, "edges_without_source": orphans, "negative_weights": negative}


def encode_ids(g: PropertyGraph) -> tuple[PropertyGraph, DataFrame]:
    """Long ids for ids of any type: a 64-bit hash, checked for collisions; with the dictionary (id, code)."""
    names = g.vertices.select("id").union(g.edges.select("dst")).distinct().select("id", F.xxhash64("id").alias("code"))
    if names.groupBy("code").count().where("count > 1").limit(1).count():
        raise ValueError("two ids share a hash")
    v = g.vertices.select(F.xxhash64("id").alias("id"), *[c for c in g.vertices.columns if c != "id"])
    e = g.edges.select(F.xxhash64("src").alias("src"), F.xxhash64("dst").alias("dst"), *[c for c in g.edges.columns if c not in ("src", "dst")])
    return PropertyGraph(v, e, g.num_parts), names
