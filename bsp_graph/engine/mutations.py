"""Topology changes between rounds, in fixed order, with handlers for conflicts."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import PropertyGraph


@dataclass
class Mutations:
    """Requests of one round; any of them may be None. Schemas as those of the graph's tables; removals by key."""

    remove_edges: DataFrame | None = None
    remove_vertices: DataFrame | None = None
    add_vertices: DataFrame | None = None
    add_edges: DataFrame | None = None


@dataclass
class Handlers:
    """What becomes of requests that meet, or that meet nothing.

    add_vertex: one id asked for more than once: "min" or "max" of the values, or a function from all rows asked for to
    one row an id. old_vertex: one that is there already: "keep" it, or "replace" its values.
    add_edge: equal edges: "keep_all", "min", "max", or a function from all rows to those that come.
    new_source: added edges without a source vertex: "drop" or "create".
    remove_vertex, remove_edge: removals of what is not there: "ignore", "fail", or a function that gets the rows.
    dangling: edges that lead to a removed vertex: "keep" (their owner is elsewhere; their messages are then missing
    ones) or "drop".
    """

    add_vertex: str | Callable[[DataFrame], DataFrame] = "min"
    old_vertex: str = "keep"
    add_edge: str | Callable[[DataFrame], DataFrame] = "keep_all"
    new_source: str = "drop"
    remove_vertex: str | Callable[[DataFrame], None] = "ignore"
    remove_edge: str | Callable[[DataFrame], None] = "ignore"
    dangling: str = "keep"


def _resolve(rows: DataFrame, keys: list[str], how: str | Callable) -> DataFrame:
    """One row a key. Among several, the least values by default, which makes the arbitrary choice repeatable."""
    if callable(how):
        return how(rows)
    values = [c for c in rows.columns if c not in keys]
    if not values:
        return rows.distinct()
    pick = F.max if how == "max" else F.min
    return rows.groupBy(*keys).agg(pick(F.struct(*values)).alias("s")).select(*keys, *[F.col("s")[v].alias(v) for v in values])


def _nothing_there(asked: DataFrame, there: DataFrame, keys: list[str], how: str | Callable) -> None:
    if how == "ignore":
        return
    lost = asked.select(*keys).distinct().join(there.select(*keys), keys, "left_anti")
    if callable(how):
        how(lost)
    elif (first := lost.first()) is not None:
        raise KeyError(f"asked to remove {tuple(first)}, which is not there")


def apply_mutations(g: PropertyGraph, m: Mutations, handlers: Handlers | None = None, **how) -> PropertyGraph:
    """Edges go, then vertices with their out-edges, then vertices come, then edges. `how`: fields of Handlers."""
    h = handlers or Handlers(**how)
    v, e = g.vertices, g.edges
    if m.remove_edges is not None:
        _nothing_there(m.remove_edges, e, ["src", "dst"], h.remove_edge)
        e = e.join(m.remove_edges.select("src", "dst").distinct(), ["src", "dst"], "left_anti").select(*g.edges.columns)
    if m.remove_vertices is not None:
        _nothing_there(m.remove_vertices, v, ["id"], h.remove_vertex)
        gone = m.remove_vertices.select("id").distinct()
        v = v.join(gone, "id", "left_anti").select(*g.vertices.columns)
        e = e.join(gone.withColumnRenamed("id", "src"), "src", "left_anti").select(*g.edges.columns)
        if h.dangling == "drop":
            e = e.join(gone.withColumnRenamed("id", "dst"), "dst", "left_anti").select(*g.edges.columns)
    if m.add_vertices is not None:
        asked = _resolve(m.add_vertices, ["id"], h.add_vertex).select(*g.vertices.columns)
        if h.old_vertex == "replace":
            v = v.join(asked.select("id"), "id", "left_anti").select(*g.vertices.columns).unionByName(asked)
        else:
            v = v.unionByName(asked.join(v.select("id"), "id", "left_anti").select(*g.vertices.columns))
    if m.add_edges is not None:
        asked = m.add_edges if h.add_edge == "keep_all" else _resolve(m.add_edges, ["src", "dst"], h.add_edge)
        ids = v.select(F.col("id").alias("src"))
        if h.new_source == "create":
            made = asked.join(ids, "src", "left_anti").select(F.col("src").alias("id")).distinct()
            v = v.unionByName(made, allowMissingColumns=True)
            e = e.unionByName(asked.select(*g.edges.columns))
        else:
            e = e.unionByName(asked.join(ids, "src", "left_semi").select(*g.edges.columns))
    return PropertyGraph(v, e, g.num_parts)


def contract(g: PropertyGraph, label_of: DataFrame) -> PropertyGraph:
    """One vertex for each label of (id, label); weights between two labels are added, inner edges go."""
    a = label_of.select(F.col("id").alias("src"), F.col("label").alias("a"))
    b = label_of.select(F.col("id").alias("dst"), F.col("label").alias("b"))
    w = F.col("w") if "w" in g.edges.columns else F.lit(1)
    e = g.edges.join(a, "src").join(b, "dst").where("a != b").groupBy(F.col("a").alias("src"), F.col("b").alias("dst")).agg(F.sum(w).alias("w"))
    return PropertyGraph(label_of.select(F.col("label").alias("id")).distinct(), e, g.num_parts)
