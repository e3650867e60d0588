"""Readers and writers of graphs, apart from the computation; own formats subclass GraphReader or GraphWriter."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import PropertyGraph, from_edges

_EDGE = "src long, dst long, w double"


class GraphReader:
    def read(self, spark: SparkSession) -> PropertyGraph:
        raise NotImplementedError


class GraphWriter:
    def write(self, g: PropertyGraph) -> None:
        raise NotImplementedError


@dataclass
class EdgeListReader(GraphReader):
    """Lines of source, target and, if there, weight (1 otherwise); lines with `#` in front are left out."""

    path: str
    sep: str = "\t"
    header: bool = False

    def read(self, spark):
        rows = spark.read.csv(self.path, sep=self.sep, header=self.header, schema=_EDGE, comment="#")
        return from_edges(rows.select("src", "dst", F.coalesce("w", F.lit(1.0)).alias("w")).where("src IS NOT NULL AND dst IS NOT NULL"))


@dataclass
class EdgeListWriter(GraphWriter):
    path: str
    sep: str = "\t"

    def write(self, g):
        g.edges.write.csv(self.path, sep=self.sep)


@dataclass
class AdjacencyReader(GraphReader):
    """A vertex a line: its id, a tab, then `target:weight` pairs parted by blanks; a vertex may have none."""

    path: str

    def read(self, spark):
        cut = F.split("value", "\t")
        rows = spark.read.text(self.path).where("value != ''").select(cut[0].cast("long").alias("id"), F.explode_outer(F.split(F.coalesce(F.get(cut, F.lit(1)), F.lit("")), " ")).alias("e"))
        pair = F.split("e", ":")
        edges = rows.where("e != ''").select(F.col("id").alias("src"), pair[0].cast("long").alias("dst"), F.coalesce(F.get(pair, F.lit(1)).cast("double"), F.lit(1.0)).alias("w"))
        return PropertyGraph(rows.select("id").distinct(), edges)


@dataclass
class AdjacencyWriter(GraphWriter):
    path: str

    def write(self, g):
        w = F.col("w").cast("string") if "w" in g.edges.columns else F.lit("1")
        lists = g.edges.groupBy(F.col("src").alias("id")).agg(F.concat_ws(" ", F.array_sort(F.collect_list(F.concat_ws(":", F.col("dst").cast("string"), w)))).alias("e"))
        g.vertices.select("id").join(lists, "id", "left").select(F.concat_ws("\t", F.col("id").cast("string"), F.coalesce("e", F.lit("")))).write.text(self.path)


@dataclass
class JsonLinesReader(GraphReader):
    """An object a line: id and edges, a list of {dst, w}."""

    path: str

    def read(self, spark):
        rows = spark.read.schema("id long, edges array<struct<dst: long, w: double>>").json(self.path)
        edges = rows.select(F.col("id").alias("src"), F.explode("edges").alias("e")).select("src", "e.dst", F.coalesce("e.w", F.lit(1.0)).alias("w"))
        return PropertyGraph(rows.select("id"), edges)


@dataclass
class JsonLinesWriter(GraphWriter):
    path: str

    def write(self, g):
        lists = g.edges.groupBy(F.col("src").alias("id")).agg(F.collect_list(F.struct("dst", "w")).alias("edges"))
        g.vertices.select("id").join(lists, "id", "left").write.json(self.path)


@dataclass
class ParquetReader(GraphReader):
    """Folders `vertices` and `edges`, with all their columns; `format` may be another columnar one, such as orc."""

    path: str
    format: str = "parquet"

    def read(self, spark):
        return PropertyGraph(*(spark.read.format(self.format).load(f"{self.path}/{part}") for part in ("vertices", "edges")))


@dataclass
class ParquetWriter(GraphWriter):
    path: str
    format: str = "parquet"

    def write(self, g):
        g.vertices.write.format(self.format).save(f"{self.path}/vertices")
        g.edges.write.format(self.format).save(f"{self.path}/edges")


@dataclass
class BucketedWriter(GraphWriter):
    """Tables `name`_vertices and `name`_edges, dealt into buckets by the vertex id and sorted, so that a join of both needs no exchange."""

    name: str
    buckets: int

    def write(self, g):
        for part, df, key in (("vertices", g.vertices, "id"), ("edges", g.edges, "src")):
            df.write.format("parquet").bucketBy(self.buckets, key).sortBy(key).mode("overwrite").saveAsTable(f"{self.name}_{part}")


@dataclass
class CatalogReader(GraphReader):
    """Tables `name`_vertices and `name`_edges of the session's catalog."""

    name: str

    def read(self, spark):
        return PropertyGraph(spark.table(f"{self.name}_vertices"), spark.table(f"{self.name}_edges"))


@dataclass
class DatabaseReader(GraphReader):
    """Rows of a database table as edges, by JDBC; with `column` and its bounds, read in parts side by side."""

    url: str
    table: str
    src: str
    dst: str
    weight: str = "1"
    column: str | None = None
    lower: int = 0
    upper: int = 0
    parts: int = 1

    def read(self, spark):
        rows = spark.read.format("jdbc").option("url", self.url).option("dbtable", self.table)
        if self.column:
            rows = rows.option("partitionColumn", self.column).option("lowerBound", self.lower).option("upperBound", self.upper).option("numPartitions", self.parts)
        return TableReader(rows.load(), self.src, self.dst, self.weight).read(spark)


@dataclass
class TableReader(GraphReader):
    """Rows of any table as edges, by expressions for the ends and the weight; equal pairs are added up."""

    table: DataFrame
    src: str
    dst: str
    weight: str = "1"

    def read(self, spark):
        e = self.table.select(F.expr(self.src).alias("src"), F.expr(self.dst).alias("dst"), F.expr(self.weight).alias("w"))
        return from_edges(e.where("src IS NOT NULL AND dst IS NOT NULL").groupBy("src", "dst").agg(F.sum("w").alias("w")))


def save_result(vertices: DataFrame, path: str, format: str = "parquet") -> None:
    """Writes the vertices that a run returns."""
    vertices.write.format(format).save(path)


def emitted(vertices: DataFrame, condition: str) -> DataFrame:
    """Only the vertices that a result is about, such as heads of clusters."""
    return vertices.where(condition)
