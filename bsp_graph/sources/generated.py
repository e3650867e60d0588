"""Data sources of the session: graphs made by a rule, read in parts, and edges written as text by the tasks themselves.

`register(spark)`, then `spark.read.format("generated_graph").option("shape", "tree").option("vertices", n).load()` and
`df.write.format("edge_text").save(path)`.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceWriter, InputPartition, WriterCommitMessage

_EDGE = "src long, dst long, w long"


class GeneratedGraph(DataSource):
    """Edges of a `tree` (k to 2k + 1 and 2k + 2), a `ring`, a `chain` or a `clique` over ids 0 to `vertices` - 1."""

    @classmethod
    def name(cls) -> str:
        return "generated_graph"

    def schema(self) -> str:
        return _EDGE

    def reader(self, schema) -> DataSourceReader:
        return _Ranges(self.options.get("shape", "tree"), int(self.options["vertices"]), int(self.options.get("parts", 4)))


@dataclass
class _Range(InputPartition):
    lo: int
    hi: int


class _Ranges(DataSourceReader):
    def __init__(self, shape: str, n: int, parts: int):
        if shape not in ("tree", "ring", "chain", "clique"):
            raise ValueError(shape)
        self.shape, self.n, self.parts = shape, n, max(1, parts)

    def partitions(self) -> list[InputPartition]:
        cuts = [self.n * i // self.parts for i in range(self.parts + 1)]
        return [_Range(a, b) for a, b in zip(cuts, cuts[1:]) if a < b] or [_Range(0, 0)]

    def read(self, partition: _Range) -> Iterator[tuple]:
        n = self.n
        for k in range(partition.lo, partition.hi):
            targets = {
                "tree": lambda k: (2 * k + 1, 2 * k + 2), "ring": lambda k: ((k + 1) % n,), "chain": lambda k: (k + 1,), "clique": lambda k: (x for x in range(n) if x != k),
            }[self.shape](k)
            for t in targets:
                if t < n:
                    yield k, t, 1


class EdgeText(DataSource):
    """Edges as lines of source, target and weight parted by tabs, a file a task; the number of lines is written on commit."""

    @classmethod
    def name(cls) -> str:
        return "edge_text"

    def schema(self) -> str:
        return _EDGE

    def writer(self, schema, overwrite: bool) -> DataSourceWriter:
        return _TextWriter(self.options["path"], [f.name for f in schema.fields])


@dataclass
class _Written(WriterCommitMessage):
    lines: int


class _TextWriter(DataSourceWriter):
    def __init__(self, path: str, names: list[str]):
        self.path, self.names = path, names

    def _place(self, name: str):
        from pyarrow import fs

        store, path = fs.FileSystem.from_uri(self.path) if "://" in self.path or self.path.startswith("/") else (fs.LocalFileSystem(), self.path)
        store.create_dir(path)
        return store, f"{path}/{name}"

    def write(self, rows) -> WriterCommitMessage:
        from pyspark import TaskContext

        store, path = self._place(f"part-{TaskContext.get().partitionId():06d}.tsv")
        n = 0
        with store.open_output_stream(path) as out:  # a task done again replaces its file
            for row in rows:
                out.write(("\t".join(str(row[c]) for c in self.names) + "\n").encode())
                n += 1
        return _Written(n)

    def commit(self, messages) -> None:
        store, path = self._place("_SUCCESS")
        with store.open_output_stream(path) as out:
            out.write(str(sum(m.lines for m in messages if m is not None)).encode())

    def abort(self, messages) -> None:
        pass  # without the mark of success the files do not count


def register(spark: SparkSession) -> None:
    for source in (GeneratedGraph, EdgeText):
        spark.dataSource.register(source)
