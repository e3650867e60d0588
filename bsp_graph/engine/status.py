"""What a run is doing, for people who look: a line a round, and a page."""

from __future__ import annotations

import html
import json

from pyspark.sql import SparkSession


class StatusBoard:
    """Keeps the rounds of a run in `path`, a JSON file and an HTML page that are written anew after each round."""

    def __init__(self, spark: SparkSession, path: str, title: str = "run"):
        self.spark, self.path, self.title, self.rounds = spark, path.rstrip("/"), title, []

    def note(self, ctx, row: dict) -> None:
        self.rounds.append({**row, "phase": ctx.phase, "aggregates": {k: v for k, v in ctx.agg.items()}})
        self._put("rounds.json", json.dumps({"title": self.title, "vertices": ctx.num_vertices, "edges": ctx.num_edges, "rounds": self.rounds}, default=str))
        self._put("index.html", self.page(ctx))

    def page(self, ctx) -> str:
        names = list(dict.fromkeys(k for r in self.rounds for k in r))
        cell = lambda tag, x: f"<{tag}>{html.escape(str(x))}</{tag}>"
        head = "".join(cell("th", n) for n in names)
        body = "".join("<tr>" + "".join(cell("td", r.get(n, "")) for n in names) + "</tr>" for r in self.rounds)
        return f"<html><body><h1>{html.escape(self.title)}</h1><p>round {ctx.round}, {ctx.num_vertices} vertices, {ctx.num_edges} edges</p><table><tr>{head}</tr>{body}</table></body></html>"

    def _put(self, name: str, text: str) -> None:
        jvm = self.spark._jvm
        path = jvm.org.apache.hadoop.fs.Path(f"{self.path}/{name}")
        out = path.getFileSystem(self.spark._jsc.hadoopConfiguration()).create(path, True)
        try:
            out.write(bytearray(text.encode()))
        finally:
            out.close()
