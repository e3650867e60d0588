"""Table functions and aggregate functions in Python, for SQL and the DataFrame API."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F


class HeapChildren:
    """(child) of a vertex in the binary tree over 0 to n - 1."""

    def eval(self, vertex: int, n: int):
        if vertex is not None:
            for child in (2 * vertex + 1, 2 * vertex + 2):
                if child < n:
                    yield (child,)


class AdjacencyLine:
    """(src, dst, w) of a line: an id, a tab, then `target:weight` pairs parted by blanks."""

    def eval(self, line: str):
        head, _, rest = (line or "").partition("\t")
        for pair in rest.split():
            to, _, w = pair.partition(":")
            yield int(head), int(to), float(w or 1)


def register(spark: SparkSession) -> None:
    """Names the table functions for SQL."""
    spark.udtf.register("heap_children", F.udtf(HeapChildren, returnType="child: bigint"))
    spark.udtf.register("adjacency_line", F.udtf(AdjacencyLine, returnType="src: bigint, dst: bigint, w: double"))


def boundary_share():
    """A score of one's own over columns, by batches: the boundary's share of a cluster's weight."""
    def score(inner: pd.Series, boundary: pd.Series) -> pd.Series:
        return (boundary / (inner + boundary)).where(inner + boundary > 0, 0.0)

    return F.pandas_udf(score, "double")


def geometric_mean():
    """An aggregate of one's own; it sees a group's values at once, so groups must fit a task."""
    import numpy as np

    def mean(v: pd.Series) -> float:
        v = v[v > 0]
        return float(np.exp(np.log(v).mean())) if len(v) else 0.0

    return F.pandas_udf(mean, "double")
