"""Secret scan with an incremental blob ledger.

Every text is a blob addressed by the SHA-256 of its bytes. A ledger in a shared folder records which pairs of blob and
rule version have been scanned, and the findings. A scan takes only pairs that the ledger lacks: one row of each such
blob is read (whole text), its unseen rules are run, and findings and pairs are appended. Findings are then joined back
to every path (document, and version of it) that holds the blob. A blob that a third of all rows share is read once.

Defined cases: null text counts as empty (a blob without findings); rows without id and repeated rows are paths like any
other; several texts under one id are several blobs; an empty table gives an empty result; further columns are ignored.
"""

from __future__ import annotations

import re
import uuid
from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import cut, shared_dir, spread_join, text_or_empty

# Rules as (kind, version, pattern, group whose length counts, least length, letters in either case).
RULES = [
    ("assign", 1, r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 8, True),
    ("access", 1, r"AKIA[A-Z0-9]+", 0, 16, False),
    ("hex", 1, r"[0-9a-f]+", 0, 32, False),
    ("pem", 1, r"-----BEGIN (?:[A-Z]+ )*PRIVATE KEY-----", 0, 1, False),
    ("hosted", 1, r"gh[pousr]_[A-Za-z0-9]{36,}", 0, 1, False),
    ("jwt", 1, r"eyJ[A-Za-z0-9_-]{8,}\.eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]+", 0, 1, False),
]
BASE = ("assign", "access", "hex")
_SPAN = "struct<start:int,place:int,kind:string,end:int>"
_LEDGER = f"blob string, rules array<string>, spans array<{_SPAN}>"


def rule_names(rules=RULES) -> list[str]:
    return [f"{r[0]}@{r[1]}" for r in rules]


def find(text: str, rules=RULES) -> list[tuple[int, int, str, int]]:
    """(start, place of the kind, kind, end) of all findings, by start and kind; code points, end exclusive."""
    out = []
    for place, (kind, _, pattern, group, least, either) in enumerate(rules):
        # Only lower-case runs of hexadecimal digits that are long enough can pass, so shorter ones need not be listed.
        for m in _compiled(pattern if kind != "hex" else r"[0-9a-f]{32,}", either).finditer(text):
            if m.end(group) - m.start(group) >= least:
                out.append((m.start(), place, kind, m.end()))
    return sorted(out)


_cache: dict = {}


def _compiled(pattern: str, either: bool):
    key = (pattern, either)
    if key not in _cache:
        _cache[key] = re.compile(pattern, re.ASCII | (re.IGNORECASE if either else 0))
    return _cache[key]


class BlobLedger:
    """Scanned pairs of blob and rule version with their findings, in Parquet files under `path`."""

    def __init__(self, spark: SparkSession, path: str | None = None):
        self.spark, self.path = spark, path or f"{shared_dir(spark)}/blob-ledger-{uuid.uuid4().hex}"

    def entries(self) -> DataFrame:
        """One row for each blob and scan of it."""
        fs_path = self.spark._jvm.org.apache.hadoop.fs.Path(self.path)
        if not fs_path.getFileSystem(self.spark._jsc.hadoopConfiguration()).exists(fs_path):
            return self.spark.createDataFrame([], _LEDGER)
        return self.spark.read.schema(_LEDGER).parquet(self.path)

    def scan(self, paths: DataFrame, rules=RULES) -> int:
        """Scans blobs of `paths` (doc_id, text, ...) for pairs not seen yet; returns the number of blobs read."""
        names, places = rule_names(rules), {n: i for i, n in enumerate(rule_names(rules))}
        blobs = paths.select("doc_id", F.sha2(text_or_empty(paths), 256).alias("blob"), text_or_empty(paths).alias("body"))
        first = blobs.groupBy("blob").agg(F.min("doc_id").alias("reader"))
        seen = self.entries().groupBy("blob").agg(F.flatten(F.collect_list("rules")).alias("seen"))
        todo = (
            first.join(seen, "blob", "left")
            .withColumn("rules", F.array_except(F.array(*[F.lit(n) for n in names]), F.coalesce("seen", F.array().cast("array<string>"))))
            .where(F.size("rules") > 0).select("blob", "reader", "rules")
        )
        todo = cut(todo)
        right = todo.select(F.col("blob").alias("b2"), "reader", "rules")
        reads = blobs.join(right.hint("shuffle_hash"), F.col("doc_id").eqNullSafe(F.col("reader")) & (F.col("blob") == F.col("b2")))
        schema = T.StructType.fromDDL(_LEDGER)
        from pyspark.sql.pandas.types import to_arrow_schema

        arrow = to_arrow_schema(schema)

        def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                out = []
                wanted = batch.column(1)
                for i in range(batch.num_rows):
                    todo_rules = [rules[places[n]] for n in wanted[i].as_py()]
                    order = {r[0]: j for j, r in enumerate(rules)}
                    spans = [(s, order[k], k, e) for s, _, k, e in find(batch.column(2)[i].as_py(), todo_rules)]
                    out.append([{"start": s, "place": p, "kind": k, "end": e} for s, p, k, e in sorted(spans)])
                yield pa.RecordBatch.from_arrays([batch.column(0).cast(arrow.field(0).type), wanted.cast(arrow.field(1).type), pa.array(out, arrow.field(2).type)], schema=arrow)

        reads.select("blob", "rules", "body").mapInArrow(run, schema).write.mode("append").parquet(self.path)
        return todo.count()

    def findings(self, paths: DataFrame) -> DataFrame:
        """(doc_id, blob, spans) of every path, empty spans included."""
        held = self.entries().where(F.size("spans") > 0).select("blob", F.explode("spans").alias("s")).distinct().groupBy("blob").agg(F.array_sort(F.collect_list("s")).alias("spans"))
        rows = cut(paths.select("doc_id", F.sha2(text_or_empty(paths), 256).alias("blob")))
        found = spread_join(rows, held, "blob", rows.groupBy("blob").agg(F.count(F.lit(1)).alias("n")))
        return found.select("doc_id", "blob", F.coalesce("spans", F.array().cast(f"array<{_SPAN}>")).alias("spans"))


def digests(found: DataFrame) -> DataFrame:
    """Counts and joined spans of the findings."""
    of = lambda kind: F.size(F.filter("spans", lambda s: s["kind"] == kind)).cast("long").alias(f"n_{kind}")
    joined = lambda spans: F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")
    return found.select("doc_id", *[of(k) for k in BASE], F.sha2(joined(F.filter("spans", lambda s: s["kind"].isin(*BASE))), 256).alias("base_sha256"), joined(F.col("spans")).alias("spans"))


def scan_documents(docs: DataFrame) -> DataFrame:
    ledger = BlobLedger(docs.sparkSession)
    paths = docs.select("doc_id", "text")
    ledger.scan(paths)
    return digests(ledger.findings(paths))
