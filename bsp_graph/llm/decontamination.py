"""Benchmark decontamination by greedy string tiling.

Rolling Karp-Rabin hashes of `seed` tokens are taken at every place of documents and benchmark items; equal hashes join
as seeds. For each document and item, maximal runs of seeds along a diagonal are matches; the longest match free of
marked tokens is marked as a tile, again and again, until none is left, so every token is used once and the passages may
come in any order. The share of the item's tokens that tiles cover is held against a threshold.

Only hashes that the benchmark may have leave a document: a bit table of bounded size over the benchmark's hashes goes
to all tasks (more bits only mean fewer needless rows; the join decides). Two places are a seed if their tokens are equal,
not their hashes alone. A passage that many documents share stays one group a document. Items shorter than a seed are
matched as a whole.

Defined cases: null texts and texts without a token match nothing; items without a token are ignored; repeated rows are
judged alike; empty tables give no match; further columns pass through in `clean`.
"""

from __future__ import annotations

import re
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, groups

SEED, COVERAGE = 5, 0.5
#: Bits a benchmark hash in the table, and its largest size (32 MB).
BITS_A_HASH, MOST_BITS = 64, 1 << 28
_TOKEN = re.compile(r"[^\W_]+")
_BASE = np.uint64(0x100000001B3)


class TokenHashes(dict):
    def __missing__(self, token: str) -> int:
        self[token] = h = xxhash.xxh64_intdigest(token.encode("utf-8", "surrogatepass"), 0) | 1
        return h


def tokens_of(text: str | None) -> list[str]:
    return _TOKEN.findall((text or "").lower())


def token_hashes(memory: TokenHashes, tokens: list[str]) -> np.ndarray:
    return np.fromiter(map(memory.__getitem__, tokens), np.uint64, len(tokens))


def rolling(h: np.ndarray, n: int) -> np.ndarray:
    """Hash of the n tokens from each place on: a polynomial in the token hashes, mixed, with n."""
    if len(h) < n:
        return np.zeros(0, np.uint64)
    out = np.zeros(len(h) - n + 1, np.uint64)
    for i in range(n):
        out = out * _BASE + h[i : len(h) - n + 1 + i]
    out = (out ^ (out >> np.uint64(31))) * np.uint64(0x9E3779B97F4A7C15 + 2 * n)
    return out ^ (out >> np.uint64(29))


def greedy_tiles(seeds: Iterable[tuple[int, int]], seed: int) -> list[tuple[int, int, int]]:
    """Tiles (document place, item place, length) from places at which `seed` tokens agree; longest first."""
    free = set(seeds)
    tiles: list[tuple[int, int, int]] = []
    used_a: set[int] = set()
    used_b: set[int] = set()
    heap = []
    for i, j in free:
        if (i - 1, j - 1) not in free:
            n = 1
            while (i + n, j + n) in free:
                n += 1
            heap.append((-(n + seed - 1), i, j))
    import heapq

    heapq.heapify(heap)
    while heap:
        n, i, j = heapq.heappop(heap)
        n = -n
        taken = [k for k in range(n) if i + k in used_a or j + k in used_b]
        if not taken:
            tiles.append((i, j, n))
            used_a.update(range(i, i + n))
            used_b.update(range(j, j + n))
            continue
        # what earlier tiles left of this match: its free stretches of a seed's length or more
        for lo, hi in zip([-1, *taken], [*taken, n]):
            if hi - lo - 1 >= seed:
                heapq.heappush(heap, (-(hi - lo - 1), i + lo + 1, j + lo + 1))
    return tiles


def item_seeds(benchmark: DataFrame, seed: int = SEED) -> tuple[DataFrame, list[int]]:
    """(item_id, place, h, gram, tokens, n) of the benchmark's seeds; all seed lengths in use (shorter items are one seed)."""

    def explode(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        memory = TokenHashes()
        schema = pa.schema([("item_id", pa.int64()), ("item_place", pa.int32()), ("h", pa.int64()), ("gram", pa.string()), ("tokens", pa.int32()), ("n", pa.int32())])
        for batch in batches:
            for item, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                tokens = tokens_of(text)
                if not tokens:
                    continue
                n = min(seed, len(tokens))
                r = rolling(token_hashes(memory, tokens), n).view(np.int64)
                grams = [" ".join(tokens[i : i + n]) for i in range(len(r))]
                yield pa.RecordBatch.from_arrays([pa.array([item] * len(r), pa.int64()), pa.array(range(len(r)), pa.int32()), pa.array(r), pa.array(grams), pa.array([len(tokens)] * len(r), pa.int32()), pa.array([n] * len(r), pa.int32())], schema=schema)

    found = cut(benchmark.select("item_id", "text").mapInArrow(explode, "item_id long, item_place int, h long, gram string, tokens int, n int"))
    return found, sorted(r[0] for r in found.select("n").distinct().collect())


def _bits(seeds: DataFrame) -> np.ndarray:
    """Bit table of the benchmark's hashes; its places are gathered, never its hashes' rows beyond the table's size."""
    n = seeds.count()
    size = 1 << max(16, min(MOST_BITS, BITS_A_HASH * max(1, n)) - 1).bit_length()
    bits = np.zeros(size // 8, np.uint8)
    step = seeds.select(F.shiftrightunsigned("h", 64 - (size.bit_length() - 1)).alias("p")).distinct().select(F.expr("cast(p >> 3 as long) AS byte"), F.expr("shiftleft(1, cast(p & 7 as int)) AS bit"))
    found = step.groupBy("byte").agg(F.bit_or("bit").alias("bit")).toPandas()
    bits[found["byte"].to_numpy()] = found["bit"].to_numpy()
    return bits


def matches(docs: DataFrame, benchmark: DataFrame, seed: int = SEED) -> DataFrame:
    """(doc_id, text_hash, item_id, covered, tokens, spans) of documents and items with a tile."""
    found, lengths = item_seeds(benchmark, seed)
    spark = docs.sparkSession
    kind = dict(docs.dtypes)["doc_id"]
    if not lengths:
        return spark.createDataFrame([], f"doc_id {kind}, text_hash long, item_id long, covered int, tokens int, spans array<array<int>>")
    bits = spark.sparkContext.broadcast(_bits(found))

    def explode(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        memory, table = TokenHashes(), bits.value
        shift = np.uint64(64 - (len(table) * 8).bit_length() + 1)
        for batch in batches:
            if len(memory) > 400_000:
                memory = TokenHashes()
            texts = batch.column(2).to_pylist()
            for lo, hi in groups(texts):
                tokens = [tokens_of(t) for t in texts[lo:hi]]
                hs = [token_hashes(memory, t) for t in tokens]
                counts = np.array([len(x) for x in hs], np.int64)
                flat = np.concatenate(hs)
                starts = np.cumsum(counts) - counts
                owner = np.repeat(np.arange(len(hs)), counts)
                for n in lengths:
                    r = rolling(flat, n)
                    p = r >> shift
                    hit = (table[(p >> np.uint64(3)).astype(np.int64)] >> (p & np.uint64(7)).astype(np.uint8)) & 1
                    at = np.nonzero(hit)[0]
                    at = at[at + n <= (starts + counts)[owner[at]]]
                    if len(at):
                        o, place = owner[at], (at - starts[owner[at]]).astype(np.int32)
                        grams = [" ".join(tokens[i][k : k + n]) for i, k in zip(o.tolist(), place.tolist())]
                        rows = pa.array(o + lo)
                        yield pa.RecordBatch.from_arrays([batch.column(0).take(rows), batch.column(1).take(rows), pa.array(place), pa.array(r[at].view(np.int64)), pa.array(grams, pa.string()), pa.array(np.full(len(at), n, np.int32))], names=["doc_id", "text_hash", "place", "h", "gram", "n"])

    seeds = docs.select("doc_id", F.xxhash64("text").alias("text_hash"), "text").mapInArrow(explode, f"doc_id {kind}, text_hash long, place int, h long, gram string, n int")
    pairs = seeds.join(found, ["h", "n", "gram"]).groupBy("doc_id", "text_hash", "item_id", "tokens", "n").agg(F.collect_set(F.struct("place", "item_place")).alias("seeds"))
    spans = pa.list_(pa.list_(pa.int32()))

    def tile(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists, ns = batch.column(5).to_pylist(), batch.column(4).to_pylist()
            tiles = [greedy_tiles([(x["place"], x["item_place"]) for x in s], n) for s, n in zip(lists, ns)]
            yield pa.RecordBatch.from_arrays([*batch.columns[:3], pa.array([sum(t[2] for t in ts) for ts in tiles], pa.int32()), batch.column(3), pa.array([[[i, n] for i, _, n in sorted(ts)] for ts in tiles], spans)], names=["doc_id", "text_hash", "item_id", "covered", "tokens", "spans"])

    return pairs.mapInArrow(tile, f"doc_id {kind}, text_hash long, item_id long, covered int, tokens int, spans array<array<int>>")


def contaminated(docs: DataFrame, benchmark: DataFrame, coverage: float = COVERAGE, seed: int = SEED) -> DataFrame:
    """One row a contaminated (doc_id, text): its items and the best coverage."""
    share = F.col("covered") / F.col("tokens")
    return (
        matches(docs, benchmark, seed).where(share >= coverage).groupBy("doc_id", "text_hash")
        .agg(F.array_sort(F.collect_set("item_id")).alias("items"), F.max(share).alias("coverage"))
    )


def report(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """doc_id, contaminated, items and coverage of every document."""
    bad = contaminated(docs, benchmark).withColumnsRenamed({"doc_id": "d2", "text_hash": "t2"})
    rows = docs.select("doc_id", F.xxhash64("text").alias("text_hash"))
    return rows.join(bad, rows["doc_id"].eqNullSafe(bad["d2"]) & (rows["text_hash"] == bad["t2"]), "left").select(
        "doc_id", F.col("t2").isNotNull().alias("contaminated"),
        F.coalesce("items", F.array().cast("array<bigint>")).alias("items"), F.coalesce("coverage", F.lit(0.0)).alias("coverage"),
    )


def clean(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """Rows of `docs` whose text holds no benchmark item."""
    bad = cut(contaminated(docs, benchmark).select(F.col("doc_id").alias("d2"), F.col("text_hash").alias("t2")))
    return docs.join(bad, docs["doc_id"].eqNullSafe(bad["d2"]) & (F.xxhash64(docs["text"]) == bad["t2"]), "left_anti")
