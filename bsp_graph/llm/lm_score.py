"""Stupid-backoff language-model scores of all documents under the n-gram counts of all other documents.

The corpus is dealt into blocks of documents. Every block explodes its n-grams (of 1 to `order` words) into one posting
a different n-gram with its count in the block. Postings are partitioned by ranges of the n-gram's hash, where they add up
to the count table of that range; the table is joined back to the postings, so each block gets the corpus counts of its own
n-grams; scores are summed for each document. It is a relational join on the n-gram whose rows are packed: one row holds a
block's n-grams of one range in order of their hashes, as differences, beside their counts. A frequent n-gram costs one
posting a block, so hot words do not skew a range.

A block's n-grams are cut into at most 2^RANGE_BITS ranges at once, so rows stay large. A corpus that needs more ranges takes
further levels: within a range, the postings of GROUP blocks are merged into those of one larger unit, which is cut into
finer ranges in the same way, and the counts come back by the same path. Rows, bytes and steps so grow with the corpus
times the number of levels (one up to some 10 GB of text, two up to some 5 TB, three beyond), not with blocks times ranges.

Score of a word after its context, with counts that leave the document's own out: count of the n-gram over count of the
context if the n-gram occurs, else 0.4 times the score with the context shortened by a word; at last, the word's count
over all words, where a word that no other document has counts as if seen once. The document's score is the sum of the
logarithms, beside its number of words and the mean. With `leave_out` false the document's own n-grams count as well.

Of the 64 bits of a hash as many are kept as leave fewer than 32 expected collisions among all n-grams of the corpus (twice
the logarithm of their number less SPARED, at most all).

Blocks hold about BLOCK_CHARS characters (and at least a whole text) whatever the corpus size, and ranges of the count
table the n-grams of about RANGE_CHARS, so memory is bounded.

Defined cases: null and empty texts have 0 words, sum 0 and mean null; repeated rows count and score each, and count for
one another; ids may have any type; an empty table gives an empty result; further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

ORDER, BACKOFF = 3, 0.4
BLOCK_CHARS, RANGE_CHARS = 8_000_000, 24_000_000
#: Bits by which the hashes of a unit are cut into ranges at once, and units merged to one of the next level.
RANGE_BITS, GROUP = 9, 256
#: Bits of a hash that are spared: 2^(SPARED - 1) pairs of n-grams of a corpus are expected to share one, at most.
SPARED = 6
_MIX = np.uint64(0x9E3779B97F4A7C15)


class WordHashes(dict):
    def __missing__(self, word: bytes) -> int:
        self[word] = h = xxhash.xxh64_intdigest(word, 0)
        return h


def word_hashes(memory: WordHashes, text: str | None) -> np.ndarray:
    words = (text or "").lower().encode("utf-8", "surrogatepass").split()
    return np.fromiter(map(memory.__getitem__, words), np.uint64, len(words))


def grams(words: np.ndarray, starts: np.ndarray, order: int) -> list[np.ndarray]:
    """For n = 1 to order, the hash of the n words that end at each place, 0 where the text has not begun so early."""
    out = [words]
    back = np.arange(len(words)) - starts
    for n in range(2, order + 1):
        h = np.zeros_like(words)
        if len(words) >= n:
            x = (out[-1][:-1] ^ (out[-1][:-1] >> np.uint64(29))) * _MIX + words[1:]
            h[1:] = (x ^ (x >> np.uint64(32))) * _MIX
        h[back < n - 1] = 0
        out.append(h)
    return out


def ranked(h: np.ndarray, owner: np.ndarray | None = None):
    """Different values in order, the place of each element among them, their counts, and each element's count within its owner.

    Elements of one owner lie together.
    """
    at = np.empty(len(h), np.int32)
    if not len(h):
        return h, at, np.zeros(0, np.int64), at
    order = np.argsort(h, kind="stable")
    s = h[order]
    new = np.concatenate([[True], s[1:] != s[:-1]])
    at[order] = np.cumsum(new) - 1
    counts = np.diff(np.append(np.nonzero(new)[0], len(s)))
    own = None
    if owner is not None:
        o = owner[order]
        run = new | np.concatenate([[True], o[1:] != o[:-1]])
        size = np.diff(np.append(np.nonzero(run)[0], len(s)))
        own = np.empty(len(h), np.int32)
        own[order] = size[np.cumsum(run) - 1]
    return s[new], at, counts, own


class Block:
    """All n-grams of some texts: hashes in order with counts, and for every place its n-grams' ranks and counts in its text."""

    def __init__(self, texts: list[str | None], order: int, drop: int, own: bool = False):
        memory = WordHashes()
        per = [word_hashes(memory, t) for t in texts]
        self.lengths = np.array([len(x) for x in per], np.int64)
        words = np.concatenate(per) if per else np.zeros(0, np.uint64)
        owner = np.repeat(np.arange(len(per), dtype=np.int32), self.lengths)
        starts = np.repeat(np.cumsum(self.lengths) - self.lengths, self.lengths)
        self.there = [h != 0 for h in grams(words, starts, order)]
        found = [ranked(h >> np.uint64(drop), owner if own else None) for h in grams(words, starts, order)]
        self.keys, self.at, self.counts, self.own = (list(x) for x in zip(*found))

    def scores(self, corpus: list[np.ndarray], total: int, backoff: float, leave_out: bool) -> tuple[np.ndarray, np.ndarray]:
        """(sums of logarithms, numbers of words) of the texts, given the corpus count of each key."""
        counts = [c[a] - (o if leave_out else 0) for c, a, o in zip(corpus, self.at, self.own)]
        rest = np.maximum(1, total - (np.repeat(self.lengths, self.lengths) if leave_out else 0))
        value = np.log(np.maximum(counts[0], 1) / rest) if len(counts[0]) else np.zeros(0)
        for n in range(1, len(counts)):
            context = np.ones(len(value))
            context[1:] = counts[n - 1][:-1]
            longer = np.where(counts[n] > 0, np.log(np.maximum(counts[n], 1) / np.maximum(context, 1)), np.log(backoff) + value)
            value = np.where(self.there[n], longer, value)
        sums = np.zeros(len(self.lengths))
        some = self.lengths > 0
        if some.any():
            sums[some] = np.add.reduceat(value, (np.cumsum(self.lengths) - self.lengths)[some])
        return sums, self.lengths


def _squeeze(x: np.ndarray) -> bytes:
    """Numbers as planes of their bytes, compressed."""
    return pa.Codec("zstd", compression_level=1).compress(np.ascontiguousarray(x.view(np.uint8).reshape(len(x), -1).T).tobytes(), asbytes=True)


def _stretch(b: bytes, n: int, kind) -> np.ndarray:
    size = np.dtype(kind).itemsize
    planes = np.frombuffer(pa.Codec("zstd").decompress(b, n * size, asbytes=True), np.uint8).reshape(size, n)
    return np.ascontiguousarray(planes.T).view(kind).ravel()


def _pack(keys: np.ndarray) -> bytes:
    return _squeeze(np.diff(keys, prepend=np.uint64(0)))


def _unpack(b: bytes, n: int) -> np.ndarray:
    return np.cumsum(_stretch(b, n, np.uint64), dtype=np.uint64)


_POST = pa.schema([("unit", pa.int64()), ("n", pa.int32()), ("range", pa.int64()), ("size", pa.int32()), ("hashes", pa.binary()), ("counts", pa.binary())])
_POST_SQL = "unit long, n int, range long, size int, hashes binary, counts binary"
_BACK = pa.schema([("unit", pa.int64()), ("n", pa.int32()), ("range", pa.int64()), ("size", pa.int32()), ("totals", pa.binary())])
_BACK_SQL = "unit long, n int, range long, size int, totals binary"


def _batch(rows: list[tuple], schema: pa.Schema) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(list(zip(*rows)) or [[] for _ in schema], schema)], schema=schema)


def _cut(keys: np.ndarray, low: int) -> Iterator[tuple[int, slice]]:
    """(range, keys in it) for the ranges that sorted keys lie in; a range is a key without its `low` last bits."""
    if not len(keys):
        return
    of = keys >> np.uint64(low)
    begin = np.concatenate([[0], np.nonzero(of[1:] != of[:-1])[0] + 1])
    for a, b in zip(begin.tolist(), [*begin[1:].tolist(), len(keys)]):
        yield int(of[a]), slice(a, b)


def _posted(unit: int, n: int, keys: np.ndarray, counts: np.ndarray, low: int) -> Iterator[tuple]:
    for r, part in _cut(keys, low):
        yield unit, n, r, part.stop - part.start, _pack(keys[part]), _squeeze(counts[part].astype(np.uint64))


def _runs(batches: Iterable[pa.RecordBatch], width: int) -> Iterator[tuple[tuple, list[tuple]]]:
    """Rows of sorted batches, one list for each value of the first `width` columns."""
    now, held = None, []
    for batch in batches:
        for row in zip(*(c.to_pylist() for c in batch.columns)):
            if row[:width] != now:
                if held:
                    yield now, held
                now, held = row[:width], []
            held.append(row)
    if held:
        yield now, held


def _merged(rows: list[tuple]):
    """Different keys of several postings (..., size, hashes, counts), their totals, and each posting's places among them."""
    keys = [_unpack(r[-2], r[-3]) for r in rows]
    counts = np.concatenate([_stretch(r[-1], r[-3], np.uint64) for r in rows]).astype(np.int64)
    different, at, _, _ = ranked(np.concatenate(keys))
    totals = np.bincount(at, counts, len(different)).astype(np.uint64)  # exact below 2^53
    ends = np.cumsum([len(k) for k in keys])
    return different, totals, [at[b - len(k) : b] for k, b in zip(keys, ends)]


def corpus_counts(posts: DataFrame, low: int, bits: int, tasks: int, range_bits: int = RANGE_BITS, group: int = GROUP) -> DataFrame:
    """(unit, n, range, size, totals) of postings (unit, n, range, size, hashes, counts): each key's total over all units.

    Ranges leave out the `low` last bits of the keys; `bits` more are wanted before a range is counted by one task.
    """
    if bits <= 0:
        def count(batches):
            for (n, r), rows in _runs(batches, 2):
                _, totals, places = _merged(rows)
                for row, at in zip(rows, places):
                    yield _batch([(row[2], n, r, row[3], _squeeze(totals[at]))], _BACK)

        dealt = posts.repartition(tasks, "n", "range").sortWithinPartitions("n", "range").select("n", "range", "unit", "size", "hashes", "counts")
        return dealt.mapInArrow(count, _BACK_SQL)
    finer = max(0, low - min(range_bits, bits))
    step = low - finer
    grouped = posts.withColumn("g", F.floor(F.col("unit") / group).cast("long"))

    def merge(batches):
        for (n, _, g), rows in _runs(batches, 3):
            keys, totals, _ = _merged(rows)
            yield _batch(list(_posted(g, n, keys, totals, finer)), _POST)

    larger = grouped.repartition(tasks, "n", "range", "g").sortWithinPartitions("n", "range", "g").select("n", "range", "g", "unit", "size", "hashes", "counts").mapInArrow(merge, _POST_SQL)
    found = corpus_counts(larger, finer, bits - step, tasks, range_bits, group).withColumn("part", F.shiftright("range", step))

    def back(key: tuple, own: pa.Table, sent: pa.Table) -> pa.Table:
        rows = list(zip(*(own.column(c).to_pylist() for c in ("unit", "n", "range", "size", "hashes", "counts"))))
        _, _, places = _merged(rows)
        parts = sorted(zip(*(sent.column(c).to_pylist() for c in ("range", "size", "totals"))))
        totals = np.concatenate([_stretch(t, n, np.uint64) for _, n, t in parts])
        return pa.Table.from_batches([_batch([(*r[:4], _squeeze(totals[at])) for r, at in zip(rows, places)], _BACK)])

    return grouped.groupBy("n", "range", "g").cogroup(found.groupBy("n", "part", "unit")).applyInArrow(back, _BACK_SQL)


def backoff_scores(docs: DataFrame, order: int = ORDER, backoff: float = BACKOFF, leave_out: bool = True, block_chars: int = BLOCK_CHARS, range_chars: int = RANGE_CHARS, range_bits: int = RANGE_BITS, group: int = GROUP) -> DataFrame:
    """doc_id, words, logprob (sum) and mean_logprob of every row."""
    rows = docs.select("doc_id", "text")
    kind = dict(rows.dtypes)["doc_id"]
    words = F.regexp_count(F.coalesce("text", F.lit("")), F.lit(r"[^\x20\x09-\x0D]+"))
    size = rows.agg(F.sum(F.length("text")), F.sum(words)).first()
    chars, total = size[0] or 0, int(size[1] or 0)
    blocks = max(1, -(-chars // block_chars))
    bits = max(0, (max(1, -(-chars // range_chars)) - 1).bit_length())
    keep = min(64, max(40, 2 * (order * max(1, total)).bit_length() - SPARED))
    drop, first = 64 - keep, min(bits, range_bits)
    low = keep - first
    tasks = max(order, order << bits)
    dealt = (
        rows.withColumn("block", F.pmod(F.xxhash64("doc_id", "text"), F.lit(blocks)))
        .select("block", "doc_id", "text").repartition(blocks, "block")
    )

    def explode(batches):
        for (number,), held in _runs(batches, 1):
            block = Block([r[2] for r in held], order, drop)
            for n in range(order):
                yield _batch(list(_posted(number, n, block.keys[n], block.counts[n], low)), _POST)

    posts = dealt.sortWithinPartitions("block").mapInArrow(explode, _POST_SQL)
    tables = corpus_counts(posts, low, bits - first, tasks, range_bits, group)
    from pyspark.sql.pandas.types import to_arrow_type

    doc_type = to_arrow_type(rows.schema["doc_id"].dataType)
    schema = pa.schema([("doc_id", doc_type), ("words", pa.int64()), ("logprob", pa.float64()), ("mean_logprob", pa.float64())])

    def score(own: pa.Table, sent: pa.Table) -> pa.Table:
        block = Block(own.column("text").to_pylist(), order, drop, own=True)
        parts = sorted(zip(*(sent.column(c).to_pylist() for c in ("n", "range", "size", "totals"))))
        corpus = []
        for n in range(order):
            of = [_stretch(t, k, np.uint64) for m, _, k, t in parts if m == n]
            corpus.append(np.concatenate(of).astype(np.int64) if of else np.zeros(0, np.int64))
            if len(corpus[n]) != len(block.keys[n]):
                raise ValueError("the texts changed while they were counted")
        sums, lengths = block.scores(corpus, total, backoff, leave_out)
        mean = [s / n if n else None for s, n in zip(sums.tolist(), lengths.tolist())]
        return pa.table([own.column("doc_id").cast(doc_type), pa.array(lengths), pa.array(sums), pa.array(mean, pa.float64())], schema=schema)

    return dealt.groupBy("block").cogroup(tables.groupBy("unit")).applyInArrow(score, f"doc_id {kind}, words long, logprob double, mean_logprob double")
