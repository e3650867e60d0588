"""SimHash near-duplicates by a byte-position inverted index with count filtering.

Fingerprints of 64 bits are the majority bits of the shingles' hashes. Two fingerprints at `distance` or fewer differing
bits share at least 8 - distance of their 8 bytes at the same positions: the count that a pair must reach. A single byte
is in one of 256 fingerprints, so its list would pair everything; the index therefore posts several positional bytes
together, under sets of `width` positions chosen so that any 8 - distance positions contain one of them (6 sets of 4 for
2 bits): every pair that can reach the count meets in a list, and few others do. In a list the shared positional bytes of each
pair are tallied, pairs below the count are dropped, the others are verified bit by bit, and only a spanning forest of the
links is kept, so no list gives all its pairs.

A list of more than LIST members is cut into blocks by hash, and each pair of blocks is a list of its own, so no task
holds more than two blocks, and every pair still meets.

Copies share a fingerprint and so are one entry of the index. Links join to components by rounds of star contraction on
tables that are cut in the shared folder; labels go back to the documents by a join on the fingerprint, in which the rows
of fingerprints that hold much of the table are dealt over many tasks.

A fingerprint of 64 bits does not tell texts of Jaccard similarity 0.8 reliably: they differ in 4 to 18 bits, beyond any
count that can be guaranteed. With `similarity`, near_duplicates therefore also fills the index with min-wise cells: a
text has CELLS positional bytes, each taken from the least value of its distinct shingles under one hash map. A list
posts the texts that agree in the ROWS least values of one of BANDS places (at similarity 0.8, one list at least is
shared with a probability above 0.998), the shared positional bytes of its pairs are tallied, and pairs that reach the
count for the similarity less three standard errors (0.035 each at 0.8, for 128 bytes) are linked, again as a spanning
forest, of the highest counts first; its links are then verified on the whole sets of shingles. A tree of the forest of
which every link holds joins all its pairs. A tree with a link that does not hold is done again from the whole sets of all
its members: each of its tallied pairs counts only if it is similar, and only then the links are thinned, so no pair is
lost by way of a false one. Texts with the same set of shingles are one member and are always linked. Both kinds of links
make the components. Texts without shingles have no cells.

Defined cases: null and empty texts have the fingerprint 0 and link with each other like any others; texts shorter than
a shingle are one shingle; null ids never become a component's id unless all its ids are null; repeated rows keep their
place; `without_copies` keeps exactly one row of each component; an empty table gives an empty result.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterable, Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import append, cut, fresh, spread_join

WORDS, DISTANCE = 3, 2
#: Positional bytes of a text, and the places (of so many least values) under which it is posted.
CELLS, BANDS, ROWS = 128, 12, 4
#: Members of a list that are held together; longer lists are cut into blocks of about half as many.
LIST = 16_384
_MAPS = np.random.Generator(np.random.PCG64(42)).integers(0, 1 << 63, (2, CELLS, 1), np.uint64) * np.uint64(2) + np.uint64(1)
_LOWER = bytes.maketrans(bytes(range(65, 91)), bytes(range(97, 123)))


def shingles(text: str | None, words: int) -> list[bytes]:
    w = (text or "").encode("utf-8", "surrogatepass").translate(_LOWER).split()
    if len(w) <= words:
        return [b" ".join(w)] if w else []
    joined = b" ".join(w)
    ends = np.cumsum(np.fromiter(map(len, w), np.int64, len(w)) + 1) - 1
    starts = np.concatenate([[0], ends[:-1] + 1])
    return [joined[a:b] for a, b in zip(starts[: len(w) - words + 1].tolist(), ends[words - 1 :].tolist())]


def hashes(text: str | None, words: int) -> np.ndarray:
    parts = shingles(text, words)
    return np.fromiter((xxhash.xxh64_intdigest(x, 42) for x in parts), np.uint64, len(parts))


def majority(h: np.ndarray) -> int:
    """Bits set in over half of the hashes, as a signed 64-bit number."""
    if not len(h):
        return 0
    ones = np.zeros(64, np.int64)
    for lo in range(0, len(h), 4096):
        ones += np.unpackbits(h[lo : lo + 4096].view(np.uint8).reshape(-1, 8), axis=1).sum(0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(h)).view(np.int64)[0])


def fingerprint(text: str | None, words: int = WORDS) -> int:
    return majority(hashes(text, words))


def cells(h: np.ndarray) -> tuple[bytes | None, list[int] | None]:
    """Positional bytes of a text with these hashes, and its key at each place of the index."""
    if not len(h):
        return None, None
    least = np.full(CELLS, 0xFFFFFFFF, np.uint32)
    for lo in range(0, len(h), 2048):
        mixed = (_MAPS[0] * h[lo : lo + 2048] + _MAPS[1]) >> np.uint64(32)
        np.minimum(least, mixed.min(1).astype(np.uint32), out=least)
    places = least[: BANDS * ROWS].reshape(BANDS, ROWS)
    keys = np.array([xxhash.xxh64_intdigest(x.tobytes(), 42) for x in places], np.uint64).view(np.int64)
    return (least & np.uint32(0xFF)).astype(np.uint8).tobytes(), keys.tolist()


def set_hash(h: np.ndarray) -> int | None:
    return int(np.uint64(xxhash.xxh64_intdigest(np.unique(h).tobytes(), 42)).view(np.int64)) if len(h) else None


def fingerprints(docs: DataFrame, words: int = WORDS, column: str = "fp") -> DataFrame:
    """`docs` with the fingerprint of each text."""

    def make():
        def run(texts):
            memory: dict[str | None, int] = {}
            return [[memory[t] if t in memory else memory.setdefault(t, fingerprint(t, words)) for t in texts]]

        return run

    return append(docs, make, [T.StructField(column, T.LongType())])


def sketches(docs: DataFrame, words: int) -> DataFrame:
    """`docs` with the fingerprint, a hash of the set of shingles, the positional bytes and the keys of each text."""

    def make():
        def run(texts):
            memory: dict[str | None, tuple] = {}
            for t in texts:
                if t not in memory:
                    h = hashes(t, words)
                    memory[t] = (majority(h), set_hash(h), *cells(h))
            return [[memory[t][i] for t in texts] for i in range(4)]

        return run

    return append(docs, make, [T.StructField("fp", T.LongType()), T.StructField("shingles", T.LongType()), T.StructField("cells", T.BinaryType()), T.StructField("keys", T.ArrayType(T.LongType()))])


def covering(distance: int, width: int) -> list[tuple[int, ...]]:
    """Sets of `width` byte positions such that any 8 - distance positions contain one of them, few by greedy choice."""
    if not 0 <= distance < 8 or not 1 <= width <= 8 - distance:
        raise ValueError("the index guarantees matches only for 0 to 7 bits, and posts no more bytes than are guaranteed")
    open_, chosen = {frozenset(c) for c in combinations(range(8), 8 - distance)}, []
    while open_:
        best = max(combinations(range(8), width), key=lambda c: sum(x.issuperset(c) for x in open_))
        chosen.append(best)
        open_ = {x for x in open_ if not x.issuperset(best)}
    return chosen


def masks(distance: int, width: int | None = None) -> list[int]:
    """Signed masks of the byte positions under which a fingerprint is posted together."""
    unsigned = [sum(0xFF << (8 * p) for p in c) for c in covering(distance, width or 8 - distance)]
    return [m - (1 << 64) if m >> 63 else m for m in unsigned]


def key_width(distance: int) -> int:
    """Positional bytes in a key: few enough sets of them (6 for 2 bits, 23 for 4), and enough that few members meet by chance (one in 2^32, one in 2^24)."""
    return min(8 - distance, 5 - distance // 2)


def forest(n: int, near: Callable[[int, np.ndarray], np.ndarray]) -> tuple[list[int], list[int]]:
    """Links of a spanning forest of the n members of one list; `near` tells which of some members one links to."""
    left, right = [], []
    free = np.arange(n)
    while len(free):
        queue, free = [int(free[0])], free[1:]
        while queue and len(free):
            at = queue.pop()
            linked = near(at, free)
            if linked.any():
                found = free[linked].tolist()
                left += [at] * len(found)
                right += found
                queue += found
                free = free[~linked]
    return left, right


def close_bits(distance: int):
    """Tally of shared positional bytes, the least count, then the bits of what is left."""

    def links(fps: np.ndarray, _) -> tuple[np.ndarray, np.ndarray]:
        fps = np.unique(fps)

        def near(at, free):
            apart = (fps[free] ^ fps[at]).view(np.uint64)
            shared = (apart.view(np.uint8).reshape(-1, 8) == 0).sum(1)
            out = shared >= 8 - distance
            out[out] = np.bitwise_count(apart[out]) <= distance
            return out

        x, y = forest(len(fps), near)
        return fps[x], fps[y]

    return links


def shared_bytes(levels: list[int]):
    """Spanning forest of the pairs that share the last of `levels` positional bytes, by way of the pairs that share more where there are such.

    Each link has a hash of all members of its tree, so trees of the same members in other lists have the same.
    """

    def links(sets: np.ndarray, bodies: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        root = list(range(len(sets)))

        def find(v):
            while root[v] != v:
                root[v] = root[root[v]]
                v = root[v]
            return v

        left, right = [], []
        for least in levels:
            for x, y in zip(*forest(len(sets), lambda at, free, least=least: tallied(bodies, at, free, least))):
                u, v = find(x), find(y)
                if u != v:
                    root[u] = v
                    left.append(x)
                    right.append(y)
        members: dict[int, set[int]] = {}
        for x, y in zip(left, right):
            members.setdefault(find(x), set()).update((x, y))
        names = {k: xxhash.xxh64_intdigest(np.sort(sets[list(v)]).tobytes(), 42) for k, v in members.items()}
        return sets[left], sets[right], np.array([names[find(x)] for x in left], np.uint64).view(np.int64)

    return links


def tallied(bodies: np.ndarray, at: int, free: np.ndarray, least: int) -> np.ndarray:
    """Which of `free` share at least so many positional bytes with the member `at`."""
    out = np.empty(len(free), bool)
    for lo in range(0, len(free), 65536):
        out[lo : lo + 65536] = (bodies[free[lo : lo + 65536]] == bodies[at]).sum(1) >= least
    return out


def similar_sets(least: int, similarity: float):
    """Spanning forest of the pairs that share so many positional bytes and have the Jaccard similarity; a body is a text's cells and then its distinct hashes."""

    def links(sets: np.ndarray, bodies: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        bytes_ = np.frombuffer(b"".join(x[:CELLS] for x in bodies), np.uint8).reshape(-1, CELLS)
        sizes = np.array([len(x) - CELLS for x in bodies]) // 8
        known, number = np.unique(np.concatenate([np.frombuffer(x, np.uint64, offset=CELLS) for x in bodies]), return_inverse=True)
        parts = np.split(number.reshape(-1).astype(np.int32), np.cumsum(sizes)[:-1])
        mark = np.zeros(len(known), bool)

        def near(at, free):
            out = tallied(bytes_, at, free, least)
            mark[parts[at]] = True
            for k in np.nonzero(out)[0].tolist():
                both = np.count_nonzero(mark[parts[free[k]]])
                out[k] = both >= similarity * (sizes[at] + sizes[free[k]] - both)
            mark[parts[at]] = False
            return out

        x, y = forest(len(sets), near)
        return sets[x], sets[y]

    return links


def _link_lists(within: Callable, names: tuple[str, ...] = ("a", "b"), uneven: bool = False):
    """Links of every list (rows of equal place and key, side by side) by `within`; a list may run over batches. `uneven`: bodies differ in length."""
    schema = pa.schema([(n, pa.int64()) for n in names])

    def found(columns: list[np.ndarray], last: bool):
        place, key = columns[:2]
        starts = np.concatenate([[0], np.nonzero((place[1:] != place[:-1]) | (key[1:] != key[:-1]))[0] + 1])
        ends = np.concatenate([starts[1:], [len(place)]])
        keep = len(place) if last else int(starts[-1])
        parts = [within(columns[2][i:j], columns[3][i:j]) for i, j in zip(starts.tolist(), ends.tolist()) if j - i > 1 and j <= keep]
        return [np.concatenate(x) for x in zip(*parts)] if parts else [np.zeros(0, np.int64) for _ in names], keep

    def bodies(column: pa.Array) -> np.ndarray:
        if uneven:
            out = np.empty(len(column), object)
            out[:] = column.to_pylist()
            return out
        return np.frombuffer(b"".join(column.to_pylist()), np.uint8).reshape(len(column), -1)

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        waiting: list[list[np.ndarray]] = []  # rows from the start of a list that may go on in the next batch
        for batch in batches:
            if not batch.num_rows:
                continue
            now = [batch.column(i).to_numpy(zero_copy_only=False) for i in range(3)]
            now.append(bodies(batch.column(3)) if batch.num_columns > 3 else now[2])
            waiting.append(now)
            if now[0][0] == now[0][-1] and now[1][0] == now[1][-1] and now[0][0] == waiting[0][0][-1] and now[1][0] == waiting[0][1][-1]:
                continue
            links, keep = found(joined := [np.concatenate(x) for x in zip(*waiting)], last=False)
            waiting = [[x[keep:] for x in joined]]
            if len(links[0]):
                yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in links], schema=schema)
        if waiting:
            links, _ = found([np.concatenate(x) for x in zip(*waiting)], last=True)
            if len(links[0]):
                yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in links], schema=schema)

    return run


def links(fps: DataFrame, distance: int = DISTANCE, column: str = "fp") -> DataFrame:
    """(a, b) with a < b: links that join exactly the fingerprints reachable over `distance` or fewer bits."""
    places = F.array(*[F.struct(F.lit(i).cast("int").alias("place"), F.col(column).bitwiseAND(F.lit(m)).alias("key")) for i, m in enumerate(masks(distance, key_width(distance)))])
    posted = fps.select(F.col(column).alias("fp"), F.explode(places).alias("p")).select("p.place", "p.key", "fp")
    return _linked(posted, close_bits(distance))


def similar_links(rows: DataFrame, docs: DataFrame, words: int, similarity: float) -> DataFrame:
    """(a, b) of fingerprints: links that join those of all texts tallied as near and of the Jaccard similarity; `rows` are the sketches of `docs`."""
    error = (similarity * (1 - similarity) / CELLS) ** 0.5
    levels = [math.ceil(CELLS * (similarity + k * error)) for k in (2, 1, 0, -1, -2, -3)]
    # Copies are one row from here on, with one of them to read.
    kinds = cut(rows.where("shingles IS NOT NULL").groupBy("shingles", "fp").agg(F.min(F.struct("cells", "keys")).alias("c"), F.min(F.struct("doc_id", "text_hash")).alias("one")))
    rows = kinds.groupBy("shingles").agg(F.min("c").alias("c"), F.min("one").alias("one"), F.min("fp").alias("least"), F.max("fp").alias("most")).select("shingles", "c.cells", "c.keys", "one", "least", "most")
    posted = rows.select(F.col("shingles").alias("member"), "cells", F.posexplode("keys").alias("place", "key")).select("place", "key", "member", "cells")
    tried = cut(_linked(posted, shared_bytes(levels), ("a", "b", "tree")))
    ends = tried.select(F.col("a").alias("shingles")).union(tried.select("b")).distinct()
    chosen = rows.join(ends, "shingles", "left_semi").select("shingles", "cells", F.col("one.doc_id").alias("d2"), F.col("one.text_hash").alias("t2"))
    texts = docs.join(chosen, F.col("doc_id").eqNullSafe(F.col("d2")) & (F.col("text_hash") == F.col("t2"))).select("shingles", "cells", "text")

    def make():
        return lambda found: [[np.unique(hashes(t, words)).tobytes() for t in found]]

    sets = cut(append(texts, make, [T.StructField("hashes", T.BinaryType())]).select("shingles", "cells", "hashes").dropDuplicates(["shingles"]))
    good = cut(verified(tried.select("a", "b").distinct(), sets, similarity))
    # Trees with a link that does not hold, once more and from the whole sets of their members.
    open_trees = tried.join(good, ["a", "b"], "left_anti").select("tree").distinct()
    again = tried.join(open_trees, "tree", "left_semi")
    members = again.select("tree", F.col("a").alias("shingles")).union(again.select("tree", "b")).distinct()
    whole = members.join(sets, "shingles").select(F.lit(0).alias("place"), F.col("tree").alias("key"), F.col("shingles").alias("member"), F.concat("cells", "hashes").alias("body"))
    good = good.union(_linked(whole, similar_sets(levels[-1], similarity), uneven=True)).distinct()
    # Back to fingerprints; a set has several where shingles are repeated in some of its texts.
    least = rows.select("shingles", "least", "most")
    same = kinds.select("shingles", "fp").join(least.where("least < most"), "shingles").select(F.col("least").alias("a"), F.col("fp").alias("b"))
    at = lambda c, n: least.select(F.col("shingles").alias(c), F.col("least").alias(n))
    named = good.join(at("a", "x"), "a").join(at("b", "y"), "b").select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b"))
    return named.union(same).where("a < b").distinct()


def verified(edges: DataFrame, sets: DataFrame, similarity: float) -> DataFrame:
    """Links of which the sets have the Jaccard similarity."""
    side = lambda c, n: sets.select(F.col("shingles").alias(c), F.col("hashes").alias(n))
    pairs = edges.join(side("a", "x"), "a").join(side("b", "y"), "b").select("a", "b", "x", "y")

    def similar(batches):
        for batch in batches:
            keep = []
            for x, y in zip(batch.column(2), batch.column(3)):
                u, v = np.frombuffer(x.as_py(), np.uint64), np.frombuffer(y.as_py(), np.uint64)
                both = len(np.intersect1d(u, v, assume_unique=True))
                keep.append(both >= similarity * (len(u) + len(v) - both))
            yield batch.select([0, 1]).filter(pa.array(keep, pa.bool_()))

    return pairs.mapInArrow(similar, "a long, b long")


def in_blocks(posted: DataFrame, most: int | None = None) -> DataFrame:
    """`posted` (place, key, ...) with lists of more than `most` members cut: each pair of its blocks gets a key of its own."""
    most = most or LIST
    member = posted.columns[2]
    long = cut(posted.groupBy("place", "key").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > most))
    lists = long.limit(100_001).count()
    if not lists:
        return posted
    blocks = F.ceil(F.col("n") * 2 / F.lit(most)).cast("int")
    sized = long.select("place", "key", blocks.alias("blocks"))
    held = posted.join(F.broadcast(sized) if lists <= 100_000 else sized, ["place", "key"], "left")
    own = F.pmod(F.xxhash64(member), F.col("blocks")).cast("int")
    pair = lambda j: F.xxhash64("key", F.least(own, j), F.greatest(own, j))
    keys = F.when(F.col("blocks").isNull(), F.array("key")).otherwise(F.transform(F.sequence(F.lit(0), F.col("blocks") - 1), pair))
    # Pairs of blocks have places of their own, so that no key of theirs is taken for that of a list.
    place = F.when(F.col("blocks").isNull(), F.col("place")).otherwise(-1 - F.col("place")).cast("int")
    return held.select(place.alias("place"), F.explode(keys).alias("key"), *posted.columns[2:])


def _linked(posted: DataFrame, within: Callable, names: tuple[str, ...] = ("a", "b"), uneven: bool = False) -> DataFrame:
    lists = in_blocks(posted).repartition("place", "key").sortWithinPartitions("place", "key")
    found = lists.mapInArrow(_link_lists(within, names, uneven), ", ".join(f"{n} long" for n in names))
    return found.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"), *names[2:]).where("a < b").distinct()


def components(edges: DataFrame) -> DataFrame:
    """(node, root) of every node of the links, root the least node of its component, by star contraction."""
    stars = cut(edges.select("a", "b"))
    before = None
    while True:
        both = stars.union(stars.select(F.col("b"), F.col("a")))
        # Every node's larger neighbours go to its least neighbour, ...
        least = both.groupBy("a").agg(F.least(F.min("b"), F.first("a")).alias("m"))
        large = both.join(least, "a").where("b > a").select(F.col("b").alias("u"), F.col("m").alias("v")).where("u != v").distinct()
        # ... then its smaller neighbours, and itself, to the least of them.
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").select(F.col("v").alias("u"), "m").union(low.select("u", "m")).where("u != m").distinct()
        stars = cut(small.select(F.col("m").alias("a"), F.col("u").alias("b")))
        now = stars.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b") % 1000003), F.sum(F.xxhash64("b", "a") % 999983)).first()
        if now == before:
            break
        before = now
    return stars.select(F.col("b").alias("node"), F.col("a").alias("root")).union(stars.select(F.col("a"), F.col("a")).distinct())


def near_duplicates(docs: DataFrame, words: int = WORDS, distance: int = DISTANCE, similarity: float | None = None) -> DataFrame:
    """doc_id, text_hash, fp and component_id (least id reachable) of every row of `docs`.

    Links join fingerprints at `distance` or fewer bits and, with `similarity`, also texts of that similarity.
    """
    keyed = docs.select("doc_id", F.xxhash64("text").alias("text_hash"), "text")
    if similarity is None:
        rows = cut(fingerprints(keyed, words).select("doc_id", "text_hash", "fp"))
    else:
        rows = cut(sketches(keyed, words).select("doc_id", "text_hash", "fp", "shingles", "cells", "keys"))
    classes = cut(rows.groupBy("fp").agg(F.min("doc_id").alias("least"), F.count(F.lit(1)).alias("n")))
    edges = links(classes, distance)
    if similarity is not None:
        edges = edges.union(similar_links(rows, keyed, words, similarity)).distinct()
    nodes = components(edges)
    joined = classes.join(nodes, F.col("fp") == F.col("node"))
    best = joined.groupBy("root").agg(F.min("least").alias("best"))
    named = joined.join(best, "root").select(F.col("fp").alias("fp2"), "root", "best")
    final = classes.join(named, F.col("fp") == F.col("fp2"), "left").select("fp", F.coalesce("best", "least").alias("component_id"), F.coalesce("root", "fp").alias("root"))
    return spread_join(rows.select("doc_id", "text_hash", "fp"), final, "fp", classes).select("doc_id", "text_hash", "fp", "component_id", "root")


def without_copies(docs: DataFrame, words: int, distance: int, similarity: float | None = None) -> DataFrame:
    """`docs` with one row of each component: of the least id, and of those the least text hash; a row without id only where none has one."""
    rows = cut(near_duplicates(docs, words, distance, similarity).select("doc_id", "text_hash", "root"))
    order = F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "text_hash")
    kept = rows.groupBy("root").agg(F.min(order).alias("k"), F.count(F.lit(1)).alias("n"))
    kept = cut(kept.where("n > 1").select("root", F.col("k.doc_id").alias("d2"), F.col("k.text_hash").alias("t2"), "n"))
    members = rows.groupBy("doc_id", "text_hash").agg(F.min("root").alias("root"), F.count(F.lit(1)).alias("copies"))
    held = spread_join(members, kept.drop("n"), "root", kept.select("root", "n")).where("t2 IS NOT NULL OR d2 IS NOT NULL")
    held = cut(held.select("doc_id", "text_hash", "copies", (F.col("doc_id").eqNullSafe(F.col("d2")) & (F.col("text_hash") == F.col("t2"))).alias("stays")))
    d2, t2 = fresh(docs, "d2", "t2")
    gone = held.where("NOT stays").select(F.col("doc_id").alias(d2), F.col("text_hash").alias(t2))
    left = docs.join(gone, docs["doc_id"].eqNullSafe(gone[d2]) & (F.xxhash64(docs["text"]) == gone[t2]), "left_anti")
    again = held.where("stays AND copies > 1").limit(1).count()
    return left.dropDuplicates(["doc_id", "text"]) if again else left


def report(docs: DataFrame) -> DataFrame:
    return near_duplicates(docs).select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
