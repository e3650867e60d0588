"""Every stage of the pipeline's own run against brute force over what the stage before it kept."""

import glob
import hashlib
import itertools
import math
import random
import re
from collections import Counter

import pytest
import xxhash

import corpus_pipeline
from bsp_graph.llm import decontamination, mixing, quality, sharding, simhash
from bsp_graph.llm.common import shared_dir, table

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
COMMON = "amber birch cedar delta ember frost grove heath inlet jetty knoll larch marsh north olive pines quarry river slope thorn".split()


def page(seed, lines=8, words=24, extra=()):
    r = random.Random(seed)
    body = [" ".join(r.choice(COMMON) + r.choice("abcdefgh") + str(r.randrange(90)) for _ in range(words)).capitalize() + "." for _ in range(lines)]
    return "\n".join([*body, *extra])


def junk(seed):
    r = random.Random(seed)
    return "\n".join("$$ %%% ## @@ !!! " + " ".join("BUY!!!" if r.random() < 0.7 else "###" for _ in range(6)) for _ in range(9))


def planted():
    items = [(1, page(7001, 1, 16)), (2, page(7002, 1, 18)), (3, None), (4, "Short item")]
    good = {i: page(i) for i in range(60)}
    rows = [(i, t, "en", f"s{i % 3}", len(t)) for i, t in good.items()]
    rows += [(200 + i, t := junk(i), "en", "s0", len(t)) for i in range(40)]
    rows += [(300 + i, good[3], "en", "s1", 0) for i in range(6)]
    for i in range(8):
        w = good[10 + i].split(" ")
        w[len(w) // 2] = f"changed{i}"
        rows.append((320 + i, " ".join(w), "en", "s2", 0))
    first, second = items[0][1].split(" "), items[1][1].split(" ")
    rows.append((400, page(4001, extra=[items[0][1]]), "en", "s0", 0))
    rows.append((401, page(4002, extra=[" ".join(second[9:]), "In between stands another line of words.", " ".join(second[:9])]), "en", "s1", 0))
    rows.append((402, page(4003, extra=[" ".join(first[:6])]), "en", "s1", 0))
    rows += [(500, None, None, None, None), (501, "", "en", "s1", 0), (502, page(502, 120), "en", "s2", 0), (503, page(503), "en", None, 0)]
    labels = [(i, 1, 0) for i in range(0, 60)] + [(200 + i, 0, 0) for i in range(40)]
    return rows, items, labels


def brute_copies(docs):
    """Least id of each component, by all pairs."""
    def bits(text):
        s = [xxhash.xxh64_intdigest(x, 42) for x in simhash.shingles(text, 5)]
        return sum(1 << b for b in range(64) if s and 2 * sum(h >> b & 1 for h in s) > len(s)), set(s)

    seen = [(d["doc_id"], *bits(d["text"])) for d in docs]
    root = {d["doc_id"]: d["doc_id"] for d in docs}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for (a, x, s), (b, y, t) in itertools.combinations(seen, 2):
        if (x ^ y).bit_count() <= corpus_pipeline.DISTANCE or (s and t and len(s & t) >= corpus_pipeline.SIMILARITY * len(s | t)):
            u, v = sorted((find(a), find(b)))
            root[v] = u
    return {d["doc_id"] for d in docs if find(d["doc_id"]) == d["doc_id"]}


def brute_coverage(text, item, seed=decontamination.SEED):
    """Share of the item's tokens under the longest free common runs, taken one by one."""
    a, b = (re.findall(r"[^\W_]+", (t or "").lower()) for t in (text, item))
    if not b:
        return 0.0
    least, used_a, used_b, covered = min(seed, len(b)), set(), set(), 0
    while True:
        best = (0, 0, 0)
        for i in range(len(a)):
            for j in range(len(b)):
                n = 0
                while i + n < len(a) and j + n < len(b) and a[i + n] == b[j + n] and i + n not in used_a and j + n not in used_b:
                    n += 1
                best = max(best, (n, -i, -j))
        if best[0] < least:
            return covered / len(b)
        n, i, j = best[0], -best[1], -best[2]
        used_a |= set(range(i, i + n))
        used_b |= set(range(j, j + n))
        covered += n


@pytest.fixture(scope="module")
def outcome(spark, tmp_path_factory):
    rows, items, labels = planted()
    folder = str(tmp_path_factory.mktemp("tables"))
    for name, df in {
        "documents": spark.createDataFrame(rows, SCHEMA).repartition(3), "benchmark": spark.createDataFrame(items, "item_id long, text string"),
        "labels": spark.createDataFrame(labels, "doc_id long, quality int, toxic int"),
    }.items():
        df.write.parquet(f"{folder}/{name}.parquet")
    before = set(glob.glob(f"{shared_dir(spark).removeprefix('file:')}/pipeline-*"))
    last = corpus_pipeline.run(spark, folder).collect()
    (made,) = set(glob.glob(f"{shared_dir(spark).removeprefix('file:')}/pipeline-*")) - before
    steps = [table(spark, folder, "documents").collect()] + [spark.read.parquet(f"{made}/{k}").collect() for k in range(len(corpus_pipeline.STAGES))]
    return steps, items, folder, last


def test_quality_stage(spark, outcome):
    (docs, kept, *_), _, folder, _ = outcome
    model = quality.train(table(spark, folder, "documents"), table(spark, folder, "labels"))
    want = {d["doc_id"] for d in docs if quality.score_texts(model, [d["text"]])[0] >= 0.5}
    ids = {d["doc_id"] for d in kept}
    assert ids == want and len(kept) == len(ids)
    assert ids >= set(range(60)) | {400, 401, 402, 502, 503} and not ids & set(range(200, 240))


def test_near_duplicate_stage(outcome):
    (_, docs, kept, *_), _, _, _ = outcome
    ids = {d["doc_id"] for d in kept}
    assert ids == brute_copies(docs) and len(kept) == len(ids)
    assert 3 in ids and not ids & set(range(300, 306)) and not ids & set(range(320, 328))


def test_decontamination_stage(outcome):
    (_, _, docs, kept, *_), items, _, _ = outcome
    want = {d["doc_id"] for d in docs if all(brute_coverage(d["text"], t) < decontamination.COVERAGE for _, t in items)}
    assert {d["doc_id"] for d in kept} == want and not want & {400, 401} and 402 in want


def test_mixing_stage(outcome):
    (_, _, _, docs, mixed, _), _, _, _ = outcome
    size = lambda d: len(re.findall(r"[^\x20\x09-\x0D]+", d["text"] or ""))
    sizes, copies = Counter(), Counter(tuple(d) for d in mixed)
    for d in docs:
        sizes[d["source"]] += size(d)
    target = mixing.source_targets(dict(sizes))
    assert set(copies) <= {tuple(d) for d in docs}
    for d in docs:
        rate = target[d["source"]] / sizes[d["source"]] if sizes[d["source"]] else 0.0
        assert math.floor(rate + 1e-9) <= copies[tuple(d)] <= math.ceil(rate - 1e-9)
    for s, t in target.items():
        of = [d for d in docs if d["source"] == s]
        assert abs(sum(size(d) * copies[tuple(d)] for d in of) - t) <= max((size(d) for d in of), default=0)


def test_sharding_stage(outcome):
    (*_, docs, placed), _, _, last = outcome
    owner = sharding.lookup_table(corpus_pipeline.SHARDS)
    slot = lambda d: int(hashlib.md5(str(d["doc_id"]).encode()).hexdigest()[:15], 16) % len(owner)
    want = Counter((*d, slot(d), owner[slot(d)]) for d in docs)
    columns = (*docs[0].__fields__, "slot", "shard")
    assert Counter(tuple(d[c] for c in columns) for d in placed) == want == Counter(tuple(d[c] for c in columns) for d in last)
