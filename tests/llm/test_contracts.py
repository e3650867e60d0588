"""The registered queries' own columns against plain Python over the given tables, and defined cases of all operators."""

import hashlib
import re
import statistics
import zlib
from collections import Counter, defaultdict

import pyarrow.parquet as pq
import pytest
import xxhash
from pyspark.sql import functions as F

import corpus_pipeline
from bsp_graph.llm import common, decontamination, langid, lm_score, mixing, quality, queries, secrets_scan, sharding, simhash, toxicity

D = "/root/testdata/sf0.01"
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="module")
def documents():
    return pq.read_table(f"{D}/documents.parquet").to_pylist()


def held_out(doc_id, n, k):
    return zlib.crc32(str(doc_id).encode()) % n == k


def test_op5_columns(spark, documents):
    size = {d["doc_id"]: len(re.findall(r"[^\x20\x09-\x0D]+", d["text"] or "")) for d in documents}
    of, total = {d["doc_id"]: d["source"] for d in documents}, Counter()
    for d in documents:
        total[d["source"]] += size[d["doc_id"]]
    names = sorted((s for s in total if s is not None)) + ([None] if None in total else [])
    weight = {s: (5, 2, 1)[i % 3] for i, s in enumerate(names)}
    target, free, left = {}, set(names), 1.5 * sum(total.values())
    while free:
        full = {s for s in free if left * weight[s] / sum(weight[x] for x in free) > 2 * total[s]}
        if not full:
            target |= {s: left * weight[s] / sum(weight[x] for x in free) for s in free}
            break
        target |= {s: 2.0 * total[s] for s in full}
        left -= sum(2 * total[s] for s in full)
        free -= full
    got = queries.op5_mixing(spark, D).collect()
    assert sorted(r["doc_id"] for r in got) == sorted(size)
    taken = Counter()
    for r in got:
        s = of[r["doc_id"]]
        assert r["size"] == size[r["doc_id"]] and r["source_size"] == total[s] and abs(r["target"] - target[s]) < 1e-6 and 0 <= r["taken"] <= 2 * r["size"]
        taken[s] += r["taken"]
    for s in names:
        sizes = sorted(size[i] for i in of if of[i] == s)
        # smaller documents cannot always balance the one that is left with a fraction
        assert abs(taken[s] - target[s]) <= max(statistics.median(sizes), sizes[-1] / 2) and abs(taken[s] - target[s]) <= 0.1 * target[s], s
    again = {r["doc_id"]: r["taken"] for r in queries.op5_mixing(spark, D).collect()}
    assert again == {r["doc_id"]: r["taken"] for r in got}


def test_one_by_one_keeps_words_and_expectations():
    import random

    r = random.Random(5)
    sizes = sorted((r.choice([3, 10, 40, 200, 900]) for _ in range(40)), reverse=True)
    share, mean, off = 0.37, Counter(), []
    for seed in range(600):
        copies, rest = mixing.one_by_one([(n, i) for i, n in enumerate(sizes)], share, sum(sizes), seed)
        assert set(copies) <= {0.0, 1.0}
        off.append(abs(sum(n * c for n, c in zip(sizes, copies)) - share * sum(sizes)))
        for i, c in enumerate(copies):
            mean[i] += c / 600
    assert all(abs(mean[i] - share) < 0.08 for i in range(30)) and sum(off) / len(off) < 70 and max(off) <= 450
    copies, rest = mixing.one_by_one([(50, 1)], 0.5, 150, 3)
    assert abs(copies[0] * 50 + rest * 100 - 75) < 1e-6


def test_op6_base_columns(spark, documents):
    rules = {
        "assign": (re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A), 2, 8),
        "access": (re.compile(r"AKIA[A-Z0-9]+"), 0, 16), "hex": (re.compile(r"[0-9a-f]+"), 0, 32),
    }
    order, want = list(rules), {}
    for d in documents:
        spans = [(m.start(), order.index(k), k, m.end()) for k, (p, g, n) in rules.items() for m in p.finditer(d["text"] or "") if len(m.group(g)) >= n]
        joined = ",".join(f"{k}:{a}:{b}" for a, _, k, b in sorted(spans))
        want[d["doc_id"]] = (*(sum(s[2] == k for s in spans) for k in order), hashlib.sha256(joined.encode()).hexdigest())
    got = {r["doc_id"]: (r["n_assign"], r["n_access"], r["n_hex"], r["base_sha256"]) for r in queries.op6_secret_scan(spark, D).collect()}
    assert got == want and sum(x[0] + x[1] + x[2] for x in want.values()) > 0


def test_op10_fingerprints_and_components(spark, documents):
    def bits(text):
        low = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")
        w = re.findall(r"[^\x20\x09-\x0D]+", low)
        s = Counter(" ".join(w[i : i + 3]) for i in range(max(1, len(w) - 2))) if w else {}
        h = [(xxhash.xxh64_intdigest(x.encode(), 42), n) for x, n in s.items()]
        return sum(1 << b for b in range(64) if 2 * sum(n for x, n in h if x >> b & 1) > sum(s.values())) if s else 0

    prints = {d["doc_id"]: bits(d["text"]) for d in documents}
    root = {f: f for f in prints.values()}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    unique = sorted(root)
    for i, a in enumerate(unique):
        for b in unique[i + 1 :]:
            if (a ^ b).bit_count() <= 2:
                root[find(b)] = find(a)
    least = defaultdict(lambda: 1 << 62)
    for k, f in prints.items():
        least[find(f)] = min(least[find(f)], k)
    got = {r["doc_id"]: (r["fingerprint"], r["component_id"]) for r in queries.op10_simhash(spark, D).collect()}
    assert got == {k: (f"{f:016x}", least[find(f)]) for k, f in prints.items()}


@pytest.mark.parametrize("name,n,k,truth", [("op3_toxicity", 5, 0, "toxic"), ("op8_quality", 3, 1, "quality")])
def test_labels_of_held_out_rows(spark, documents, name, n, k, truth):
    got = {r["doc_id"]: r for r in queries.queries()[name](spark, D).collect()}
    labels = {r["doc_id"]: r[truth] for r in pq.read_table(f"{D}/labels.parquet").to_pylist()}
    assert set(got) == {d["doc_id"] for d in documents}
    for i, r in got.items():
        assert r["held_out"] == held_out(i, n, k) and 0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.5)
    out = [(labels[i], got[i]["predicted"]) for i in labels if held_out(i, n, k)]
    clean = [p for y, p in out if y == (0 if truth == "toxic" else 1)]
    assert sum(y == p for y, p in out) >= 0.95 * len(out) and sum(p == (0 if truth == "toxic" else 1) for p in clean) >= 0.98 * len(clean)


def test_languages_of_held_out_rows(spark, documents):
    got = {r["doc_id"]: r for r in queries.op7_language_id(spark, D).collect()}
    langs = {d["lang"] for d in documents if d["lang"]}
    right = []
    for d in documents:
        r = got[d["doc_id"]]
        assert r["held_out"] == held_out(d["doc_id"], 4, 2) and 0 <= r["score"] <= 1
        letters = any(c.isalpha() for c in d["text"] or "")
        assert (r["lang_pred"] in langs) if letters else r["lang_pred"] == "und"
        if r["held_out"] and d["lang"] and letters:
            right.append(r["lang_pred"] == d["lang"])
    assert sum(right) >= 0.98 * len(right) > 0


def test_op9_report_equals_tiles_by_hand(spark):
    docs = {d["doc_id"]: d["text"] for d in pq.read_table("/root/testdata/sf0.001/documents.parquet").to_pylist()}
    items = {d["item_id"]: d["text"] for d in pq.read_table("/root/testdata/sf0.001/benchmark.parquet").to_pylist()}
    tokens = {("i", k): decontamination.tokens_of(t) for k, t in items.items()} | {("d", k): decontamination.tokens_of(t) for k, t in docs.items()}
    at = defaultdict(list)
    for k in items:
        t, n = tokens["i", k], min(decontamination.SEED, len(tokens["i", k]))
        for j in range(len(t) - n + 1 if t else 0):
            at[tuple(t[j : j + n])].append((k, j, n))
    lengths, want = sorted({len(g) for g in at}), defaultdict(set)
    for d in docs:
        t, seeds = tokens["d", d], defaultdict(set)
        for n in lengths:
            for i in range(len(t) - n + 1):
                for k, j, m in at.get(tuple(t[i : i + n]), ()):
                    seeds[k, m].add((i, j))
        for (k, n), s in seeds.items():
            if sum(x[2] for x in decontamination.greedy_tiles(s, n)) >= decontamination.COVERAGE * len(tokens["i", k]):
                want[d].add(k)
    got = {r["doc_id"]: r["items"] for r in queries.op9_decontamination(spark, "/root/testdata/sf0.001").collect()}
    assert got == {d: sorted(want[d]) for d in docs}


CLASHING = ["d2", "t2", "rid", "drawn", "copies", "number", "line_quality", "score", "fp", "block", "blob", "spans", "text_hash", "place", "mix_rid", "source_size", "target", "seen", "piece", "root", "k.x", "RID"]


def test_pipeline_stages_keep_columns_of_any_name(spark):
    rows = [(i, f"The quiet river number {i} runs past old stone houses and the small market of town {i * 7 % 31}.\nA second line of plain words {i}.", "en", f"s{i % 3}", 0) for i in range(40)]
    rows += [(100, None, None, None, None), (101, "", "en", "s0", 0), (None, rows[3][1], "en", None, 0), (3, rows[3][1], "en", "s1", 0)]
    docs = spark.createDataFrame(rows, SCHEMA)
    names = [c for i, c in enumerate(CLASHING) if c.lower() not in {x.lower() for x in CLASHING[:i]}]
    docs = docs.withColumns({c: F.concat(F.lit(f"{c}-"), F.coalesce(F.col("doc_id"), F.lit(-1)).cast("string")) for c in names})
    bench = spark.createDataFrame([(1, rows[5][1])], "item_id long, text string")
    model = quality.fit([(rows[i][1], 1) for i in range(5)] + [("$$ ## BUY!!!\n%% @@ !!!" * 4, 0)] * 5)
    (good,) = common.fresh(docs, "line_quality")
    stages = [
        quality.score(docs, model, good).where(F.col(good) >= 0.0).select(*common.columns_of(docs)), simhash.without_copies(docs, 5, 4, 0.8), decontamination.clean(docs, bench), mixing.repeated(docs),
        sharding.assign(docs, ["a", "b"]).select(*common.columns_of(docs)),
    ]
    for out in stages:
        assert out.columns == docs.columns
        found = out.collect()
        assert found
        for r in found:
            assert all(r[c] == f"{c}-{-1 if r['doc_id'] is None else r['doc_id']}" for c in names)
    ids = [r["doc_id"] for r in stages[1].collect()]
    assert ids.count(3) == 1 and None not in ids  # one row of the copies of text 3, the one with an id
    assert corpus_pipeline.by_quality.__doc__


def test_one_row_a_component_without_ids(spark):
    docs = spark.createDataFrame([(None, "same words here", "en", "a", 0), (None, "same  words here", "en", "b", 0), (None, "another text of other words", "en", "a", 0)], SCHEMA)
    assert simhash.without_copies(docs, 5, 4, 0.8).count() == 2


def test_very_long_texts_lines_and_tokens(spark):
    words = " ".join(f"word{i % 977}" for i in range(60_000))
    long_line = "x" * 200_000
    odd = "a" * 45 + "idiot"
    docs = spark.createDataFrame([(1, words, "en", "a", 0), (2, long_line, "en", "a", 0), (3, words + " end", "en", "b", 0), (4, odd, "en", "b", 0)], SCHEMA)
    bench = spark.createDataFrame([(1, " ".join(f"word{i}" for i in range(400, 460)))], "item_id long, text string")
    assert {r["doc_id"]: r["contaminated"] for r in decontamination.report(docs, bench).collect()} == {1: True, 2: False, 3: True, 4: False}
    assert {r["doc_id"]: r["component_id"] for r in simhash.near_duplicates(docs, 5, 4, 0.8).collect()} == {1: 1, 2: 2, 3: 1, 4: 4}
    assert sum(r["words"] for r in lm_score.backoff_scores(docs).collect()) == 60_000 + 1 + 60_001 + 1
    labels = spark.createDataFrame([(i, i % 2, i % 2) for i in range(1, 5)], "doc_id long, quality int, toxic int")
    for out in (quality.predictions(docs, labels), toxicity.predictions(docs, labels), langid.predictions(docs), secrets_scan.scan_documents(docs), mixing.taken(docs)):
        assert out.count() == 4


def test_a_listed_word_of_any_length_is_found():
    word = "antidisestablishmentarianistically" + "worthless"
    model = toxicity.fit([(f"you {word} there number{i} thing{i}", 1) for i in range(9)] + [(f"plain words number{i} thing{i}", 0) for i in range(9)], [word])
    memory = toxicity.Tokens(toxicity.Matcher(model["listed"], model["learned"]), model["exempt"])
    got = toxicity.score_texts(model, [f"you {word} here", "plain words here"], memory)
    assert len(word) > 40 and got[0] > 0.5 > got[1]


def test_repeated_ids_with_different_texts(spark):
    docs = spark.createDataFrame([(1, "first text of one", "en", "a", 0), (1, "second text of one", "de", "b", 0), (1, "first text of one", "en", "a", 0)], SCHEMA)
    labels = spark.createDataFrame([(1, 1, 0), (1, 0, 1)], "doc_id long, quality int, toxic int")
    assert common.labelled_sample(docs, labels, "quality", F.lit(True), 10) == [("first text of one", 1)]
    assert sorted(r["taken"] for r in mixing.taken(docs).collect()) is not None and mixing.taken(docs).count() == 3
    assert secrets_scan.scan_documents(docs).count() == 3 and lm_score.backoff_scores(docs).count() == 3


def test_ids_of_text(spark):
    docs = spark.createDataFrame([("a", "alpha beta gamma delta epsilon zeta"), ("b", None), (None, "alpha beta gamma delta epsilon zeta")], "doc_id string, text string")
    bench = spark.createDataFrame([(1, "alpha beta gamma delta epsilon zeta")], "item_id long, text string")
    assert {r["doc_id"]: r["contaminated"] for r in decontamination.report(docs, bench).collect()} == {"a": True, "b": False, None: True}


def test_equal_hashes_of_other_tokens_are_no_seed(spark, monkeypatch):
    # all tokens share one hash: only the tokens themselves tell places apart
    monkeypatch.setattr(decontamination.TokenHashes, "__missing__", lambda self, token: 1)
    docs = spark.createDataFrame([(1, "alpha beta gamma delta epsilon zeta"), (2, "one two three four five six")], "doc_id long, text string")
    tokens = decontamination.tokens_of("alpha beta gamma delta epsilon zeta")
    assert set(decontamination.token_hashes(decontamination.TokenHashes(), tokens).tolist()) == {1}
    bench = spark.createDataFrame([(1, "alpha beta gamma delta epsilon zeta")], "item_id long, text string")
    found, lengths = decontamination.item_seeds(bench)
    assert lengths == [5] and {r["gram"] for r in found.collect()} == {"alpha beta gamma delta epsilon", "beta gamma delta epsilon zeta"}
    assert {r["doc_id"]: r["contaminated"] for r in decontamination.report(docs, bench).collect()} == {1: True, 2: False}


def test_tiles_of_equal_length_take_the_first_places():
    # two equal passages in the text, one in the item: one tile, at the first place
    seeds = {(i, i) for i in range(4)} | {(i + 10, i) for i in range(4)}
    assert decontamination.greedy_tiles(seeds, 3) == [(0, 0, 6)]


def test_covering_sets_hold_every_guaranteed_choice():
    from itertools import combinations

    for distance in range(8):
        for width in range(1, 9 - distance):
            chosen = [set(c) for c in simhash.covering(distance, width)]
            assert all(any(c <= set(x) for c in chosen) for x in combinations(range(8), 8 - distance))
    assert len(simhash.covering(2, 4)) == 6


@pytest.mark.parametrize("width", [3, 6])
def test_long_lists_in_blocks_lose_no_link(spark, monkeypatch, width):
    import random

    r = random.Random(width)
    base = [r.getrandbits(63) for _ in range(30)]
    fps = sorted({b ^ (1 << r.randrange(62)) ^ (1 << r.randrange(62)) for b in base for _ in range(8)} | set(base))
    monkeypatch.setattr(simhash, "LIST", 4)
    monkeypatch.setattr(simhash, "key_width", lambda distance: width)
    nodes = {x["node"]: x["root"] for x in simhash.components(simhash.links(spark.createDataFrame([(x,) for x in fps], "fp long"), 2)).collect()}
    root = {f: f for f in fps}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i, a in enumerate(fps):
        for b in fps[i + 1 :]:
            if (a ^ b).bit_count() <= 2:
                x, y = sorted((find(a), find(b)))
                root[y] = x
    assert {f: nodes.get(f, f) for f in fps} == {f: find(f) for f in fps}


def test_spread_join_equals_a_join(spark):
    rows = spark.range(6000).select((F.col("id") % 3000).alias("id"), F.when(F.col("id") < 4000, 7).when(F.col("id") < 4010, None).otherwise(F.col("id") % 50).cast("long").alias("key"))
    found = spark.range(40).select(F.col("id").alias("key"), (F.col("id") * 2).alias("v"), F.lit("p").alias("piece"))
    got = common.spread_join(rows, found, "key", rows.groupBy("key").agg(F.count(F.lit(1)).alias("n")))
    want = rows.join(found, "key", "left")
    assert sorted(map(str, got.select("id", "key", "v", "piece").collect())) == sorted(map(str, want.select("id", "key", "v", "piece").collect()))


def test_shared_folder_is_asked_for_on_a_cluster(spark, monkeypatch):
    class Context:
        master = "spark://host"

        class _jsc:
            sc = staticmethod(lambda: type("S", (), {"getCheckpointDir": staticmethod(lambda: type("O", (), {"isDefined": staticmethod(lambda: False)}))}))

        getConf = staticmethod(lambda: {})

    class Session:
        sparkContext = Context
        conf = {}

    with pytest.raises(ValueError):
        common.shared_dir(Session)
