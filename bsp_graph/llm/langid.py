"""Language of every word, and so of a document, by a linear-chain conditional random field.

A word's features are its affixes (1 to 3 letters), all its letter triples, and itself if it is in the lexicon of
frequent words of the sample; transitions between the languages of neighbouring words are learned, so that text which
switches language is labelled word by word. For fitting, the words of a document carry its language. The document's
language is the one with the largest length-weighted forward-backward probability, which is also the score.

Fitting takes at most `rows` documents (bounded, on the driver), with all words of their whole texts. Labelling takes all
words of whole texts.

Defined cases: null text or text without a letter gives `und` and score 0; ties go to the language first in code point
order; repeated rows are labelled alike; without any label in the sample all is `und`; an empty table gives an empty
result.
"""

from __future__ import annotations

import re
from collections import Counter

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import append, crc_mod
from .crf import Adam, Packed, marginals, observed

SAMPLE_ROWS = 600
#: Words remembered by a task with their scores; the memory is emptied when full.
REMEMBERED = 400_000
_WORD = re.compile(r"[^\W\d_]+")


def word_features(word: str) -> list[str]:
    w = f"^{word}$"
    n = len(w)
    return [
        *(w[:i] for i in (2, 3, 4) if i < n), *(w[-i:] for i in (2, 3, 4) if i < n),
        *(w[i : i + 3] for i in range(1, n - 2)), f"={word}",
    ]


def words_of(text: str | None) -> list[str]:
    return _WORD.findall((text or "").lower())


def fit(sample: list[tuple[str, str]], epochs: int = 4, lexicon: int = 20_000) -> dict:
    """Languages, feature weights, transitions and starts."""
    langs = sorted({y for _, y in sample})
    if not langs:
        return {}
    docs = [(w, langs.index(y)) for t, y in sample if (w := words_of(t))]
    known = Counter(w for ws, _ in docs for w in ws)
    lexicon_words = {w for w, n in known.most_common(lexicon) if n >= 3}
    index: dict[str, int] = {}
    vocab: dict[str, np.ndarray] = {}
    for w in known:
        vocab[w] = np.array([index.setdefault(f, len(index)) for f in word_features(w) if f[0] != "=" or w in lexicon_words], np.int64)
    k = len(langs)
    p = {"w": np.zeros((len(index) + 1, k)), "trans": np.zeros((k, k)), "start": np.zeros(k)}
    adam, order = Adam(0.05), np.random.default_rng(7).permutation(len(docs))
    batch = 50
    for _ in range(epochs):
        for lo in range(0, len(docs), batch):
            part = [docs[i] for i in order[lo : lo + batch]]
            lengths = np.array([len(ws) for ws, _ in part])
            labels = np.repeat([y for _, y in part], lengths)
            names, inverse = np.unique(np.array([w for ws, _ in part for w in ws], dtype=object), return_inverse=True)
            feats = [vocab[w] for w in names]
            sizes = np.array([len(f) for f in feats])
            flat = np.concatenate(feats)
            bounds = np.cumsum(sizes) - sizes
            em = np.add.reduceat(p["w"][flat], bounds)
            m, e_t, e_s = marginals(em[inverse], Packed(lengths), p["trans"], p["start"], pairs=True)
            g = m - np.eye(k)[labels]
            by_word = np.stack([np.bincount(inverse, g[:, j], len(names)) for j in range(k)], 1)
            by_feature = np.stack([np.bincount(flat, np.repeat(by_word[:, j], sizes), len(p["w"])) for j in range(k)], 1)
            seen_t, seen_s = observed(labels, lengths, k)
            n = len(labels)
            adam.step(p, {"w": by_feature / n + 1e-5 * p["w"], "trans": (e_t - seen_t) / n + 1e-3 * p["trans"], "start": (e_s - seen_s) / n + 1e-3 * p["start"]})
    return {"langs": langs, "index": index, "w": p["w"].astype(np.float32), "trans": p["trans"], "start": p["start"]}


class WordScores(dict):
    """Row in `table` of every word met; the features of new words wait until `filled`."""

    def __init__(self, model: dict):
        super().__init__()
        self.index, self.w = model["index"], model["w"]
        self.table, self.size = np.zeros((1024, self.w.shape[1])), 0
        self.features: list[int] = []
        self.bounds: list[int] = []

    def __missing__(self, word: str) -> int:
        get, other = self.index.get, len(self.w) - 1
        self.bounds.append(len(self.features))
        self.features += [get(f, other) for f in word_features(word)]
        self[word] = n = self.size + len(self.bounds) - 1
        return n

    def filled(self) -> np.ndarray:
        if self.bounds:
            new = np.add.reduceat(self.w[self.features], self.bounds)
            need = self.size + len(new)
            if need > len(self.table):
                self.table = np.vstack([self.table[: self.size], np.zeros((max(need, 2 * self.size) - self.size, self.w.shape[1]))])
            self.table[self.size : need] = new
            self.size, self.features, self.bounds = need, [], []
        return self.table


def label_words(model: dict, texts: list[str | None], memory: WordScores | None = None):
    """Per text, the number of words; and for all words their lengths and language probabilities."""
    memory = WordScores(model) if memory is None else memory
    ids, sizes, counts = [], [], []
    for t in texts:
        ws = words_of(t)
        counts.append(len(ws))
        ids.append(np.fromiter(map(memory.__getitem__, ws), np.int64, len(ws)))
        sizes.append(np.fromiter(map(len, ws), np.int64, len(ws)))
    counts = np.array(counts, np.int64)
    scores = memory.filled()[np.concatenate(ids)] if ids else np.zeros((0, len(model["langs"])))
    return counts, np.concatenate(sizes) if sizes else np.zeros(0, np.int64), marginals(scores, Packed(counts[counts > 0]), model["trans"], model["start"])


def predict_texts(model: dict, texts: list[str | None], memory=None) -> tuple[list[str], list[float]]:
    if not model:
        return ["und"] * len(texts), [0.0] * len(texts)
    counts, sizes, m = label_words(model, texts, memory)
    out, score = ["und"] * len(texts), [0.0] * len(texts)
    some = np.nonzero(counts)[0]
    if len(some):
        first = (np.cumsum(counts) - counts)[some]
        mass = np.add.reduceat(m * sizes[:, None], first) / np.add.reduceat(sizes, first)[:, None]
        best = mass.argmax(1)
        for i, b, s in zip(some, best, mass.max(1)):
            out[i], score[i] = model["langs"][b], float(min(1.0, s))
    return out, score


def train(docs: DataFrame, rows: int = SAMPLE_ROWS) -> dict:
    """Fits on rows with a language outside of the held-out quarter: those least by a hash of the id."""
    ids = (
        docs.where(F.col("lang").isNotNull() & F.col("doc_id").isNotNull() & (crc_mod("doc_id", 4) != 2))
        .select("doc_id").orderBy(F.xxhash64("doc_id"), "doc_id").limit(rows).collect()
    )
    found = docs.where(F.col("doc_id").isin([r[0] for r in ids]) & F.col("lang").isNotNull() & F.col("text").isNotNull()).select("doc_id", "text", "lang").collect() if ids else []
    return fit([(r["text"], r["lang"]) for r in sorted(found, key=lambda r: (r["doc_id"], r["lang"], r["text"]))])


def identify(docs: DataFrame, model: dict) -> DataFrame:
    """`docs` with lang_pred and score."""

    def make():
        memory = [WordScores(model) if model else None]

        def run(texts):
            if memory[0] is not None and len(memory[0]) > REMEMBERED:
                memory[0] = WordScores(model)
            return predict_texts(model, texts, memory[0])

        return run

    return append(docs, make, [T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType())], chars=4_000_000)


def predictions(docs: DataFrame) -> DataFrame:
    return identify(docs.select("doc_id", "text"), train(docs)).select("doc_id", (crc_mod("doc_id", 4) == 2).alias("held_out"), "lang_pred", "score")
