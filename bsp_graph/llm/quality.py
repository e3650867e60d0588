"""Document quality from a linear-chain conditional random field over lines.

Every line is labelled good or bad. A line's features are its shape (length, letters, capitals, symbols, repeated words,
sentence marks) and those of the lines before and after it; transitions between labels are learned. A line takes the
label of its document for fitting. The forward-backward probabilities, weighted by the lines' lengths, make the bad
share of a document; a logistic curve fitted on the same sample turns the share and its extremes into the score.

Fitting takes the whole texts of at most `rows` labelled documents (bounded, on the driver). Scoring takes whole texts
and all lines.

Defined cases: null text counts as empty and is scored as such (one empty line); lines end at a newline; repeated rows
score alike; without both labels in the sample the score is 0.5; an empty table gives an empty result.
"""

from __future__ import annotations

import re

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import append, crc_mod, fit_logistic, labelled_sample
from .crf import Adam, Packed, marginals, observed

SAMPLE_ROWS = 1500
_LETTERS = re.compile(r"[^\W\d_]")
_SYMBOL = re.compile(r"[^\w\s.,;:'\"()?-]")
_SHAPES = 10


def line_shape(line: str) -> tuple:
    words = line.split()
    n, w = len(line), len(words)
    if not w:
        return (1.0, 0, 0, 0, 0, 0, 0, 0, 0, 0)
    bare = line.replace(" ", "")
    symbols = len(_SYMBOL.findall(line))
    upper = 1.0 if line.isupper() else 0.0
    digits = sum(map(bare.count, "0123456789"))
    return (
        0.0, np.log1p(n) / 5, min(1.0, 2 * symbols / w), symbols / len(bare), upper, digits / len(bare),
        1 - len(set(words)) / w, min(3.0, len(bare) / w / 6), 1.0 if bare[-1] in ".!?" else 0.0, 1.0 if w < 4 else 0.0,
    )


def document_lines(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Features of all lines, their weights (characters, 1 at least), and the number of lines of each document."""
    shapes, weights, counts, last = [], [], [], []
    for t in texts:
        lines = (t or "").split("\n")
        counts.append(len(lines))
        before = None
        for x in lines:
            shapes.append(line_shape(x))
            weights.append(len(x) + 1)
            last.append(1.0 if x == before and x else 0.0)
            before = x
    x = np.asarray(shapes, float).reshape(-1, _SHAPES)
    counts = np.asarray(counts, np.int64)
    first = np.cumsum(counts) - counts
    up, down = np.zeros_like(x), np.zeros_like(x)
    if len(x):
        up[1:], down[:-1] = x[:-1], x[1:]
        up[first] = 0
        down[first + counts - 1] = 0
    return np.hstack([x, 0.5 * (up + down), np.asarray(last)[:, None], np.ones((len(x), 1))]), np.asarray(weights, float), counts


def document_shares(bad: np.ndarray, weights: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Length-weighted mean of the bad probability, and its logit, for every document."""
    first = np.cumsum(counts) - counts
    share = np.add.reduceat(bad * weights, first) / np.add.reduceat(weights, first)
    share = np.clip(share, 1e-4, 1 - 1e-4)
    return np.stack([share, np.log(share / (1 - share)), share > 0.5], 1)


def fit(sample: list[tuple[str, int]], rounds: int = 150, l2: float = 1e-3) -> dict:
    """Weights of the field and of the curve."""
    if len({y for _, y in sample}) < 2:
        return {}
    x, weights, counts = document_lines([t for t, _ in sample])
    y = np.asarray([y for _, y in sample])
    bad = np.repeat(1 - y, counts)
    # The likelihood of a document's lines counts by its class, so that good and bad lines weigh the same in all.
    share = np.array([0.5 / max(1e-9, np.mean(bad == 0)), 0.5 / max(1e-9, np.mean(bad == 1))])
    parts = [(c, np.nonzero(y == 1 - c)[0]) for c in (0, 1)]
    parts = [(share[c], np.nonzero(bad == c)[0], counts[d]) for c, d in parts]
    parts = [(s, at, Packed(k), *observed(bad[at], k, 2)) for s, at, k in parts]
    p = {"w": np.zeros((x.shape[1], 2)), "trans": np.zeros((2, 2)), "start": np.zeros(2)}
    adam, n, one = Adam(0.1), len(x), np.eye(2)[bad]
    for _ in range(rounds):
        step = {k: l2 * v for k, v in p.items()}
        for weight, at, packed, seen_t, seen_s in parts:
            m, e_t, e_s = marginals(x[at] @ p["w"], packed, p["trans"], p["start"], pairs=True)
            step["w"] += x[at].T @ (m - one[at]) * (weight / n)
            step["trans"] += (e_t - seen_t) * (weight / n)
            step["start"] += (e_s - seen_s) * (weight / n)
        adam.step(p, step)
    m = marginals(x @ p["w"], Packed(counts), p["trans"], p["start"])
    return p | {"curve": fit_logistic(document_shares(m[:, 1], weights, counts), y)}


def score_texts(model: dict, texts: list[str | None]) -> np.ndarray:
    if not model:
        return np.full(len(texts), 0.5)
    x, weights, counts = document_lines(texts)
    m = marginals(x @ model["w"], Packed(counts), model["trans"], model["start"])
    f = document_shares(m[:, 1], weights, counts)
    return 1 / (1 + np.exp(-np.clip(f @ model["curve"][:-1] + model["curve"][-1], -30, 30)))


def train(docs: DataFrame, labels: DataFrame, rows: int = SAMPLE_ROWS) -> dict:
    """Fits on labelled rows outside of the held-out third."""
    return fit(labelled_sample(docs, labels, "quality", crc_mod("doc_id", 3) != 1, rows))


def score(docs: DataFrame, model: dict, column: str = "score") -> DataFrame:
    """`docs` with the probability that a document is good."""
    return append(docs, lambda: lambda texts: [score_texts(model, texts)], [T.StructField(column, T.DoubleType())])


def predictions(docs: DataFrame, labels: DataFrame) -> DataFrame:
    scored = score(docs.select("doc_id", "text"), train(docs, labels))
    return scored.select("doc_id", (crc_mod("doc_id", 3) == 1).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
