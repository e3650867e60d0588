"""Linear-chain conditional random field on packed sequences, in NumPy.

Sequences of a batch are laid out step by step, longest first, so that one step of the forward or backward pass is a
single array operation over all sequences still running. Messages are scaled at every step, so any length is safe.
"""

from __future__ import annotations

import numpy as np


class Packed:
    """Where each element of concatenated sequences lies in step-by-step order."""

    def __init__(self, lengths: np.ndarray):
        lengths = np.asarray(lengths, np.int64)
        rank = np.empty(len(lengths), np.int64)
        rank[np.argsort(-lengths, kind="stable")] = np.arange(len(lengths))
        steps = int(lengths.max()) if len(lengths) else 0
        ended = np.bincount(lengths, minlength=steps + 1)
        self.active = len(lengths) - np.cumsum(ended)[:steps]
        self.begin = np.concatenate([[0], np.cumsum(self.active)]).astype(np.int64)
        sequence = np.repeat(np.arange(len(lengths)), lengths)
        time = np.arange(len(sequence)) - np.repeat(np.cumsum(lengths) - lengths, lengths)
        self.place = self.begin[time] + rank[sequence]
        self.steps = steps


def marginals(scores: np.ndarray, packed: Packed, trans: np.ndarray, start: np.ndarray, pairs: bool = False):
    """Label probabilities of every element (in input order); with `pairs`, also expected transitions and starts."""
    n, k = scores.shape
    if not n:
        return (scores, np.zeros((k, k)), np.zeros(k)) if pairs else scores
    em = np.empty_like(scores)
    em[packed.place] = np.exp(scores - scores.max(1, keepdims=True))
    a = np.exp(trans - trans.max())
    alpha, begin = np.empty_like(em), packed.begin
    now = em[: packed.active[0]] * np.exp(start - start.max())
    now /= now.sum(1, keepdims=True)
    alpha[: packed.active[0]] = now
    for t in range(1, packed.steps):
        lo, hi = begin[t], begin[t + 1]
        now = (now[: hi - lo] @ a) * em[lo:hi]
        now /= now.sum(1, keepdims=True)
        alpha[lo:hi] = now
    gamma = alpha.copy()
    back_t = a.T.copy()
    expected = np.zeros((k, k))
    for t in range(packed.steps - 2, -1, -1):
        lo, mid, hi = begin[t], begin[t + 1], begin[t + 2]
        on = hi - mid
        here = alpha[lo : lo + on]
        ahead = here @ a  # what the next step expects before it is seen
        ratio = gamma[mid:hi] / np.maximum(ahead, 1e-300)
        if pairs:
            expected += a * (here.T @ ratio)
        gamma[lo : lo + on] = here * (ratio @ back_t)
    out = gamma[packed.place]
    out /= out.sum(1, keepdims=True)
    if pairs:
        return out, expected, gamma[: packed.active[0]].sum(0)
    return out


class Adam:
    def __init__(self, rate: float):
        self.rate, self.t, self.m = rate, 0, {}

    def step(self, params: dict, grads: dict) -> None:
        self.t += 1
        for name, g in grads.items():
            m, v = self.m.setdefault(name, [np.zeros_like(g), np.zeros_like(g)])
            m += 0.1 * (g - m)
            v += 0.001 * (g * g - v)
            params[name] -= self.rate * (m / (1 - 0.9**self.t)) / (np.sqrt(v / (1 - 0.999**self.t)) + 1e-8)


def observed(labels: np.ndarray, lengths: np.ndarray, k: int):
    """Counts of transitions and starts in labelled sequences."""
    first = np.cumsum(lengths) - lengths
    inner = np.ones(len(labels), bool)
    inner[first[lengths > 0]] = False
    at = np.nonzero(inner)[0]
    trans = np.zeros((k, k))
    np.add.at(trans, (labels[at - 1], labels[at]), 1)
    return trans, np.bincount(labels[first[lengths > 0]], minlength=k).astype(float)
