"""Toxicity by approximate lexicon matches and their context.

A lexicon of abusive words is stored as a trie; the Levenshtein automaton of the allowed distance is run on it, and the
reachable sets of (trie node, edits) become states of one deterministic automaton whose transitions are built on first
use. A token is matched if the automaton ends in an accepting state: distance 0, or 1 for words of 5 letters or more
(2 for 9 or more). Common disguises (digits and signs for letters) are undone first. A window of words around each match
tells quotation (quotation marks, verbs of saying) from abuse (second person, insults repeated). A logistic curve over
the counts, fitted on labelled rows, gives the score.

The lexicon is the fixed word list below, all of it, and words learned from the labelled sample (between many different
neighbours in toxic texts, and several times as frequent there; matched without edits). Each form of a word has a worth
from 0 to 1 by its rates in toxic and clean texts, occurrences in quotation left out; listed words, and near forms by way
of their word, start as abusive and lose worth by evidence only, so a mislabelled or quoting text switches nothing off.
Fitting takes the whole texts of at most `rows` labelled documents (bounded, on the driver) and holds the curve's weights
to prior ones (below), so that a kind of match that the sample lacks keeps its meaning. Scoring takes all tokens of whole
texts, whatever their length.

Defined cases: null text counts as empty; a text without matches, so the empty one too, gets the score of no match;
repeated rows score alike; without both labels in the sample the score is 0; an empty table gives an empty result.
"""

from __future__ import annotations

import re
from collections import Counter

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import append, crc_mod, fit_logistic, labelled_sample

SAMPLE_ROWS = 8000
WINDOW = 6
REMEMBERED = 300_000
# What a listed word is taken for before any evidence, and the least worth of a learned word.
PRIOR, LEARNED = 0.95, 0.8
# Weights of the curve before any evidence (of the features in order, then the bias), and how strongly they hold.
CURVE, STRENGTH = (5.0, 1.0, 4.0, 1.0, -0.5, 1.0, -3.0), 1e-3

# Abusive words.
LEXICON = (
    "bastard clown coward cretin creep disgusting dumb dumbass fool freak garbage hate hateful idiot idiotic imbecile "
    "jerk kill liar loser lunatic moron moronic nasty pathetic pig psycho rat retard scum scumbag shit shut sick slut "
    "stupid trash ugly useless vermin vile worthless"
).split()
# Words that report speech, and words of address.
REPORTS = {"said", "says", "say", "wrote", "writes", "called", "calls", "quote", "quoted", "quoting", "word", "term", "comment", "report", "reported"}
ADDRESS = {"you", "your", "youre", "u", "ur", "yourself", "du", "dich", "tu", "te", "vous", "usted"}
# Signs that stand for letters.
DISGUISE = str.maketrans("013457@$!|", "oieastasil")
_QUOTES = "\"“”„«»"
_TOKEN = re.compile(r"[^\s]+")
_EDGE = ".,;:!?()[]{}<>*_-~%&#'+=/\\|" + _QUOTES


def allowed(word: str) -> int:
    return 0 if len(word) < 5 else 1 if len(word) < 9 else 2


class Matcher:
    """The trie crossed with the automaton of at most 2 edits, as one deterministic automaton built on use."""

    def __init__(self, lexicon: list[str], exact: list[str] = ()):
        """`exact`: words that only match without edits."""
        self.limit = {w: 0 for w in exact} | {w: allowed(w) for w in lexicon}
        self.next: list[dict[str, int]] = [{}]
        self.word: list[str | None] = [None]
        self.most: list[int] = [-1]  # edits allowed somewhere below
        for w in sorted(self.limit):
            at, k = 0, self.limit[w]
            self.most[0] = max(self.most[0], k)
            for ch in w:
                if ch not in self.next[at]:
                    self.next[at][ch] = len(self.next)
                    self.next.append({})
                    self.word.append(None)
                    self.most.append(-1)
                at = self.next[at][ch]
                self.most[at] = max(self.most[at], k)
            self.word[at] = w
        self.known: dict[frozenset, int] = {}
        self.moves: list[dict[str, int]] = []
        self.members: list[frozenset] = []
        self.ends: list[tuple[int, str] | None] = []
        self.dead = self._state({})
        self.begin = self._state({0: 0})

    def _state(self, edits: dict[int, int]) -> int:
        todo = list(edits)
        while todo:  # letters of the lexicon that the text leaves out
            node = todo.pop()
            for child in self.next[node].values():
                e = edits[node] + 1
                if e <= self.most[child] and e < edits.get(child, 9):
                    edits[child] = e
                    todo.append(child)
        key = frozenset(edits.items())
        if key not in self.known:
            self.known[key] = len(self.members)
            self.members.append(key)
            self.moves.append({})
            self.ends.append(min(((e, self.word[n]) for n, e in key if self.word[n] and e <= self.limit[self.word[n]]), default=None))
        return self.known[key]

    def _move(self, state: int, ch: str) -> int:
        out: dict[int, int] = {}
        for node, e in self.members[state]:
            if e < self.most[node] and e + 1 < out.get(node, 9):
                out[node] = e + 1  # a letter too many
            for letter, child in self.next[node].items():
                cost = e + (letter != ch)
                if cost <= self.most[child] and cost < out.get(child, 9):
                    out[child] = cost
        self.moves[state][ch] = to = self._state(out)
        return to

    def match(self, word: str) -> tuple[int, str] | None:
        """(edits, word of the lexicon) of the nearest allowed match."""
        state, moves, dead = self.begin, self.moves, self.dead
        for ch in word:
            to = moves[state].get(ch)
            state = self._move(state, ch) if to is None else to
            if state == dead:
                return None
        return self.ends[state]


class Tokens(dict):
    """Match of every token met (None for nearly all)."""

    def __init__(self, matcher: Matcher, exempt: frozenset):
        super().__init__()
        self.matcher, self.exempt = matcher, exempt

    def __missing__(self, token: str):
        word = token.strip(_EDGE)
        found = None
        if len(word) > 2:
            found = self.matcher.match(word)
            if (found is None or found[0]) and not word.isalpha():
                plain = word.translate(DISGUISE)
                found = min((x for x in (found, self.matcher.match(plain)) if x), default=None)
            if found and found[0] and word in self.exempt:
                found = None
        self[token] = found
        return found


def context(tokens: list[str], at: int) -> tuple[bool, bool]:
    """Whether a match stands in quotation, and whether it addresses someone."""
    lo, hi = max(0, at - WINDOW), at + WINDOW + 1
    around = [t.strip(_EDGE) for t in tokens[lo:at] + tokens[at + 1 : hi]]
    before, after = " ".join(tokens[lo : at + 1]), " ".join(tokens[at:hi])
    marks = sum(before.count(q) for q in _QUOTES) % 2 == 1 or any(q in tokens[at] for q in _QUOTES)
    closed = any(q in after for q in _QUOTES)
    return (marks and closed) or not REPORTS.isdisjoint(around), not ADDRESS.isdisjoint(around)


def features(memory: Tokens, text: str | None, worth: dict[str, float]) -> list[float]:
    """Amounts (as logarithms) of plain, near, quoted and addressing matches, each match by its worth."""
    tokens = (text or "").lower().split()
    hits = [i for i, m in enumerate(map(memory.__getitem__, tokens)) if m]
    if not hits:
        return [0.0] * 6
    exact = near = quoted = address = most_exact = most_near = 0.0
    for i in hits:
        edits, word = memory[tokens[i]]
        v = worth.get(tokens[i].strip(_EDGE), worth.get(word, 1.0))
        if not v:
            continue
        q, a = context(tokens, i)
        if q:
            quoted += v
            continue
        address += v * a
        if edits:
            near, most_near = near + v, max(most_near, v)
        else:
            exact, most_exact = exact + v, max(most_exact, v)
    return [most_exact, np.log1p(exact), most_near * (not exact), np.log1p(near), np.log1p(quoted) * (not exact), np.log1p(address)]


def learn_words(sample: list[tuple[str, int]], contexts: int = 5) -> list[str]:
    """Words that toxic texts use between at least `contexts` different neighbours, and at twice the rate of clean texts or more.

    Neighbours, not texts, are counted, as copies of one text say nothing about its words.
    """
    around, seen = {}, (Counter(), Counter())
    for t, y in sample:
        words = [w.strip(_EDGE) for w in t.lower().split()]
        seen[y].update(set(words))
        if not y:
            continue
        for a, w, b in zip([""] + words, words, words[1:] + [""]):
            if len(w) > 3 and w.isalpha():
                around.setdefault(w, (set(), set()))
                around[w][0].add(a)
                around[w][1].add(b)
    toxic = sum(y for _, y in sample)
    clean = len(sample) - toxic
    return sorted(w for w, (a, b) in around.items() if min(len(a), len(b)) >= contexts and seen[1][w] * clean >= 2 * seen[0][w] * toxic)


def worths(memory: Tokens, sample: list[tuple[str, int]], listed: list[str]) -> dict[str, float]:
    """Worth of every listed word and of every matched form of the sample: by how much its rate in toxic texts, out of quotation, exceeds that in clean ones."""
    seen, base = (Counter(), Counter()), {w: w for w in listed}
    for t, y in sample:
        tokens = t.lower().split()
        forms = set()
        for i, m in enumerate(map(memory.__getitem__, tokens)):
            if m:
                form = tokens[i].strip(_EDGE)
                base[form] = m[1]
                if form not in forms and not context(tokens, i)[0]:
                    forms.add(form)
        seen[y].update(forms)
    toxic = sum(y for _, y in sample)
    clean = len(sample) - toxic

    def worth(form: str, before: float) -> float:
        """`before`: what the form is taken for without evidence, which weighs as two texts do."""
        a = (seen[1][form] + 2 * before) / (toxic + 2)
        b = (seen[0][form] + 2 * (1 - before)) / (clean + 2)
        return max(0.0, (a - b) / (a + b))

    known = set(listed)
    out = {w: worth(w, PRIOR if w in known else 0.5) for w in {*known, *base.values()}}
    return out | {f: worth(f, 0.5 + (PRIOR - 0.5) * out[w]) for f, w in base.items() if f != w}


def fit(sample: list[tuple[str, int]], lexicon: list[str] = LEXICON) -> dict:
    if len({y for _, y in sample}) < 2:
        return {}
    listed, candidates = list(lexicon), learn_words(sample)
    known = set(listed)
    found = worths(Tokens(Matcher([], candidates), frozenset()), sample, []) if candidates else {}
    learned = [w for w in candidates if w not in known and found.get(w, 0.0) >= LEARNED]
    matcher = Matcher(listed, learned)
    worth = worths(Tokens(matcher, frozenset()), sample, listed)
    none = frozenset(w for w, v in worth.items() if not v)  # near forms of no worth are ordinary words
    memory = Tokens(matcher, none)
    x = np.array([features(memory, t, worth) for t, _ in sample])
    y = np.array([y for _, y in sample])
    return {"listed": listed, "learned": learned, "exempt": none, "worth": worth, "curve": fit_logistic(x, y, l2=STRENGTH, prior=CURVE)}


def score_texts(model: dict, texts: list[str | None], memory: Tokens) -> np.ndarray:
    x = np.array([features(memory, t, model["worth"]) for t in texts], float).reshape(-1, 6)
    return 1 / (1 + np.exp(-np.clip(x @ model["curve"][:-1] + model["curve"][-1], -30, 30)))


def train(docs: DataFrame, labels: DataFrame, rows: int = SAMPLE_ROWS) -> dict:
    return fit(labelled_sample(docs, labels, "toxic", crc_mod("doc_id", 5) != 0, rows))


def score(docs: DataFrame, model: dict, column: str = "score") -> DataFrame:
    """`docs` with the probability that a document is toxic."""

    def make():
        if not model:
            return lambda texts: [[0.0] * len(texts)]
        memory = [Tokens(Matcher(model["listed"], model["learned"]), model["exempt"])]

        def run(texts):
            if len(memory[0]) > REMEMBERED:
                memory[0] = Tokens(memory[0].matcher, model["exempt"])
            return [score_texts(model, texts, memory[0])]

        return run

    return append(docs, make, [T.StructField(column, T.DoubleType())])


def predictions(docs: DataFrame, labels: DataFrame) -> DataFrame:
    scored = score(docs.select("doc_id", "text"), train(docs, labels))
    return scored.select("doc_id", (crc_mod("doc_id", 5) == 0).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
