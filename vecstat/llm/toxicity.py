"""Toxicity after noisy-channel deobfuscation.

Disguised words (leetspeak, repeated letters, letters set apart by spaces or marks) become lattices of the
letters they may stand for; a gap between letters set apart may be nothing or a word break. A Viterbi
search finds the path of greatest probability under a trigram language model of characters, times the
channel's cost of each disguise; letters set apart are then cut into words of the labelled documents
where those are likelier. The model's counts come from all documents: one pass with partial counts,
whose totals fit the alphabet's cube. The restored text is scored by words and word stems that labelled
toxic documents prefer, calibrated by a logistic fit.

Plan: one pass for the counts, a bounded labelled sample to the driver, one narrow pass for the scores.
"""

from __future__ import annotations

import re
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import arrow_pass, is_held_out, labelled_sample, utf8
from .logistic import Logistic, prior_weights

#: Labelled documents of each class that a model is fitted on.
PER_CLASS = 4000
THRESHOLD = 0.5
# Letters that a sign commonly stands for.
LEET = {"0": "o", "1": "il", "2": "z", "3": "e", "4": "a", "5": "s", "6": "g", "7": "t", "8": "b", "9": "g", "@": "a", "$": "s", "!": "i", "|": "il", "+": "t", "€": "e", "(": "c", "*": "aeiou"}
#: Log-probability of a letter being written by a sign, and of a letter that is said twice or more.
SWAP, DOUBLED = -1.2, -1.5
#: Log-probability of a word break written like the gaps inside words, and of no break at a gap unlike them.
BREAK, ODD = -2.0, -3.0
#: Log-probability of a word that the labelled documents lack, and the letters of the longest word looked up.
UNKNOWN, LONGEST = -8.0, 40
STEMS = (4, 5, 6, 7)
SYMBOLS = 64
#: Characters of a disguised word up to which its decoding is remembered.
REMEMBERED = 64

WORD = re.compile(r"[^\W\d_]+")
DISGUISED = re.compile(
    r"(?<![\w@$])(?:"
    r"(?P<spaced>(?:[^\W_]|[@$!|+€(])(?:[ .\-_*/]{1,3}(?:[^\W_]|[@$!|+€(]))+[ .\-_*/]{1,3}(?:[^\W_]|[@$]))"
    r"|(?P<mixed>(?=[\w@$!|+€(*]*[^\W\d_])(?:[^\W_]|[@$])(?:[\w@$!|+€(*]*(?:[\w@$]))?)"
    r")(?![\w@$])"
)
SUSPECT = re.compile(r"[^\W\d_][0-9@$!|+€(*]+[^\W\d_]|[0-9@$][^\W\d_]|[^\W\d_][0-9@$](?!\w)|([^\W\d_])\1\1", re.I)

#: What a text without disguised words lacks: a sign beside a letter, a letter three times, letters apart.
SIGNS = re.compile(r"[0-9@$!|+€(*][^\W\d_]|[^\W\d_][0-9@$]")
THRICE = re.compile(r"([^\W\d_])\1\1")
APART = re.compile(r"[\w@$!|+€(][ .\-_*/]{1,3}[\w@$!|+€(][ .\-_*/]{1,3}[\w@$](?!\w)")

GAP = re.compile(r"[ .\-_*/]+")
RUN = re.compile(r"(.)(?: ?\1)*", re.S)
#: What a gap may stand for. In a token of letters set apart " " is a gap like most of it, "\t" another
#: one and "\n" another one with an asterisk, which may hide a vowel.
GAPS = {" ": [("", 0.0), (" ", BREAK)], "\t": [("", ODD), ("\t", 0.0)], "\n": [("", ODD), ("\t", ODD), *((x, SWAP) for x in LEET["*"])]}


def symbols(data: np.ndarray) -> np.ndarray:
    """Bytes of lower-cased text as classes: 0 for what is no letter, 1-26 for a-z, then other bytes."""
    table = np.zeros(256, np.int64)
    table[97:123] = table[65:91] = np.arange(1, 27)
    table[128:] = 27 + np.arange(128) % (SYMBOLS - 27)
    return table[data]


_CLASS = symbols(np.arange(256)).tolist()


class CharacterModel:
    """Trigram log-probabilities of byte classes, interpolated with bigrams and single classes."""

    def __init__(self, counts: np.ndarray):
        c = counts.reshape(SYMBOLS, SYMBOLS, SYMBOLS).astype(float)
        one = c.sum((0, 1)) + 0.5
        two = c.sum(0)
        p1 = one / one.sum()
        p2 = (two + 2 * p1) / (two.sum(1, keepdims=True) + 2)
        p3 = (c + 4 * p2) / (c.sum(2, keepdims=True) + 4)
        self.log = np.log(p3).astype(np.float32)

    def __getstate__(self):
        return {"log": self.log}

    def score(self, a: int, b: int, c: int) -> float:
        if "rows" not in self.__dict__:
            self.rows = self.log.tolist()
        return self.rows[a][b][c]


def character_counts(docs: DataFrame) -> np.ndarray:
    """Trigram counts over every whole text. Each task adds up its own; totals have SYMBOLS^3 cells."""

    def run(batches):
        total = np.zeros(SYMBOLS**3, np.int64)
        for batch in batches:
            for text in utf8(batch.column(0)):
                s = symbols(np.frombuffer(b"\n" + text + b"\n", np.uint8))
                total += np.bincount((s[:-2] * SYMBOLS + s[1:-1]) * SYMBOLS + s[2:], minlength=SYMBOLS**3) if len(s) > 50_000 else 0
                if len(s) <= 50_000:
                    np.add.at(total, (s[:-2] * SYMBOLS + s[1:-1]) * SYMBOLS + s[2:], 1)
        cell = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(cell, pa.int64()), pa.array(total[cell], pa.int64())], ["cell", "n"])

    out = np.zeros(SYMBOLS**3, np.int64)
    for cell, n in docs.select(F.col("text").cast("string")).mapInArrow(run, "cell long, n long").groupBy("cell").agg(F.sum("n").alias("n")).collect():
        out[cell] = n
    return out


def lattice(token: str) -> list[list[tuple[str, float]]]:
    """For each place the strings it may stand for, with the channel's log-probability. Runs of a letter
    are one place: once or twice, and where gaps are inside, twice with a break between (and a pair set
    apart is seldom one letter)."""
    out, i = [], 0
    while i < len(token):
        c = token[i]
        if c in GAPS:
            out.append(GAPS[c])
            i += 1
            continue
        run = RUN.match(token, i)[0]
        n, apart, i = run.count(c), " " in run, i + len(run)
        if c in LEET:
            once = [(x, SWAP) for x in LEET[c]]
            if n < 3:
                out += [once] if n == 1 else [once, GAPS[" "], once] if apart else [once, once]
            else:
                out.append(once + [(2 * x, SWAP + DOUBLED) for x in LEET[c]] + [(f"{x} {x}", SWAP + DOUBLED + BREAK) for x in LEET[c] if apart])
        elif n == 1:
            out.append([(c, 0.0)])
        else:
            twice = 0.0 if n == 2 else DOUBLED
            out.append([(c, 0.0 if n > 2 else 4 * DOUBLED if apart else 2 * DOUBLED), (2 * c, twice), *([(f"{c} {c}", twice + BREAK)] if apart else [])])
    return out


def marked(spaced: str) -> str:
    """Letters set apart with their gaps as the keys of GAPS. Most gaps of the text are the usual one."""
    gaps = GAP.findall(spaced)
    usual = max(gaps, key=Counter(gaps).__getitem__)
    return GAP.sub(lambda m: " " if m[0] == usual else "\n" if "*" in m[0] else "\t", spaced)


def decode(token: str, model: CharacterModel) -> str:
    """The most probable word behind a disguised one (lower case), by Viterbi over the last two classes.
    Linear in the token: a path is a chain of its pieces, written out wherever a single path is left."""
    done: list[str] = []

    def write(chain) -> None:
        pieces = []
        while chain:
            chain, text = chain
            pieces.append(text)
        done.extend(reversed(pieces))

    paths: dict[tuple[int, int], tuple[float, tuple | None]] = {(0, 0): (0.0, None)}
    for choices in lattice(token):
        new: dict[tuple[int, int], tuple[float, tuple | None]] = {}
        for (a, b), (p, said) in paths.items():
            for text, cost in choices:
                x, y, q = a, b, p + cost
                for byte in text.encode():
                    c = _CLASS[byte]
                    q += model.score(x, y, c)
                    x, y = y, c
                if (x, y) not in new or q > new[x, y][0]:
                    new[x, y] = (q, (said, text))
        if len(new) == 1:
            ((state, (_, said)),) = new.items()
            write(said)
            new = {state: (0.0, None)}
        paths = new
    write(max(((p + model.score(a, b, 0), said) for (a, b), (p, said) in paths.items()), key=lambda x: x[0])[1])
    return "".join(done)


def segmented(letters: str, words: dict[str, float], model: CharacterModel) -> str:
    """Letters with breaks between the most probable words: known ones by their log-probability, others by
    the character model. Linear in the letters."""
    cls = [_CLASS[c.encode()[0]] for c in letters]
    best: list[tuple[float, int]] = [(0.0, 0)]  # the words up to here: score, start of the last one
    inside, since = -np.inf, 0  # an unknown word that goes on here: score, start
    for i, c in enumerate(cls):
        began = best[i][0] + UNKNOWN + BREAK + model.score(0, 0, c)
        on = inside + model.score(cls[i - 2] if i - 2 >= since else 0, cls[i - 1], c)
        inside, since = (on, since) if on > began else (began, i)
        top = (inside + model.score(cls[i - 1] if i > since else 0, c, 0), since)
        for j in range(max(0, i + 1 - LONGEST), i + 1):
            if (p := words.get(letters[j : i + 1])) is not None and best[j][0] + p + BREAK > top[0]:
                top = (best[j][0] + p + BREAK, j)
        best.append(top)
    out, i = [], len(letters)
    while i:
        out.append(letters[best[i][1] : i])
        i = best[i][1]
    return " ".join(reversed(out))


class Restorer:
    """Restores disguised words whole, of any length; others stay. Decoded words are remembered, long ones
    not. Letters set apart are cut into words by the lattice, and with `words` anew by those."""

    def __init__(self, model: CharacterModel):
        self.model, self.words, self.known = model, {}, {}

    def __getstate__(self):
        return {"model": self.model, "words": self.words, "known": {}}

    def learn(self, texts: list[str]) -> None:
        """Words that stand plainly in two of the texts, with their log-probability."""
        n = Counter(w for t in texts for w in set(WORD.findall(t.lower())) if len(w) <= LONGEST)
        total = n.total()
        self.words, self.known = {w: float(np.log(k / total)) for w, k in n.items() if k > 1}, {}

    def _decoded(self, token: str) -> str:
        text = decode(token, self.model)
        if self.words and not GAPS.keys().isdisjoint(token):
            return " ".join(segmented(part.replace(" ", ""), self.words, self.model) for part in text.split("\t"))
        return text.replace("\t", " ")

    def _replace(self, m: re.Match) -> str:
        if m["spaced"] is not None:
            token = marked(m["spaced"])
        else:
            token = m["mixed"]
            if not SUSPECT.search(token):
                return m[0]
        if len(token) > REMEMBERED:
            return self._decoded(token)
        if len(self.known) > 200_000:
            self.known.clear()
        if token not in self.known:
            self.known[token] = self._decoded(token)
        return self.known[token]

    def __call__(self, text: str) -> str:
        """Lower-cased text with its disguised words restored."""
        text = text.lower()
        if not SIGNS.search(text) and not THRICE.search(text) and not APART.search(text):
            return text
        return DISGUISED.sub(self._replace, text)


def stems(word: str) -> list[str]:
    return [word, *(f"{word[:n]}-" for n in STEMS if len(word) > n)]


class ToxicityModel:
    """Picklable: the restorer, the words' weights and the calibration."""

    def __init__(self, restorer: Restorer):
        self.restorer, self.weights, self.calibration, self.base, self.memo = restorer, {}, None, 0.5, {}

    def __getstate__(self):
        return self.__dict__ | {"memo": {}}

    def learn(self, texts: list[str], y: np.ndarray, min_docs: int = 4) -> None:
        self.restorer.learn(texts)
        restored = [self.restorer(t) for t in texts]
        halves = np.arange(len(texts)) % 2
        x = np.zeros((len(texts), 6))
        for h in (0, 1):  # each half is seen through weights from the other, so the calibration is honest
            self.weights, self.memo = self._weights([r for r, k in zip(restored, halves, strict=True) if k != h], y[halves != h], min_docs), {}
            x[halves == h] = self.features([r for r, k in zip(restored, halves, strict=True) if k == h])
        self.calibration = Logistic(x, y, prior_weights(y, self.base), l2=1e-1)
        self.weights, self.memo = self._weights(restored, y, min_docs), {}

    @staticmethod
    def _weights(texts: list[str], y: np.ndarray, min_docs: int) -> dict[str, float]:
        """Smoothed log-odds of the stems that clearly prefer toxic documents."""
        seen = (Counter(), Counter())
        for t, k in zip(texts, y, strict=True):
            seen[int(k)].update({s for w in set(WORD.findall(t)) for s in stems(w)})
        n0, n1 = max(1, int((y == 0).sum())), max(1, int(y.sum()))
        out = {}
        for s, a in seen[1].items():
            b = seen[0][s]
            if a >= min_docs:
                odds = np.log((a + 0.1) / (n1 + 0.2)) - np.log((b + 0.5) / (n0 + 1.0))
                if odds > 1.5:
                    out[s] = float(odds)
        return out

    def word_weights(self, words: list[str]) -> list[float]:
        """The greatest weight among each word's stems, 0 for most words."""
        memo = self.memo
        if len(memo) > 500_000:
            memo.clear()
        for word in set(words).difference(memo):
            memo[word] = max(self.weights.get(s, 0.0) for s in stems(word))
        return list(map(memo.__getitem__, words))

    def features(self, restored: list[str]) -> np.ndarray:
        out = np.zeros((len(restored), 6))
        for i, t in enumerate(restored):
            words = WORD.findall(t)
            found = sorted((w for w in self.word_weights(words) if w), reverse=True)
            n = len(words) + 1
            top = [*found[:2], 0.0, 0.0]
            out[i] = (top[0], top[1], sum(found), sum(found) / n * 10, len(found) / n * 10, np.log(n))
        return out

    def score(self, texts: list[str]) -> np.ndarray:
        if self.calibration is None or not texts:
            return np.full(len(texts), self.base)
        return self.calibration(self.features([self.restorer(t) for t in texts]))


def fit(docs: DataFrame, labels: DataFrame, per_class: int = PER_CLASS) -> ToxicityModel:
    """Character counts of all documents; words of labelled ones that are not held out. Without both
    classes every score is the share of toxic ones (0.5 without any label)."""
    model = ToxicityModel(Restorer(CharacterModel(character_counts(docs))))
    n = {r[0]: r[1] for r in labels.where(F.col("toxic").isin(0, 1) & ~is_held_out(F.col("doc_id"))).groupBy("toxic").count().collect()}
    model.base = n.get(1, 0) / sum(n.values()) if n else 0.5
    sample = labelled_sample(docs, labels, "toxic", per_class)
    y = np.array([k for _, _, k in sample], float)
    if len(set(y)) == 2:
        model.learn([t for _, t, _ in sample], y)
    return model


def toxicity_scores(docs: DataFrame, model: ToxicityModel) -> DataFrame:
    """docs with `score` (probability of being toxic) and `restored`, the text it was computed from, a row for
    each row of docs. Null counts as an empty text; equal texts, rows that repeat among them, get equal
    scores; an empty table gives an empty one. Columns of these names are replaced, others pass."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    frame = docs.drop("score", "restored")
    at = frame.columns.index("text")
    schema = T.StructType([*frame.schema.fields, T.StructField("restored", T.StringType()), T.StructField("score", T.DoubleType())])
    names = schema.fieldNames()

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        m = shared.value
        restored = [m.restorer(t or "") for t in batch.column(at).to_pylist()]
        score = m.calibration(m.features(restored)) if m.calibration and restored else np.full(len(restored), m.base)
        return pa.RecordBatch.from_arrays([*batch.columns, pa.array(restored, pa.string()), pa.array(score, pa.float64())], names)

    return arrow_pass(frame, run, schema)
