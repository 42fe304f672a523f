"""Toxicity by a subsequence string kernel with Nyström landmarks.

The units of a sentence are its words, with everything but letters dropped
(``i-d-i-o-t``), look-alike digits and signs read as letters, accents folded, and
runs of single letters (``i d i o t``) joined. The gap-weighted subsequence kernel
compares a unit with the landmark strings; a sentence's kernel value for a landmark is
the highest of its units, and its whitened values are its features. A linear support
vector machine is trained on sentences of labelled documents: all sentences of clean
ones are negative; of a toxic one, whose label does not say which sentence it is for,
those are positive that are the most like a landmark, and so is each landmark with a
letter inserted; each landmark counts the same. A document scores as its highest sentence, calibrated on documents.

Landmarks are learned: letter strings that many toxic training documents hold and few
clean ones do, chosen to cover as many toxic documents as possible.

A unit that shares fewer than two gapped letter triples with every landmark counts as
without kernel value (it would be close to 0), and so do values under ``LEAST_LIKE``, so
only few units need the kernel and few documents are read sentence by sentence. Long
units are read in overlapping pieces, so nothing is cut off. The bounded sample is
fitted in one task of an executor; the driver receives the finished machine.

Edge cases: null, empty and letterless texts keep the margin of a sentence without
kernel values; without documents of both classes every score is 0; repeated rows each
get a row, and of rows that share an id the shortest is learned from.
"""

from __future__ import annotations

import math
import pickle
import re
import unicodedata
import uuid
from collections import Counter
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from dedupcap.llm.labelled import fold, platt, sample, sigmoid, with_texts
from dedupcap.llm.runtime import per_document, ship

ORDER, DECAY = 4, 0.5  # subsequence length and the weight of each letter that it spans
LANDMARKS, SHORTEST, LONGEST = 32, 4, 10
SAMPLE_TOXIC, SAMPLE_CLEAN = 1500, 3000  # labelled documents the machine is fitted on
PIECE, STEP = 24, 12
COVER = 6  # landmarks that a document may count for
LEAST_SHARE, LEAST_DOCS = 0.01, 5  # of toxic documents that hold a landmark: share and number, at least
USUAL = 0.1  # most that a landmark's share of clean documents may be of its share of toxic ones
LEAST_LIKE = 0.45  # of a landmark's own kernel; less counts as nothing
LIKE, SAME = 0.85, 0.99  # of a landmark's own kernel: a unit that is like it, and one that holds it
INSERTED = 0.1  # weight of landmarks with a letter inserted, of 0.5 for all positives
POWER = 2  # of the normalised kernel; a power is a kernel too, and sharpens it
AT_ONCE = 512  # units whose kernel is worked out at once
PREDICT_AT = 0.7
_KEEP = 200_000
_RARE = 30  # a letter code that no landmark has
# Signs that stand for letters inside a word.
_LOOKALIKE = {"0": "o", "1": "i", "3": "e", "4": "a", "5": "s", "7": "t", "@": "a", "$": "s"}


def _letter(code: int) -> int:
    c = _LOOKALIKE.get(chr(code), chr(code))
    base = unicodedata.normalize("NFKD", c.lower())[:1]
    if "a" <= base <= "z":
        return ord(base) - 96
    return 27 + code % 5 if c.isalpha() else 0


_TABLE = np.array([_letter(k) for k in range(0x250)], np.uint8)
_SINGLES = re.compile(r"(?<!\S)(?:\S[ \t.]){2,}\S(?!\S)")


def units(text: str | None) -> set[str]:
    """Distinct lower-cased words, and runs of single characters as one word."""
    if not text:
        return set()
    low = text.lower()
    words = low.split()
    out = set(words)
    if has_spelt(words):
        out |= {m[0].replace(" ", "").replace("\t", "") for m in _SINGLES.finditer(low)}
    return out


def line_sentences(line: str, spelt: bool) -> list[set[str]]:
    """The units of a lower-cased line's sentences, which end behind words that end in a stop; joined runs stand alone."""
    out, words, start = [], line.split(), 0
    for k, w in enumerate(words, 1):
        if w[-1] in ".!?":
            out.append(set(words[start:k]))
            start = k
    if start < len(words):
        out.append(set(words[start:]))
    return out + [{m[0].replace(" ", "").replace("\t", "")} for m in _SINGLES.finditer(line)] if spelt else out


def has_spelt(words: list[str]) -> bool:
    """Whether enough single characters are there for a run of them."""
    return list(map(len, words)).count(1) >= 3


def sentences(text: str | None) -> list[set[str]]:
    low = (text or "").lower()
    spelt = has_spelt(low.split())
    return [own for line in low.split("\n") for own in line_sentences(line, spelt)]


def _codes(words: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Letters of all words one after another, and each word's number of letters."""
    raw = np.frombuffer("\n".join(words).encode("utf-32-le", "surrogatepass"), np.uint32)
    letters = np.where(raw < len(_TABLE), _TABLE[np.minimum(raw, len(_TABLE) - 1)], 27 + raw % 5).astype(np.int64)
    word = np.cumsum(raw == 10)
    letters[raw == 10] = 0
    keep = letters > 0
    return letters[keep], np.bincount(word[keep], minlength=len(words))


def spelled(letters: np.ndarray) -> str:
    return "".join(chr(96 + c) for c in letters)


def _triples(letters: np.ndarray, a: int, b: int) -> np.ndarray:
    n = len(letters) - b
    return (letters[:n] << 10) | (letters[a : a + n] << 5) | letters[b : b + n] if n > 0 else letters[:0]


GAPS = ((1, 2), (1, 3), (2, 3), (2, 4))


def kernel(s: np.ndarray, t: np.ndarray, order: int = ORDER, decay: float = DECAY) -> np.ndarray:
    """Gap-weighted subsequence kernel of each row of ``s`` with each row of ``t``.

    Rows are letter codes padded with 0, which matches nothing.
    """
    matches = [[(s[:, i, None] == t[None, :, j]) & (s[:, i, None] > 0) for j in range(t.shape[1])] for i in range(s.shape[1])]
    # ends[i][j]: weighted count of common subsequences so far whose last letters are s[i] and t[j]
    ends = [[np.where(m, np.float32(decay**2), np.float32(0)) for m in row] for row in matches]
    zero = np.zeros((len(s), len(t)), np.float32)
    for _ in range(order - 1):
        column = [zero] * t.shape[1]  # over earlier s, at one t, decayed to the present s
        fresh = []
        for i in range(s.shape[1]):
            reach, row = zero, []
            for j in range(t.shape[1]):
                row.append(np.where(matches[i][j], np.float32(decay**2) * reach, np.float32(0)))
                reach = decay * reach + column[j]
            column = [decay * column[j] + ends[i][j] for j in range(t.shape[1])]
            fresh.append(row)
        ends = fresh
    return sum((m for row in ends for m in row), zero)


def padded(rows: list[np.ndarray]) -> np.ndarray:
    out = np.zeros((len(rows), max(map(len, rows), default=1)), np.uint8)
    for k, r in enumerate(rows):
        out[k, : len(r)] = r
    return out


def likeness(rows: list[np.ndarray], landmarks: np.ndarray) -> np.ndarray:
    """Share of each landmark's own kernel that each letter string reaches."""
    out = np.zeros((len(rows), len(landmarks)), np.float32)
    own = np.diag(kernel(landmarks, landmarks))
    by_length = np.argsort([len(r) for r in rows], kind="stable")
    for at in np.array_split(by_length, max(1, math.ceil(len(rows) / AT_ONCE))):
        if len(at):
            out[at] = np.minimum(kernel(padded([rows[i] for i in at]), landmarks) / own, 1.25)
    return out


class Machine(NamedTuple):
    landmarks: np.ndarray  # padded letter codes
    weights: np.ndarray  # of a sentence's likeness to each; the whitening is in them
    bias: float
    slope: float
    offset: float


class Reader:
    """Kernel values of units: the screen made from the landmarks, and a bounded table of the units met."""

    def __init__(self, landmarks: np.ndarray):
        self.landmarks = landmarks
        self.screen = np.zeros(1 << 15, bool)
        for row in landmarks.astype(np.int64):
            self.screen[_triples(row[row > 0], 1, 2)] = True
        self.table: dict[str, np.ndarray | None] = {}

    def passes(self, letters: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        """Whether each unit shares two gapped triples with the landmarks."""
        word = np.repeat(np.arange(len(sizes)), sizes)
        hits = np.zeros(len(sizes), np.int64)
        for a, b in GAPS:
            n = len(letters) - b
            if n > 0:
                same = word[:n] == word[b : b + n]
                hits += np.bincount(word[:n][same & self.screen[_triples(letters, a, b)]], minlength=len(sizes))
        return hits >= 2

    def learn(self, words: list[str]) -> None:
        """Put these units into the table: their likeness to each landmark, or None."""
        letters, sizes = _codes(words)
        starts = np.concatenate([[0], np.cumsum(sizes)])
        near = np.flatnonzero(self.passes(letters, sizes))
        pieces, owner = [], []
        for k, i in enumerate(near):
            own = letters[starts[i] : starts[i + 1]]
            for at in range(0, max(1, len(own) - PIECE + STEP), STEP):
                pieces.append(own[at : at + PIECE])
                owner.append(k)
        best = np.zeros((len(near), len(self.landmarks)), np.float32)
        if pieces:
            np.maximum.at(best, np.array(owner, np.int64), likeness(pieces, self.landmarks))
        best[best < LEAST_LIKE] = 0
        self.table.update(dict.fromkeys(words))
        self.table.update((words[i], best[k]) for k, i in enumerate(near) if best[k].any())

    def know(self, words: set[str]) -> None:
        fresh = [w for w in words if w not in self.table]
        if fresh and len(self.table) + len(fresh) > _KEEP:
            self.table.clear()
            fresh = list(words)
        for at in range(0, len(fresh), 20_000):
            self.learn(fresh[at : at + 20_000])

    def value(self, own) -> np.ndarray | None:
        """Likeness of a sentence with these units."""
        found = [v for v in map(self.table.__getitem__, own) if v is not None]
        return np.max(found, axis=0) if found else None


class Judge:
    def __init__(self, machine: Machine):
        self.machine, self.reader = machine, Reader(machine.landmarks)

    def margins(self, texts: list[str | None]) -> list[float]:
        """Highest margin of each text's sentences."""
        each = [units(t) for t in texts]
        self.reader.know(set().union(*each))
        return [self._margin(t, own) for t, own in zip(texts, each, strict=True)]

    def _margin(self, text: str | None, own: set[str]) -> float:
        best, table = self.machine.bias, self.reader.table
        if near := {u for u in own if table[u] is not None}:
            low = text.lower()
            spelt = has_spelt(low.split())
            for line in low.split("\n"):
                if spelt or any(u in line for u in near):
                    for sentence in line_sentences(line, spelt):
                        if (held := sentence & near) and (value := self.reader.value(held)) is not None:
                            best = max(best, float(value**POWER @ self.machine.weights) + self.machine.bias)
        return best


def _strings(word: str) -> set[str]:
    return {word[a : a + n] for n in range(SHORTEST, LONGEST + 1) for a in range(len(word) - n + 1)}


def mine_landmarks(toxic: list[set[str]], clean: list[set[str]], most: int = LANDMARKS) -> list[str]:
    """Letter strings that many toxic documents hold and few clean ones do.

    The most widespread comes first, in its longest form; a document counts until
    it holds ``COVER`` of the chosen ones, so that rarer insults get their turn.
    """
    toxic = [set(own) for own in {frozenset(own) for own in toxic}]  # exact copies count once
    least = max(LEAST_DOCS, round(LEAST_SHARE * len(toxic)))
    likely: set[str] = set()
    usual = None  # strings one letter shorter that enough documents hold: a longer one needs both of its ends among them
    seen_in_toxic: dict[str, int] = {}
    for n in range(SHORTEST, LONGEST + 1):
        seen: Counter = Counter()
        for own in toxic:
            here = {word[a : a + n] for word in own for a in range(len(word) - n + 1)}
            seen.update(here if usual is None else (g for g in here if g[1:] in usual and g[:-1] in usual))
        usual = {g for g, m in seen.items() if m >= least}
        likely |= usual
        seen_in_toxic.update((g, seen[g]) for g in usual)
    seen_in_clean: Counter = Counter()
    for own in clean:
        seen_in_clean.update(set().union(*(_strings(w) & likely for w in own)))
    likely = {g for g in likely if seen_in_clean[g] / max(1, len(clean)) <= USUAL * seen_in_toxic[g] / len(toxic)}
    holds = [{g for w in own for g in _strings(w) & likely} for own in toxic]
    left = [COVER] * len(toxic)
    chosen: list[str] = []
    while len(chosen) < most:
        count: Counter = Counter()
        for own, n in zip(holds, left, strict=True):
            if n > 0:
                count.update(own)
        best = max(count.values(), default=0)
        if best < least:
            break
        pick = max((g for g, n in count.items() if n >= 0.97 * best), key=lambda g: (len(g), count[g], g))
        chosen.append(pick)
        for k, own in enumerate(holds):
            if pick in own:
                left[k] -= 1
                holds[k] = {g for g in own if not any(g[a : a + 3] in pick for a in range(len(g) - 2))}  # no second name for the same word
    return chosen


def _svm(x: np.ndarray, y: np.ndarray, weight: np.ndarray, rounds: int = 400, shrink: float = 1e-3) -> tuple[np.ndarray, float]:
    """Linear machine with squared hinge loss, by accelerated gradient descent."""
    x1 = np.hstack([x, np.ones((len(x), 1))])
    step = 1 / (2 * np.linalg.norm(x1 * np.sqrt(weight)[:, None], 2) ** 2 + shrink)
    w = v = np.zeros(x1.shape[1])
    for k in range(rounds):
        slack = np.maximum(0, 1 - y * (x1 @ v))
        g = -2 * x1.T @ (weight * y * slack) + shrink * np.append(v[:-1], 0)
        after = v - step * g
        v = after + k / (k + 3) * (after - w)
        w = after
    return w[:-1], float(w[-1])


def _landmark_codes(names: list[str]) -> np.ndarray:
    return padded([np.array([ord(c) - 96 for c in n], np.uint8) for n in names])


Document = list[list[str]]  # sentences, each as its units in letters


def _values(docs: list[Document], reader: Reader) -> list[np.ndarray]:
    """For each document, one row a sentence that has kernel values."""
    reader.know({u for doc in docs for own in doc for u in own})
    found = ([v for own in doc if (v := reader.value(set(own))) is not None] for doc in docs)
    return [np.array(f, np.float32).reshape(-1, len(reader.landmarks)) for f in found]


def fit(toxic: list[Document], clean: list[Document]) -> Machine | None:
    """Machine from sentences of labelled documents."""
    if not toxic or not clean:
        return None
    flat = lambda docs: [{u for own in doc for u in own} for doc in docs]
    names = mine_landmarks(flat(toxic), flat(clean))
    if not names:
        return None
    reader = Reader(_landmark_codes(names))
    bad, good = _values(toxic, reader), _values(clean, reader)
    top = lambda docs: np.array([d.max(axis=0) if len(d) else np.zeros(len(names)) for d in docs])
    # A landmark whose likes are common in clean documents says nothing.
    telling = (top(good) >= LIKE).mean(axis=0) <= USUAL * (top(bad) >= SAME).mean(axis=0)
    if not telling.any():
        return None
    landmarks = reader.landmarks[telling]
    bad, good = ([d[:, telling] for d in docs] for docs in (bad, good))
    gram = kernel(landmarks, landmarks).astype(np.float64)
    own = np.diag(gram).copy()
    values, vectors = np.linalg.eigh((gram / np.sqrt(np.outer(own, own))) ** POWER)
    whiten = vectors @ np.diag(1 / np.sqrt(np.maximum(values, 1e-3))) @ vectors.T
    bad, good = ([d**POWER for d in docs] for docs in (bad, good))
    # A clean sentence counts as often as it is met; those without kernel values are one row, with half of the weight.
    negative, met = np.unique(np.vstack([*good, np.zeros((1, len(landmarks)))]), axis=0, return_counts=True)
    none = ~negative.any(axis=1)
    like = [d[np.argmax(d[:, k])] for d in bad if len(d) for k in np.flatnonzero(d.max(axis=0) >= LIKE**POWER)]
    if not like:
        return None
    variants = likeness([np.insert(row[row > 0], k, _RARE) for row in landmarks for k in range(1, (row > 0).sum())], landmarks) ** POWER

    def balanced(rows: np.ndarray, total: float) -> np.ndarray:
        """Weights that give each landmark the same sum."""
        best = np.argmax(rows, axis=1)
        each = 1 / np.bincount(best, minlength=len(landmarks))[best]
        return total * each / each.sum()

    x = np.vstack([*like, variants, negative]) @ whiten
    y = np.concatenate([np.ones(len(like) + len(variants)), -np.ones(len(negative))])
    against = np.where(none, 0.25, 0.25 * met / max(1, met[~none].sum()))
    weights, bias = _svm(x, y, np.concatenate([balanced(np.array(like), 0.5 - INSERTED), balanced(variants, INSERTED), against]))
    weights = whiten @ weights
    z = np.array([max(0.0, (d @ weights).max(initial=0.0)) + bias for d in [*bad, *good]])
    y = np.concatenate([np.ones(len(toxic)), np.zeros(len(clean))])
    slope, offset = platt(z, y, np.where(y > 0, 0.5 / len(toxic), 0.5 / len(clean)) * len(y))
    return Machine(landmarks, weights, bias, slope, offset)


def letters_of(text: str | None) -> Document:
    """Sentences of a text as distinct letter strings of at least ``SHORTEST`` letters."""
    out = []
    for sentence in sentences(text):
        if words := sorted(sentence):
            letters, sizes = _codes(words)
            ends = np.cumsum(sizes)
            if own := sorted({spelled(letters[b - n : b]) for b, n in zip(ends, sizes, strict=True) if n >= SHORTEST}):
                out.append(own)
    return out


def train(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", toxic_rows: int = SAMPLE_TOXIC, clean_rows: int = SAMPLE_CLEAN) -> Machine | None:
    """Fit on at most so many labelled documents of folds 0 and 2, in one task."""
    ship(docs.sparkSession)
    known = labels.where(fold(id_col) != 1)
    chosen = sample(known.where(F.col(label_col) == 1), id_col, label_col, toxic_rows).unionByName(sample(known.where(F.col(label_col) == 0), id_col, label_col, clean_rows))
    rows = with_texts(docs, chosen, id_col, text_col, label_col)
    rows = rows.groupBy(id_col).agg(F.min(F.struct(F.length(text_col).alias("n"), F.col(text_col).alias("t"), F.col(label_col).cast("int").alias("y"))).alias("r"))
    rows = rows.select(F.lit(0).alias("one"), F.col(id_col).cast("string").alias("id"), "r.y", "r.t")

    def learn(table: pa.Table) -> pa.Table:
        table = table.sort_by("id")
        own = {0: [], 1: []}
        for y, t in zip(table.column("y").to_pylist(), table.column("t").to_pylist(), strict=True):
            own.setdefault(y, []).append(letters_of(t))
        return pa.table({"machine": pa.array([pickle.dumps(fit(own[1], own[0]))], pa.binary())})

    got = rows.groupBy("one").applyInArrow(learn, "machine binary").collect()  # at most one row
    return pickle.loads(got[0].machine) if got else None


SCHEMA = T.StructType([T.StructField("score", T.DoubleType()), T.StructField("predicted", T.IntegerType())])
_WORKER: dict = {}


def _worker_judge(sent, name) -> Judge:
    if name not in _WORKER:
        _WORKER.clear()
        _WORKER[name] = Judge(sent.value)
    return _WORKER[name]


def score_toxicity(df: DataFrame, machine: Machine | None, id_col: str = "doc_id", text_col: str = "text", predict_at: float = PREDICT_AT) -> DataFrame:
    """Score (0 to 1) and prediction of every row."""
    sc = df.sparkSession.sparkContext
    sent, name = sc.broadcast(machine), uuid.uuid4().hex

    def make():
        judge = _worker_judge(sent, name) if sent.value is not None else None

        def score(texts):
            if judge is None:
                return [[0.0] * len(texts), [0] * len(texts)]
            p = sigmoid(judge.machine.slope * np.array(judge.margins(texts)) + judge.machine.offset)
            return [p.tolist(), (p >= predict_at).astype(int).tolist()]

        return score

    return per_document(df, id_col, text_col, make, SCHEMA)
