"""Quality rules with a trained verdict.

Base rules count words, symbols, repeated lines and repeated three-word windows
and reject very short or very repetitive texts. Texts that pass are scored by a
logistic regression over hashed word, word-pair and character n-gram
frequencies, trained on labelled quality rows and calibrated on held-back ones;
a text is rejected where the calibrated probability of low quality reaches a
fixed threshold. All features of a text are hashed at once, as arrays.

Edge cases: null and empty texts have no words, so they fail the base rule;
without rows of both classes the trained verdict keeps everything; null labels
and ids are not learned from; repeated rows each get a row.
"""

from __future__ import annotations

import json
from typing import NamedTuple

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from dedupcap.llm.labelled import platt, sample, sigmoid, with_texts
from dedupcap.llm.runtime import filter_documents, per_document
from dedupcap.llm.words import mixed, split_words, windows, word_hashes

MIN_WORDS, MAX_REPEATED_PERCENT = 50, 50
SAMPLE_PER_CLASS = 1000  # labelled rows of each class that the model is fitted on
FEATURES_A_ROW = 1 << 13  # of a labelled row, the most frequent ones; scoring takes all features of a text
BLOCK = 128  # labelled rows whose features are worked on at once
REJECT_AT = 0.7  # calibrated probability of low quality
BITS = 18
LONGEST_GRAM = 4  # bytes
SYMBOLS = "#*$%&|<>"
_BLANKS = " \t\n\v\f\r"
_SPREAD = np.uint32(2654435761)
_SHIFT = np.uint64(64 - BITS)


def base_counts(text: str | None) -> tuple[int, int, int, int, int, bool, np.ndarray]:
    """n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, word hashes."""
    words = split_words(text)
    h = word_hashes(words)
    text = text or ""
    chars = len(text) - sum(map(text.count, _BLANKS))
    symbols = sum(map(text.count, SYMBOLS))
    seen, dup = set(), 0
    for line in text.split("\n"):
        if line.strip(_BLANKS):
            dup += line in seen
            seen.add(line)
    repeated = 0
    w = windows(h, 3)
    if len(w):
        _, at, n = np.unique(w, return_inverse=True, return_counts=True)
        twice = n[at] > 1
        if twice.any():
            covered = np.zeros(len(h), bool)
            for k in range(3):
                covered[k : k + len(w)] |= twice
            repeated = int(covered.sum())
    failed = len(words) < MIN_WORDS or 100 * repeated > MAX_REPEATED_PERCENT * len(words)
    return len(words), chars, symbols, dup, repeated, failed, h


def feature_numbers(text: str, h: np.ndarray) -> np.ndarray:
    """Feature numbers of a text with word hashes ``h``: words, word pairs and byte n-grams."""
    raw = np.frombuffer(text.encode("utf-8", "surrogatepass"), np.uint8).astype(np.uint32)
    parts = [mixed(h) >> _SHIFT, mixed(windows(h, 2)) >> _SHIFT]
    with np.errstate(over="ignore"):
        code = np.zeros(len(raw), np.uint32)
        for n in range(1, LONGEST_GRAM + 1):
            if len(raw) < n:
                break
            code = (code[: len(raw) - n + 1] << np.uint32(8)) | raw[n - 1 :]
            parts.append(((code + np.uint32(n)) * _SPREAD) >> np.uint32(32 - BITS))
    return np.concatenate([p.astype(np.int32) for p in parts])


def document_features(text: str | None, most: int = FEATURES_A_ROW) -> tuple[np.ndarray, np.ndarray]:
    """Numbers and frequencies (counts a word) of a text's most frequent features; ties go to the smaller number."""
    h = word_hashes(split_words(text))
    if not len(h):
        return np.empty(0, np.int32), np.empty(0, np.float32)
    n = np.bincount(feature_numbers(text, h), minlength=1 << BITS)
    at = np.flatnonzero(n).astype(np.int32)
    if len(at) > most:
        at = np.sort(at[np.argsort(-n[at], kind="stable")[:most]])
    return at, (n[at] / len(h)).astype(np.float32)


class Model(NamedTuple):
    """Weights and calibration."""

    weights: np.ndarray
    slope: float
    offset: float

    def low_quality(self, text: str, h: np.ndarray) -> float:
        if not len(h):
            return 1.0
        total = float(self.weights[feature_numbers(text, h)].sum())
        return float(sigmoid(self.slope * total / len(h) + self.offset))


def fit(rows: list[tuple[np.ndarray, np.ndarray]], low: np.ndarray, rounds: int = 80) -> Model | None:
    """Full-batch adaptive gradient descent; every fourth row calibrates. Works on ``BLOCK`` rows at a time."""
    if len(set(low.tolist())) < 2:
        return None
    held = np.arange(len(rows)) % 4 == 3
    learnt = low[~held]
    balance = np.where(low > 0, 0.5 / max(1, learnt.sum()), 0.5 / max(1, len(learnt) - learnt.sum()))
    blocks = [np.arange(k, min(k + BLOCK, len(rows))) for k in range(0, len(rows), BLOCK)]

    def joined(block):
        return np.concatenate([rows[k][0] for k in block]), np.concatenate([rows[k][1] for k in block]), np.repeat(np.arange(len(block)), [len(rows[k][0]) for k in block])

    weights, seen, bias, bias_seen = np.zeros(1 << BITS), np.full(1 << BITS, 1e-8), 0.0, 1e-8
    for _ in range(rounds):
        grad, bias_grad = 1e-7 * weights, 0.0
        for block in blocks:
            at, x, row = joined(block)
            g = np.where(held[block], 0, (sigmoid(np.bincount(row, x * weights[at], len(block)) + bias) - low[block]) * balance[block])
            grad += np.bincount(at, x * g[row], 1 << BITS)
            bias_grad += g.sum()
        seen += grad * grad
        weights -= 0.3 * grad / np.sqrt(seen)
        bias_seen += bias_grad**2
        bias -= 0.3 * bias_grad / np.sqrt(bias_seen)
    if len(set(low[held].tolist())) < 2:
        return Model(weights, 1.0, bias)
    z = np.array([float(rows[k][1] @ weights[rows[k][0]]) for k in np.flatnonzero(held)])
    return Model(weights, *platt(z, low[held]))


def train(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", per_class: int = SAMPLE_PER_CLASS) -> Model | None:
    """Fit on at most ``per_class`` labelled rows of each class (label 0: low quality), ``FEATURES_A_ROW`` features each.

    Of rows that share an id one counts, the shortest, so the driver holds at most 2 * per_class * FEATURES_A_ROW features.
    """
    chosen = [sample(labels.where(F.col(label_col) == v), id_col, label_col, per_class) for v in (0, 1)]
    rows = with_texts(docs, chosen[0].unionByName(chosen[1]), id_col, text_col, label_col)
    schema = T.StructType([T.StructField("at", T.ArrayType(T.IntegerType())), T.StructField("x", T.ArrayType(T.FloatType()))])

    def make():
        def score(texts):
            feats = [document_features(t) for t in texts]
            return [[f[0] for f in feats], [f[1] for f in feats]]

        return score

    rows = rows.groupBy(id_col).agg(F.min(F.struct(F.length(text_col).alias("n"), F.col(text_col).alias("t"), F.col(label_col).alias("y"))).alias("r"))  # one row an id
    named = rows.select(F.struct(F.col(id_col).cast("string").alias("id"), F.col("r.y").cast("int").alias("y")).alias("key"), F.col("r.t").alias(text_col))
    got = per_document(named.select(F.to_json("key").alias("key"), text_col), "key", text_col, make, schema).toArrow()  # bounded by per_class
    at, x = (_lists(got.column(c).combine_chunks()) for c in ("at", "x"))
    keys = [json.loads(k) for k in got.column("key").to_pylist()]
    order = sorted(range(len(keys)), key=lambda k: (xxhash.xxh3_64_intdigest(keys[k]["id"]), keys[k]["id"], len(at[k])))
    return fit([(at[k], x[k]) for k in order], np.array([1.0 - keys[k]["y"] for k in order])) if order else None


def _lists(column: pa.Array) -> list[np.ndarray]:
    offsets, values = column.offsets.to_numpy(), column.values.to_numpy(zero_copy_only=False)
    return [values[offsets[k] : offsets[k + 1]] for k in range(len(column))]


SCHEMA = T.StructType([*[T.StructField(c, T.LongType()) for c in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")], T.StructField("base_failed", T.BooleanType()), T.StructField("kept", T.BooleanType()), T.StructField("p_low", T.DoubleType())])


def _verdict(model: Model | None, text: str | None, reject_at: float):
    *counts, failed, h = base_counts(text)
    p = model.low_quality(text, h) if model else 0.0
    return (*counts, failed, not failed and p < reject_at, p)


def judge(df: DataFrame, model: Model | None, id_col: str = "doc_id", text_col: str = "text", reject_at: float = REJECT_AT) -> DataFrame:
    """Base counts, both verdicts and the probability of low quality of every row."""
    sent = df.sparkSession.sparkContext.broadcast(model)  # 2**BITS weights

    def make():
        m = sent.value
        return lambda texts: [list(c) for c in zip(*(_verdict(m, t, reject_at) for t in texts), strict=True)] or [[] for _ in SCHEMA]

    return per_document(df, id_col, text_col, make, SCHEMA)


def keep_good(df: DataFrame, model: Model | None, text_col: str = "text", reject_at: float = REJECT_AT) -> DataFrame:
    """Rows that both verdicts keep, columns unchanged."""
    sent = df.sparkSession.sparkContext.broadcast(model)

    def make():
        m = sent.value
        return lambda texts: [_verdict(m, t, reject_at)[6] for t in texts]

    return filter_documents(df, text_col, make)
