"""Language identification by rank-order n-gram profiles.

A profile ranks the most frequent letter n-grams (1 to 3 letters, words padded
with a blank) of a language. Letters are the characters of Unicode's category L. A document's own most frequent n-grams are ranked
in the same way, and the language with the smallest sum of rank differences
(the out-of-place distance) wins; an n-gram missing from a profile costs the
largest difference. Equal counts share a rank, so results do not depend on the
order in which n-grams were met.

Edge cases: null, empty and letterless texts give ``und`` with score 0, as does a
table without learned languages; ties go to the first language by code point;
repeated rows each get a row.
"""

from __future__ import annotations

import re
import uuid
from collections import Counter

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from dedupcap.llm.labelled import fold, sample_each, with_texts
from dedupcap.llm.runtime import per_document, ship

SAMPLE_ROWS = 4000  # labelled documents of each language that its profile is counted on
PROFILE = 400  # n-grams a profile ranks
TOP = 300  # n-grams of a document that are compared, and those equal to the last
UNKNOWN = "und"
_WORDS = re.compile(r"[^\W\d_]+")
_KEEP = 200_000


def grams(word: str) -> list[str]:
    padded = f" {word} "
    return [*word, *(padded[k : k + n] for n in (2, 3) for k in range(len(padded) - n + 1))]


def word_counts(text: str | None) -> Counter:
    """Runs of letters, lower-cased. Few words hold another kind of word character (such as a fraction); those are cut there."""
    if not text:
        return Counter()
    counts = Counter(_WORDS.findall(text.lower()))
    for word in [w for w in counts if not w.isalpha()]:
        n = counts.pop(word)
        for part in "".join(c if c.isalpha() else " " for c in word).split():
            counts[part] += n
    return counts


def train(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", sample_rows: int = SAMPLE_ROWS, size: int = PROFILE) -> dict[str, dict[str, int]]:
    """Language -> n-gram -> rank, from folds 0 and 2 only."""
    ship(docs.sparkSession)
    chosen = sample_each(docs.where(fold(id_col) != 1), id_col, lang_col, sample_rows)
    rows = with_texts(docs.where(fold(id_col) != 1), chosen, id_col, text_col, lang_col).select(lang_col, text_col)

    def count(batches):
        import pyarrow as pa

        seen: dict[str, Counter] = {}
        for batch in batches:
            for lang, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                into = seen.setdefault(lang, Counter())
                for word, n in word_counts(text).items():
                    for g in grams(word):
                        into[g] += n
        flat = [(lang, g, n) for lang, c in seen.items() for g, n in c.items()]
        yield pa.RecordBatch.from_arrays([pa.array([f[k] for f in flat], t) for k, t in enumerate((pa.string(), pa.string(), pa.int64()))], names=["lang", "gram", "n"])

    counted = rows.mapInArrow(count, "lang string, gram string, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))
    order = Window.partitionBy("lang").orderBy(F.desc("n"), "gram")
    top = counted.withColumn("place", F.row_number().over(order)).where(F.col("place") <= size)
    out: dict[str, dict[str, int]] = {}
    for r in top.collect():  # `size` rows a language
        out.setdefault(r.lang, {})[r.gram] = r.place
    return out


class Profiles:
    def __init__(self, profiles: dict[str, dict[str, int]], top: int, size: int):
        self.langs = sorted(profiles)
        self.top, self.worst = top, size
        self.known = {g: k for k, g in enumerate(sorted({g for p in profiles.values() for g in p}))}
        self.ranks = np.full((len(self.langs), len(self.known)), -1, np.int64)
        for k, lang in enumerate(self.langs):
            for g, place in profiles[lang].items():
                self.ranks[k, self.known[g]] = place
        self.forget()

    def forget(self) -> None:
        self.ids, self.words = dict(self.known), {}

    def numbers(self, word: str) -> np.ndarray:
        found = self.words.get(word)
        if found is None:
            found = np.array([self.ids.setdefault(g, len(self.ids)) for g in grams(word)], np.int64)
            if len(word) <= 64:
                self.words[word] = found
        return found

    def predict(self, text: str | None) -> tuple[str, float]:
        counts = word_counts(text)
        if not counts or not self.langs:
            return UNKNOWN, 0.0
        if len(self.words) > _KEEP or len(self.ids) > 4 * _KEEP:
            self.forget()
        arrays = [self.numbers(w) for w in counts]
        weights = np.repeat(np.fromiter(counts.values(), np.int64, len(counts)), [len(a) for a in arrays])
        freq = np.bincount(np.concatenate(arrays), weights).astype(np.int64)
        at = np.flatnonzero(freq)
        freq = freq[at]
        order = np.sort(freq)[::-1]
        last = order[min(self.top, len(order)) - 1]
        at, freq = at[freq >= last], freq[freq >= last]
        rank = 1 + np.searchsorted(-order, -freq, side="left")
        inside = at < len(self.known)
        prof = self.ranks[:, at[inside]]
        apart = np.where(prof < 0, self.worst, np.minimum(np.abs(prof - rank[inside]), self.worst))
        total = apart.sum(axis=1) + self.worst * int((~inside).sum())
        best = int(np.argmin(total))
        return self.langs[best], float(1 - total[best] / (self.worst * len(at)))


SCHEMA = T.StructType([T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType())])
_WORKER: dict = {}


def _worker_profiles(sent, top: int, size: int) -> Profiles:
    if sent.id not in _WORKER:
        _WORKER.clear()
        _WORKER[sent.id] = Profiles(sent.value, top, size)
    return _WORKER[sent.id]


class _Sent:
    """A broadcast with a name that is the same in every worker."""

    def __init__(self, broadcast, name):
        self.broadcast, self.id = broadcast, name

    @property
    def value(self):
        return self.broadcast.value


def identify(df: DataFrame, profiles: dict[str, dict[str, int]], id_col: str = "doc_id", text_col: str = "text", top: int = TOP, size: int = PROFILE) -> DataFrame:
    """Predicted language and score (0 to 1, higher: nearer to the profile) of every row."""
    sc = df.sparkSession.sparkContext
    sent = _Sent(sc.broadcast(profiles), uuid.uuid4().hex)

    def make():
        p = _worker_profiles(sent, top, size)
        return lambda texts: [list(c) for c in zip(*map(p.predict, texts), strict=True)] or [[], []]

    return per_document(df, id_col, text_col, make, SCHEMA)
