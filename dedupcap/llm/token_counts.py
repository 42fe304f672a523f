"""Token counts by a map-side two-tier lookup.

Tier one is a broadcast table of the lengths of frequent pre-tokens; tier two is
a bounded cache in each Python worker that asks the tokenizer for the rest. No
text's pre-tokens are shuffled, and every count is exact whatever the tables hold.

Tier one is filled from a sample of rows by a hash of their text, over all files: each
task counts its own and passes on its most frequent ones, so no text leaves a task.

Why pre-tokens may be counted apart: in a piece vocabulary that marks spaces
with U+2581, where no piece has that mark after another character and none has a
line feed, a merge can neither cross the start of a run of marks nor a line
feed. ``supports`` checks both facts on the model that is given.

Edge cases: null and empty text have 0 bytes and 0 tokens; the literal mark
U+2581 counts as a space, as in the library; runs of spaces belong to the word
behind them; repeated rows are counted each; an empty table gives no rows.
"""

from __future__ import annotations

import re
from collections import Counter

import pyarrow as pa
import sentencepiece
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from dedupcap.llm.runtime import per_document, ship

MARK = "▁"
LIMIT = 4096
SAMPLE_ROWS = 20_000  # rows, about, from which tier one is filled; results do not depend on it
A_TASK = 2000  # pre-tokens that a task passes on
TIER_ONE = 1 << 14  # entries of tier one
HELD = 1 << 17  # different pre-tokens that a task counts at once
TIER_TWO = 1 << 18  # entries that a worker keeps beside tier one
LONGEST_KEY = 64

_RUN = re.compile(f"{MARK}+[^{MARK}]*")
_WORKER: dict = {}


def supports(model: bytes) -> bool:
    """Whether pre-tokens of this model can be counted apart."""
    sp = sentencepiece.SentencePieceProcessor(model_proto=model)
    pieces = (sp.id_to_piece(i) for i in range(sp.get_piece_size()))
    blanks = "".join(sp.encode(" a   b  ", out_type=str)) == f"{MARK}{MARK}a{MARK * 3}b{MARK * 2}"  # a normaliser may fold blanks
    lines = "".join(sp.encode("a\nb", out_type=str)).replace("<0x0A>", "\n") == f"{MARK}a\nb"
    return blanks and lines and not any("\n" in p or MARK in p.lstrip(MARK) for p in pieces)


class _Lengths(dict):
    """Pre-token, without its first mark -> number of tokens, filled on demand."""

    def __init__(self, sp, known=()):
        super().__init__(known)
        self[""] = 1
        self.sp, self.known, self.most = sp, dict(self), len(self) + TIER_TWO

    def __missing__(self, word: str) -> int:
        n = len(self.sp.encode(word)) if word else 1
        if len(word) <= LONGEST_KEY:
            if len(self) >= self.most:  # tier two is full; tier one stays
                self.clear()
                self.update(self.known)
            self[word] = n
        return n

    def of_line(self, line: str, first: bool) -> int:
        """Tokens of a line; the text's first line gets the leading mark."""
        line = f" {line}" if first else line
        if "  " not in line:
            head, *words = line.split(" ")
            return self.bare(head) + sum(map(self.__getitem__, words))
        marked = line.replace(" ", MARK)
        head = marked[: marked.index(MARK)]
        return self.bare(head) + sum(self[run[1:]] if run.count(MARK) == 1 else len(self.sp.encode(run[1:].replace(MARK, " "))) for run in _RUN.findall(marked))

    def bare(self, head: str) -> int:
        """Tokens of what follows a line feed with no mark before it."""
        return len(self.sp.encode("\n" + head)) - 2 if head else 0

    def of_text(self, text: str) -> int:
        if not text:
            return 0
        lines = text.replace(MARK, " ").split("\n")
        return len(lines) - 1 + self.of_line(lines[0], True) + sum(self.of_line(x, False) for x in lines[1:])


def _worker_table(key: int, model, known) -> _Lengths:
    """This worker's table, which outlives a task."""
    if key not in _WORKER:
        _WORKER.clear()
        _WORKER[key] = _Lengths(sentencepiece.SentencePieceProcessor(model_proto=model.value), known.value)
    return _WORKER[key]


def _frequent(df: DataFrame, text_col: str, model: bytes, rows: int, a_task: int, capacity: int) -> dict[str, int]:
    """Lengths of the pre-tokens met most often in about so many rows."""
    text = F.col(text_col).cast("string")
    share = rows / max(1, df.count())
    chosen = df.select(text.alias("text")).where(F.pmod(F.xxhash64(F.lit(5), "text"), F.lit(1 << 30)) < min(1 << 30, round(share * (1 << 30))))

    def count(batches):
        seen: Counter = Counter()
        for batch in batches:
            for t in batch.column(0).to_pylist():
                seen.update(w for w in (t or "").replace("\n", " ").split(" ") if 0 < len(w) <= LONGEST_KEY and MARK not in w)
                if len(seen) > HELD:
                    seen = Counter(dict(seen.most_common(HELD // 2)))
        top = seen.most_common(a_task)
        yield pa.RecordBatch.from_arrays([pa.array([w for w, _ in top], pa.string()), pa.array([n for _, n in top], pa.int64())], names=["word", "n"])

    top = chosen.mapInArrow(count, "word string, n long").groupBy("word").agg(F.sum("n").alias("n")).orderBy(F.desc("n"), "word").limit(capacity)
    table = _Lengths(sentencepiece.SentencePieceProcessor(model_proto=model))
    return {r.word: table[r.word] for r in top.collect()}  # `capacity` words


def count_tokens(df: DataFrame, model_path: str, id_col: str = "doc_id", text_col: str = "text", limit: int = LIMIT, sample_rows: int = SAMPLE_ROWS, a_task: int = A_TASK, tier_one: int = TIER_ONE) -> DataFrame:
    """``id``, n_bytes, n_tokens and over_limit of every row."""
    spark = df.sparkSession
    ship(spark)
    with open(model_path, "rb") as f:  # the driver's vocabulary file, not an input
        proto = f.read()
    if not supports(proto):
        raise ValueError("pre-tokens of this model cannot be counted apart")
    model = spark.sparkContext.broadcast(proto)
    known = spark.sparkContext.broadcast(_frequent(df, text_col, proto, sample_rows, a_task, tier_one))
    key = hash(proto)

    def make():
        table = _worker_table(key, model, known)

        def score(texts):
            n_bytes = [len(t.encode()) if t else 0 for t in texts]
            n = [table.of_text(t) for t in texts]
            return [n_bytes, n, [x > limit for x in n]]

        return score

    schema = T.StructType([T.StructField("n_bytes", T.LongType()), T.StructField("n_tokens", T.LongType()), T.StructField("over_limit", T.BooleanType())])
    return per_document(df, id_col, text_col, make, schema)
