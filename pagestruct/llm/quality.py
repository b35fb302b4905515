"""Quality rules combined by weak supervision.

Each rule votes good (1), bad (0) or abstains (-1). Votes are conditionally
independent given the unknown quality; expectation-maximisation over the counts
of vote patterns (at most 3^rules of them, whatever the corpus size) estimates
how each rule votes on good and on bad documents, and the posterior probability
of "good" decides. Two base conditions reject on their own.

Defined cases: null and empty texts have no words, fail the base and are not
kept; very long texts are read whole; repeated rows get equal verdicts, and so do
texts with equal votes; a posterior of exactly ``KEEP_AT`` keeps; an empty table
gives an empty result; columns other than ``text`` and ``carry`` are not read, and
``carry`` columns may have any name.
"""

from __future__ import annotations

import math
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ._common import free_name, materialise

SPACES = " \t\n\x0b\x0c\r"
SYMBOLS = "#*$%&|<>"
#: 1 for each printable ASCII byte that is no letter and no digit
_MARKS = np.array([33 <= b < 127 and not chr(b).isalnum() for b in range(256)], np.uint8)
MIN_WORDS = 10
MAX_REPEAT_PERCENT = 20
KEEP_AT = 0.5

FEATURES = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
RULES = ("symbols", "repeats", "dup_lines", "shouting", "variety", "word_length", "bangs", "sentences", "symbol_runs", "letters")
_SYMBOL_RUN = re.compile("[#*$%&|<>]+")


def _repeated_words(ids: np.ndarray) -> int:
    """Words in 5-word windows found twice or more, the first included. Windows are numbered by way of pairs and fours, so memory is a few numbers a word."""
    n = len(ids)
    if n <= 5:
        return 0
    number = lambda a, b: np.unique(a * (int(b.max()) + 1) + b, return_inverse=True)[1]
    two = number(ids[:-1], ids[1:])
    four = number(two[:-2], two[2:])
    _, five, times = np.unique(four[:-1] * (int(ids.max()) + 1) + ids[4:], return_inverse=True, return_counts=True)
    if len(times) == n - 4:
        return 0
    at = np.flatnonzero(times[five] > 1)
    edges = np.zeros(n + 1, np.int64)
    edges[at] += 1
    edges[at + 5] -= 1
    return int((np.cumsum(edges) > 0).sum())


def text_features(text: str | None) -> dict[str, float]:
    """Exact counts of one whole text."""
    text = text or ""
    raw = text.encode("utf-8")
    words = raw.split()
    n = len(words)
    book: dict[bytes, int] = {}
    ids = np.fromiter((book.setdefault(w, len(book)) for w in words), np.int64, n)
    distinct = len(book)
    del words, book
    repeat = _repeated_words(ids)
    dup = lines = 0
    seen: set[str] = set()
    for line in text.split("\n"):
        if line.strip(SPACES):
            lines += 1
            dup += line in seen
            seen.add(line)
    raw = np.frombuffer(raw, np.uint8)
    # capitals of ASCII and of Latin-1 (lead byte 0xC3)
    letters_up = int(((raw >= 65) & (raw <= 90)).sum() + ((raw[:-1] == 0xC3) & (raw[1:] <= 0x9E)).sum())
    return {
        "n_words": n,
        "word_chars": len(text) - sum(text.count(c) for c in SPACES),
        "n_symbols": sum(text.count(c) for c in SYMBOLS),
        "n_dup_lines": dup,
        "n_repeat_words": repeat,
        "lines": lines,
        "distinct": distinct,
        "upper": letters_up,
        "symbol_runs": sum(1 for _ in _SYMBOL_RUN.finditer(text)),
        "marks": int(_MARKS[raw].sum()),
        "bangs": text.count("!"),
        "stops": text.count(".") + text.count("?") + text.count("!"),
    }


def _grade(bad: bool, good: bool) -> int:
    return 0 if bad else 1 if good else -1


def votes(f: dict[str, float]) -> tuple[int, ...]:
    """One vote of each of RULES; everything is relative to the document's own size."""
    n, chars = max(f["n_words"], 1), max(f["word_chars"], 1)
    return (
        _grade(f["n_symbols"] > 0.1 * n, f["n_symbols"] <= 0.02 * n),
        _grade(f["n_repeat_words"] > 0.2 * n, f["n_repeat_words"] <= 0.05 * n),
        _grade(f["n_dup_lines"] > max(1, 0.3 * f["lines"]), f["n_dup_lines"] == 0),
        _grade(f["upper"] > 0.3 * chars, f["upper"] <= 0.12 * chars),
        _grade(n >= 50 and f["distinct"] < 0.15 * n, n >= 50 and f["distinct"] >= 0.3 * n),
        _grade(chars > 14 * n or chars < 2 * n, 3 * n <= chars <= 10 * n),
        _grade(f["bangs"] > 0.2 * n, f["bangs"] <= 0.05 * n),
        _grade(n >= 60 and f["stops"] == 0, f["stops"] >= 0.02 * n),
        _grade(f["symbol_runs"] > 0.1 * n, f["symbol_runs"] <= 0.02 * n),
        _grade(n >= 30 and f["marks"] > 0.09 * chars, f["marks"] <= 0.07 * chars),
    )


class LabelModel:
    """Two-class mixture over vote patterns, fitted to pattern counts by EM.

    The start says which class is which: rules seldom condemn a good document and may
    pass junk of other sorts. From there every share is estimated, with one vote of each
    kind added so that none is nought.
    """

    def __init__(self, n_rules: int, rounds: int = 60, prior: float = 0.85):
        self.rounds, self.prior = rounds, prior
        # p[y][rule][vote]: probability of a vote given the class
        start = ({-1: 0.2, 1: 0.6, 0: 0.2}, {-1: 0.2, 1: 0.79, 0: 0.01})
        self.p = [[dict(start[y]) for _ in range(n_rules)] for y in (0, 1)]

    def posterior(self, pattern: tuple[int, ...]) -> float:
        logs = [math.log(1 - self.prior), math.log(self.prior)]
        for y in (0, 1):
            logs[y] += sum(math.log(self.p[y][r][v]) for r, v in enumerate(pattern))
        return 1 / (1 + math.exp(max(-700.0, min(700.0, logs[0] - logs[1]))))

    def fit(self, counts: dict[tuple[int, ...], int]) -> LabelModel:
        total = sum(counts.values())
        if not total:
            return self
        patterns = sorted(counts)
        for _ in range(self.rounds):
            weight = [0.0, 0.0]
            tally = [[{-1: 1.0, 0: 1.0, 1: 1.0} for _ in rules] for rules in self.p]
            for pattern in patterns:
                good = self.posterior(pattern)
                for y, share in ((0, 1 - good), (1, good)):
                    weight[y] += share * counts[pattern]
                    for r, v in enumerate(pattern):
                        tally[y][r][v] += share * counts[pattern]
            self.prior = (weight[1] + 1) / (total + 2)
            for y in (0, 1):
                for r in range(len(self.p[0])):
                    s = sum(tally[y][r].values())
                    self.p[y][r] = {v: c / s for v, c in tally[y][r].items()}
        return self


def _code(f: dict[str, float]) -> int:
    """A vote pattern as one number."""
    return sum((v + 1) * 3**r for r, v in enumerate(votes(f)))


def _posteriors(codes: DataFrame, code: str) -> dict[int, float]:
    """Probability of "good" for each vote pattern that occurs; the pattern counts (bounded by 3^rules) are all that reaches the driver."""
    counts = {r[0]: r[1] for r in codes.groupBy(code).count().collect()}
    split = lambda c: tuple(c // 3**r % 3 - 1 for r in range(len(RULES)))
    model = LabelModel(len(RULES)).fit({split(c): n for c, n in counts.items()})
    return {c: model.posterior(split(c)) for c in sorted(counts)}


def _base_failed(words: int | Column, repeated: int | Column) -> bool | Column:
    return (words < MIN_WORDS) | (100 * repeated > MAX_REPEAT_PERCENT * words)


def score(df: DataFrame, text: str = "text", carry: tuple[str, ...] = ("doc_id",), keep_at: float = KEEP_AT) -> DataFrame:
    """``carry`` columns plus a struct column ``quality``: features, base_failed, p_good, kept.

    One pass over the texts is written to the shared folder with its votes.
    """
    spark = df.sparkSession
    cols = list(carry)
    body, out = free_name("__text", cols), free_name("quality", cols)
    code = free_name("__votes", [*cols, out])
    source = df.select(*[F.col(c) for c in cols], F.col(text).cast("string").alias(body))
    kept_cols = source.select(*cols).schema
    struct = T.StructType([T.StructField(k, T.LongType()) for k in FEATURES])
    schema = T.StructType([*kept_cols.fields, T.StructField(out, struct), T.StructField(code, T.IntegerType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            feats = [text_features(t) for t in batch.column(batch.num_columns - 1).to_pylist()]
            rows = pa.StructArray.from_arrays([pa.array([f[k] for f in feats], pa.int64()) for k in FEATURES], list(FEATURES))
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], rows, pa.array([_code(f) for f in feats], pa.int32())], [*cols, out, code])

    seen = materialise(source.mapInArrow(run, schema), "quality")
    p = free_name("__p", [*cols, out, code])
    book = spark.createDataFrame(list(_posteriors(seen, code).items()), T.StructType([T.StructField(code, T.IntegerType()), T.StructField(p, T.DoubleType())]))
    q = F.col(out)
    failed = _base_failed(q["n_words"], q["n_repeat_words"])
    return seen.join(F.broadcast(book), code, "left").select(
        *cols,
        F.struct(*[q[k].alias(k) for k in FEATURES], failed.alias("base_failed"), F.col(p).alias("p_good"), (~failed & (F.col(p) >= keep_at)).alias("kept")).alias(out),
    )


def filter_documents(df: DataFrame, text: str = "text", keep_at: float = KEEP_AT) -> DataFrame:
    """The rows that are kept, with all their columns. Texts are read twice, for the vote counts and for the verdicts, and written nowhere between."""
    cols = df.columns
    body = free_name("__text", cols)
    texts = df.select(F.col(text).cast("string").alias(body))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([pa.array([_code(text_features(t)) for t in batch.column(0).to_pylist()], pa.int32())], ["votes"])

    p = _posteriors(texts.mapInArrow(count, "votes int"), "votes")
    good = {c for c, x in p.items() if x >= keep_at}

    def keep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            feats = [text_features(t) for t in batch.column(batch.num_columns - 1).to_pylist()]
            stays = pa.array([not _base_failed(f["n_words"], f["n_repeat_words"]) and _code(f) in good for f in feats], pa.bool_())
            rest = batch.filter(stays)
            yield pa.RecordBatch.from_arrays(rest.columns[:-1], cols)

    return df.select("*", F.col(text).cast("string").alias(body)).mapInArrow(keep, df.schema)
