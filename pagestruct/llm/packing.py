"""Packing: order-preserving dynamic programming over window cuts.

Documents stay in order of their ids and form one stream of tokens, which is cut
into sequences of at most ``width`` tokens. A cut costs nothing after a document,
little after a sentence and more inside one; a sequence costs a fixed overhead and
its padding, none at a power of two. With f(j) the least cost of the stream up to
cut j, a padded window gives f(j) = width - pos(j) + min(f(i) + pos(i)) over the
cuts i at most ``width`` before: a sliding minimum, kept in a monotone queue.

Rows are dealt by ranges of doc_id; a task streams over its range in blocks of
bounded token count, commits all windows of a block but the last and carries that
one over. Only the end of a range closes a sequence early, as powers of two.

Defined cases: a null text counts as empty, an empty text is its end token alone;
rows of one doc_id are packed one after the other (ordered by a hash of the text);
null ids come first; texts longer than a block are cut like any other; an empty
table gives an empty result.
"""

from __future__ import annotations

import zlib
from collections import deque
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._common import shuffle_width
from .bpe import encoder

WIDTH = 2048
END_ID = 1
GRID = 8  # inside a sentence a cut may fall on every GRIDth token
SENTENCE_COST, INSIDE_COST, SEQUENCE_COST = 4.0, 12.0, 16.0
BLOCK_TOKENS = 1 << 19


def best_cuts(pos: list[int], cost: list[float], exact: list[list[int]], width: int = WIDTH, open_end: bool = False) -> list[int]:
    """Indices of the cheapest chain of cuts from the first to the last of ``pos``.

    ``cost`` is the penalty of cutting there; ``exact[j]`` lists earlier cuts at a
    power-of-two distance from j, from which a window to j needs no padding. With an
    ``open_end`` the last window goes on in the next block: it costs its share of a sequence.
    """
    m = len(pos)
    f, back = [0.0] * m, [0] * m
    queue: deque[int] = deque([0])
    key = [0.0] * m
    key[0] = pos[0]
    for j in range(1, m):
        here = pos[j]
        while pos[queue[0]] < here - width:
            queue.popleft()
        i = queue[0]
        least = key[i] + width - here
        for e in exact[j]:
            if f[e] < least:
                least, i = f[e], e
        if open_end and j == m - 1:
            least, i = min((f[e] + SEQUENCE_COST * (here - pos[e]) / width, e) for e in range(j - 1, -1, -1) if pos[e] >= here - width)
        f[j] = least + cost[j] + SEQUENCE_COST
        back[j] = i
        k = key[j] = f[j] + here
        while queue and key[queue[-1]] >= k:
            queue.pop()
        queue.append(j)
    out = [m - 1]
    while out[-1]:
        out.append(back[out[-1]])
    return out[::-1]


def candidate_cuts(doc_ends: np.ndarray, sentence_ends: np.ndarray, total: int, closing: bool, width: int = WIDTH) -> tuple[list[int], list[float], list[list[int]]]:
    """Positions, penalties and power-of-two predecessors of a block's possible cuts."""
    penalty = np.full(total + 1, np.inf)
    penalty[::GRID] = INSIDE_COST
    if closing:
        penalty[max(0, total - width) :] = INSIDE_COST
    penalty[sentence_ends] = SENTENCE_COST
    penalty[doc_ends] = 0.0
    penalty[0] = penalty[total] = 0.0
    pos = np.flatnonzero(np.isfinite(penalty))
    exact: list[list[int]] = [[] for _ in pos]
    index = np.full(total + 1, -1)
    index[pos] = np.arange(len(pos))
    ends = np.unique(np.concatenate([index[doc_ends], np.flatnonzero(pos >= total - width) if closing else []])).astype(int)
    for k in range(width.bit_length()):
        at = pos[ends] - (1 << k)
        ok = at >= 0
        found = index[at[ok]]
        for j, i in zip(ends[ok][found >= 0].tolist(), found[found >= 0].tolist()):
            exact[j].append(i)
    return pos.tolist(), penalty[pos].tolist(), exact


class _Stream:
    """Documents waiting to be cut; ``taken`` tokens of the first are already in sequences."""

    def __init__(self, sentence_token: np.ndarray, width: int, base: int):
        self.docs: list[tuple[object, np.ndarray]] = []
        self.taken, self.waiting, self.width = 0, 0, width
        self.sentence_token, self.next_id = sentence_token, base

    def add(self, doc_id: object, ids: np.ndarray) -> None:
        self.docs.append((doc_id, ids))
        self.waiting += len(ids)

    def cut(self, closing: bool) -> Iterator[tuple]:
        """Rows (doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset) of the committed windows."""
        if not self.docs:
            return
        ids = np.concatenate([d[1] for d in self.docs])[self.taken :]
        ends = np.cumsum([len(d[1]) for d in self.docs]) - self.taken
        sentence_ends = np.flatnonzero(self.sentence_token[ids]) + 1
        pos, cost, exact = candidate_cuts(ends, sentence_ends, len(ids), closing, self.width)
        chain = [pos[i] for i in best_cuts(pos, cost, exact, self.width, not closing)]
        if not closing:
            chain = chain[:-1]
        d = 0
        for a, b in zip(chain, chain[1:]):
            at = a
            while at < b:
                doc_id, own = self.docs[d]
                to = min(b, int(ends[d]))
                start = at - (int(ends[d]) - len(own))
                yield doc_id, start, to - at, zlib.crc32(own[start : start + to - at].tobytes()), len(own), self.next_id, at - a
                at = to
                if at == ends[d]:
                    d += 1
            self.next_id += 1
        if closing:
            self.docs, self.taken, self.waiting = [], 0, 0
        else:
            self.taken = chain[-1] - (int(ends[d]) - len(self.docs[d][1]))
            self.docs = self.docs[d:]
            self.waiting = len(ids) - chain[-1]


_TABLES: dict[str, tuple] = {}


def _tokenizer(path: str) -> tuple:
    """A fast encoder of the same vocabulary, the special strings, and which tokens end a sentence."""
    if path not in _TABLES:
        import tiktoken

        own = encoder(path)
        fast = tiktoken.Encoding("corpus", pat_str=own.split.pattern, mergeable_ranks=own.id_of, special_tokens=own.special)
        ends = np.zeros(max(own.bytes_of) + 1, bool)
        for i, b in own.bytes_of.items():
            ends[i] = b.endswith((b".", b"!", b"?", b"\n"))
        _TABLES[path] = fast, ends
    return _TABLES[path]


def pack(df: DataFrame, path: str, text: str = "text", doc_id: str = "doc_id", width: int = WIDTH, end_id: int = END_ID, block_tokens: int = BLOCK_TOKENS) -> DataFrame:
    """One row per piece of a document: where it starts, its length, its sequence and its place there."""
    spark = df.sparkSession
    source = df.select(F.col(doc_id).alias("doc_id"), F.col(text).cast("string").alias("text"))
    kind = source.schema["doc_id"].dataType.simpleString()
    ordered = source.repartitionByRange(shuffle_width(spark), "doc_id").sortWithinPartitions("doc_id", F.xxhash64("text"))
    names = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fast, ends = _tokenizer(path)
        stream = _Stream(ends, width, TaskContext.get().partitionId() << 40)
        id_type = pa.null()

        def rows(closing: bool) -> Iterator[pa.RecordBatch]:
            found = list(stream.cut(closing))
            if found:
                cols = list(zip(*found))
                yield pa.RecordBatch.from_arrays([pa.array(cols[0], id_type), *[pa.array(c, pa.int64()) for c in cols[1:]]], names)

        for batch in batches:
            id_type = batch.column(0).type
            for d, t in zip(batch.column(0).to_pylist(), batch.column(1)):
                ids = fast.encode(t.as_py() or "", allowed_special="all")
                ids.append(end_id)
                stream.add(d, np.asarray(ids, "<u4"))
                if stream.waiting >= block_tokens:
                    yield from rows(False)
        yield from rows(True)

    return ordered.mapInArrow(run, f"doc_id {kind}, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long")
