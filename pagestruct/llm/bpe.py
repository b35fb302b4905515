"""Byte-level BPE by backtracking over longest token matches, and decoding by offsets.

An Aho-Corasick automaton of the vocabulary finds every token occurrence of a
pre-token in one scan; its longest token at each position is tried first. A token
may follow another only if the pair could stand side by side in a true merge
result (pair compatibility, peeled from the merge ranks and remembered); a dead
end falls back to the next shorter prefix token, and ends that failed once are
never tried again, which keeps the work linear.

Pre-tokens repeat, so their encodings are remembered up to a bound; the bound
changes only the speed.

Defined cases: a null text counts as empty; an empty text has no ids; the special
token's string inside a text becomes its id, as the reference library does; rows
may repeat; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import json
import re
import struct
from collections.abc import Iterator

import ahocorasick
import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: The pre-token pattern of the public byte-level vocabulary.
PRETOKEN = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
#: Unicode White_Space; Python's own \s also holds U+001C to U+001F.
WS = "\\t-\\r \\x85\\xa0\\u1680\\u2000-\\u200a\\u2028\\u2029\\u202f\\u205f\\u3000"
_RUN = re.compile(f"[{WS}] (?:[{WS}]|\\Z)|\\A [{WS}]")
CACHE = 800_000


def pack(ids: list[int]) -> bytes:
    return struct.pack(f"<{len(ids)}I", *ids)


def byte_alphabet() -> dict[str, int]:
    """Printable stand-ins of the 256 bytes: printable Latin-1 stands for itself, the rest follow from U+0100."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    out = {chr(b): b for b in plain}
    out |= {chr(256 + i): b for i, b in enumerate(b for b in range(256) if b not in set(plain))}
    return out


class Encoder:
    """Vocabulary, automaton, pair table and offset table of one tokenizer file."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        alphabet = byte_alphabet()
        raw = lambda s: bytes(alphabet[c] for c in s)
        vocab = spec["model"]["vocab"]
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.bytes_of = {i: raw(s) for s, i in vocab.items()} | {i: s.encode() for s, i in self.special.items()}
        self.id_of = {raw(s): i for s, i in vocab.items()}
        self.rank: dict[int, int] = {}
        self.parts: dict[int, tuple[int, int]] = {}
        self.joined: dict[tuple[int, int], int] = {}
        for r, merge in enumerate(spec["model"]["merges"]):
            a, b = merge.split(" ") if isinstance(merge, str) else merge
            left, right, whole = vocab[a], vocab[b], vocab[a + b]
            if (left, right) not in self.joined:
                self.joined[left, right] = r
                if whole not in self.parts:
                    self.parts[whole], self.rank[whole] = (left, right), r
        self.automaton = ahocorasick.Automaton()
        for token, i in self.id_of.items():
            self.automaton.add_word(token.decode("latin-1"), (len(token), i))
        self.automaton.make_automaton()
        self.shorter: dict[int, int] = {}
        self.pairs: dict[tuple[int, int], bool] = {}
        self.known: dict[str, bytes] = {}
        self.pieces: dict[str, bytes] = {}
        self.plain_ends = {c: pack([self.id_of[c.encode()]]) for c in ".,;:" if c.encode() in self.id_of}
        self.split = regex.compile(PRETOKEN)
        self.cut_special = re.compile("(" + "|".join(map(re.escape, self.special)) + ")") if self.special else None
        top = max(self.bytes_of) + 1
        self.blob = np.frombuffer(b"".join(self.bytes_of.get(i, b"") for i in range(top)), np.uint8)
        self.offset = np.concatenate([[0], np.cumsum([len(self.bytes_of.get(i, b"")) for i in range(top)])]).astype(np.int64)

    def compatible(self, a: int, b: int) -> bool:
        """Whether no merge across the seam of ``a`` and ``b`` could precede the merges that made them."""
        key = (a, b)
        if (hit := self.pairs.get(key)) is not None:
            return hit
        rank, parts, joined = self.rank, self.parts, self.joined
        # a seam merge of rank r wins if both neighbours exist before r and what replaces them comes later
        ok, bar_a, bar_b = True, len(joined), len(joined)
        while True:
            r = joined.get((a, b))
            # on equal footing the left merge goes first, so the right neighbour's own later merge loses ties
            if r is not None and r < bar_a and r <= bar_b:
                ok = False
                break
            ra, rb = rank.get(a, -1), rank.get(b, -1)
            if ra < 0 and rb < 0:
                break
            if ra > rb:
                a, bar_a = parts[a][1], ra
            elif rb > ra:
                b, bar_b = parts[b][0], rb
            else:  # equal tokens: the left occurrence is merged first
                b, bar_b = parts[b][0], rb
        if len(self.pairs) > 2_000_000:
            self.pairs.clear()
        self.pairs[key] = ok
        return ok

    def prefix_token(self, t: int) -> int:
        """The longest token that is a proper prefix of ``t``; -1 if there is none."""
        if (hit := self.shorter.get(t)) is None:
            b = self.bytes_of[t]
            hit = next((self.id_of[b[:k]] for k in range(len(b) - 1, 0, -1) if b[:k] in self.id_of), -1)
            self.shorter[t] = hit
        return hit

    def word(self, b: bytes) -> list[int]:
        """Exact merge result of one pre-token."""
        if (whole := self.id_of.get(b)) is not None:
            return [whole]
        n = len(b)
        longest = [-1] * n
        for end, (size, i) in self.automaton.iter(b.decode("latin-1")):
            longest[end - size + 1] = i  # ends ascend, so the last one is the longest
        dead = bytearray(n + 1)
        out: list[int] = []
        pos, cand, sizes = 0, longest[0], self.bytes_of
        while pos < n:
            while cand >= 0:
                end = pos + len(sizes[cand])
                if not dead[end] and (not out or self.compatible(out[-1], cand)):
                    break
                cand = self.prefix_token(cand)
            if cand >= 0:
                out.append(cand)
                pos = end
                cand = longest[pos] if pos < n else -1
            else:
                dead[pos] = 1
                last = out.pop()
                pos -= len(sizes[last])
                cand = self.prefix_token(last)
        return out

    def piece(self, piece: str) -> bytes:
        """Ids of one pre-token, remembered."""
        known = self.pieces
        ids = known.get(piece)
        if ids is None:
            ids = pack(self.word(piece.encode("utf-8")))
            if len(known) >= CACHE:
                known.clear()
            if len(piece) < 64:
                known[piece] = ids
        return ids

    def unit(self, s: str) -> bytes:
        """Ids of a stretch of text as little-endian 32-bit integers."""
        return b"".join(map(self.piece, self.split.findall(s)))

    def _plain(self, text: str) -> bytes:
        # A space starts a new unit unless white space surrounds it: then the pattern's runs cross units.
        if not text:
            return b""
        if _RUN.search(text):
            return self.unit(text)
        known = self.known
        head, *rest = text.split(" ")
        out = list(map(known.get, rest))
        if None in out:
            if len(known) >= CACHE:
                known.clear()
            at = -1
            for _ in range(out.count(None)):
                at = out.index(None, at + 1)
                w = rest[at]
                body = w[:-1]
                if body.isalpha() and w[-1] in self.plain_ends:  # letters and one mark: two pre-tokens
                    ids = self.piece(" " + body) + self.plain_ends[w[-1]]
                elif w.isalpha():
                    ids = self.piece(" " + w)
                else:
                    ids = self.unit(" " + w)
                out[at] = ids
                if len(w) < 64:
                    known[w] = ids
        out.insert(0, self.unit(head))
        return b"".join(out)

    def encode(self, text: str | None) -> np.ndarray:
        """Ids (unsigned 32-bit) of a whole text."""
        text = text or ""
        if self.cut_special is None or not any(s in text for s in self.special):
            return np.frombuffer(self._plain(text), "<u4")
        parts = [np.uint32(self.special[p]).tobytes() if p in self.special else self._plain(p) for p in self.cut_special.split(text)]
        return np.frombuffer(b"".join(parts), "<u4")

    def decode(self, ids: np.ndarray) -> bytes:
        """Bytes of the ids, gathered from the vocabulary blob through its offset table."""
        if not len(ids):
            return b""
        start = self.offset[ids]
        size = self.offset[ids.astype(np.int64) + 1] - start
        ends = np.cumsum(size)
        where = np.arange(ends[-1]) + np.repeat(start - (ends - size), size)
        return self.blob[where].tobytes()


_LOADED: dict[str, Encoder] = {}


def encoder(path: str) -> Encoder:
    """One encoder for each file and Python worker."""
    if path not in _LOADED:
        _LOADED[path] = Encoder(path)
    return _LOADED[path]


def encode_column(df: DataFrame, path: str, text: str = "text", carry: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """``carry`` columns plus ``ids`` (array of ids) and ``decoded`` (text decoded from those ids)."""
    source = df.select(*carry, F.col(text).cast("string").alias("__text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(path)
        for batch in batches:
            ids = [enc.encode(t) for t in batch.column(batch.num_columns - 1).to_pylist()]
            back = [enc.decode(i).decode("utf-8", "replace") for i in ids]
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array([i.astype(np.int32) for i in ids], pa.list_(pa.int32())), pa.array(back, pa.string())], [*carry, "ids", "decoded"])

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in source.select(*carry).schema) + ", ids array<int>, decoded string"
    return source.mapInArrow(run, schema)


def encode_digests(df: DataFrame, path: str, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """Per row: doc_id, n_tokens, ids_sha256, decoded_sha256 of the whole text's encoding and its decoding."""
    source = df.select(F.col(doc_id).alias("doc_id"), F.col(text).cast("string").alias("text"))
    kind = source.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(path)
        for batch in batches:
            n, a, b = [], [], []
            for t in batch.column(1):
                ids = enc.encode(t.as_py())
                n.append(len(ids))
                a.append(hashlib.sha256(ids.tobytes()).hexdigest())
                b.append(hashlib.sha256(enc.decode(ids).decode("utf-8", "replace").encode("utf-8")).hexdigest())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(a, pa.string()), pa.array(b, pa.string())], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return source.mapInArrow(run, f"doc_id {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string")
