"""Removal of long byte strings that occur more than once in a corpus, and a count of repeated passages.

A byte goes if a string of ``LENGTH`` bytes that covers it also starts anywhere else.
The same construction looks at strings of ``WINDOW`` bytes too: a stretch of bytes covered
by such repeats that holds ``PASSAGE`` words is a repeated passage. Passages of just over
fifty words are shorter than LENGTH bytes as often as not; they are counted, not removed.

1. Each window of WINDOW bytes names its anchor, the least hashed gram inside it (the
   last of equal ones). Equal windows name equal anchors at equal places, so all
   occurrences of a window meet in the bucket of its anchor's gram, aligned.
2. A run of windows with one anchor is a context; it reaches LENGTH bytes beyond its last
   window's start, so both lengths are decided in it. Contexts with one fingerprint form
   a class; two members of each class, and one of a class with a single member in a bucket
   of several, are the documents of the construction. The others of a class follow them.
3. Documents are dealt into splits of whole buckets and turned into column files: one
   record per place, holding the symbol of every document that reaches there, sorted by
   falling place on the cluster's disks.
4. The rounds read a split's column files once, in sequence. Each inserts one symbol per
   document, from the right: the symbols in the order of the suffixes they precede are
   the next column of the collection's Burrows-Wheeler transform, a stable sort by symbol
   gives the new suffix order, and the ends of the common prefixes of neighbours are
   carried along. Neighbours share the longest prefixes, so a string is repeated exactly
   if a neighbour agrees for its length. Memory is a few numbers per document, whatever
   the documents' length.
5. Buckets over ``MOST`` documents are split by halving their windows' range and
   extending the key by the bytes all windows of a half share, until they fit or one
   window is left, whose equal copies collapse.

One transform of a whole corpus would take as many passes over all of it as its longest
text has bytes; a transform per split takes at most three times LENGTH rounds.

Repeats inside one text are found on the spot and compared byte by byte; only the first
of equal strings still names an anchor, so periodic texts do not flood a bucket.

Defined cases: null counts as empty; texts shorter than LENGTH lose nothing; equal
texts of at least LENGTH bytes lose everything; rows are handled by their text, so
doc_ids may be null or repeated; texts of any length are read in overlapping pieces;
only the two named columns are read, so others may have any name; an empty table gives
an empty result.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ._common import materialise, release, shuffle_width

LENGTH = 400
GRAM = 100
WINDOW, WINDOW_GRAM = 256, 48  # of the shorter strings, which name the anchors
PASSAGE = 51  # words: passages of more than fifty
PIECE = 1 << 20  # windows handled at once
CHUNK = 1 << 18  # bytes of short texts handled at once
MOST = 20_000
BATCH = 4096
HEADER = (1 << 31) - 1  # the place of a split's header, before all columns
_U = np.uint64
_PLACE = _U((1 << 21) - 1)


def _mix(x: np.ndarray) -> np.ndarray:
    """Finaliser of a 64-bit hash."""
    x = (x ^ (x >> _U(31))) * _U(0x7FB5D329728EA185)
    x = (x ^ (x >> _U(27))) * _U(0x81DADEF4BC2DD44D)
    return x ^ (x >> _U(33))


@lru_cache(4)
def _powers(n: int, base: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """A number for each byte value, and the powers of an odd base and of its inverse modulo 2**64."""
    inverse = pow(base, -1, 1 << 64)
    ups, downs = np.full(n, base, _U), np.full(n, inverse, _U)
    ups[0] = downs[0] = 1
    return _mix(np.arange(1, 257, dtype=_U) * _U(base)), np.cumprod(ups), np.cumprod(downs)


class _Rolling:
    """Hashes of all grams of a byte string, for any gram length."""

    def __init__(self, raw: np.ndarray, base: int = 0x9E3779B97F4A7C15):
        size = max(4096, 1 << int(len(raw)).bit_length())
        table, up, self.down = _powers(size, base)
        self.sums = np.zeros(len(raw) + 1, _U)
        np.cumsum(table[raw] * up[: len(raw)], out=self.sums[1:])

    def grams(self, k: int) -> np.ndarray:
        d = self.sums[k:] - self.sums[:-k]
        return _mix(d * self.down[: len(d)])

    def stretches(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Hashes of [a, b), each mixed with its length."""
        return _mix((self.sums[b] - self.sums[a]) * self.down[a] + (b - a).astype(_U) * _U(0xC2B2AE3D27D4EB4F))


def _sliding_min(x: np.ndarray, w: int) -> np.ndarray:
    """Minimum of each w consecutive values, from running minima of blocks in both directions."""
    n = len(x)
    m = -(-n // w) * w
    full = np.full(m, np.iinfo(np.uint64).max, _U)
    full[:n] = x
    blocks = full.reshape(-1, w)
    ahead = np.minimum.accumulate(blocks, axis=1).ravel()
    back = np.minimum.accumulate(blocks[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(back[: n - w + 1], ahead[w - 1 : n])


def _runs(flags: np.ndarray) -> list[tuple[int, int]]:
    """[first, last] of each run of set flags."""
    edge = np.diff(np.concatenate([[0], flags.astype(np.int8), [0]]))
    return list(zip(np.flatnonzero(edge == 1).tolist(), (np.flatnonzero(edge == -1) - 1).tolist()))


def _equal_to_first(part: np.ndarray, lead: np.ndarray, again: np.ndarray, length: int) -> np.ndarray:
    """``again`` less windows that differ from their first one; stretches at one distance are compared at once."""
    at = np.flatnonzero(again)
    back = at - lead[at]
    cut = np.flatnonzero((np.diff(at) != 1) | (np.diff(back) != 0)) + 1
    for run in np.split(at, cut):
        if not len(run):
            continue
        u, v = int(run[0]), int(run[-1])
        w = int(lead[u])
        if not np.array_equal(part[u : v + length], part[w : w + v - u + length]):
            for i in run:
                again[i] = np.array_equal(part[i : i + length], part[lead[i] : lead[i] + length])
    return again


def _anchors(roll: _Rolling, length: int, gram: int) -> tuple[np.ndarray, np.ndarray]:
    """Gram hashes, and for each window the place of the one it names."""
    grams = roll.grams(gram)
    place = _PLACE - np.arange(len(grams), dtype=_U)
    return grams, (_PLACE - (_sliding_min((grams & ~_PLACE) | place, length - gram + 1) & _PLACE)).astype(np.int64)


def contexts(raw: bytes | np.ndarray, length: int = LENGTH, gram: int = GRAM, reach: int = LENGTH) -> tuple[list[tuple[int, int, int, int]], list[tuple[int, int]]]:
    """(bucket key, anchor, first window, last window) of each context, and ranges of starts of ``reach`` bytes repeated inside the text."""
    out: list[tuple[int, int, int, int]] = []
    known: list[tuple[int, int]] = []
    data = np.frombuffer(raw, np.uint8) if isinstance(raw, bytes) else raw
    total = len(data) - length + 1
    for at in range(0, max(total, 0), PIECE):
        part = data[at : at + PIECE + reach - 1]
        n = min(PIECE, total - at)
        roll = _Rolling(part)
        grams, named = _anchors(roll, length, gram)
        named = named[:n]
        first = np.flatnonzero(np.diff(named, prepend=-1))
        last = np.append(first[1:] - 1, n - 1)
        anchor = named[first]
        keep = np.ones(len(first), bool)
        if len(part) >= reach and len(np.unique(grams[anchor])) < len(anchor):
            # the same gram twice: look for equal strings here, and let only the first of them name an anchor
            _, lead, inverse = np.unique(roll.grams(reach), return_index=True, return_inverse=True)
            lead = lead[inverse]
            again = _equal_to_first(part, lead, lead != np.arange(len(lead)), reach)
            twice = again.copy()
            twice[lead[again]] = True
            known += [(u + at, v + at) for u, v in _runs(twice)]
            fresh = np.concatenate([[0], np.cumsum(~np.concatenate([again, np.zeros(n, bool)])[:n])])
            keep = fresh[last + 1] > fresh[first]
        keys = grams[anchor].view(np.int64)
        for i in np.flatnonzero(keep).tolist():
            out.append((int(keys[i]), int(anchor[i]) + at, int(first[i]) + at, int(last[i]) + at))
    return out, known


def _equal_to_first(part: np.ndarray, lead: np.ndarray, again: np.ndarray, length: int) -> np.ndarray:
    """``again`` less strings that differ from their first one; stretches at one distance are compared at once."""
    at = np.flatnonzero(again)
    if not len(at):
        return again
    back = at - lead[at]
    cut = np.flatnonzero((np.diff(at) != 1) | (np.diff(back) != 0)) + 1
    for u, v in zip(at[np.append(0, cut)].tolist(), at[np.append(cut, len(at)) - 1].tolist()):
        w = int(lead[u])
        if not np.array_equal(part[u : v + length], part[w : w + v - u + length]):
            for i in range(u, v + 1):
                again[i] = np.array_equal(part[i : i + length], part[lead[i] : lead[i] + length])
    return again


def _whole(data: np.ndarray) -> tuple[list[np.ndarray], list[tuple[int, int]]]:
    """key, f, at, lo, hi of the contexts of one text of any length, and what it repeats itself."""
    found, known = contexts(data, WINDOW, WINDOW_GRAM)
    key, at, lo, hi = (np.array(c, np.int64) for c in zip(*found)) if found else [np.empty(0, np.int64)] * 4
    f = np.empty(len(key), np.int64)
    # stretches are hashed from their own pieces, so that equal ones agree wherever they lie
    for k, (a, i, j) in enumerate(zip(at, lo, hi)):
        f[k] = _prints(_Rolling(data[i : j + LENGTH]), np.zeros(1, np.int64), np.array([min(j + LENGTH, len(data)) - i]), np.array([a - i]))[0]
    return [key, f, at, lo, hi], known


def _prints(roll: _Rolling, a: np.ndarray, b: np.ndarray, anchor: np.ndarray) -> np.ndarray:
    """Fingerprints of the contexts [a, b) with their anchor ``anchor`` bytes after a."""
    return _mix(roll.stretches(a, b) + anchor.astype(_U) * _U(0x165667B19E3779F9)).view(np.int64)


def _many(data: np.ndarray, bounds: np.ndarray) -> tuple[list[np.ndarray], list[tuple[int, int, int]]]:
    """doc, key, f, at, lo, hi (places within each text) of all contexts of texts lying one after another, and what texts repeat themselves."""
    none = [np.empty(0, np.int64)] * 6
    size = np.diff(bounds)
    if not (size >= WINDOW).any():
        return none, []
    roll = _Rolling(data)
    grams, named = _anchors(roll, WINDOW, WINDOW_GRAM)
    n = len(named)
    valid = np.zeros(n + 1, np.int8)
    able = size >= WINDOW
    np.add.at(valid, bounds[:-1][able], 1)
    np.add.at(valid, bounds[1:][able] - WINDOW + 1, -1)
    valid = np.cumsum(valid[:n]).astype(bool)
    changes = np.diff(named, prepend=-1) != 0
    first = np.flatnonzero(valid & (changes | ~np.concatenate([[False], valid[:-1]])))
    last = np.flatnonzero(valid & np.concatenate([changes[1:] | ~valid[1:], [True]]))
    doc = np.searchsorted(bounds, first, "right") - 1
    anchor = named[first]
    key = grams[anchor]
    end = np.minimum(last + LENGTH, bounds[doc + 1])
    f = _prints(roll, first, end, anchor - first)
    at = bounds[doc]
    out = [doc, key.view(np.int64), f, anchor - at, first - at, last - at]
    # texts that name one gram twice are gone through on their own
    mixed = key + doc.astype(_U) * _U(0x9FB21C651E98DF25)
    _, index, times = np.unique(mixed, return_inverse=True, return_counts=True)
    alone = np.unique(doc[times[index] > 1])
    known: list[tuple[int, int, int]] = []
    if len(alone):
        stay = ~np.isin(doc, alone)
        parts = [[c[stay] for c in out]]
        for d in alone.tolist():
            one, own = _whole(data[bounds[d] : bounds[d + 1]])
            parts.append([np.full(len(one[0]), d), *one])
            known += [(d, u, v) for u, v in own]
        out = [np.concatenate(c) for c in zip(*parts)]
    return out, known


class Rounds:
    """Burrows-Wheeler transform and common prefixes of a collection, one symbol per document and round, from the right.

    ``start`` is the place of a document's first symbol, ``size`` its length; documents of
    different groups never agree. After the round of place c, ``order`` lists documents by
    their suffixes from c on, ``ends`` says up to which place each agrees with the one
    before it, and ``transform`` holds the symbols inserted, in the order they were
    inserted in: the column of the transform over the suffixes from c + 1 on.
    """

    def __init__(self, group: np.ndarray, start: np.ndarray, size: np.ndarray, symbols: int):
        m = len(group)
        self.start, self.stop = start, start + size
        self.block = group.astype(np.int64) * (symbols + 1)
        self.right = int(self.stop.max())
        self.order = np.arange(m)
        self.ends = np.full(m + 1, self.right)
        self.transform = np.zeros(m, np.int64)

    def reach(self, c: int) -> np.ndarray:
        """Documents with a symbol at place c, in the order their symbols stand in a column file."""
        return np.flatnonzero((self.start <= c) & (c < self.stop))

    def insert(self, c: int, column: np.ndarray) -> None:
        m = len(self.order)
        full = np.zeros(m, np.int64)  # 0 where a document has no symbol
        full[self.reach(c)] = column.astype(np.int64) + 1
        symbol = self.transform = full[self.order]
        key = self.block[self.order] + symbol
        ends = self.ends
        if (np.diff(key) >= 0).all():
            same = np.concatenate([[False], key[1:] == key[:-1]]) & (symbol > 0)
            ends[:m] = np.where(same, ends[:m], c)
        else:
            perm = np.argsort(key, kind="stable")
            sorted_key = key[perm]
            same = np.concatenate([[False], sorted_key[1:] == sorted_key[:-1]]) & (symbol[perm] > 0)
            new = np.full(m, c)
            j = np.flatnonzero(same)
            low, high = perm[j - 1] + 1, perm[j] + 1  # between equal symbols the shortest agreement counts
            short = high - low == 1
            new[j[short]] = ends[low[short]]
            if not short.all():
                pairs = np.stack([low[~short], high[~short]], axis=1).ravel()
                new[j[~short]] = np.minimum.reduceat(ends, pairs)[::2]
            self.order = self.order[perm]
            ends[:m] = new
        ends[m] = self.right

    def shared(self, c: int, length: int) -> np.ndarray:
        """Which documents share the ``length`` symbols from place c on with another of their group."""
        m = len(self.order)
        agree = self.ends[:m] - c >= length
        agree[:-1] |= agree[1:]
        out = np.zeros(m, bool)
        out[self.order[agree]] = True
        return out


class _Decided:
    """Rounds over the column files of one split; gives ranges of repeated starts as they close, for both lengths."""

    def __init__(self, header: bytes):
        self.book = np.frombuffer(header, np.int64).reshape(-1, 5)  # group, start, size, key, f
        group, start, size = self.book[:, :3].T
        self.rounds = Rounds(group, start, size, 256)
        self.place = self.rounds.right
        self.open = {n: np.zeros(len(group), bool) for n in (WINDOW, LENGTH)}
        self.last = {n: np.zeros(len(group), np.int64) for n in self.open}
        self.found: list[np.ndarray] = []

    def _close(self, length: int, which: np.ndarray, c: int) -> None:
        i = np.flatnonzero(which)
        if len(i):
            self.found.append(np.column_stack([self.book[i, 3:], np.full(len(i), c), self.last[length][i], np.full(len(i), length)]))

    def column(self, c: int, raw: bytes) -> None:
        self.rounds.insert(c, np.frombuffer(raw, np.uint8))
        for length, before in self.open.items():
            now = self.rounds.shared(c, length)
            self._close(length, before & ~now, c + 1)
            self.last[length][now & ~before] = c
            self.open[length] = now
        self.place = c

    def finish(self) -> np.ndarray:
        for length, before in self.open.items():
            self._close(length, before, self.place)
            self.open[length] = np.zeros_like(before)
        return np.concatenate(self.found) if self.found else np.empty((0, 5), np.int64)


_RANGE = ["key", "f", "s", "e", "length"]
_RANGE_TYPE = "key long, f long, s long, e long, length long"


def _emit_contexts(texts: DataFrame) -> DataFrame:
    """h1, h2, key, f, at, lo, hi: contexts with a fingerprint of their bytes; key is null for repeats found inside a text."""
    names = ["h1", "h2", "key", "f", "at", "lo", "hi"]

    def rows(h: np.ndarray, data: np.ndarray, bounds: np.ndarray) -> Iterator[pa.RecordBatch]:
        """Texts in chunks of CHUNK bytes; a longer one on its own."""
        a = 0
        while a < len(bounds) - 1:
            b = max(a + 1, int(np.searchsorted(bounds, bounds[a] + CHUNK, "right")) - 1)
            part = data[bounds[a] : bounds[b]]
            if len(part) <= CHUNK:
                cols, known = _many(part, bounds[a : b + 1] - bounds[a])
            else:
                one, own = _whole(part)
                cols, known = [np.zeros(len(one[0]), np.int64), *one], [(0, u, v) for u, v in own]
            doc = cols[0]
            if len(doc):
                yield pa.RecordBatch.from_arrays([pa.array(h[a + doc, 0]), pa.array(h[a + doc, 1]), *[pa.array(c) for c in cols[1:3]], *[pa.array(c.astype(np.int32)) for c in cols[3:]]], names)
            if known:
                doc, lo, hi = np.array(known, np.int64).T
                zero = pa.array(np.zeros(len(doc), np.int32))
                yield pa.RecordBatch.from_arrays([pa.array(h[a + doc, 0]), pa.array(h[a + doc, 1]), pa.nulls(len(doc), pa.int64()), pa.array(np.zeros(len(doc), np.int64)), zero, pa.array(lo.astype(np.int32)), pa.array(hi.astype(np.int32))], names)
            a = b

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[tuple[int, int]] = set()
        for batch in batches:
            fresh = []
            for pair in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                fresh.append(pair not in seen)  # copies met in one task; their number is counted apart
                if len(seen) > 500_000:
                    seen.clear()
                seen.add(pair)
            own = batch.filter(pa.array(fresh))
            if not own.num_rows:
                continue
            raw = own.column(2).cast(pa.large_binary())
            bounds = np.frombuffer(raw.buffers()[1], np.int64)[raw.offset : raw.offset + len(raw) + 1]
            yield from rows(np.column_stack([own.column(0).to_numpy(), own.column(1).to_numpy()]), np.frombuffer(raw.buffers()[2], np.uint8), bounds)

    return texts.mapInArrow(run, "h1 long, h2 long, key long, f long, at int, lo int, hi int")


def _met(emitted: DataFrame) -> DataFrame:
    """The contexts whose gram another one names too.

    Grams are counted by partial aggregates before anything is shuffled, and joined back
    from a table of their own, so the skew handling of the join can split a common gram.
    """
    keys = materialise(emitted.where("key is not null").groupBy("key").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("key"), "suffix-keys")
    met = materialise(emitted.join(keys, "key").select(*emitted.columns), "suffix-met")
    release(keys)
    return met


def _documents(met: DataFrame) -> DataFrame:
    """h1, h2, at, lo, hi, key, f, o: one or two members of each class that may hold a repeat."""
    me = F.struct("h1", "h2", "at", "lo", "hi")
    classes = materialise(met.groupBy("key", "f").agg(F.min(me).alias("head"), F.max(me).alias("tail")), "suffix-classes")
    mixed = classes.groupBy("key").agg(F.min("f").alias("u"), F.max("f").alias("v")).where("u <> v").select("key", F.lit(True).alias("mixed"))
    several = F.col("head") != F.col("tail")
    one = lambda o, c: F.struct(F.lit(o).alias("o"), f"{c}.*")
    members = F.when(several, F.array(one(0, "head"), one(1, "tail"))).otherwise(F.array(one(0, "head")))
    out = materialise(classes.join(mixed, "key", "left").where(several | F.col("mixed")).select("key", "f", F.inline(members)), "suffix-documents")
    release(classes)
    return out


def _cut_contexts(texts: DataFrame, wanted: DataFrame) -> DataFrame:
    """key, f, o, a, b, ctx: the bytes of the wanted contexts; ``a`` and ``b`` are the first and last starts relative to the anchor."""
    lists = wanted.groupBy("h1", "h2").agg(F.collect_list(F.struct("key", "f", "o", "at", "lo", "hi")).alias("wanted"))
    joined = texts.join(lists, ["h1", "h2"]).select("h1", "h2", "text", "wanted")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        done = None
        for batch in batches:
            for h1, h2, t, w in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), batch.column(3)):
                if (h1, h2) == done:  # a copy of the text just cut
                    continue
                done, raw = (h1, h2), t.as_py().encode("utf-8")
                key, f, o, at, lo, hi = w.values.flatten()
                first, last = lo.to_numpy(), hi.to_numpy()
                anchor = at.to_numpy()
                cut = [raw[u : v + LENGTH] for u, v in zip(first.tolist(), last.tolist())]
                yield pa.RecordBatch.from_arrays([key, f, o, pa.array(first - anchor), pa.array(last - anchor), pa.array(cut, pa.binary())], ["key", "f", "o", "a", "b", "ctx"])

    return joined.mapInArrow(run, "key long, f long, o int, a int, b int, ctx binary")


def _split_large(cut: DataFrame) -> tuple[DataFrame, DataFrame | None]:
    """Rows (bucket, key, f, o, a, b, ctx) of buckets of at most MOST rows, and of larger ones down at one window."""
    now = cut.withColumn("bucket", F.col("key"))
    first = WINDOW_GRAM - WINDOW  # first possible window start
    cell = 1 << (-first).bit_length()  # cells of window starts, aligned there; halves stay aligned
    fitting = None
    while True:
        large = materialise(now.groupBy("bucket").count().where(F.col("count") > MOST).select("bucket"), "suffix-large")
        if large.isEmpty():
            return (now if fitting is None else fitting.unionByName(now)), None
        if cell == 1:
            return fitting, now
        fits = now.join(large, "bucket", "left_anti")
        fitting = fits if fitting is None else fitting.unionByName(fits)
        half = cell // 2
        base = F.floor((F.col("a") - first) / cell).cast("int") * cell + first  # first place of the present cell
        halves = F.explode(F.array(F.struct(base.alias("c0"), (base + half - 1).alias("c1")), F.struct((base + half).alias("c0"), (base + cell - 1).alias("c1"))))
        parts = now.join(large, "bucket", "left_semi").withColumn("h", halves).withColumn("lo", F.greatest("a", "h.c0").cast("int")).withColumn("hi", F.least("b", "h.c1").cast("int")).where("lo <= hi")
        # every window of a half covers the bytes from its last start to its first end
        core = F.expr(f"substring(ctx, h.c1 - a + 1, h.c0 + {WINDOW} - h.c1)")
        parts = parts.select(F.xxhash64("bucket", "h.c0", core).alias("bucket"), "key", "f", "o", F.col("lo").alias("a"), F.col("hi").alias("b"), F.expr(f"substring(ctx, lo - a + 1, hi - lo + {LENGTH})").alias("ctx"))
        cell = half
        now = materialise(parts, "suffix-halves")


def _column_files(cut: DataFrame) -> DataFrame:
    """split, place, data: a header for each split of whole buckets, then its columns by falling place, on the cluster's disks."""
    width = shuffle_width(cut.sparkSession)
    dealt = cut.repartition(width, "bucket").sortWithinPartitions("bucket")
    names = ["split", "place", "data"]

    def split(rows: list[tuple]) -> Iterator[pa.RecordBatch]:
        group = np.unique(np.array([r[0] for r in rows]), return_inverse=True)[1]
        start = np.array([r[4] for r in rows], np.int64)
        size = np.array([len(r[5]) for r in rows], np.int64)
        header = np.column_stack([group, start, size, [r[1] for r in rows], [r[2] for r in rows]]).astype(np.int64)
        left, right = int(start.min()), int((start + size).max())
        places = np.zeros((right - left, len(rows)), np.uint8)
        for i, r in enumerate(rows):
            places[start[i] - left : start[i] - left + size[i], i] = np.frombuffer(r[5], np.uint8)
        at, data = [HEADER], [header.tobytes()]
        for c in range(right - 1, left - 1, -1):
            at.append(c)
            data.append(places[c - left][(start <= c) & (c < start + size)].tobytes())
            if len(at) == 64 or c == left:
                yield pa.RecordBatch.from_arrays([pa.array([rows[0][0]] * len(at), pa.int64()), pa.array(at, pa.int32()), pa.array(data, pa.binary())], names)
                at, data = [], []

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ready: list[tuple] = []
        bucket: list[tuple] = []
        have: set[tuple] = set()
        for batch in batches:
            for row in zip(*[c.to_pylist() for c in batch.columns]):
                if bucket and row[0] != bucket[0][0]:
                    if len(bucket) > 1:
                        ready += bucket
                    bucket, have = [], set()
                    if len(ready) >= BATCH:
                        yield from split(ready)
                        ready = []
                if row[1:5] not in have:  # copies of a text bring the same member along
                    have.add(row[1:5])
                    bucket.append(row)
        if len(bucket) > 1:
            ready += bucket
        if ready:
            yield from split(ready)

    files = dealt.select("bucket", "key", "f", "o", "a", "ctx").mapInArrow(run, "split long, place int, data binary")
    return files.repartition(width, "split").sortWithinPartitions("split", F.desc("place"))


def _compare(cut: DataFrame) -> DataFrame:
    """key, f, s, e, length: ranges of starts, relative to the anchor, of strings that another document of the bucket has too."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now: _Decided | None = None

        def result() -> Iterator[pa.RecordBatch]:
            if now is not None and len(out := now.finish()):
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in out.T.copy()], _RANGE)

        for batch in batches:
            for place, data in zip(batch.column(0).to_pylist(), batch.column(1)):
                if place == HEADER:
                    yield from result()
                    now = _Decided(data.as_py())
                else:
                    now.column(place, data.as_py())
        yield from result()

    return _column_files(cut).select("place", "data").mapInArrow(run, _RANGE_TYPE)


def _single_windows(cut: DataFrame) -> DataFrame:
    """The same for buckets still over MOST rows at one window: all whose string is another's too."""
    me = F.struct("key", "f", "o")
    out = None
    for length in (WINDOW, LENGTH):
        own = cut.where(F.octet_length("ctx") >= length).withColumn("string", F.substring("ctx", 1, length))
        shared = own.groupBy("bucket", "string").agg(F.min(me).alias("k"), F.max(me).alias("l")).where("k <> l").select("bucket", "string")
        a = F.col("a").cast("long")
        one = own.join(shared, ["bucket", "string"], "left_semi").select("key", "f", a.alias("s"), a.alias("e"), F.lit(length).cast("long").alias("length"))
        out = one if out is None else out.unionByName(one)
    return out


def repeated_ranges(texts: DataFrame) -> DataFrame:
    """h1, h2, s, e, length: ranges of starts of repeated strings of each distinct text. ``texts`` has h1, h2, text.

    A text met on several rows is repeated as a whole; that is left to the caller, who counts rows.
    """
    long = texts.where(F.octet_length("text") >= WINDOW)
    emitted = materialise(_emit_contexts(long), "suffix-contexts")
    met = _met(emitted)
    inside = materialise(emitted.where("key is null").select("h1", "h2", F.col("lo").cast("long").alias("s"), F.col("hi").cast("long").alias("e")), "suffix-inside")
    release(emitted)
    wanted = _documents(met)
    cut = materialise(_cut_contexts(long, wanted), "suffix-cut")
    release(wanted)
    fits, single = _split_large(cut)
    found = _compare(fits) if single is None else _compare(fits).unionByName(_single_windows(single))
    ranges = materialise(found.distinct(), "suffix-ranges")
    release(cut)
    across = met.select("h1", "h2", "key", "f", "at").join(ranges, ["key", "f"]).select("h1", "h2", (F.col("at") + F.col("s")).alias("s"), (F.col("at") + F.col("e")).alias("e"), "length")
    both = inside.select("*", F.explode(F.array(*[F.lit(n).cast("long") for n in (WINDOW, LENGTH)])).alias("length"))
    out = materialise(across.unionByName(both), "suffix-repeats")
    release(met, inside, ranges)
    return out


def covered(n: int, ranges: list[tuple[int, int]], length: int = LENGTH) -> list[tuple[int, int]]:
    """Maximal runs [from, to) of bytes covered by windows starting in the ranges."""
    out: list[tuple[int, int]] = []
    for s, e in sorted(ranges):
        e = min(n, e + length)
        if out and s <= out[-1][1]:
            out[-1] = (out[-1][0], max(out[-1][1], e))
        else:
            out.append((s, e))
    return out


def dedup(df: DataFrame, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256, n_passages, kept (the remaining bytes) of every row.

    ``n_passages``: stretches covered by strings of WINDOW bytes that start elsewhere too and
    holding PASSAGE words (also in part).
    """
    t = F.coalesce(F.col(text).cast("string"), F.lit(""))
    rows = df.select(F.col(doc_id).alias("doc_id"), t.alias("text")).withColumn("h1", F.xxhash64("text")).withColumn("h2", F.xxhash64("text", F.lit(7)))
    texts = rows.select("h1", "h2", "text")
    found = repeated_ranges(texts)
    # a text on several rows starts elsewhere at all of its places
    copies = texts.where(F.octet_length("text") >= WINDOW).groupBy("h1", "h2").agg(F.count(F.lit(1)).alias("k"), F.max(F.octet_length("text")).cast("long").alias("n")).where("k > 1")
    copies = copies.select("h1", "h2", "n", F.explode(F.array(*[F.lit(k).cast("long") for k in (WINDOW, LENGTH)])).alias("length")).where("n >= length").select("h1", "h2", F.lit(0).cast("long").alias("s"), (F.col("n") - F.col("length")).alias("e"), "length")
    ranges = materialise(found.unionByName(copies).groupBy("h1", "h2").agg(F.collect_list(F.struct("s", "e", "length")).alias("ranges")), "suffix-removed")
    release(found)
    joined = rows.join(ranges, ["h1", "h2"], "left").select("doc_id", "text", "ranges")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: list[tuple] = []
            for t, r in zip(*batch.columns[1:]):
                raw = t.as_py().encode("utf-8")
                n, spans, passages = len(raw), [], 0
                if r.is_valid:
                    found = list(zip(*[c.to_pylist() for c in r.values.flatten()]))
                    spans = covered(n, [(s, e) for s, e, k in found if k == LENGTH])
                    stretches = covered(n, [(s, e) for s, e, k in found if k == WINDOW], WINDOW)
                    passages = sum(len(raw[s:e].split()) >= PASSAGE for s, e in stretches)
                kept, at = [], 0
                for s, e in spans:
                    kept.append(raw[at:s])
                    at = e
                rest = b"".join([*kept, raw[at:]]) if spans else raw
                out.append((n, n - len(rest), len(spans), hashlib.sha256(rest).hexdigest(), passages, rest))
            cols = list(zip(*out)) if out else [[]] * 6
            kinds = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.binary()]
            yield pa.RecordBatch.from_arrays([batch.column(0), *[pa.array(c, k) for c, k in zip(cols, kinds)]], ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "n_passages", "kept"])

    longs = lambda *names: [T.StructField(n, T.LongType()) for n in names]
    schema = T.StructType([rows.schema["doc_id"], *longs("n_bytes", "n_removed", "n_spans"), T.StructField("kept_sha256", T.StringType()), *longs("n_passages"), T.StructField("kept", T.BinaryType())])
    return joined.mapInArrow(run, schema)
