"""Exact n-gram Jaccard join in a metric space (distance 1 - similarity).

Texts with one set of shingles are one class. Sets live almost all at distance 1
from each other, where ordinary pivots tell nothing apart, so the outer pivots are
single shingles: a set lies nearest to those it holds, and of these, all equally near,
the first in a global order (rarest first, by a count sketch over the whole corpus) is
its region's. Because a partner can lack at most a fifth of its shingles, the set is
replicated to the regions of as many following ones. Any two linked sets meet in a region.

Inside the regions, sets are pivots. Each set is measured against the smallest sets of
its regions; it belongs to the cell of the nearest pivot it links to, at a known
distance. Pairs of sets that share a region are then looked at only across components,
and the triangle inequality leaves those whose cells' pivots and distances allow a link;
they are measured last. Size, position and parity bounds apply throughout. No pair
inside one component is expanded.

A region with more than ``MOST_ROOTS`` components is joined recursively: its sets are
dealt into regions of the same shingle and one more (a prefix longer by one holds a
further common shingle of any linked pair), as often as that lessens the pairs to look at.

Defined cases: null and empty texts have no shingles and are linked with nothing;
fewer than five words make one shingle; equal sets are linked; rows sharing a doc_id
are one node; rows without doc_id keep a null component and link nothing; very long
texts count whole; only the two named columns are read, so others may have any name;
an empty table gives an empty result.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ._common import materialise, release, scratch
from .graph import components

N = 5
NUM, DEN = 4, 5  # similarity of 0.8
SKETCH_BITS = 22  # counters of the frequency sketch; only the order of shingles depends on it
BLOCK_BITS = 16
MOST_ROOTS = 2000  # components of a region beyond which it is split
PARITY_WORDS = 8  # of 64 bits: parities of a set's counts in as many slots
_PARITY = [f"w{i}" for i in range(PARITY_WORDS)]
_MULT = np.uint64(0x9E3779B97F4A7C15)


def shingle_set(text: str | None) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the word n-grams of a whole text."""
    words = (text or "").encode("utf-8").lower().split()
    if not words:
        return np.empty(0, np.uint64)
    h = np.frombuffer(b"".join(map(xxhash.xxh3_64_digest, words)), ">u8").astype(np.uint64)  # cheaper than looking known words up
    k = min(N, len(words))
    n = len(words) - k + 1
    acc = np.full(n, k, np.uint64)
    for i in range(k):
        acc = (acc * _MULT) ^ (h[i : i + n] + (acc >> np.uint64(29)))
    acc = (acc ^ (acc >> np.uint64(32))) * _MULT
    acc ^= acc >> np.uint64(29)
    acc.sort()
    return acc[np.concatenate(([True], acc[1:] != acc[:-1]))]


def parities(s: np.ndarray) -> np.ndarray:
    """Parity of the number of shingles in each slot: two sets differ in at least as many shingles as parities."""
    odd = np.bincount((s & np.uint64(64 * PARITY_WORDS - 1)).astype(np.int64), minlength=64 * PARITY_WORDS) & 1
    return np.packbits(odd.astype(np.uint8)).view(np.int64)


def signature(s: np.ndarray) -> bytes:
    return xxhash.xxh3_128_digest(s.tobytes())


def _id(sig: bytes, seed: int) -> int:
    """A 64-bit class number; ``seed`` changes if two classes of a corpus ever share one."""
    return xxhash.xxh3_64_intdigest(sig, seed) - 2**63


def _slot(s: np.ndarray) -> np.ndarray:
    return (s >> np.uint64(64 - SKETCH_BITS)).astype(np.int64)


def _describe(df: DataFrame, seed: int) -> DataFrame:
    """Rows of kind 0: doc_id, n, sig, c of each document; rows of kind 1: a task's sketch counts (block in n, bytes in sig)."""
    id_type = df.schema["doc_id"].dataType.simpleString()
    names = ["doc_id", "kind", "n", "sig", "c", *_PARITY]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = None
        for batch in batches:
            if counts is None:
                counts, id_arrow = np.zeros(1 << SKETCH_BITS, np.uint32), batch.column(0).type
            n, sigs, ids = [], [], []
            words = np.empty((batch.num_rows, PARITY_WORDS), np.int64)
            for k, t in enumerate(batch.column(1)):
                s = shingle_set(t.as_py())
                words[k] = parities(s)
                sig = signature(s) if len(s) else None
                n.append(len(s))
                sigs.append(sig)
                ids.append(None if sig is None else _id(sig, seed))
                np.add.at(counts, _slot(s), np.uint32(1))  # of the counters' own type: a plain 1 takes a slow path
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([0] * len(n), pa.int32()), pa.array(n, pa.int64()), pa.array(sigs, pa.binary()), pa.array(ids, pa.int64()), *map(pa.array, words.T.copy())], names)
        if counts is not None:
            blocks = np.minimum(counts, 65535).astype("<u2").reshape(-1, 1 << BLOCK_BITS)
            yield pa.RecordBatch.from_arrays([pa.nulls(len(blocks), id_arrow), pa.array([1] * len(blocks), pa.int32()), pa.array(range(len(blocks)), pa.int64()), pa.array([zlib.compress(b.tobytes(), 1) for b in blocks], pa.binary()), *[pa.nulls(len(blocks), pa.int64())] * (1 + PARITY_WORDS)], names)

    return df.mapInArrow(run, f"doc_id {id_type}, kind int, n long, sig binary, c long, " + ", ".join(f"{w} long" for w in _PARITY))


def _load(sketches: DataFrame) -> np.ndarray:
    """How common each slot is, in eighths of a doubling: blocks are summed in the cluster, one byte a slot comes back."""
    blocks = 1 << SKETCH_BITS - BLOCK_BITS

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}
        for batch in batches:
            for n, raw in zip(batch.column(0).to_pylist(), batch.column(1)):
                sums[n] = sums.get(n, np.zeros(1 << BLOCK_BITS, np.int64)) + np.frombuffer(zlib.decompress(raw.as_buffer()), "<u2")
        if sums:
            levels = [np.minimum(255, np.rint(8 * np.log2(1 + v))).astype(np.uint8).tobytes() for v in sums.values()]
            yield pa.RecordBatch.from_arrays([pa.array(list(sums), pa.int64()), pa.array(levels, pa.binary())], ["n", "levels"])

    out = np.zeros((blocks, 1 << BLOCK_BITS), np.uint8)
    for r in sketches.select("n", "sig").repartition(blocks // 4, "n").mapInArrow(run, "n long, levels binary").collect():  # bounded by the sketch
        out[r.n] = np.frombuffer(r.levels, np.uint8)
    return out.ravel()


def _memberships(df: DataFrame, load: np.ndarray, seed: int) -> DataFrame:
    """key, c, n, pos: one row for each region a class is dealt to. Copies met again in a task are not repeated."""
    shared = df.sparkSession.sparkContext.broadcast(load)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rank = shared.value
        seen: set[bytes] = set()
        for batch in batches:
            keys, ids, sizes, places = [], [], [], []
            for t in batch.column(1):
                s = shingle_set(t.as_py())
                if not len(s):
                    continue
                sig = signature(s)
                if sig in seen:
                    continue
                if len(seen) > 500_000:
                    seen.clear()
                seen.add(sig)
                k = len(s) - (NUM * len(s) + DEN - 1) // DEN + 1
                order = np.argsort(rank[_slot(s)], kind="stable")[:k]  # s is sorted: by rank, then shingle
                keys.append(s[order].view(np.int64))
                ids.append(np.full(k, _id(sig, seed)))
                sizes.append(np.full(k, len(s), np.int32))
                places.append(np.arange(k, dtype=np.int32))
            if keys:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in (keys, ids, sizes, places)], ["key", "c", "n", "pos"])

    return df.mapInArrow(run, "key long, c long, n int, pos int")


def _may_link(n1: Column, p1: Column, n2: Column, p2: Column, taken: Column | int = 1) -> Column:
    """Size and position bounds: the ``taken`` shingles of the region and what is left behind the last of them must suffice."""
    return (F.least(n1, n2) * DEN >= F.greatest(n1, n2) * NUM) & ((F.least(n1 - p1, n2 - p2).cast("long") + taken - 1) * (DEN + NUM) >= (n1.cast("long") + n2) * NUM)


def _finer(docs: DataFrame, book: DataFrame, rows: DataFrame, load: np.ndarray, seed: int, taken: int) -> DataFrame:
    """parent, key, c, pos, taken: the sets of crowded regions (key, c, pos) dealt by one shingle more.

    Sets so small that a link needs fewer than ``taken`` + 1 common shingles also stay together.
    """
    lists = rows.groupBy("c").agg(F.collect_list(F.struct("key", "pos")).alias("own")).join(book.select("c", "doc_id"), "c")
    joined = docs.join(lists, "doc_id").select("text", "c", "own")
    shared = docs.sparkSession.sparkContext.broadcast(load)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rank = shared.value
        for batch in batches:
            for t, c, own in zip(batch.column(0), batch.column(1).to_pylist(), batch.column(2).to_pylist()):
                s = shingle_set(t.as_py())
                if not len(s) or _id(signature(s), seed) != c:  # another text of the same doc_id
                    continue
                least = (NUM * len(s) + DEN - 1) // DEN
                ahead = s[np.argsort(rank[_slot(s)], kind="stable")[: len(s) - least + taken + 1]]
                out = []
                for x in own:
                    at = np.uint64(x["key"] % (1 << 64)) * _MULT
                    out += [(x["key"], int((at ^ (ahead[j] + (at >> np.uint64(29)))).view(np.int64)), c, j, taken + 1) for j in range(x["pos"] + 1, len(ahead))]
                    if least <= taken:
                        out.append((x["key"], int((at + np.uint64(taken)).view(np.int64)), c, x["pos"], taken))
                if out:
                    yield pa.RecordBatch.from_arrays([pa.array(v, k) for v, k in zip(zip(*out), (pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int32()))], ["parent", "key", "c", "pos", "taken"])

    return joined.mapInArrow(run, "parent long, key long, c long, pos int, taken int").distinct()


def _split_crowded(docs: DataFrame, book: DataFrame, placed: DataFrame, load: np.ndarray, seed: int) -> DataFrame:
    """``placed`` with crowded regions split again and again, each as long as that lessens its pairs."""
    sets = None
    taken = 1
    while True:
        crowd = materialise(placed.where(F.col("taken") == taken).groupBy("key").agg(F.count_distinct("root").alias("roots")).where(F.col("roots") > MOST_ROOTS), "jaccard-crowded")
        if crowd.isEmpty():
            return placed
        if sets is None:
            sets = materialise(placed.join(crowd.select("key"), "key", "left_semi").drop("key", "pos", "taken").distinct(), "jaccard-crowded-sets")
        finer = _finer(docs, book, placed.join(crowd.select("key"), "key").select("key", "c", "pos"), load, seed, taken).join(sets, "c")
        finer = materialise(finer, "jaccard-finer")
        cells = finer.groupBy("parent", "key").agg(F.count_distinct("root").cast("double").alias("k")).groupBy("parent").agg(F.sum(F.col("k") * F.col("k")).alias("pairs"))
        better = materialise(cells.join(crowd.withColumnRenamed("key", "parent"), "parent").where(F.col("pairs") < F.col("roots").cast("double") * F.col("roots")).select("parent"), "jaccard-better")
        kept = finer.join(better, "parent", "left_semi").drop("parent")
        placed = materialise(placed.join(better.withColumnRenamed("parent", "key"), "key", "left_anti").unionByName(kept), "jaccard-placed")
        taken += 1


def _sets(docs: DataFrame, wanted: DataFrame, book: DataFrame, seed: int) -> DataFrame:
    """c, s: the sets (sorted 64-bit hashes) of the wanted classes, made again from one document of each."""
    ids = wanted.join(book.select("c", "doc_id"), "c").select("doc_id").distinct()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sets = [shingle_set(t.as_py()) for t in batch.column(1)]
            ids = [_id(signature(s), seed) if len(s) else None for s in sets]
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array([s.tobytes() for s in sets], pa.binary())], ["c", "s"])

    # a doc_id on several rows may bring other classes or copies along; pairs are made distinct after they are measured
    made = docs.join(ids, "doc_id", "left_semi").mapInArrow(run, "c long, s binary").where("c is not null")
    return materialise(made, "jaccard-sets")


def _measure(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """a, b, far (distance), link for each pair."""
    joined = pairs.join(sets.select(F.col("c").alias("a"), F.col("s").alias("sa")), "a").join(sets.select(F.col("c").alias("b"), F.col("s").alias("sb")), "b").select("a", "b", "sa", "sb")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            far, link = [], []
            for x, y in zip(batch.column(2), batch.column(3)):
                u, v = np.frombuffer(x.as_buffer(), np.uint64), np.frombuffer(y.as_buffer(), np.uint64)
                both = len(np.intersect1d(u, v, assume_unique=True))
                union = len(u) + len(v) - both
                far.append(1 - both / union)
                link.append(DEN * both >= NUM * union)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(far, pa.float64()), pa.array(link, pa.bool_())], ["a", "b", "far", "link"])

    return materialise(joined.mapInArrow(run, "a long, b long, far double, link boolean"), "jaccard-measured").distinct()


def _ordered(a: Column, b: Column) -> list[Column]:
    return [F.least(a, b).alias("a"), F.greatest(a, b).alias("b")]


def class_links(docs: DataFrame, book: DataFrame, load: np.ndarray, seed: int) -> DataFrame:
    """a, b: links between classes that leave no linked classes in different components."""
    by_key = Window.partitionBy("key")
    # the pivot of a region is the set with the fewest rare shingles before the region's: originals come before their edited copies
    me = F.struct("pos", "n", "c")
    regions = materialise(
        _memberships(docs, load, seed).withColumn("pivot", F.min(me).over(by_key)).withColumn("last", F.max(me).over(by_key)).where("pivot.c <> last.c").select("key", "c", "n", "pos", "pivot"),
        "jaccard-regions",
    )
    # each class against the two pivots it shares most regions with
    near = regions.where(F.col("c") != F.col("pivot.c")).where(_may_link(F.col("n"), F.col("pos"), F.col("pivot.n"), F.col("pivot.pos")))
    shared = near.groupBy("c", F.col("pivot.c").alias("p")).agg(F.count(F.lit(1)).alias("k"))
    best = shared.withColumn("place", F.row_number().over(Window.partitionBy("c").orderBy(F.desc("k"), "p"))).where("place <= 2")
    first = materialise(best.select(*_ordered(F.col("c"), F.col("p"))).distinct(), "jaccard-pairs")
    ends = lambda pairs: pairs.select(F.explode(F.array("a", "b")).alias("c")).distinct()
    sets = _sets(docs, ends(first), book, seed)
    tested = _measure(first, sets)
    links = tested.where("link").select("a", "b")
    cells = components(links)

    # every class of a region: its component, its cell's pivot and the distance to it
    star = tested.where("link").select(F.col("a").alias("c"), F.col("b").alias("p"), "far").unionByName(tested.where("link").select(F.col("b").alias("c"), F.col("a").alias("p"), "far"))
    hub = star.groupBy("p").agg(F.count(F.lit(1)).alias("k"))
    own = star.join(hub, "p").groupBy("c").agg(F.min(F.struct("far", (-F.col("k")).alias("k"), "p")).alias("h"))
    # a class that as many hang on as on its nearest pivot is its own pivot; others lie in the cell of the nearest
    mine = F.col("k") >= -F.col("h.k")
    home = own.join(hub.withColumnRenamed("p", "c"), "c", "left").select("c", F.when(mine, F.col("c")).otherwise(F.col("h.p")).alias("p"), F.when(mine, F.lit(0.0)).otherwise(F.col("h.far")).alias("r"))
    placed = materialise(
        regions.select("key", "c", "n", "pos").join(cells.withColumnRenamed("node", "c"), "c", "left").join(home, "c", "left")
        .select("key", "c", "n", "pos", F.lit(1).alias("taken"), F.coalesce("root", "c").alias("root"), F.coalesce("p", "c").alias("p"), F.coalesce("r", F.lit(0.0)).alias("r"))
        .withColumn("lo", F.min("root").over(by_key)).withColumn("hi", F.max("root").over(by_key)).where("lo <> hi").drop("lo", "hi")
        .join(book.select("c", *_PARITY), "c"),
        "jaccard-placed",
    )
    release(regions)
    placed = _split_crowded(docs, book, placed, load, seed)
    x, y = placed.alias("x"), placed.alias("y")
    meet = (F.col("x.key") == F.col("y.key")) & (F.col("x.root") < F.col("y.root")) & _may_link(F.col("x.n"), F.col("x.pos"), F.col("y.n"), F.col("y.pos"), F.col("x.taken"))
    # linked sets differ in at most a ninth of their summed sizes, and in no fewer shingles than parities
    apart = sum(F.bit_count(F.col(f"x.{w}").bitwiseXOR(F.col(f"y.{w}"))) for w in _PARITY)
    meet = meet & (apart * (DEN + NUM) <= F.col("x.n") + F.col("y.n"))
    # the first common shingle of a linked pair passes all bounds, so every such pair is met at least once
    across = materialise(x.join(y, meet).select(F.col("x.c").alias("x"), F.col("y.c").alias("y"), F.col("x.p").alias("p"), F.col("y.p").alias("q"), (F.col("x.r") + F.col("y.r")).alias("reach"), F.abs(F.col("x.r") - F.col("y.r")).alias("apart")).distinct(), "jaccard-across")
    known = tested.select("a", "b", "far", "link")
    pivots = across.select(*_ordered(F.col("p"), F.col("q"))).where("a <> b").distinct().join(known, ["a", "b"], "left_anti")
    if across.isEmpty():
        return links
    more = _sets(docs, ends(across.select(F.col("x").alias("a"), F.col("y").alias("b")).unionByName(pivots)).join(ends(first), "c", "left_anti"), book, seed)
    sets = sets.unionByName(more)
    between = _measure(pivots, sets).unionByName(known)
    window = across.withColumn("pa", F.least("p", "q")).withColumn("pb", F.greatest("p", "q"))
    window = window.join(between.select(F.col("a").alias("pa"), F.col("b").alias("pb"), "far"), ["pa", "pb"], "left")
    # the triangle inequality from both sides: cells too far apart, or sets of one cell at too different distances from its pivot
    most = 1 - NUM / DEN + 1e-9
    window = window.where(F.when(F.col("p") == F.col("q"), F.col("apart") <= most).otherwise(F.col("far").isNull() | (F.col("far") - F.col("reach") <= most)))
    rest = window.select(*_ordered(F.col("x"), F.col("y"))).distinct().join(between, ["a", "b"], "left_anti")
    last = _measure(rest, sets)
    return links.unionByName(between.where("link").select("a", "b")).unionByName(last.where("link").select("a", "b"))


def near_duplicates(df: DataFrame, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """doc_id, n_shingles, component_id of every row."""
    docs = df.select(F.col(doc_id).alias("doc_id"), F.col(text).cast("string").alias("text"))
    with scratch(df.sparkSession) as own:
        rooted = _rooted(docs)
        own.pop()
    least = rooted.where("root is not null and doc_id is not null").groupBy("root").agg(F.min("doc_id").alias("least"))
    out = rooted.join(least, "root", "left")
    return out.select("doc_id", F.col("n").alias("n_shingles"), F.when(F.col("doc_id").isNull(), None).otherwise(F.coalesce("least", "doc_id")).alias("component_id"))


def _rooted(docs: DataFrame) -> DataFrame:
    """doc_id, n, root: size and component of each row's set; the last table that is written here."""
    seed = 0
    while True:
        seen = materialise(_describe(docs, seed), "jaccard-documents")
        own = seen.where("kind = 0")
        # numbers are shared by two classes about never; then they are drawn anew
        if own.where("c is not null").groupBy("c").agg(F.min("sig").alias("u"), F.max("sig").alias("v")).where("u <> v").isEmpty():
            break
        seed += 1
    load = _load(seen.where("kind = 1"))
    book = own.where("c is not null and doc_id is not null").groupBy("c").agg(F.min("doc_id").alias("doc_id"), *[F.min(w).alias(w) for w in _PARITY])
    links = class_links(docs.where("doc_id is not null"), book, load, seed)
    # rows of one doc_id are one node: their classes are linked too
    several = own.where("c is not null and doc_id is not null").groupBy("doc_id").agg(F.min("c").alias("a"), F.max("c").alias("b")).where("a <> b")
    several = several.join(own.where("c is not null").select("doc_id", F.col("c").alias("d")), "doc_id").select("a", F.col("d").alias("b")).where("a <> b")
    roots = components(materialise(links.unionByName(several), "jaccard-links"))
    rooted = own.join(roots.withColumnRenamed("node", "c"), "c", "left").select("doc_id", "n", F.coalesce("root", "c").alias("root"))
    return materialise(rooted, "jaccard-rooted")


def keep_first(df: DataFrame, text: str = "text", doc_id: str = "doc_id", former: DataFrame | None = None) -> DataFrame:
    """The rows that are the first of their component (or have no id), with all their columns; repeated rows of it count once.

    ``former``: a table (doc_id, text) of further texts of these documents. Documents are then
    one group if they are near duplicates by their own texts, by the former ones, or by either in turn.
    """
    cols = df.columns
    texts = df.select(F.col(doc_id).alias("doc_id"), F.col(text).cast("string").alias("text"))
    later = F.col("component_id") != F.col("doc_id")
    if former is None:
        found = near_duplicates(texts)
    else:
        ids = texts.select("doc_id").where("doc_id is not null").distinct()
        held = materialise(former.select("doc_id", F.col("text").cast("string").alias("text")).join(ids, "doc_id", "left_semi"), "jaccard-former")
        # two joins, not one of all texts: there a document's own and former text would meet in every region of theirs
        before = near_duplicates(held)
        release(held)
        links = before.unionByName(near_duplicates(texts)).where(later).select(F.col("doc_id").alias("a"), F.col("component_id").alias("b"))
        found = components(links).select(F.col("node").alias("doc_id"), F.col("root").alias("component_id"))
    gone = found.where(later).select(F.col("doc_id").alias("__later")).distinct()
    return df.join(gone, df[doc_id] == gone["__later"], "left_anti").select(*cols)
