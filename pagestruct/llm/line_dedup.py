"""Line dedup over the corpus by a deletion-neighbourhood join, in DataFrame operations only.

Lines are sequences of words; two lines are near if one insertion, deletion or
substitution of a word turns one into the other. A line goes if an earlier line
(by doc_id, then a hash of the text, then line number) equals it or is near it,
whether or not that one stays itself. Lines of ``equal_words`` words or more can be equal,
those of ``min_words`` or more can also be near (in a shorter line one word is too much
of it); lines without a word always stay. A bare ``dedup`` takes ``min_words`` for both;
the query and the pipeline pass ``EQUAL_WORDS``, so that every line with a word takes part.

1. Equal lines become one class with its earliest place.
2. One edit leaves the first or the second half of a line whole. Classes that share
   a half with another one are the only ones that can have a near line.
3. Those emit all variants within the bound as hashed keys: the line itself and the
   line without each word. Equal variants meet; the earliest class at a key stands
   for all of them, so no group is expanded into pairs.
4. The edit distance of each such pair is verified on the words.

Defined cases: null text stays null and an empty text stays empty; rows equal in
doc_id and text are one document and are treated alike; null ids come first; a text
whose lines all go becomes empty; very long lines are handled like others; an empty
table gives an empty result; other columns pass through whatever their names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ._common import free_name, materialise, release, scratch, shuffle_width

#: Least words of a line that can be near another one.
MIN_WORDS = 5
#: Least words of a line that goes when an earlier one equals it, in the query and the pipeline.
EQUAL_WORDS = 1
#: The white space that separates words.
SPACE = " \t\n\x0b\x0c\r"


def _words(line: Column) -> Column:
    """Words of a line; a line without any gives at most one empty word."""
    plain = F.btrim(F.translate(line, SPACE[1:], " " * (len(SPACE) - 1)))
    parts = F.split(plain, " ")
    return F.when(F.instr(plain, "  ") > 0, F.filter(parts, lambda w: w != "")).otherwise(parts)


def _trimmed(line: Column) -> Column:
    """The line without white space around it, and with spaces for other white space; the usual line has none."""
    odd = F.lit(False)
    for c in SPACE[1:]:
        odd = odd | F.contains(line, F.lit(c))
    return F.btrim(F.when(odd, F.translate(line, SPACE[1:], " " * (len(SPACE) - 1))).otherwise(line))


def _count(plain: Column) -> Column:
    """Words of a line in which single spaces part them; 1 for an empty one."""
    return (F.octet_length(plain) - F.octet_length(F.replace(plain, F.lit(" "), F.lit(""))) + 1).cast("int")


def _half_keys(plain: Column, n: Column) -> list[Column]:
    """Keys of the first and second half: as a line of n words, and as the longer partner of a line of n - 1 words.

    The halves of n - 1 words share one part with those of n, so three parts are hashed.
    """
    half, odd = F.floor(n / 2).cast("int"), n % 2 == 1
    part = lambda k: F.call_function("substring_index", plain, F.lit(" "), k)
    head = F.xxhash64(part(half))
    tail = F.xxhash64(part(half - n))
    third = F.xxhash64(part(F.when(odd, -half).otherwise(half - 1)))
    key = lambda which, base, h: F.xxhash64(F.lit(which), base, h)
    return [key(1, n, head), key(2, n, tail), key(1, n - 1, F.when(odd, head).otherwise(third)), key(2, n - 1, F.when(odd, third).otherwise(tail))]


def _hashes(line: Column) -> list[Column]:
    return [F.xxhash64(line).alias("h1"), F.xxhash64(line, F.lit(7)).alias("h2")]


def _counted(lines: DataFrame) -> DataFrame:
    """Lines with a word, with ``plain`` (single spaces between words) and ``n`` (words). The usual line is only trimmed."""
    # exploded from arrays of one, so that each step is done once and not anew for every use
    once = lambda df, name, c: df.select("*", F.explode(F.array(c)).alias(name))
    lines = once(lines, "trimmed", _trimmed(F.col("line"))).where("trimmed <> ''")
    lines = once(lines, "plain", F.when(F.contains("trimmed", F.lit("  ")), F.regexp_replace("trimmed", " +", " ")).otherwise(F.col("trimmed")))
    return once(lines, "n", _count(F.col("plain"))).drop("trimmed")


def _lines(docs: DataFrame, min_words: int, equal_words: int) -> DataFrame:
    """Eligible lines: place (doc, text hash, number), hashes of the line, keys of its halves (null under ``min_words``)."""
    lines = _counted(docs.select("d", "k1", "k2", F.posexplode(F.split("t", "\n", -1)).alias("ln", "line"))).where(F.col("n") >= equal_words)
    # a null added, not a condition around the key: the hashes that keys share are then still found once
    enough = F.when(F.col("n") >= min_words, F.lit(0).cast("long"))
    keys = [k + enough for k in _half_keys(F.col("plain"), F.col("n"))]
    return lines.select("d", "k1", "k2", "ln", *_hashes(F.col("line")), *[k.alias(f"key{i}") for i, k in enumerate(keys)])


def within_one_edit(a: Column, b: Column) -> Column:
    """Whether two word arrays are at edit distance 0 or 1: what their ends share covers all but one word."""
    na, nb = F.size(a), F.size(b)
    same = lambda x, y: F.coalesce(F.nullif(F.array_position(F.zip_with(x, y, lambda u, v: u.eqNullSafe(v)), F.lit(False)), F.lit(0)) - 1, F.least(F.size(x), F.size(y)).cast("long"))
    longest = F.greatest(na, nb)
    return (F.abs(na - nb) <= 1) & (same(a, b) + same(F.reverse(a), F.reverse(b)) >= longest - 1)


def removed_lines(docs: DataFrame, min_words: int = MIN_WORDS, equal_words: int | None = None) -> DataFrame:
    """k1, k2, ln of every line that goes. ``docs`` has d, t, k1, k2."""
    lines = materialise(_lines(docs, min_words, min_words if equal_words is None else min(equal_words, min_words)), "lines")
    at = F.struct("d", "k1", "ln").alias("at")
    classes = materialise(
        lines.select("h1", "h2", at, *[f"key{i}" for i in range(4)]).groupBy("h1", "h2").agg(F.min("at").alias("at"), F.count(F.lit(1)).alias("times"), *[F.min(f"key{i}").alias(f"key{i}") for i in range(4)]),
        "line-classes",
    )
    keyed = classes.where("key0 is not null").select("h1", "h2", F.posexplode(F.array(*[F.col(f"key{i}") for i in range(4)])).alias("half", "key"))
    # keys of several classes by partial aggregates, joined back: a common half is never one task's to see whole
    several = materialise(keyed.groupBy("key").agg(F.min("h1").alias("lo"), F.max("h1").alias("hi")).where("lo <> hi").select("key"), "line-keys")
    shared = keyed.join(several, "key").groupBy("h1", "h2").agg(F.bool_or(F.col("half") % 2 == 0).alias("first_shared"), F.bool_or(F.col("half") % 2 == 1).alias("second_shared"))
    halves = materialise(shared, "line-halves")
    every = docs.select(F.explode(F.split("t", "\n", -1)).alias("line")).select(*_hashes(F.col("line")), "line")
    texts = every.join(halves.select("h1", "h2"), ["h1", "h2"], "left_semi").groupBy("h1", "h2").agg(F.min("line").alias("line"))
    # ids in the order of the places: range partitions are numbered in their order
    placed = texts.join(classes.select("h1", "h2", "at"), ["h1", "h2"]).join(halves, ["h1", "h2"])
    near_able = materialise(placed.repartitionByRange(shuffle_width(docs.sparkSession), "at").sortWithinPartitions("at").withColumn("id", F.monotonically_increasing_id()).drop("at"), "line-candidates")

    counted = _counted(near_able)
    plain, n = F.col("plain"), F.col("n")
    # the edit lies outside the shared half
    low = F.when(F.col("second_shared"), 1).otherwise(F.floor((n - 1) / 2).cast("int") + 1)
    high = F.when(F.col("first_shared"), n).otherwise(F.floor((n - 1) / 2).cast("int") + 1)
    part = lambda k: F.nullif(F.call_function("substring_index", plain, F.lit(" "), k), F.lit(""))
    without = F.transform(F.sequence(low, high), lambda i: F.struct(i.alias("gone"), F.xxhash64(n - 1, F.concat_ws(" ", part(i - 1), part(i - n))).alias("key")))
    whole = F.array(F.struct(F.lit(0).alias("gone"), F.xxhash64(n, plain).alias("key")))
    variants = materialise(counted.select("id", F.inline(F.concat(whole, without))), "line-variants")
    # the earliest at a key, whole and cut, by partial aggregates; only keys of several lines are met again
    keys = variants.groupBy("key").agg(F.min("id").alias("lo"), F.max("id").alias("hi"), F.min(F.when(F.col("gone") == 0, F.col("id"))).alias("first_whole"), F.min(F.when(F.col("gone") > 0, F.col("id"))).alias("first_cut"))
    met = materialise(variants.join(materialise(keys.where("lo <> hi").drop("lo", "hi"), "line-keys"), "key"), "line-met")
    same = met.groupBy("key", "gone").agg(F.min("id").alias("first_same"))
    # one word replaced: both lack the same place; one word more: the longer lacks it, the other is whole
    partner = F.when(F.col("gone") == 0, F.col("first_cut")).otherwise(F.least("first_same", "first_whole"))
    pairs = materialise(met.join(same, ["key", "gone"]).withColumn("p", partner).where("p < id").select("id", "p").distinct(), "line-pairs")
    release(variants, met)
    words = _words(F.col("line"))
    mine, other = near_able.select("id", "h1", "h2", words.alias("w")), near_able.select(F.col("id").alias("p"), words.alias("v"))
    near = pairs.join(mine, "id").join(other, "p").where(within_one_edit(F.col("w"), F.col("v"))).select("h1", "h2").distinct()

    verdicts = classes.select("h1", "h2", "at", "times").join(near.withColumn("near", F.lit(True)), ["h1", "h2"], "left").where("times > 1 or near").select("h1", "h2", F.col("at").alias("keep"), F.coalesce("near", F.lit(False)).alias("near"))
    return lines.select("h1", "h2", at, "k1", "k2", "ln").join(verdicts, ["h1", "h2"]).where(F.col("near") | (F.col("at") > F.col("keep"))).select("k1", "k2", "ln")


def dedup(df: DataFrame, text: str = "text", doc_id: str = "doc_id", min_words: int = MIN_WORDS, equal_words: int | None = None) -> DataFrame:
    """All rows and columns with ``text`` rebuilt from the lines that stay, plus a struct ``__lines`` (n_lines, n_removed)."""
    d, t = F.col(doc_id), F.col(text).cast("string")
    k1, k2 = F.xxhash64(d, t), F.xxhash64(t, F.lit(11), d)
    a, b, c = (free_name(x, df.columns) for x in ("__k1", "__k2", "__gone"))
    with scratch(df.sparkSession) as own:
        gone = removed_lines(df.select(d.alias("d"), t.alias("t"), k1.alias("k1"), k2.alias("k2")), min_words, equal_words)
        lists = materialise(gone.groupBy("k1", "k2").agg(F.collect_set("ln").alias("gone")).select(F.col("k1").alias(a), F.col("k2").alias(b), F.col("gone").alias(c)), "lines-gone")
        own.pop()
    joined = df.withColumn(a, k1).withColumn(b, k2).join(lists, [a, b], "left")
    parts = F.split(t, "\n", -1)
    stays = F.array_except(F.sequence(F.lit(0), F.size(parts) - 1), F.col(c))
    rebuilt = F.when(F.col(c).isNull(), t).otherwise(F.array_join(F.transform(stays, lambda i: F.get(parts, i)), "\n"))
    breaks = F.octet_length(t) - F.octet_length(F.replace(t, F.lit("\n"), F.lit("")))
    counts = F.struct(F.coalesce(breaks + 1, F.lit(0)).cast("long").alias("n_lines"), F.coalesce(F.size(c), F.lit(0)).cast("long").alias("n_removed"))
    cols = [rebuilt.alias(x) if x == text else F.col(x) for x in df.columns]
    return joined.select(*cols, counts.alias("__lines"))
