"""Tree classifier over nodes: balanced training, C4.5-like trees, evaluation in Spark.

``fit_all`` grows a tree on every labelled node, in the cluster, with weights that balance
the labels; ``fit`` grows one on a balanced sample of at most ``TRAIN_ROWS`` nodes of each
kind, which is brought to the driver. Every node is scored by a column expression. Splits
are chosen by gain ratio among splits of at least average gain, leaves keep two rows at
least, and subtrees whose pessimistic error (confidence 0.25) is no better than a leaf's
are pruned.
"""

from __future__ import annotations

import functools
import math
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..ship import keep

FEATURES = (
    "depth", "sib_ord", "n_kids", "text_len", "font_px", "px_ratio", "font_weight", "italic", "decorated", "color_odd",
    "first_child", "ends_punct", "is_h", "is_dt", "is_b", "is_a", "is_li", "is_td", "is_p", "is_img",
)
BINS = 16
#: Most training nodes of either label (parameter).
TRAIN_ROWS = 20_000


def node_features(nodes: DataFrame, headings: DataFrame) -> DataFrame:
    """page_id, pre, label and FEATURES of text and image leaves; ``headings``: page_id, raw_start."""
    by_page = Window.partitionBy("page_id")
    up = nodes.select("page_id", F.col("pre").alias("parent"), F.col("tag").alias("up_tag"))
    kids = nodes.groupBy("page_id", "parent").agg(F.count(F.lit(1)).alias("n_kids"))
    x = nodes.where("kind <> 'e'").join(up, ["page_id", "parent"], "left").join(kids, ["page_id", "parent"], "left")
    x = x.withColumn("median_px", F.percentile("font_px", F.lit(0.5)).over(by_page)).withColumn("page_color", F.mode("color").over(by_page))
    x = x.join(headings.select("page_id", "raw_start", F.lit(1).alias("label")).distinct(), ["page_id", "raw_start"], "left")
    flag = lambda c: c.cast("double")
    up_in = lambda *t: flag(F.coalesce(F.col("up_tag").isin(*t), F.lit(False)))
    return x.select(
        "page_id", "pre", F.coalesce("label", F.lit(0)).alias("label"), F.col("depth").cast("double"), F.col("sib_ord").cast("double"), F.coalesce("n_kids", F.lit(0)).cast("double").alias("n_kids"),
        F.length("text").cast("double").alias("text_len"), F.col("font_px").cast("double"), F.round(F.col("font_px") / F.col("median_px"), 4).cast("double").alias("px_ratio"), F.col("font_weight").cast("double"),
        flag(F.col("font_style") == "italic").alias("italic"), flag(F.col("decoration") != "none").alias("decorated"), flag(F.col("color") != F.col("page_color")).alias("color_odd"), flag(F.col("sib_ord") == 0).alias("first_child"),
        flag(F.col("text").rlike(r"[.!?]$")).alias("ends_punct"), up_in("h1", "h2", "h3", "h4", "h5", "h6").alias("is_h"), up_in("dt").alias("is_dt"), up_in("b", "strong").alias("is_b"), up_in("a").alias("is_a"), up_in("li").alias("is_li"),
        up_in("td", "th").alias("is_td"), up_in("p").alias("is_p"), flag(F.col("kind") == "i").alias("is_img"),
    )


def balanced_sample(rows: DataFrame, seed: int = 0, most: int = TRAIN_ROWS) -> DataFrame:
    """About as many positives as negatives, at most about ``most`` of each: those under a threshold on a hash of their ids, so no task has to order them."""
    n, others = rows.agg(F.count_if(F.expr("label = 1")), F.count_if(F.expr("label = 0"))).first()
    fine = 1 << 30
    under = lambda wanted, there: F.pmod(F.xxhash64("page_id", "pre", F.lit(seed)), F.lit(fine)) < int(min(1.0, wanted / there if there else 1.0) * fine)
    return rows.where(F.when(F.col("label") == 1, under(most, n)).otherwise(under(min(n, most), others)))


@dataclass
class Node:
    counts: tuple[float, float]
    feature: str | None = None
    cut: float = 0.0
    low: Node | None = None
    high: Node | None = None

    @property
    def label(self) -> int:
        return int(self.counts[1] > self.counts[0])


@dataclass
class Tree:
    root: Node
    cuts: dict[str, list[float]] = field(default_factory=dict)

    def predict(self) -> Column:
        def walk(n: Node) -> Column:
            if n.feature is None:
                return F.lit(n.label)
            return F.when(F.col(n.feature) <= n.cut, walk(n.low)).otherwise(walk(n.high))

        return walk(self.root)

    def labels(self, x: np.ndarray, features: tuple[str, ...]) -> np.ndarray:
        """The same on rows of numbers."""
        out = np.zeros(len(x), bool)
        todo = [(self.root, np.arange(len(x)))]
        while todo:
            n, own = todo.pop()
            if n.feature is None:
                out[own] = bool(n.label)
                continue
            low = x[own, features.index(n.feature)] <= n.cut
            todo += [(n.low, own[low]), (n.high, own[~low])]
        return out


def _entropy(a: float, b: float) -> float:
    n = a + b
    return -sum(x / n * math.log2(x / n) for x in (a, b) if x > 0) if n else 0.0


def _pessimistic(n: float, errors: float, z: float = 0.6745) -> float:
    """Upper bound of the number of errors at confidence 0.25."""
    if n == 0:
        return 0.0
    f = errors / n
    return n * (f + z * z / (2 * n) + z * math.sqrt(f / n - f * f / n + z * z / (4 * n * n))) / (1 + z * z / n)


def _prune(n: Node) -> float:
    own = _pessimistic(sum(n.counts), min(n.counts))
    if n.feature is None:
        return own
    below = _prune(n.low) + _prune(n.high)
    if own <= below + 0.1:
        n.feature = n.low = n.high = None
        return own
    return below


def _split(counts: tuple[float, float], lows: list[list[list[float]]], least: int) -> tuple[int, int] | None:
    """Feature and cut that part a node best; ``lows``: for each feature and cut the counts up to it."""
    total, base = sum(counts), _entropy(*counts)
    options = []
    for k, own in enumerate(lows):
        for j, (low0, low1) in enumerate(own):
            nl, nh = low0 + low1, total - low0 - low1
            if min(nl, nh) < least:
                continue
            gain = base - nl / total * _entropy(low0, low1) - nh / total * _entropy(counts[0] - low0, counts[1] - low1)
            if gain > 1e-9:
                options.append((gain, gain / _entropy(nl, nh), -k, -j))
    if not options:
        return None
    mean = sum(o[0] for o in options) / len(options)
    _, _, k, j = max((o for o in options if o[0] >= mean - 1e-12), key=lambda o: o[1:4])
    return -k, -j


def grow(x: np.ndarray, y: np.ndarray, features: tuple[str, ...] = FEATURES, depth: int = 8, bins: int = BINS, least: int = 2) -> Tree:
    """A tree on rows of numbers, split at quantiles."""
    cuts = {f: sorted(set(np.quantile(x[:, k], np.arange(1, bins) / bins, method="lower").tolist())) if len(x) else [] for k, f in enumerate(features)}
    binned = np.stack([np.searchsorted(cuts[f], x[:, k], "left") for k, f in enumerate(features)], axis=1) if len(x) else np.zeros((0, len(features)), int)
    root = Node((int((y == 0).sum()), int((y == 1).sum())))
    todo = [(root, np.arange(len(y)), depth)]
    while todo:
        n, own, left = todo.pop()
        if not left or min(n.counts) == 0 or sum(n.counts) < 2 * least:
            continue
        lows = [np.cumsum(np.bincount(2 * binned[own, k] + y[own], minlength=2 * (len(cuts[f]) + 1)).reshape(-1, 2), axis=0)[:-1].tolist() for k, f in enumerate(features)]
        best = _split(n.counts, lows, least)
        if best is None:
            continue
        k, j = best
        low = tuple(lows[k][j])
        n.feature, n.cut = features[k], cuts[features[k]][j]
        n.low, n.high = Node(low), Node((n.counts[0] - low[0], n.counts[1] - low[1]))
        below = binned[own, k] <= j
        todo += [(n.low, own[below], left - 1), (n.high, own[~below], left - 1)]
    _prune(root)
    return Tree(root, cuts)


def _cuts(values: DataFrame, total: float, weight: float, bins: int) -> dict[int, list[float]]:
    """Weighted quantiles of each feature; ``values``: k, v, c0, c1, of which only those at a quantile reach the driver."""
    upto = Window.partitionBy("k").orderBy("v").rowsBetween(Window.unboundedPreceding, 0)
    reached = lambda n0, n1: F.least(F.lit(bins - 1), F.floor((n0 * weight + n1) * bins / total + 1e-9))
    sums = values.withColumn("s0", F.sum("c0").over(upto)).withColumn("s1", F.sum("c1").over(upto))
    at = sums.where((reached(F.col("s0"), F.col("s1")) > reached(F.col("s0") - F.col("c0"), F.col("s1") - F.col("c1"))) & ~F.isnan("v"))
    out: dict[int, list[float]] = {}
    for r in at.select("k", "v").collect():
        out.setdefault(r.k, []).append(r.v)
    return out


def fit_all(rows: DataFrame, features: tuple[str, ...] = FEATURES, depth: int = 8, bins: int = BINS, least: int = 2) -> Tree:
    """A tree on every row: none is drawn, the negatives together weigh as much as the positives (one each if there are fewer).

    It grows level by level; only counts by open node, feature and bin reach the driver.
    """
    n0, n1 = rows.agg(F.count_if(F.expr("label = 0")), F.count_if(F.expr("label = 1"))).first()
    weight = np.array([min(1.0, n1 / n0) if n0 else 1.0, 1.0])
    root = Node((float(n0 * weight[0]), float(n1)))
    if min(root.counts) == 0:
        return Tree(root)
    counts = [F.count_if(F.expr(f"label = {y}")).alias(f"c{y}") for y in (0, 1)]
    known = [F.coalesce(F.col(f), F.lit(float("nan"))) for f in features]  # unknown values lie above all cuts, as in ``predict``
    found = _cuts(rows.select("label", F.posexplode(F.array(*known)).alias("k", "v")).groupBy("k", "v").agg(*counts), sum(root.counts), float(weight[0]), bins)
    cuts = {f: sorted(found.get(k, [])) for k, f in enumerate(features)}
    codes = [f"b{k}" for k in range(len(features))]
    binned = [functools.reduce(Column.__add__, [(c > F.lit(v)).cast("int") for v in cuts[f]], F.lit(0)).alias(b) for c, f, b in zip(known, features, codes)]
    cells = keep(rows.select("label", *binned).groupBy(*codes).agg(*counts), "tree-cells")
    level = [root]
    for _ in range(depth):
        level = [n for n in level if min(n.counts) > 0 and sum(n.counts) >= 2 * least]
        if not level:
            break
        place = {id(n): i for i, n in enumerate(level)}

        def walk(n: Node) -> Column:
            if n.feature is None:
                return F.lit(place.get(id(n))).cast("int")
            return F.when(F.col(codes[features.index(n.feature)]) <= cuts[n.feature].index(n.cut), walk(n.low)).otherwise(walk(n.high))

        own = cells.withColumn("at", walk(root)).where("at is not null").select("at", "c0", "c1", F.posexplode(F.array(*codes)).alias("k", "bin"))
        tables = np.zeros((len(level), len(features), bins, 2), np.int64)
        for r in own.groupBy("at", "k", "bin").agg(F.sum("c0").alias("c0"), F.sum("c1").alias("c1")).collect():  # bounded by the tree
            tables[r.at, r.k, r.bin] = r.c0, r.c1
        below: list[Node] = []
        for n, t in zip(level, np.cumsum(tables, axis=2)):
            best = _split(n.counts, [(t[k, : len(cuts[f])] * weight).tolist() for k, f in enumerate(features)], least)
            if best is None:
                continue
            k, j = best
            n.feature, n.cut = features[k], cuts[features[k]][j]
            n.low, n.high = (Node(tuple((c * weight).tolist())) for c in (t[k, j], t[k, -1] - t[k, j]))
            below += [n.low, n.high]
        level = below
    _prune(root)
    return Tree(root, cuts)


def _arrays(rows: DataFrame, features: tuple[str, ...]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Numbers, labels and folds (a hash of the node) of a bounded sample, in the order of its ids."""
    got = rows.select("page_id", "pre", "label", F.xxhash64("page_id", "pre").alias("hash"), *features).orderBy("page_id", "pre").toPandas()
    return got[list(features)].to_numpy(float), got["label"].to_numpy(int), got["hash"].to_numpy(np.int64)


def fit(rows: DataFrame, features: tuple[str, ...] = FEATURES, depth: int = 8, bins: int = BINS, least: int = 2) -> Tree:
    """A tree on a balanced sample (see ``balanced_sample``)."""
    x, y, _ = _arrays(rows, features)
    return grow(x, y, features, depth, bins, least)


def mllib_predictions(train: DataFrame, test: DataFrame, features: tuple[str, ...] = FEATURES, depth: int = 8) -> DataFrame:
    """The same task with Spark ML's decision tree."""
    from pyspark.ml.classification import DecisionTreeClassifier
    from pyspark.ml.feature import VectorAssembler

    v = VectorAssembler(inputCols=list(features), outputCol="__v")
    m = DecisionTreeClassifier(featuresCol="__v", labelCol="label", maxDepth=depth, maxBins=32, minInstancesPerNode=2, predictionCol="said").fit(v.transform(train))
    return m.transform(v.transform(test)).select(*test.columns, F.col("said").cast("int").alias("said"))


def prf(predicted: DataFrame) -> DataFrame:
    """p, r, f of ``said`` against ``label``, pooled over nodes."""
    a = predicted.agg(F.count_if(F.expr("said = 1 and label = 1")).alias("c"), F.count_if(F.expr("said = 1")).alias("s"), F.count_if(F.expr("label = 1")).alias("t"))
    p, r = F.try_divide("c", "s"), F.try_divide("c", "t")
    return a.select(F.round(p, 6).alias("p"), F.round(r, 6).alias("r"), F.round(F.try_divide(2 * p * r, p + r), 6).alias("f"))


def cross_validate(rows: DataFrame, k: int = 10, features: tuple[str, ...] = FEATURES, depth: int = 6) -> DataFrame:
    """fold, p, r, f of k folds of a balanced sample, by a hash of the node."""
    x, y, h = _arrays(rows, features)
    fold, out = h % k, []
    for i in range(k):
        tree, mine = grow(x[fold != i], y[fold != i], features, depth), fold == i
        said = tree.labels(x[mine], features)
        c, s, t = int((said & (y[mine] == 1)).sum()), int(said.sum()), int((y[mine] == 1).sum())
        p, r = (c / s if s else None), (c / t if t else None)
        rounded = lambda v: None if v is None else round(v, 6)
        out.append((i, rounded(p), rounded(r), rounded(2 * p * r / (p + r)) if p and r else None))
    return rows.sparkSession.createDataFrame(out, "fold int, p double, r double, f double")


def best_of(train: DataFrame, test: DataFrame, attempts: int = 10, depth: int = 6) -> DataFrame:
    """attempt, p, r, f on the test nodes for several balanced samples, best first; all are scored in one pass."""
    trees = [fit(balanced_sample(train, seed), depth=depth) for seed in range(attempts)]
    said = test.select("label", F.posexplode(F.array(*[t.predict() for t in trees])).alias("attempt", "said"))
    a = said.groupBy("attempt").agg(F.count_if(F.expr("said = 1 and label = 1")).alias("c"), F.count_if(F.expr("said = 1")).alias("s"), F.count_if(F.expr("label = 1")).alias("t"))
    p, r = F.try_divide("c", "s"), F.try_divide("c", "t")
    return a.select("attempt", F.round(p, 6).alias("p"), F.round(r, 6).alias("r"), F.round(F.try_divide(2 * p * r, p + r), 6).alias("f")).orderBy(F.desc("f"), "attempt")
