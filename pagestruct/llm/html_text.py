"""Main text of pages by consensus paths of their hosts.

Each page's containers are scored by the text they hold outside links and outside
menus, notices and the like; the best container's generalised tag-class path (numbers
dropped) is the page's vote. Votes are summed per host and path in Spark. The winners,
one short row per host, go to the pages by broadcast while their measured size is
within ``BROADCAST_BYTES``, so html is read from the scan and never shuffled; beyond it
the pages are dealt by host, a host with many pages over as many salts as it has lots of
``SALT_PAGES`` pages. Every page is extracted again from the container at the winning path; a page without such a path, with no text at it, or with it only inside its own
article uses its own best container. Text in parts named like noise is left out unless
such a part wraps an article, the main part or nearly all prose of the page.

Defined cases: null and empty html give an empty text; pages without a host vote under
the empty host; ties between paths go to the shorter, then the smaller path; repeated
rows give equal texts; very long pages are read whole and their whole prose counts as
votes; only the three named columns are read, so others may have any name; an empty
table gives an empty result.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..markup.tree import Tree, parse
from ._common import materialise

#: Most bytes of hosts and winning paths that are broadcast, and pages of a host in one lot beyond that (parameters).
BROADCAST_BYTES = 32 << 20
SALT_PAGES = 50_000
#: Tenths of the prose of a page over which a part with a name of noise is a wrapper (fixed value).
WRAPS = 9
CONTAINERS = frozenset("article main section div td body center blockquote".split())
BLOCKS = frozenset(
    "address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form "
    "h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split()
)
SKIPPED = frozenset("nav header footer aside form script style noscript template iframe button select textarea svg object embed dialog menu head title".split())
_NOISE = re.compile(
    r"(?:^|[\s_-])(?:ads?|advert\w*|sponsor\w*|promo\w*|banner|cookie\w*|consent|notice|gdpr|comments?|respond|disqus|reply|replies|sidebar|side|share|sharing|social|related|recommend\w*|newsletter|subscribe|popup|modal|menu|nav\w*|breadcrumbs?|pagination|pager|toolbar|footer|header|masthead|widget|login|signup|search)(?=$|[\s_-])",
    re.I,
)
_NOISE_ROLES = frozenset(("navigation", "banner", "contentinfo", "complementary", "search", "form", "dialog", "alert", "menu"))
_NUMBER = re.compile(r"\d+")


def _named_noise(tree: Tree, i: int) -> bool:
    """Noise by tag form, class or id alone: may also be what a whole page is wrapped in."""
    a = tree.attrs[i]
    return tree.tag[i] == "form" or bool(a) and tree.tag[i] not in ("body", "html", "article", "main") and any(v and _NOISE.search(v) for v in (a.get("class"), a.get("id")))


def _sure_noise(tree: Tree, i: int) -> bool:
    if tree.tag[i] in SKIPPED and tree.tag[i] != "form":
        return True
    a = tree.attrs[i]
    return bool(a) and ("hidden" in a or a.get("role", "") in _NOISE_ROLES or a.get("aria-hidden") == "true")


def _noise(tree: Tree) -> list[bool]:
    """Which nodes are noise. A name alone does not make noise of a wrapper: what holds an article, the main part or nearly all prose of the page."""
    n = len(tree.tag)
    sure = [_sure_noise(tree, i) for i in range(n)]
    named = [not sure[i] and tree.text[i] is None and _named_noise(tree, i) for i in range(n)]
    if not any(named):
        return sure
    prose, holds = [0] * n, [False] * n
    out = [False] * n  # inside links or sure noise
    for i in range(1, n):
        p = tree.parent[i]
        out[i] = out[p] or sure[i] or tree.tag[i] == "a"
        if tree.text[i] is not None and not out[i]:
            prose[i] = len(tree.text[i].strip())  # type: ignore[union-attr]
        holds[i] = tree.tag[i] in ("article", "main")
    for i in range(n - 1, 0, -1):
        p = tree.parent[i]
        prose[p] += prose[i]
        holds[p] = holds[p] or holds[i] and not sure[i]
    return [s or m and not (h or 10 * x > WRAPS * prose[0]) for s, m, h, x in zip(sure, named, holds, prose)]


def general_path(tree: Tree, i: int) -> str:
    """Tags with their classes from the root to a node; digits are dropped, so templates with counters agree."""
    parts = []
    for k in tree.path(i):
        classes = sorted(_NUMBER.sub("", c) for c in ((tree.attrs[k] or {}).get("class") or "").split())
        parts.append(".".join([tree.tag[k], *dict.fromkeys(c for c in classes if c)]))
    return "/".join(parts)


def best_container(tree: Tree, noise: list[bool]) -> tuple[int, float]:
    """The container with the most prose: text outside links, less link text.

    A search down to the nearest container, each one above it at a discount, finds where
    the prose lies. From there the outermost article or main part around it is taken; without one, of
    the containers around it the one with the greatest sum at no discount, so that
    prose beside an inner container is kept however long that one is.
    """
    n = len(tree.tag)
    score, net = [0.0] * n, [0] * n
    linked, drop = [False] * n, [False] * n
    for i in range(n):
        p = tree.parent[i]
        if p >= 0:
            drop[i] = drop[p] or noise[i]
            linked[i] = linked[p] or tree.tag[i] == "a"
        text = tree.text[i]
        if text is not None and not drop[i]:
            size = len(text.strip())
            score[i] = net[i] = -size if linked[i] else size
    for i in range(n - 1, 0, -1):
        p = tree.parent[i]
        score[p] += 0.9 * score[i] if tree.tag[i] in CONTAINERS else score[i]
        net[p] += net[i]
    best = max((i for i in range(n) if tree.tag[i] in CONTAINERS and not drop[i]), key=lambda i: (score[i], -i), default=0)
    around = [k for k in tree.path(best) if tree.tag[k] in CONTAINERS]
    whole = next((k for k in around if tree.tag[k] in ("article", "main")), None)
    if whole is None:
        whole = max(reversed(around), key=lambda k: net[k], default=best)
    return whole, max(0.0, net[whole])


def at_path(tree: Tree, path: str) -> list[int]:
    """Outermost nodes with this generalised path, in page order."""
    depth, out, i = path.count("/"), [], 0
    while i < len(tree.tag):
        if tree.depth[i] == depth and tree.text[i] is None and tree.tag[i] == path.rsplit("/", 1)[-1].split(".")[0] and general_path(tree, i) == path:
            out.append(i)
            i = tree.last[i] + 1
        else:
            i += 1
    return out


def block_text(tree: Tree, root: int, noise: list[bool]) -> str:
    """Blocks of a subtree joined by newlines, white space inside each made one space; noise left out."""
    blocks: list[str] = []
    parts: list[str] = []
    stack: list[int] = []

    def flush() -> None:
        if parts:
            s = " ".join("".join(parts).split())
            if s:
                blocks.append(s)
            parts.clear()

    i, end = root, tree.last[root]
    while i <= end:
        while stack and i > tree.last[stack[-1]]:
            if tree.tag[stack.pop()] in BLOCKS:
                flush()
        if i != root and tree.text[i] is None and noise[i]:
            if tree.tag[i] in BLOCKS:
                flush()
            i = tree.last[i] + 1
            continue
        text = tree.text[i]
        if text is not None:
            parts.append(text)
        else:
            if tree.tag[i] in BLOCKS:
                flush()
            elif tree.tag[i] == "br":
                parts.append(" ")
            stack.append(i)
        i += 1
    flush()
    return "\n".join(blocks)


def extract(html: str | None, path: str | None) -> str:
    tree = parse(html)
    noise = _noise(tree)
    own = best_container(tree, noise)[0]
    found = at_path(tree, path) if path else []
    # a path inside the page's own article would cut it
    if found and not (tree.tag[own] in ("article", "main") and own < found[0] <= tree.last[own]):
        text = "\n".join(t for t in (block_text(tree, i, noise) for i in found) if t)
        if text:
            return text
    return block_text(tree, own, noise)


def with_host(pages: DataFrame, url: str) -> DataFrame:
    return pages.withColumn("__host", F.lower(F.coalesce(F.regexp_extract(F.col(url), r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]*)", 1), F.lit(""))))


def host_paths(pages: DataFrame, url: str = "url", html: str = "html") -> DataFrame:
    """host, path, pages: the path with the greatest sum of page scores on each host, and how many pages voted there."""
    source = with_host(pages.select(F.col(url).cast("string").alias("url"), F.col(html).cast("string").alias("html")), "url").select("__host", "html")

    def vote(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            paths, weights = [], []
            for h in batch.column(1):
                tree = parse(h.as_py())
                i, s = best_container(tree, _noise(tree))
                paths.append(general_path(tree, i))
                weights.append(int(s))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(paths, pa.string()), pa.array(weights, pa.int64())], ["host", "path", "votes"])

    votes = source.mapInArrow(vote, "host string, path string, votes long").where("votes > 0").groupBy("host", "path").agg(F.sum("votes").alias("votes"), F.count(F.lit(1)).alias("pages"))
    best = F.min(F.struct((-F.col("votes")).alias("v"), F.length("path").alias("n"), F.col("path")))
    return votes.groupBy("host").agg(best.alias("best"), F.sum("pages").alias("pages")).select("host", F.col("best")["path"].alias("path"), "pages")


def with_paths(pages: DataFrame, paths: DataFrame) -> DataFrame:
    """``pages`` (with __host) and the winning path of their host as __path."""
    paths = paths.select(F.col("host").alias("__host"), F.col("path").alias("__path"), "pages")
    size = paths.agg(F.sum(F.octet_length("__host") + F.octet_length("__path") + 16)).first()[0] or 0
    if size <= BROADCAST_BYTES:
        return pages.join(F.broadcast(paths.drop("pages")), "__host", "left")
    salts = F.ceil(F.col("pages") / SALT_PAGES).cast("int")
    # at most one host for each SALT_PAGES pages
    large = paths.where(F.col("pages") > SALT_PAGES).select("__host", salts.alias("__salts"))
    dealt = pages.join(F.broadcast(large), "__host", "left").withColumn("__salt", F.pmod(F.xxhash64("page_id", "url"), F.coalesce("__salts", F.lit(1))).cast("int"))
    copies = paths.select("__host", "__path", F.explode(F.sequence(F.lit(0), salts - 1)).alias("__salt"))
    return dealt.join(copies, ["__host", "__salt"], "left")


def main_text(pages: DataFrame, page_id: str = "page_id", url: str = "url", html: str = "html") -> DataFrame:
    """page_id, url, text, n_chars of every page."""
    source = pages.select(F.col(page_id).alias("page_id"), F.col(url).cast("string").alias("url"), F.col(html).cast("string").alias("html"))
    paths = materialise(host_paths(source), "host-paths")
    joined = with_paths(with_host(source, "url"), paths).select("page_id", "url", "html", "__path")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [extract(h.as_py(), p.as_py()) for h, p in zip(batch.column(2), batch.column(3))]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], ["page_id", "url", "text", "n_chars"])

    schema = T.StructType([source.schema["page_id"], source.schema["url"], T.StructField("text", T.StringType()), T.StructField("n_chars", T.LongType())])
    return joined.mapInArrow(run, schema)
