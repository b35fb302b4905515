"""Spark side of the method: shuffle-free page-local passes, and a relational twin.

Pages are independent, so every pass is one ``mapInArrow`` between scan and sink: a
page is one row, its tree never leaves the task, and no exchange is needed.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator, Sequence
from decimal import Decimal
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from . import schema as S
from .kernel import Block, StyleList, Verdict, rank_lists, segment, style_lists, text_range
from .markup.tree import Tree, parse
from .params import DEFAULT, Params
from .prep import Page, prepare
from .style.cascade import resolve

Row = tuple
BATCH_ROWS = 2048


def page_pass(pages: DataFrame, fn: Callable[[object, str | None], Iterable[Row]], ddl: str, page_id: str = "page_id", html: str = "html") -> DataFrame:
    """One pass over pages: ``fn(page_id, html)`` gives rows of ``ddl``. Reads two columns; output is batched."""
    schema = T._parse_datatype_string(ddl)
    source = pages.select(F.col(page_id).alias("page_id"), F.col(html).alias("html"))
    arrow = to_arrow_schema(schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out: list[Row] = []

        def flush() -> pa.RecordBatch:
            cols = list(zip(*out))
            batch = pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(cols, arrow)], schema=arrow)
            out.clear()
            return batch

        for batch in batches:
            for i, h in zip(batch.column(0), batch.column(1)):
                out.extend(fn(i.as_py(), h.as_py()))
                if len(out) >= BATCH_ROWS:
                    yield flush()
        if out:
            yield flush()

    return source.mapInArrow(run, schema)


@lru_cache(1024)
def _px(x: float) -> Decimal:
    return Decimal(f"{x:.3f}")


def node_rows(page_id: object, page: Page, columns: Sequence[str]) -> Iterator[Row]:
    n = len(page.kind)
    of = {
        "page_id": lambda: [page_id] * n, "pre": lambda: range(n), "last_desc": lambda: page.last, "depth": lambda: page.depth, "parent": lambda: page.parent, "sib_ord": lambda: page.sib,
        "kind": lambda: page.kind, "tag": lambda: page.tag, "tag_path": lambda: page.path, "text": lambda: page.content, "img_h": lambda: page.height,
        "font_px": lambda: [_px(st.font_px) for st in page.style], "font_weight": lambda: [st.font_weight for st in page.style], "font_style": lambda: [st.font_style for st in page.style],
        "decoration": lambda: [st.decoration for st in page.style], "color": lambda: [st.color for st in page.style], "raw_start": lambda: page.start, "raw_end": lambda: page.stop,
        "anc": lambda: [page.ancestors(i) for i in range(n)],
    }
    return zip(*[of[c]() for c in columns])


def parse_pages(pages: DataFrame, params: Params = DEFAULT, columns: Sequence[str] | None = None) -> DataFrame:
    """Node rows of every page after cleaning; ``columns`` names those to be made."""
    fields = {f.split()[0]: f for f in S.NODES.split(", ")}
    names = list(columns or fields)
    return page_pass(pages, lambda i, h: node_rows(i, prepare(h, params), names), ", ".join(fields[c] for c in names))


class Shared:
    """One page for many parameter sets: each step is done once for those that do not differ in it."""

    def __init__(self, html: str | None):
        self.html = html
        self.trees: dict[tuple, tuple[Tree, tuple]] = {}
        self.pages: dict[tuple, Page] = {}
        self.lists: dict[tuple, list[StyleList]] = {}
        self.cuts: dict[tuple, tuple[list[Block], list[Verdict]]] = {}

    def tree(self, params: Params) -> tuple[tuple, Tree, tuple]:
        """Key, tree and computed styles. Without formatting left open both recovery modes give one tree."""
        key, plain = ((mode, params.max_nodes, params.bare_refs) for mode in (params.recovery, "close_inline"))
        if plain in self.trees and not self.trees[plain][0].left_open:
            key = plain
        if key not in self.trees:
            tree = parse(self.html, *key)
            self.trees[key] = (tree, resolve(tree))
        return key, *self.trees[key]

    def page(self, params: Params) -> Page:
        """A page whose default cleaning melts nothing is the same under every way to melt less."""
        of, tree, styles = self.tree(params)
        whole = (of, params.selector, True, True, params.adjacency, False)
        key = (of, params.selector, params.melt, params.propagate, params.adjacency, params.inline_only)
        if key != whole and whole in self.pages and not self.pages[whole].n_breaking:
            key = whole
        if key not in self.pages:
            self.pages[key] = prepare(None, params, tree, styles)
        return self.pages[key]

    def ranked(self, page: Page, params: Params) -> list[StyleList]:
        key = (id(page), params.style_use, params.style_tolerance, params.rank_by)
        if key not in self.lists:
            self.lists[key] = rank_lists(page, style_lists(page, params), params.rank_by)
        return self.lists[key]

    def blocks(self, params: Params) -> tuple[Page, list[Block]]:
        """Page and blocks; other conditions cut anew only where they decide a list or a member otherwise."""
        page = self.page(params)
        ranked = self.ranked(page, params)
        key = (id(page), params.style_use, params.style_tolerance, params.rank_by, params.theta, params.t, params.rescan)
        if key not in self.cuts:
            self.cuts[key] = segment(page, params.but(off=DEFAULT.off, member_conds=DEFAULT.member_conds), ranked)
        blocks, verdicts = self.cuts[key]
        dropped = params.member_conds ^ DEFAULT.member_conds

        def alike(v: Verdict) -> bool:
            if v.accepted:
                return not any(v.shares[k - 1] for k in dropped)
            # what else is wrong with a lone candidate is not known
            return v.size > 1 and any(s > th for k, (s, th) in enumerate(zip(v.shares, params.theta), 1) if k not in params.off) or 3 not in params.off and v.size == 1

        if not all(map(alike, verdicts)):
            blocks = segment(page, params, ranked)[0]
        return page, blocks


def spread(pages: DataFrame) -> DataFrame:
    """Pages dealt out evenly before a pass: rendered markup packs so well that a whole set lies in one file or partition."""
    spark = pages.sparkSession
    return pages.repartition(max(8 * spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions"))), "page_id")


def page_facts(pages: DataFrame, params: Params = DEFAULT) -> DataFrame:
    """One row per page: title, raw string and counts of the cleaning steps."""

    def fn(i: object, h: str | None) -> list[Row]:
        p = prepare(h, params)
        return [(i, p.title, p.raw, len(p.kind), max(p.depth, default=0), p.kind.count("t"), p.kind.count("i"), p.n_blank, p.n_breaking_struct, p.n_breaking, p.n_melted, p.truncated)]

    return page_pass(pages, fn, S.PAGE_FACTS)


def ranked_lists(pages: DataFrame, params: Params = DEFAULT) -> DataFrame:
    """Candidate-heading lists in rank order."""

    def fn(i: object, h: str | None) -> Iterator[Row]:
        p = prepare(h, params)
        for x in rank_lists(p, style_lists(p, params), params.rank_by):
            st = p.style[x.members[0]]
            yield (i, x.rank, len(x.members), x.front_depth, x.members, x.fronts, _px(st.font_px), st.font_weight, p.kind[x.members[0]])

    return page_pass(pages, fn, S.LISTS)


def list_verdicts(pages: DataFrame, params: Params = DEFAULT) -> DataFrame:
    """Shares of the five conditions and the verdict for every list."""

    def fn(i: object, h: str | None) -> Iterator[Row]:
        for v in segment(prepare(h, params), params)[1]:
            yield (i, v.rank, v.size, *v.shares, v.accepted, v.members, v.ends)

    return page_pass(pages, fn, S.VERDICTS)


def block_rows(page_id: object, page: Page, blocks: list[Block]) -> Iterator[Row]:
    """Blocks numbered in document order, outer before inner; the page itself is block 0 with the title as heading."""
    order = sorted(range(len(blocks)), key=lambda k: (blocks[k].s, -blocks[k].e, blocks[k].level))
    new = {k: n for n, k in enumerate(order)}
    for k in order:
        b = blocks[k]
        span = text_range(page, b.s, b.e)
        path, up = [], k
        while up >= 0:
            path.append(new[up])
            up = blocks[up].parent
        heading = page.title if b.heading < 0 else page.content[b.heading]
        head = [] if b.heading < 0 else [{"s": page.start[b.heading], "e": page.stop[b.heading]}]
        yield (page_id, new[k], new.get(b.parent, -1), b.level, b.depth, heading, head, [{"s": span[0], "e": span[1]}] if span else [], span[1] - span[0] if span else 0, path[::-1])


def extract_structure(pages: DataFrame, params: Params = DEFAULT, engine: str = "fused") -> DataFrame:
    """The block table of every page. ``engine``: fused (one pass) or relational (windows over node rows)."""
    if engine == "relational":
        from .relational import blocks_relational

        return blocks_relational(pages, params)
    if engine != "fused":
        raise ValueError(f"unknown engine {engine!r}")

    def fn(i: object, h: str | None) -> Iterator[Row]:
        p = prepare(h, params)
        return block_rows(i, p, segment(p, params)[0])

    return page_pass(pages, fn, S.BLOCKS)


def variant_blocks(pages: DataFrame, variants: dict[str, Params]) -> DataFrame:
    """variant, page_id, level, heading, parent (heading text) of every block under each of several parameter sets, in one pass.

    Variants share what their parameters leave alike: tree, styles, cleaned page and ranked lists.
    """

    def fn(i: object, h: str | None) -> Iterator[Row]:
        shared = Shared(h)
        for name, params in variants.items():
            p, blocks = shared.blocks(params)
            text = [p.title if b.heading < 0 else p.content[b.heading] for b in blocks]
            for b, t in zip(blocks, text):
                yield (name, i, b.level, t, text[b.parent] if b.parent >= 0 else None)

    return page_pass(pages, fn, "variant string, page_id long, level int, heading string, parent string")


def outline_json(blocks: DataFrame) -> DataFrame:
    """page_id, outline: headings in document order with their depth, as JSON."""
    item = F.struct("block_id", F.col("logical_depth").alias("depth"), F.col("heading_text").alias("heading"))
    return blocks.groupBy("page_id").agg(F.sort_array(F.collect_list(item)).alias("o")).select("page_id", F.to_json(F.transform("o", lambda x: F.struct(x["depth"].alias("depth"), x["heading"].alias("heading")))).alias("outline"))


def style_lists_relational(nodes: DataFrame, use: tuple[str, ...] = ("tag_path", "css", "img_height")) -> DataFrame:
    """Style lists, front depth and rank of all pages from node rows: one exchange on page_id.

    Neighbours of a list share their deepest common ancestor, so the lag over the list
    gives the front depth without climbing.
    """
    css = ["font_px", "font_style", "font_weight", "decoration", "color"]
    key = ["kind", *(["tag_path"] if "tag_path" in use else []), *(["depth"] if "path_len" in use else []), *(css if "css" in use else []), *(["img_h"] if "img_height" in use else [])]
    cand = nodes.where("kind <> 'e'").repartition("page_id")
    in_list = Window.partitionBy("page_id", *key).orderBy("pre")
    before = F.lag("anc").over(in_list)
    shared = F.when(before.isNotNull(), F.coalesce(F.nullif(F.array_position(F.zip_with("anc", before, lambda a, b: a.eqNullSafe(b)), F.lit(False)), F.lit(0)) - 1, F.least(F.size("anc"), F.size(before)).cast("long")))
    lists = cand.withColumn("shared", shared).groupBy("page_id", *key).agg(
        F.count(F.lit(1)).cast("int").alias("n"),
        F.coalesce(F.max("shared"), F.lit(0)).cast("int").alias("front_depth"),
        F.sort_array(F.collect_list("pre")).alias("members"),
        *([] if "css" in use else [F.min_by("font_px", "pre").alias("font_px"), F.min_by("font_weight", "pre").alias("font_weight")]),
    )
    rank = F.row_number().over(Window.partitionBy("page_id").orderBy("front_depth", F.desc("font_px"), F.desc("font_weight"), F.element_at("members", 1)))
    return lists.select("page_id", rank.alias("list_rank"), "n", "front_depth", "members", "font_px", "font_weight", "kind")
