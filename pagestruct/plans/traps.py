"""Pages on which one part of the method decides the outcome, with the blocks to expect with and without it.

A page per region, a section per nation. Each trap gives the markup of a section (in SQL
over ``name`` and ``i``, the section's number), what stands before the sections, and the
blocks expected under the default and under the variant, also in SQL over the sections.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..extract import variant_blocks
from ..params import DEFAULT, VARIANTS
from ..render import _agg, _page, _run, duckdb_sql

SECTIONS = "SELECT n.n_name AS name, r.r_name AS title, cast(n.n_regionkey AS bigint) AS page_id, row_number() OVER (PARTITION BY n.n_regionkey ORDER BY n.n_nationkey) - 1 AS i FROM {nation} n JOIN {region} r ON r.r_regionkey = n.n_regionkey"

Expected = tuple[tuple[int, str, str], ...]  # level, heading, parent of the blocks of one section


@dataclass(frozen=True)
class Trap:
    section: str
    default: Expected
    variant: Expected
    lead: str = "''"  # of the article
    beside: str = ""  # of the body, before the article
    once: Expected = ()  # blocks of a page outside its sections, under the default
    once_variant: Expected = ()


NATION = (1, "name", "title")
_words = lambda k: f"'<p>here are some more words that tell of {k} and go on</p>'"
_part = lambda tag, k, body: f"'<{tag}>part {k} of ', name, '</{tag}>', {body}"
_under = lambda *ks: tuple((2, f"concat('part {k} of ', name)", "name") for k in ks)
_h2 = "'<h2>', name, '</h2>'"

TRAPS: dict[str, Trap] = {
    # fragments of a sentence are headings where they are not melted
    "no_melt": Trap(f"concat({_h2}, '<p>see <a href=x>part a of ', name, '</a> for a good deal more about it</p><p>and <a href=x>part b of ', name, '</a> as well as all that was said before</p>')", (NATION,), (NATION, *_under("a", "b"))),
    # links at the end of a sentence are fragments only because other links of their style are
    "struct_only": Trap(f"concat({_h2}, '<p>a good deal on it is found in <a href=x>part a of ', name, '</a></p><p>and a little more of it in <a href=x>part b of ', name, '</a></p><p>see <a href=x>the map</a> too</p>')", (NATION,), (NATION, *_under("a", "b"))),
    "melt_inline_only": Trap(f"concat({_h2}, '<div>see <section>part a of ', name, '</section> for a good deal more about it</div><div>and <section>part b of ', name, '</section> as well as all that was said before</div>')", (NATION,), (NATION, *_under("a", "b"))),
    # paths alone tell terms from descriptions, sizes alone tell divisions apart, heights alone tell images apart
    "no_tag_path": Trap("concat('<dl><dt>', name, '</dt><dd>some words on it</dd><dd>and a few others</dd></dl>')", (NATION,), ()),
    "no_css": Trap("concat('<div style=\"font-size:20px\">', name, '</div><div>some words on it</div>')", (NATION,), ()),
    "no_img_height": Trap(
        "concat('<img src=\"/n/', name, '.png\" height=\"40\"><p>some words</p><img src=\"/a/', name, '.png\" height=\"24\"><p>other words</p><img src=\"/b/', name, '.png\" height=\"24\"><p>the last words</p>')",
        ((1, "concat('/n/', name, '.png')", "title"), *[(2, f"concat('/{k}/', name, '.png')", "concat('/n/', name, '.png')") for k in "ab"]),
        tuple((1, f"concat('/{k}/', name, '.png')", "title") for k in "nab"),
    ),
    # the list seen first is the lowest
    "doc_order": Trap(
        f"concat({_h2}, {_part('h4', 'a', _words('a'))}, {_part('h4', 'b', _words('b'))})", (NATION, *_under("a", "b")), tuple((1, h, "title") for _, h, _ in _under("a", "b")),
        lead="'<h4>first note</h4><p>a few words that come first</p><h4>second note</h4><p>and a few that come second</p>'",
        once=((2, "'first note'", "title"), (2, "'second note'", "title")), once_variant=((1, "'first note'", "title"), (1, "'second note'", "title")),
    ),
    # a third of the labels stand in the division of a nation's heading
    "off1": Trap(f"concat('<div>', {_h2}, '<i>part a of ', name, '</i>', {_words('a')}, '</div>', " + ", ".join(f"'<div><i>part {k} of ', name, '</i>', {_words(k)}, '</div>'" for k in "bc") + ")", (NATION,), (NATION, *_under("b", "c"))),
    # a quarter of the labels have nothing below them
    "off2": Trap(f"concat({_h2}, '<h3>part a of ', name, '</h3>', {_part('h3', 'b', _words('b'))}, {_part('h3', 'c', _words('c'))}, {_part('h3', 'd', _words('d'))})", (NATION,), (NATION, *_under("b", "c", "d"))),
    # one label in each section
    "off3": Trap(f"concat({_h2}, {_part('h3', 'a', _words('a'))})", (NATION,), (NATION, *_under("a"))),
    # the same label thrice in each section
    "off4": Trap(f"concat({_h2}, '<h3>a fact</h3>', {_words('a')}, '<h3>a fact</h3>', {_words('b')}, '<h3>a fact</h3>', {_words('c')})", (NATION,), (NATION, *[(2, "'a fact'", "name")] * 3)),
    # labels longer than what they stand above
    "off5": Trap(f"concat({_h2}, " + ", ".join(f"'<h3>a long label for the part {k} of ', name, ' in this book</h3><p>{k} {k}</p>'" for k in "abc") + ")", (NATION,), (NATION, *[(2, f"concat('a long label for the part {k} of ', name, ' in this book')", "name") for k in "abc"])),
    # one label of four is longer than what it stands above
    "filter_all": Trap(f"concat({_h2}, {_part('h3', 'a', _words('a'))}, {_part('h3', 'b', _words('b'))}, {_part('h3', 'c', _words('c'))}, '<h3>part d of ', name, '</h3><p>d</p>')", (NATION, *_under("a", "b", "c", "d")), (NATION, *_under("a", "b", "c"))),
    # headings beside the article
    "full_page": Trap(f"concat({_h2}, {_words('it')})", (NATION,), (NATION,), beside="".join(f"<h4>side {k}</h4><p>words that stand beside the article</p>" for k in "abc"), once_variant=tuple((2, f"'side {k}'", "title") for k in "abc")),
    # bold type left open runs on into the words where it is reopened
    "reopen_inline": Trap("concat('<p><b>', name, '<br><p>some words on it</b></p><p>and a few others</p>')", (NATION,), ()),
    # sizes that differ by less than half a pixel
    "size_tolerance": Trap(
        f"concat(CASE WHEN i % 3 = 0 THEN '<div style=\"font-size:20.4px\">' ELSE '<div style=\"font-size:20px\">' END, name, '</div>', {_words('it')})",
        ((0, "name", "title"),), (NATION,),
    ),
}


def _pages_sql(engine: str, trap: Trap) -> str:
    body = _page("title", f"concat({trap.lead}, {_agg(engine, trap.section, 'i')})")
    if trap.beside:
        body = body.replace("<article>", f"<div>{trap.beside}</div><article>")
    return f"WITH sections AS ({SECTIONS}) SELECT page_id, {body} AS html FROM sections GROUP BY page_id, title"


def _expected_sql(trap: Trap, which: str) -> str:
    own, once = (trap.default, trap.once) if which == "default" else (trap.variant, trap.once_variant)
    parts = [f"SELECT '{which}' AS which, page_id, {level} AS level, {heading} AS heading, {parent} AS parent FROM sections" for level, heading, parent in own if level]
    # two sizes: two of three sections lie inside the one before them
    parts += [
        f"SELECT '{which}', s.page_id, CASE WHEN s.i % 3 = 0 THEN 1 ELSE 2 END, s.name, CASE WHEN s.i % 3 = 0 THEN s.title ELSE u.name END FROM sections s JOIN sections u ON u.page_id = s.page_id AND u.i = s.i - s.i % 3"
        for level, _, _ in own if not level
    ]
    parts += [f"SELECT DISTINCT '{which}', page_id, {level}, {heading}, {parent} FROM sections" for level, heading, parent in once]
    return " UNION ALL ".join(parts)


def oracle(name: str) -> str:
    """which, page_id, level, heading, parent, n in DuckDB."""
    trap = TRAPS[name]
    both = " UNION ALL ".join(filter(None, (_expected_sql(trap, w) for w in ("default", "variant"))))
    return duckdb_sql(f"WITH sections AS ({SECTIONS}), both_sides(which, page_id, level, heading, parent) AS ({both}) SELECT which, page_id, level, heading, parent, count(*) AS n FROM both_sides GROUP BY ALL")


def query(name: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        pages = _trap_pages(spark, sf_dir, name)
        found = variant_blocks(pages, {"default": DEFAULT, "variant": VARIANTS[name]}).where("level > 0")
        return found.groupBy(F.col("variant").alias("which"), "page_id", "level", "heading", "parent").agg(F.count(F.lit(1)).alias("n"))

    return run


def _trap_pages(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return _run(spark, sf_dir, _pages_sql("spark", TRAPS[name]))
