"""The method against literal re-implementations, rendered truth and worked cases."""

import random

import pytest
from pyspark.sql import functions as F

from pagestruct import render
from pagestruct.extract import extract_structure, page_facts, parse_pages, style_lists_relational
from pagestruct.functions import ranges as R
from pagestruct.kernel import front_nodes, rank_lists, segment, style_lists, text_range
from pagestruct.markup.tree import parse
from pagestruct.params import DEFAULT, VARIANTS
from pagestruct.prep import SPACE_POINTS, collapse, prepare
from pagestruct.style.cascade import resolve

WHOLE = DEFAULT.but(selector=None)


def tags(html, **kw):
    t = parse(html, **kw)
    return [x if t.text[i] is None else t.text[i] for i, x in enumerate(t.tag)]


def test_tree_recovery():
    assert tags("<p>a<p>b<div>c") == ["html", "body", "p", "a", "p", "b", "div", "c"]
    assert tags("<ul><li>a<li>b<ul><li>c</ul></ul>d") == ["html", "body", "ul", "li", "a", "li", "b", "ul", "li", "c", "d"]
    assert tags("<table><tr><td>a<td>b<tr><th>c</table>") == ["html", "body", "table", "tbody", "tr", "td", "a", "td", "b", "tr", "th", "c"]
    assert tags("<dl><dt>a<dd>b<dt>c</dl>") == ["html", "body", "dl", "dt", "a", "dd", "b", "dt", "c"]
    assert tags("<script>if (a</p>b)</script>x") == ["html", "head", "script", "if (a</p>b)", "body", "x"]
    assert tags("a<!-- c -->b &amp;amp; &lt;") == ["html", "body", "a", "b &amp; <"]
    assert tags("a < b") == ["html", "body", "a < b"]
    assert tags("<title>A &amp; B</title><h1>x<h2>y") == ["html", "head", "title", "A & B", "body", "h1", "x", "h2", "y"]


def test_pages_of_any_length_are_whole(spark):
    """More than 200,000 nodes: the tree and the blocks reach the end; a given cap fails."""
    items = 105_000
    html = "<h2>first</h2><ul>" + "".join(f"<li>item {i}" for i in range(items)) + "</ul><h2>second</h2><p>the very last words"
    t = parse(html)
    assert len(t.tag) > 200_000 and not t.truncated and t.text[-1] == "the very last words"
    assert parse(html, max_nodes=1000).truncated
    with pytest.raises(ValueError):
        prepare(html, WHOLE.but(max_nodes=1000))
    pages = spark.createDataFrame([(1, "https://a.example.com/", html)], "page_id long, url string, html string")
    facts = page_facts(pages).first()
    assert facts.raw.endswith("the very last words") and not facts.truncated
    assert [r.heading_text for r in extract_structure(pages).orderBy("block_id").collect()] == ["", "first", "second"]


def test_formatting_left_open():
    html = "<p><b>head<br><p>text</p><p>more"
    assert tags(html) == ["html", "body", "p", "b", "head", "br", "p", "text", "p", "more"]
    assert tags(html, recovery="reopen_inline") == ["html", "body", "p", "b", "head", "br", "p", "b", "text", "p", "b", "more"]


def style_of(html, tag):
    t = parse(html)
    s, h = resolve(t)
    i = t.tag.index(tag)
    return s[i], h[i]


def test_cascade():
    assert style_of("<h1>x", "h1")[0][:3] == (32.0, "normal", 700)
    assert style_of("<b><b><i>x", "i")[0][:3] == (16.0, "italic", 900)
    assert style_of("<style>.a b{color:#f00;font-size:2em} b{color:blue}</style><p class=a><b>x", "b")[0][4] == 0xFF0000
    assert style_of("<style>b{color:blue!important}</style><b style='color:red'>x", "b")[0][4] == 0x0000FF
    assert style_of("<div style='font-size:20px'><span style='font-size:150%'>x", "span")[0].font_px == 30
    assert style_of("<a href=x>y", "a")[0][3:] == ("underline", 0x0000EE)
    assert style_of("<u><em>x", "em")[0].decoration == "none"
    assert style_of("<img height=40 src=a>", "img")[1] == 40
    assert style_of("<style>div > i{font-weight:bold} @media print {i{color:red}}</style><div><i>x", "i")[0][2:] == (700, "none", 0)


def test_white_space():
    every = "".join(chr(c) for a, b in SPACE_POINTS for c in range(a, b + 1))
    assert len(every) == 26
    assert collapse("a" + every + "b" + every) == "a b"
    assert collapse("a\x1cb") == "a\x1cb"


def test_melting():
    p = prepare("<p>see <a href=x>this</a> now</p><div><p>at the <a href=y>end</a></p><p><b>lone</b></p></div>", WHOLE)
    texts = [c for c, k in zip(p.content, p.kind) if k == "t"]
    assert texts == ["see this now", "at the", "end", "lone"]  # another tag path, so another style
    p = prepare("<p>see <a href=x>this</a> now</p><p>at the <a href=y>end</a></p>", WHOLE)
    assert [c for c, k in zip(p.content, p.kind) if k == "t"] == ["see this now", "at the end"]
    assert p.raw == "see this nowat the end" and (p.n_breaking_struct, p.n_breaking) == (1, 2)
    p = prepare("<p>a <i>b <b>c</b> d</i> e</p>", WHOLE)
    assert [c for c, k in zip(p.content, p.kind) if k == "t"] == ["a b c d e"]
    assert prepare("<p>x <a href=1>y</a> z</p><p>q <a href=1>w</a></p>", WHOLE.but(propagate=False)).n_melted == 1


def test_raw_ranges():
    p = prepare("<div> \U0001f600 a <p> b\n</p></div>", WHOLE)
    assert p.raw == "\U0001f600 a b"
    assert [(p.start[i], p.stop[i]) for i, k in enumerate(p.kind) if k == "t"] == [(0, 3), (4, 5)]


def climb(page, members):
    """The literal procedure: all members climb together until two would share a parent."""
    if len(members) == 1:
        return [0]
    a = list(members)
    while True:
        up = [page.parent[x] for x in a]
        if len(set(up)) < len(up):
            return a
        a = up


def random_html(rng):
    words = ["one", "two", "three", "four", "a longer piece of text here", "tiny"]

    def node(depth):
        if depth > 4 or rng.random() < 0.4:
            return rng.choice(words) if rng.random() < 0.85 else f'<img src="/{rng.choice(words)[:3]}.png" height="{rng.choice((10, 20))}">'
        tag = rng.choice(("div", "b", "span", "i", "section"))
        size = f' style="font-size:{rng.choice((12, 16, 20))}px"' if rng.random() < 0.3 else ""
        return f"<{tag}{size}>" + "".join(node(depth + 1) for _ in range(rng.randint(1, 4))) + f"</{tag}>"

    return "<body>" + "".join(node(0) for _ in range(rng.randint(1, 6))) + "</body>"


def literal_segment(page, ranked, params):
    """Straight reading of the rules on parent pointers; slow and without intervals."""
    n = len(page.kind)
    kids = {i: [k for k in range(n) if page.parent[k] == i] for i in range(n)}
    sub = lambda i: set(range(i, page.last[i] + 1))
    blocks, heads = [(set(range(n)), None)], []

    def leaf_text(nodes):
        seen = sorted((page.start[i], page.stop[i]) for i in nodes if page.kind[i] != "e" and page.stop[i] > page.start[i])
        return seen[-1][1] - seen[0][0] if seen else 0

    for x in ranked:
        def home(m):
            return max((b for b in range(len(blocks)) if m in blocks[b][0]), key=lambda b: (-len(blocks[b][0]), b))

        def scan(members, fronts):
            out = []
            for m, f in zip(members, fronts):
                nodes = sub(f)
                row = kids.get(page.parent[f], []) if page.parent[f] >= 0 else []
                for s in row[row.index(f) + 1 :] if row else []:
                    if s in fronts or any(h in sub(s) for h in heads) or s not in blocks[home(m)][0]:
                        break
                    nodes |= sub(s)
                out.append(nodes)
            return out

        trial, homes = scan(x.members, x.fronts), [home(m) for m in x.members]
        flags = []
        for k, (m, f) in enumerate(zip(x.members, x.fronts)):
            peers = [j for j in range(len(x.members)) if homes[j] == homes[k] and j != k]
            flags.append((
                any(h in sub(f) for h in heads),
                sum(page.kind[i] != "e" for i in trial[k]) == 1,
                not peers,
                any(page.content[x.members[j]] == page.content[m] for j in peers),
                leaf_text(trial[k]) / max(1, page.stop[m] - page.start[m]) < params.t,
            ))
        if any(sum(c) / len(flags) > th for k, (c, th) in enumerate(zip(zip(*flags), params.theta), 1) if k not in params.off):
            continue
        stay = [k for k in range(len(flags)) if not any(flags[k][c - 1] for c in params.member_conds)]
        members, fronts = [x.members[k] for k in stay], [x.fronts[k] for k in stay]
        new = [(s, m) for s, m in zip(scan(members, fronts), members)]
        blocks += new
        heads += members
    return sorted((min(b), max(b), h) for b, h in blocks[1:])


@pytest.mark.parametrize("params", [WHOLE, WHOLE.but(theta=(0.9, 0.9, 0.99, 0.9, 0.9)), WHOLE.but(off=frozenset((4, 5)), theta=(0.5, 0.5, 0.8, 1, 1))])
def test_kernel_equals_literal_reading(params):
    rng = random.Random(11)
    found = 0
    for _ in range(700):
        page = prepare(random_html(rng), params)
        ranked = rank_lists(page, style_lists(page, params), params.rank_by)
        for x in ranked:
            assert x.fronts == climb(page, x.members)
        blocks, _ = segment(page, params, ranked)
        got = sorted((b.s, b.e, b.heading) for b in blocks[1:])
        assert got == literal_segment(page, ranked, params)
        found += len(got)
        for a in blocks:  # laminar, headings first
            for b in blocks:
                assert a.e < b.s or b.e < a.s or (a.s <= b.s and b.e <= a.e) or (b.s <= a.s and a.e <= b.e)
    assert found > 300


def test_thresholds_are_strict():
    page = "<body>" + "".join(f"<h2>h{i}</h2><p>{'x' * 10} {i}</p>" for i in range(10)) + "<h2>last</h2></body>"
    p = prepare(page, WHOLE)
    v = segment(p, WHOLE)[1][0]
    assert v.accepted and v.shares[1] == pytest.approx(1 / 11)
    assert not segment(p, WHOLE.but(theta=(0.1, 0.09, 0.7, 0.6, 0.3)))[1][0].accepted
    assert segment(p, WHOLE.but(theta=(0.1, 1 / 11, 0.7, 0.6, 0.3)))[1][0].accepted
    assert all(not v.accepted for v in segment(p, WHOLE.but(theta=(-1, -1, -1, -1, -1)))[1])


def test_front_nodes_of_worked_example():
    p = prepare("<body><div><b>2010</b><ul><li><b>Jul.</b>x</li></ul><b>2012</b><ul><li><b>Jul.</b>y</li><li><b>Aug.</b>z</li></ul></div></body>", WHOLE)
    lists = {p.path[x.members[0]]: x for x in rank_lists(p, style_lists(p, WHOLE), WHOLE.rank_by)}
    years, months = lists["/body/div/b/text()"], lists["/body/div/ul/li/b/text()"]
    assert [p.tag[f] for f in years.fronts] == ["b", "b"] and [p.tag[f] for f in months.fronts] == ["li", "li", "li"]
    assert front_nodes(p, years.members[:1]) == (0, [0])


def test_rendered_truth_is_recovered(spark, data):
    for name in render.TRUTHS:
        b = extract_structure(render.pages(spark, data, name))
        up = b.select("page_id", F.col("block_id").alias("parent_block_id"), F.col("heading_text").alias("parent"))
        got = b.join(up, ["page_id", "parent_block_id"], "left").select("page_id", "level", F.col("heading_text").alias("heading"), "parent").collect()
        want = render.truth(spark, data, name).collect()
        assert sorted(map(str, got)) == sorted(map(str, want)), name


def test_expected_counts_on_pages(spark, data):
    b = extract_structure(spark.read.parquet(f"{data}/pages.parquet")).where("block_id <> 0")
    assert (b.count(), b.select("page_id").distinct().count()) == (41, 17)


def test_relational_twin_equals_fused(spark, data):
    key = ["page_id", "block_id", "parent_block_id", "level", "logical_depth", "heading_ranges", "block_ranges", "block_chars", "path"]
    for pages in (spark.read.parquet(f"{data}/pages.parquet").limit(20), render.pages(spark, data, "r4").where("page_id < 4"), render.pages(spark, data, "r7")):
        pages = pages.cache()
        a, b = (sorted(map(str, extract_structure(pages, engine=e).select(*key).collect())) for e in ("fused", "relational"))
        assert a == b


def test_plans(spark, data):
    pages = spark.read.parquet(f"{data}/pages.parquet")
    fused = extract_structure(pages)._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in fused and "url" not in fused
    lists = style_lists_relational(parse_pages(pages))._jdf.queryExecution().executedPlan().toString()
    assert lists.count("Exchange hashpartitioning") == 1


def test_variants_move_as_they_should(spark, data):
    from pagestruct.plans.queries import _variant_scores

    score = lambda v, s: _variant_scores(spark, data, VARIANTS[v] if v else DEFAULT, (s,)).first()
    assert score(None, "r4").f == 1.0
    assert score("no_img_height", "r5").f < score(None, "r5").f
    assert score("doc_order", "r2").f < score(None, "r2").f
    assert score("off3", "r1").p < score(None, "r1").p


def test_every_variant_changes_its_trap(spark, data):
    """Each part left out costs precision or recall on the pages made for it; a size tolerance mends them."""
    from pagestruct.plans import traps

    for name in VARIANTS:
        rows = traps.query(name)(spark, data).collect()
        found = {w: {(r.page_id, r.heading, r.parent): r.n for r in rows if r.which == w} for w in ("default", "variant")}
        truth = found["variant" if name == "size_tolerance" else "default"]
        f = {}
        for w, got in found.items():
            hit = sum(min(n, truth.get(k, 0)) for k, n in got.items())
            f[w] = 2 * hit / (sum(got.values()) + sum(truth.values()))
        assert truth and (f["variant"] > f["default"] if name == "size_tolerance" else f["variant"] < f["default"]), name


def test_ablations_lower_f_on_some_set_and_raise_it_on_none(spark, data):
    from pagestruct.plans.queries import QUERIES

    rows = QUERIES["w_ablation_table"](spark, data).collect()
    f = {(r.variant, r.pages): r.f or 0.0 for r in rows}
    assert all(f["default", s] == 1.0 for s in render.SETS)
    lowered = {v for (v, s), x in f.items() if x < 1.0}
    assert lowered >= {"doc_order", "no_css", "no_img_height", "no_tag_path", "off3", "filter_all"}


def test_truth_on_leaves_is_what_the_segmenter_finds(spark, data):
    """Ranges of headings and blocks from the tables and the parser alone equal those of the method."""
    p = render.all_pages(spark, data, ("r2", "r4", "r8"))
    t = render.truth_ranges(parse_pages(p), render.all_truth(spark, data, ("r2", "r4", "r8"))).collect()
    b = extract_structure(p).where("block_id <> 0").collect()
    want = sorted((r.page_id, r.hs, r.he, r.bs, r.be) for r in t)
    assert want == sorted((r.page_id, *r.heading_ranges[0], *r.block_ranges[0]) for r in b)


def test_ancestors_at_any_depth(spark):
    from pagestruct.measures import relations

    rows = [(1, i, i - 1) for i in range(1, 72)] + [(2, 1, 2), (2, 2, 3), (2, 3, 1), (3, 5, None)]
    got = {(r.page_id, r.id, r.other) for r in relations.ancestor_pairs(spark.createDataFrame(rows, "page_id long, id int, parent int")).collect()}
    assert {(i, o) for p, i, o in got if p == 1} == {(i, o) for i in range(2, 72) for o in range(1, i)}
    assert {(i, o) for p, i, o in got if p == 2} == {(i, o) for i in (1, 2, 3) for o in (1, 2, 3)}


def test_sibling_sizes_equal_sibling_pairs(spark):
    from pagestruct.measures import relations

    rng = random.Random(5)
    mk = lambda: spark.createDataFrame([(p, i, rng.choice([0, 0, 1, 2, None])) for p in range(6) for i in range(1, 15)], "page_id long, id int, parent int")
    e, t = mk(), mk()
    m = spark.createDataFrame([(p, i, i if rng.random() < 0.6 else 15 - i) for p in range(6) for i in range(1, 8)], "page_id long, ei int, ti int").dropDuplicates(["page_id", "ti"])
    sizes = {r.page_id: r.n_c for r in relations._right_siblings(e, t, m).collect()}
    assert sizes and sizes == {r.page_id: r.n_c for r in relations._right_pairs(e, t, m, "sibling").collect()}


def test_tree_classifier():
    import numpy as np

    from pagestruct.baselines import tree

    rng = np.random.default_rng(1)
    x = rng.normal(size=(3000, 3)).round(3)
    y = ((x[:, 0] > 0.2) & (x[:, 2] < 0.5)).astype(int)
    grown = tree.grow(x, y, ("a", "b", "c"), depth=5)
    assert (grown.labels(x, ("a", "b", "c")) == y).mean() > 0.95
    assert tree.grow(x, y * 0, ("a", "b", "c")).root.feature is None
    noise = tree.grow(x, rng.integers(0, 2, 3000), ("a", "b", "c"), depth=8)
    assert (noise.labels(x, ("a", "b", "c")).mean()) < 1
    assert tree.grow(np.zeros((0, 3)), np.zeros(0, int), ("a", "b", "c")).root.counts == (0, 0)


def test_fragments_left_in_become_headings():
    link = lambda i, j: f"<p>see <a href=x>the item {i}{j}</a> for a good deal more about it and all the rest</p>"
    html = "<body>" + "".join(f"<h2>Part {i}</h2>{link(i, 1)}{link(i, 2)}" for i in range(4)) + "</body>"
    found = {name: [b.heading for b in segment(prepare(html, p), p)[0][1:]] for name, p in (("melted", WHOLE), ("left", WHOLE.but(melt=False)))}
    assert len(found["melted"]) == 4 and len(found["left"]) > 4


def test_range_algebra(spark):
    rng = random.Random(2)
    rows = []
    for _ in range(300):
        mk = lambda: [(a, a + rng.randint(0, 6)) for a in (rng.randint(0, 30) for _ in range(rng.randint(0, 5)))]
        rows.append((mk(), mk()))
    df = spark.createDataFrame(rows, f"a {R.TYPE}, b {R.TYPE}")
    out = df.select("a", "b", R.normalise(F.col("a")).alias("n"), R.minus(F.col("a"), F.col("b")).alias("m"), R.intersect(F.col("a"), F.col("b")).alias("i"), R.length(F.col("a")).alias("l"), R.is_subset(F.col("a"), F.col("b")).alias("s")).collect()
    points = lambda r: {p for s, e in r for p in range(s, e)}
    for r in out:
        a, b = points(r.a), points(r.b)
        assert (points(r.n), points(r.m), points(r.i), r.l, r.s) == (a, a - b, a & b, len(a), a <= b)
        assert all(x.e < y.s for x, y in zip(r.n, r.n[1:]))


def test_parser_is_robust():
    rng = random.Random(8)
    bits = ["<p>", "</p>", "<b>", "</b>", "<table>", "<tr>", "<td>", "</table>", "<li>", "<ul>", "</ul>", "<a href='x>", "text", " ", "<", "&amp", "<!--", "-->", "<script>", "</script>", "<h1>", "<br/>", "</div>", "<div class=\"", "é"]
    for _ in range(1500):
        html = "".join(rng.choice(bits) for _ in range(rng.randint(0, 40)))
        for mode in ("close_inline", "reopen_inline"):
            p = prepare(html, WHOLE.but(recovery=mode))
            for b in segment(p, WHOLE)[0]:
                span = text_range(p, b.s, b.e)
                assert span is None or 0 <= span[0] < span[1] <= len(p.raw)
    assert prepare(None, DEFAULT).raw == "" and prepare("", DEFAULT).kind == ["e"]


def test_page_facts_and_tables(spark):
    rows = [(1, None), (2, ""), (3, "<article>x</article>"), (None, "<p>y")]
    got = page_facts(spark.createDataFrame(rows, "page_id long, html string")).collect()
    assert sorted((str(r.page_id), r.raw) for r in got) == [("1", ""), ("2", ""), ("3", "x"), ("None", "y")]
    assert extract_structure(spark.createDataFrame([], "page_id long, html string")).count() == 0
