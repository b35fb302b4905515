"""Cases that earlier versions got wrong: ties, open references, folders of files, broadcasts by file size, steps done once per variant."""

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
import corpus_pipeline
from pagestruct.baselines import sets, visual
from pagestruct.baselines import tree as classifier
from pagestruct.extract import Shared, spread, variant_blocks
from pagestruct.kernel import segment
from pagestruct.markup import tree
from pagestruct.params import DEFAULT, VARIANTS
from pagestruct.plans import queries
from pagestruct.prep import prepare

RANGES = "array<struct<s:int,e:int>>"


def _table(db, at, name, text):
    db.execute(f"copy ({text}) to '{at}/{name}.parquet' (format parquet)")


def test_ties_of_max_by_go_to_the_first_row(spark, tmp_path):
    db = duckdb.connect()
    _table(db, tmp_path, "customer", "select * from (values (7::bigint, 0, 5.0::double), (9, 0, 5.0), (3, 0, 5.0), (NULL, 0, 9.0), (4, 1, NULL), (8, 2, 'nan'), (2, 2, 1.0), (1, 2, 'nan'), (6, NULL, 2.0)) t(c_custkey, c_nationkey, c_acctbal)")
    db.execute(f"set threads=1; create view customer as select * from '{tmp_path}/customer.parquet'")
    want = db.execute(entry.oracle_sql()["g_max_by"]).fetchall()
    got = [tuple(r) for r in entry.queries()["g_max_by"](spark, str(tmp_path)).select("c_nationkey", "rich", "poor").collect()]
    assert sorted(got, key=str) == sorted(want, key=str) and (0, 7, 7) in got


def test_references_need_their_semicolon_where_the_sql_says_so(spark, tmp_path):
    html = "<html><body><article><h1>a &amp;&amp</h1><p>b &lt; &copy &copyx; &amp;lt; &middot;</p></article></body></html>"
    db = duckdb.connect()
    _table(db, tmp_path, "pages", f"select 1::bigint as page_id, 'https://a.org/' as url, '{html}' as html")
    db.execute(f"create view pages as select * from '{tmp_path}/pages.parquet'")
    for name in ("b_heading_tags", "m_raw_string"):
        assert [tuple(r) for r in entry.queries()[name](spark, str(tmp_path)).collect()] == db.execute(entry.oracle_sql()[name]).fetchall(), name
    assert "a &&" in tree.parse(html).text  # the main text operator decodes them as browsers do


def test_streams_read_tables_of_several_files(spark, data, tmp_path):
    db = duckdb.connect()
    (tmp_path / "pages.parquet").mkdir()
    for k in range(3):
        _table(db, tmp_path / "pages.parquet", f"part-{k}", f"select * from '{data}/pages.parquet' where page_id % 3 = {k}")
    run = entry.queries()["st_pages_stream"]
    whole, parts = (sorted(map(str, run(spark, str(d)).collect())) for d in (data, tmp_path))
    assert whole and whole == parts


def test_dials_are_matched_without_repeating_or_broadcasting_truth(spark, tmp_path):
    blocks = spark.createDataFrame([(1, 1, 1, [(0, 9)]), (1, 2, 1, [(0, 4)]), (1, 2, 2, [(5, 9)]), (1, 10, 1, [(0, 4)]), (2, 1, 1, [(0, 3)])], f"page_id long, dial int, block_id int, block_ranges {RANGES}")
    truth = spark.createDataFrame([(1, 1, [(0, 4)], []), (1, 2, [(5, 9)], []), (2, 1, [(0, 5)], []), (3, 1, [(0, 5)], [])], f"page_id long, block int, ranges {RANGES}, transitions {RANGES}")
    for name, df in (("blocks", blocks), ("truth", truth)):
        df.write.parquet(f"{tmp_path}/{name}")
    blocks, truth = (spark.read.parquet(f"{tmp_path}/{name}") for name in ("blocks", "truth"))
    best = visual.best_dial_precision(blocks, truth)
    plan = best._jdf.queryExecution().executedPlan().toString()
    assert "Broadcast" not in plan
    assert sorted(map(tuple, best.collect())) == [(1, 2, 1.0), (2, 1, 0.0)]
    assert sorted(map(tuple, visual.best_p_and_r(blocks, truth).collect())) == [(1, 1.0, 0.5), (2, 0.0, 0.0), (3, None, 0.0)]


def test_method_table_renders_once_and_matches_headings_together(spark, data, monkeypatch):
    """Pages, nodes and truth are made once; all candidate sets come from one parse and equal the single ones."""
    made = []
    monkeypatch.setattr(queries.render, "all_pages", lambda *a, f=queries.render.all_pages: made.append(1) or f(*a))
    rows = {(r.method, r.what, r.pages): (r.p, r.r) for r in queries.QUERIES["w_method_table"](spark, data).collect()}
    assert len(made) == 1
    assert rows["segmenter", "headings", "r4"] == rows["segmenter", "blocks", "r4"] == (1.0, 1.0) and rows["img", "headings", "r4"] == (None, 0.0)
    p = spark.read.parquet(f"{data}/pages.parquet").limit(20)
    own = sorted(map(str, sets.all_candidates(p, "all").select("page_id", "item", F.col("heading_ranges").alias("ranges")).collect()))
    assert own == sorted(map(str, sets.every_set(p, {"x": "all"}).select("page_id", "item", "ranges").collect()))


def test_variants_share_steps_and_keep_their_blocks(spark, data, monkeypatch):
    every = {"default": DEFAULT, **VARIANTS}
    pages = [r.html for r in spark.read.parquet(f"{data}/pages.parquet").limit(25).collect()]
    pages += [r.html for name in ("r4", "r5", "r8") for r in queries.render.pages(spark, data, name).limit(4).collect()]
    pages += ["<article><p><b>one<p>two</b> three<p>x <i>y</i> z<h2>t</h2>end</article>", "<h1>alone</h1>", "", None]
    parsed = []
    from pagestruct import extract

    monkeypatch.setattr(extract, "parse", lambda *a, f=extract.parse: parsed.append(1) or f(*a))
    for h in pages:
        shared = Shared(h)
        for name, params in every.items():
            assert shared.blocks(params)[1] == segment(prepare(h, params), params)[0], name
    assert len(parsed) <= 2 * len(pages)
    assert spread(spark.range(5).withColumnRenamed("id", "page_id")).rdd.getNumPartitions() >= 8
    one = spark.createDataFrame([(1, pages[0])], "page_id long, html string")
    assert {r.variant for r in variant_blocks(one, every).collect()} == set(every)


def test_texts_that_lost_lines_are_compared_as_well(spark, tmp_path):
    """The join looks at the texts handed on, not only at those of the table; each document is one node by both."""
    words = lambda a, b: " ".join(f"w{i}" for i in range(a, b))
    body, twin, other = words(0, 60), words(100, 160), words(200, 260)
    table = {1: words(500, 600) + "\n" + body, 2: words(700, 800) + "\n" + body, 3: twin, 4: twin + " x", 5: other, 6: words(900, 999)}
    handed = {1: body, 2: body, 3: twin, 4: "x", 5: other, 6: other + " y", 7: body + " z", 8: None}
    spark.createDataFrame(list(table.items()), "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    kept = corpus_pipeline.jaccard_stage(spark, spark.createDataFrame(list(handed.items()), "doc_id long, text string"), str(tmp_path))
    assert {r.doc_id: r.text for r in kept.collect()} == {1: body, 3: twin, 5: other, 8: None}


def test_tree_of_the_method_table_is_grown_on_every_node(spark, data, monkeypatch):
    """No sample: the tree is the one that the driver grows on the same rows, and all rows count, however many."""
    # on rows of equal labels both ways of growing count the same
    rng = np.random.default_rng(5)
    x = np.stack([rng.integers(0, 9, 600), rng.integers(0, 5, 600), rng.integers(0, 3, 600)], axis=1).astype(float)
    y = ((x[:, 0] > 4) & (x[:, 1] < 3) | (rng.random(600) < 0.1)).astype(int)
    keep = np.sort(np.concatenate([np.flatnonzero(y == v)[: min(y.sum(), (y == 0).sum())] for v in (0, 1)]))
    x, y = x[keep], y[keep]
    df = spark.createDataFrame([(*map(float, a), int(b)) for a, b in zip(x, y)], "a double, b double, c double, label int")
    f = ("a", "b", "c")
    whole = classifier.fit_all(df, f, depth=4)
    assert whole.root == classifier.grow(x, y, f, depth=4).root and whole.root.feature
    assert df.where(F.col("label") == whole.predict()).count() == (whole.labels(x, f) == y).sum()
    # weights, unknown values and more rows than a sample holds
    many = spark.range(45_000).select(F.lit(1).alias("label"), F.lit(1.0).alias("a"), F.lit(None).cast("double").alias("b"))
    many = many.unionByName(spark.range(90_000).select(F.lit(0).alias("label"), F.lit(0.0).alias("a"), F.when(F.col("id") < 6, 7.0).otherwise(2.0).alias("b")))
    grown = classifier.fit_all(many, ("a", "b"), depth=2)
    assert grown.root.counts == (45_000.0, 45_000.0) and many.where(F.col("label") != grown.predict()).count() == 0
    for empty in (many.where("false"), many.where("label = 0")):
        assert classifier.fit_all(empty, ("a", "b")).root.feature is None
    # the query takes no sample
    roots, sizes = [], []
    monkeypatch.setattr(classifier, "balanced_sample", lambda *a, **k: 1 / 0)

    def watched(rows, *a, f=classifier.fit_all, **k):
        sizes.append({r.label: r["count"] for r in rows.groupBy("label").count().collect()})
        roots.append(f(rows, *a, **k).root)
        return f(rows, *a, **k)

    monkeypatch.setattr(classifier, "fit_all", watched)
    queries.QUERIES["w_method_table"](spark, data)
    assert roots[0].counts[1] == sizes[0][1] and roots[0].counts[0] == pytest.approx(min(sizes[0].values()))
