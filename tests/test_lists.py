"""Stored lists and what reads them, the query language over all basic types, and rules that were bounded before."""

from __future__ import annotations

import random
import shutil

import pytest
from pyspark.sql import functions as F

from linkloom import catalog
from linkloom.functions import text as T
from linkloom.operators import directory as D
from linkloom.operators import histogram as H
from linkloom.operators import leaves as L
from linkloom.operators import search, statistics
from linkloom.operators import similar as S
from linkloom.operators.acquisition import bfs
from linkloom.operators.indexing import posting_table
from linkloom.plans import workloads
from linkloom.sources import tables

SF = "/root/testdata/sf0.001"


def plan_of(df) -> str:
    return df._jdf.queryExecution().toString()


def test_stored_tables_follow_their_source(spark, tmp_path):
    src = f"{tmp_path}/src"
    spark.range(3).write.parquet(f"{src}/t.parquet")
    made = []

    def make():
        made.append(1)
        return spark.read.parquet(f"{src}/t.parquet")

    assert tables.stored(spark, src, "x", make).count() == 3 and tables.stored(spark, src, "x", make).count() == 3 and len(made) == 1
    old = tables.stored_folder(spark, src, "x")
    shutil.rmtree(f"{src}/t.parquet")
    spark.range(5).write.parquet(f"{src}/t.parquet")
    (tmp_path / "src" / "mark").write_text("new")
    assert tables.stored(spark, src, "x", make).count() == 5 and len(made) == 2
    assert not tables._fs(spark, old)[0].exists(tables._fs(spark, old)[1])


def test_queries_read_stored_lists_only(spark):
    for name in ("query_one_word", "query_multi_word", "conn_near", "leaf_word_text", "sort_indexes", "word_statistics"):
        plan = plan_of(catalog.QUERIES[name](spark, SF))
        assert "documents.parquet" not in plan.split("== Physical Plan ==")[1] and "regexp" not in plan and plan.count("Exchange") < 12, name
    plan = plan_of(search.one_word(spark, SF, "the"))
    assert "EqualTo(term,the)" in plan.split("== Physical Plan ==")[1] and plan.split("== Physical Plan ==")[1].count("FileScan") == 1


def test_lists_lie_by_word_and_falling_code(spark):
    p = posting_table(spark, SF)
    rows = p.withColumn("file", F.input_file_name()).select("file", "term", "code", "code16", "id", "n", "hits").collect()
    by = {}
    for r in rows:
        by.setdefault(r.file, []).append((r.term.encode(), -r.code16, r.id))
        assert r.n == len(r.hits) and [h.pos for h in r.hits] == sorted(h.pos for h in r.hits) and 0 <= r.code16 <= 65535
    assert all(x == sorted(x) for x in by.values())
    order = sorted(rows, key=lambda r: r.code16)
    assert all(a.code <= b.code for a, b in zip(order, order[1:]))


def test_bands_stop_early(spark):
    got = {r.k: r for r in catalog.QUERIES["query_early_termination_cost"](spark, "/root/testdata/sf0.01").collect()}
    assert got[1].read < got[1].total / 2 and got[1].read <= got[10].read <= got[50].read <= got[50].total


def test_every_basic_type_combines(spark):
    assert len(L.KINDS) == len(search.LEAVES) == 19
    for name, (text, _, _) in search.LEAVES.items():
        text = search._text_of(text, spark, SF)
        both = search.run(spark, SF, f"({text} OR and) ANDNOT ({text})", "pages").collect()
        alone = {r.id for r in search.run(spark, SF, text, "pages").collect()}
        assert not alone & {r.id for r in both}, name
    for text in ("url:x", "title:x", "nothing:x"):
        with pytest.raises(ValueError):
            search.run(spark, SF, text, "documents")
    assert search.run(spark, SF, "the AND score:0 AND category:All", "documents").count() == search.run(spark, SF, "the", "documents").count()


def test_words_of_all_scripts_and_digits(spark):
    df = spark.createDataFrame([("Привет, мир! 42 Ωμέγα中文 naïve x2",)], "t string").select(T.words(F.col("t")).alias("w"))
    assert df.first().w == ["привет", "мир", "42", "ωμέγα中文", "naïve", "x2"]


def test_links_and_entities_beyond_the_plain_form(spark):
    html = '<a class="b" href="/one" rel="x">first</a> <a\nhref="/two">second</a> <abbr href="/no">x</abbr> &lt;b&gt; &eacute; &amp;lt;'
    df = spark.createDataFrame([(1, "http://a.example/", html)], "page_id long, url string, html string")
    assert [(r.href, r.anchor) for r in T.links(df).collect()] == [("/one", "first"), ("/two", "second")]
    assert df.select(T.visible(F.col("html"))).first()[0].endswith("<b> é &lt;")


def test_crawl_goes_as_deep_as_there_is(spark):
    e = spark.createDataFrame([(i, i + 1) for i in range(40)], "src long, dst long")
    seeds = spark.createDataFrame([(0,)], "id long")
    assert {r.id: r.depth for r in bfs(e, seeds).collect()} == {i: i for i in range(41)}
    assert bfs(e, seeds, 6).count() == 7


@pytest.mark.parametrize("seed", [1, 2])
def test_marking_by_joins_and_on_the_driver_agree(spark, seed):
    rng = random.Random(seed)
    edges = {(f"c{a}", f"c{b}"): rng.randrange(9) for a, b in ((rng.randrange(14), rng.randrange(14)) for _ in range(40)) if a != b}
    df = spark.createDataFrame([(*k, v) for k, v in edges.items()], "parent string, child string, share long")
    key = lambda rows: sorted((r.parent, r.child, r.is_inclusion, r["round"]) for r in rows)
    a, b = key(D.mark_on_driver(df).collect()), key(D.mark_inclusion(df).collect())
    assert a == b and len(a) == len(edges)
    kept = {(p, c) for p, c, ok, _ in a if ok}
    for _ in range(14):  # no cycle: nodes without edges from above go one after another
        free = {p for p, _ in kept} - {c for _, c in kept}
        kept = {e for e in kept if e[0] not in free}
    assert not kept
    with pytest.raises(RuntimeError):
        D.mark_inclusion(df, limit=1)


def test_every_page_is_a_query(spark):
    """A hub with 200 linkers and a keyword of 300 pages: all have lists, and the best partners without any bound are found or equalled."""
    links = spark.createDataFrame([(i, 1000) for i in range(200)] + [(i, 2000 + i % 10) for i in range(200)], "src long, dst long")
    got = S.combine(S.colink(links)).collect()
    assert {r.src for r in got} == set(range(200)) and all(r.sim == 2 and r.src % 10 == r.dst % 10 for r in got if r.r <= 2)
    rng = random.Random(3)
    kw = [(i, "common", 50 + i % 7) for i in range(300)] + [(i, f"t{rng.randrange(60)}", rng.randrange(1, 99)) for i in range(300) for _ in range(4)]
    kw = list({(i, t): (i, t, k) for i, t, k in kw}.values())
    df = spark.createDataFrame(kw, "id long, term string, kscore long")
    full, mine = S.textual_all(df).collect(), S.combine(S.textual(df)).collect()
    best = {}
    for r in full:
        best.setdefault(r.src, []).append(r.sim)
    have = {}
    for r in mine:
        have.setdefault(r.src, []).append(r.sim)
    assert set(best) == set(have)
    good = sum(sum(x >= min(best[i]) for x in have[i]) for i in best)
    assert good >= 0.9 * sum(map(len, best.values()))


def test_clusters_settle_on_long_paths(spark):
    order = list(range(500))
    random.Random(2).shuffle(order)
    got = S.min_label(spark.createDataFrame([(min(p), max(p)) for p in zip(order, order[1:])], "a long, b long")).collect()
    assert {r.cluster for r in got} == {0} and len(got) == 500


def test_ranks_and_histograms_of_all_columns(spark):
    rng = random.Random(5)
    vals = [rng.choice([0, 1, 5, 4096, 4097, rng.randrange(1 << 40)]) for _ in range(700)]
    df = spark.createDataFrame([(v,) for v in vals], "v long")
    want = sorted(vals, reverse=True)
    assert [H.value_at_rank(df, "v", k) for k in (0, 10, 350, 699, 700)] == [want[0], want[10], want[350], want[699], None]
    assert H.value_at_rank(df.limit(0), "v", 0) is None
    cols = {"a": [int(rng.paretovariate(1.1) * 10) for _ in range(3000)], "b": [rng.randrange(-50, 50) for _ in range(500)]}
    counts = spark.createDataFrame([(c, v) for c, vs in cols.items() for v in vs], "col string, v long").groupBy("col", "v").agg(F.count(F.lit(1)).alias("w"))
    for name, h in H.fit_all(counts).items():
        assert sum(h.counts) == len(cols[name]) and sum(h.sums) == sum(cols[name]) and h.edges == sorted(set(h.edges))
        for lo, hi, n in zip(h.edges, h.edges[1:], h.counts):
            assert n == sum(lo <= v < hi for v in cols[name])


def test_bounds_follow_the_collection(spark):
    assert statistics.df_bounds(spark.range(1000)) == (3, 100) and statistics.df_bounds(spark.range(100_000)) == (50, 10_000)


def test_workloads_produce_all_they_time(spark):
    from pyspark.sql.functions import udf

    seen = spark.sparkContext.accumulator(0)

    def touch(x):
        seen.add(1)
        return x

    out = workloads.timed(spark, {"x": lambda: spark.range(50).select("id", udf(touch, "long")("id").alias("y"))}).collect()
    assert out[0]["rows"] == 50 and seen.value == 50
