"""Invariants of the methods, hand examples and oracles."""

from __future__ import annotations

import random

import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from linkloom import catalog
from linkloom.functions import htmlparse
from linkloom.operators import directory as D
from linkloom.operators import histogram as H
from linkloom.operators import keywords as KW
from linkloom.operators import phrases as P
from linkloom.operators import querylang as Q
from linkloom.operators import similar as S
from linkloom.operators import vote as V
from linkloom.operators.acquisition import robots_filter, seed_urls
from linkloom.operators.graph import assign_sites
from linkloom.operators.search import banded, intersect
from linkloom.plans import measures, pipeline
from tests.oracle_compare import compare, connect

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def duck():
    return connect(SF)


# -- votes ------------------------------------------------------------------------------------------------------------------------------

NODES = [(1, "A"), (2, "A"), (3, "B"), (4, "C")]
LINKS = [(1, 2), (1, 3), (2, 3), (3, 4), (4, 1)]


def graph(spark):
    return spark.createDataFrame(NODES, "id long, site string"), spark.createDataFrame(LINKS, "src long, dst long")


def test_vote_hand_example(spark):
    got = {r.id: r.score for r in V.score(*graph(spark), V.VoteSpec(rounds=2)).collect()}
    want = {1: 2.0725, 2: 0.6434375, 3: 2.04390625, 4: 2.391875}
    assert all(abs(got[i] / V.UNIT - x) < 1e-6 for i, x in want.items())


def test_vote_golden_head(spark):
    top = entry.queries()["vote_scores"](spark, "/root/testdata/sf0.01").orderBy(F.desc("score")).limit(5).collect()
    assert [(r.id, r.score) for r in top] == [(156, 2795317292), (74, 2505698443), (59, 2497747016), (120, 2414589508), (158, 2218254055)]


def random_graph(spark, seed, n=30, m=90):
    rng = random.Random(seed)
    nodes = spark.createDataFrame([(i, f"s{rng.randrange(8)}") for i in range(n)], "id long, site string")
    edges = {(rng.randrange(n), rng.randrange(n)) for _ in range(m)}
    return nodes, spark.createDataFrame([e for e in edges if e[0] != e[1]], "src long, dst long")


def test_later_rounds_carry_less(spark):
    mass = [r.mass for r in V.trace(*random_graph(spark, 1), V.VoteSpec(rounds=5)).orderBy("round").collect()]
    assert all(b <= 0.85 * a + 1 for a, b in zip(mass, mass[1:]))


def test_whole_numbers_agree_with_doubles(spark):
    nodes, edges = random_graph(spark, 2)
    spec = V.VoteSpec(rounds=6)
    a = {r.id: r.score for r in V.score(nodes, edges, spec).collect()}
    b = {r.id: r.score for r in V.push(V.initial_power(nodes, spec), nodes, edges, spec).collect()}
    assert all(abs(a[i] - b[i]) <= 1e-6 * b[i] for i in b)


def test_update_equals_a_full_run(spark):
    nodes, edges = random_graph(spark, 3)
    old = edges.where("(src + dst) % 4 > 0")
    spec = V.VoteSpec(rounds=60)
    start = V.initial_power(nodes, spec)
    moved = {r.id: r.score for r in V.update(V.push(start, nodes, old, spec), nodes, old, edges, spec).collect()}
    full = {r.id: r.score for r in V.push(start, nodes, edges, spec).collect()}
    assert all(abs(moved[i] - full[i]) <= 1e-4 * full[i] for i in full)


def test_a_site_gains_nothing_by_size(spark):
    share = {(r.method, r.graph): r.share for r in measures.site_inflation(spark, "/root/testdata/sf0.01").collect()}
    assert abs(share["vote", "after"] - share["vote", "before"]) < 0.01
    assert share["pagerank", "after"] > 2 * share["pagerank", "before"]


def test_empty_graph(spark):
    nodes, edges = graph(spark)
    assert {r.score for r in V.score(nodes.where("id > 2"), edges.limit(0)).collect()} == {V.UNIT}
    assert V.score(nodes.limit(0), edges.limit(0)).count() == 0


# -- statistics -------------------------------------------------------------------------------------------------------------------------


def test_histogram_counts_and_codes(spark):
    rng = random.Random(4)
    vals = [int(rng.paretovariate(1.1) * 10) for _ in range(4000)]
    df = spark.createDataFrame([(v,) for v in vals], "v long")
    h = H.fit(df, "v", buckets=24, passes=3)
    assert sum(h.counts) == 4000 and sum(h.sums) == sum(vals)
    for e in h.edges:
        assert abs(h.count_ge(e) - sum(v >= e for v in vals)) < 1e-6
    worst = max(abs(h.count_ge(x) - sum(v >= x for v in vals)) for x in range(10, 400, 7))
    assert worst <= max(h.counts)
    rows = df.distinct().select("v", H.code(F.col("v"), *H.quantiser(h)).alias("c")).orderBy("v").collect()
    assert all(a.c <= b.c for a, b in zip(rows, rows[1:])) and 0 <= rows[0].c and rows[-1].c <= 65535
    assert H.power_law(h)[0] < -0.5
    assert H.fit(df.limit(0), "v") is None


def test_three_passes_are_enough(spark):
    from linkloom.operators.statistics import columns, errors

    df = columns(spark, "/root/testdata/sf0.01")["totalprice"].unionByName(columns(spark, "/root/testdata/sf0.01")["event_value"]).persist()
    err = {p: errors(df, H.fit(df, "v", passes=p)) for p in (1, 3, 5)}
    assert err[3] <= err[1] and err[3] - err[5] <= max(0.02, (err[1] - err[3]) / 2)


# -- parsing ----------------------------------------------------------------------------------------------------------------------------


def test_links_with_context_and_headings():
    page = """<base href="http://b.example/x/"><h1>Big <b>one</b></h1><p>alpha beta <a href="p.html">first link</a> gamma <a href="//c.example/">second</a>
    <h2>Small</h2><a rel="nofollow" href="/q?a=1&amp;b=2">third</a> delta <!-- <a href="no">x</a> --> <a href="../up">up</a>"""
    got = htmlparse.read_links(page, "http://a.example/", near=3)
    assert [x[1] for x in got] == ["http://b.example/x/p.html", "http://c.example/", "http://b.example/q?a=1&b=2", "http://b.example/up"]
    assert got[0][4] == ["one", "alpha", "beta", "gamma", "small"] and got[0][5] == ["Big one"]
    assert got[2][3] and got[2][5] == ["Big one", "Small"] and "first" not in got[1][4]
    assert htmlparse.read_links("", "http://a/") == []


def test_site_rules(spark):
    rows = [("http://www.a.org/x",), ("http://m.a.org/",), ("http://u.edu/~kim/p",), ("http://u.edu/other",), ("http://homes.example.org/ann/1",), ("http://homes.example.org/",)]
    df = assign_sites(spark.createDataFrame(rows, "url string"), spark.createDataFrame([("homes.example.org",)], "host string"))
    assert [(r.site, r.rule) for r in df.collect()] == [("a.org", "host"), ("a.org", "host"), ("u.edu/~kim", "user"), ("u.edu", "host"), ("homes.example.org/ann", "hosting"), ("homes.example.org", "host")]


def test_robots_rules(spark):
    urls = spark.createDataFrame([(f"http://h{p}",) for p in ("/", "/a", "/ab", "/abc", "/t")] + [("http://free/a",)], "url string")
    rules = spark.createDataFrame([("h", "/a", False), ("h", "/abc", True), ("h", "/t", False), ("h", "/t", True)], "host string, prefix string, allow boolean")
    assert {r.url for r in robots_filter(urls, rules).collect()} == {"http://h/", "http://h/abc", "http://h/t", "http://free/a"}


def test_seeds(spark, tmp_path):
    (tmp_path / "s.txt").write_text("http://WWW.a.org:80/x.html#f\nhttp://a.org/x?utm_source=1\n\n  https://b.org/\n")
    assert {r.url for r in seed_urls(spark, str(tmp_path)).collect()} == {"http://a.org/x", "http://b.org"}


# -- phrases, keywords, directory, similarity -------------------------------------------------------------------------------------------


def test_phrases_grow_by_stages(spark):
    docs = spark.createDataFrame([(i, "new york stock exchange is open" if i % 2 else "new york city never sleeps") for i in range(12)], "doc_id long, text string")
    got = {r.phrase: r for r in P.extract(docs, None, P.PhraseSpec(support=6)).collect()}
    assert "new york stock exchange" in got and got["new york"].support == 12
    for p in got:
        w = p.split()
        assert len(w) == 2 or " ".join(w[:-1]) in got or " ".join(w[1:]) in got
    occ = P.apply(docs, spark.createDataFrame([("new york",)], "phrase string")).collect()
    assert len(occ) == 12 and all(r.pos == 1 for r in occ)


def test_only_the_best_fifth_counts(spark):
    s = spark.createDataFrame([(i, 1_000_000 * (i // 3)) for i in range(50)], "id long, score long")
    want = sorted(range(50), key=lambda i: (-(i // 3), i))[:10]
    assert sorted(r.id for r in P.top_docs(s).collect()) == sorted(want)
    assert P.top_docs(s.limit(0)).count() == 0


def test_keyword_caps_and_subsumption(spark):
    rows = [(1, f"w{i:03d}", 1000 + i, 0) for i in range(60)] + [(2, "big cat", 900, 0), (2, "cat", 1000, 0), (2, "dog", 20, 0), (2, "cow", 600, 0)]
    got = {}
    for r in KW.choose(spark.createDataFrame(rows, "id long, term string, kscore long, code long")).collect():
        got.setdefault(r.id, []).append(r.term)
    assert len(got[1]) == 30 and set(got[2]) == {"big cat", "cow"}


def acyclic(edges):
    kids: dict = {}
    for a, b in edges:
        kids.setdefault(a, []).append(b)
    state: dict = {}

    def visit(x):
        state[x] = 1
        for y in kids.get(x, []):
            if state.get(y) == 1 or (y not in state and not visit(y)):
                return False
        state[x] = 2
        return True

    return all(x in state or visit(x) for x in list(kids))


def test_inclusion_marks_are_acyclic_and_many(spark):
    fixture = [("a", "b", 900), ("b", "c", 800), ("c", "a", 100), ("a", "d", 500), ("d", "e", 500), ("e", "d", 400), ("b", "d", 300)]
    for edges in (spark.createDataFrame(fixture, "parent string, child string, share long"), D.facet_edges(spark, "/root/testdata/sf0.01")):
        got = D.marked(edges).collect()
        keep = [(r.parent, r.child) for r in got if r.is_inclusion]
        assert len(got) == edges.count() and acyclic(keep)
        assert len(keep) >= edges.select("child").distinct().count() - 1
    small = spark.createDataFrame(fixture, "parent string, child string, share long")
    key = lambda rows: sorted((r.parent, r.child, r.is_inclusion, r["round"]) for r in rows)
    assert key(D.mark_inclusion(small).collect()) == key(D.mark_on_driver(small).collect())


def test_similar_by_lists_and_links(spark):
    lists = spark.createDataFrame([(1, i, 10 + i) for i in range(4)], "page long, ord int, dst long")
    ev = S.linked(lists, spark.createDataFrame([(1, 6)], "id long, code long"), S.SimilarSpec(gap=1))
    assert {(r.src, r.dst, r.e) for r in ev.collect()} == {(a, b, 6) for a, b in ((10, 11), (11, 10), (11, 12), (12, 11), (12, 13), (13, 12))}
    e = spark.createDataFrame([(1, 9), (2, 9), (1, 8), (2, 8), (3, 8)], "src long, dst long")
    assert {(r.src, r.dst): r.sim for r in S.combine(S.colink(e)).collect()}[1, 2] == 2
    lab = {r.id: r.cluster for r in S.min_label(spark.createDataFrame([(i, i + 1) for i in range(20)] + [(40, 41)], "a long, b long")).collect()}
    assert set(lab.values()) == {0, 40} and len(lab) == 23


# -- queries ----------------------------------------------------------------------------------------------------------------------------


def test_parser():
    t = Q.parse('(a AND "b c") ANDNOT ATLEAST/2(d, e NEAR/3 f, site:x.org)')
    assert t.op == "ANDNOT" and t.args[0] == Q.Node("AND", (Q.Leaf("word", "a"), Q.Leaf("phrase", "b c")))
    assert t.args[1].k == 2 and t.args[1].args[1] == Q.Node("NEAR", (Q.Leaf("word", "e"), Q.Leaf("word", "f")), 3)
    for bad in ("", "(a", "a AND", "a )", "AND a", "ATLEAST/2 a"):
        with pytest.raises(ValueError):
            Q.parse(bad)


def test_phrase_rewrite():
    known = frozenset({"a b"})
    assert Q.with_phrases(Q.parse("a ADJ b"), known) == Q.Leaf("phrase", "a b")
    assert Q.with_phrases(Q.parse("a ADJ c"), known) == Q.parse("a ADJ c")


@pytest.mark.parametrize("k", [1, 5, 40])
def test_banded_reading_is_exact(spark, k):
    rng = random.Random(k)
    rows = [(i, rng.randrange(30)) for i in range(300)]
    mk = lambda keep: spark.createDataFrame([(i, c, 7 - c // 4) for i, c in rows if i % keep], "id long, code long, band int")
    got, _, read = banded([mk(2), mk(3)], k)
    want = sorted(((i, c) for i, c in rows if i % 2 and i % 3), key=lambda x: (-x[1], x[0]))[:k]
    assert [(r.id, r.code) for r in got.orderBy(F.desc("code"), "id").collect()] == want and read <= 350


def test_zigzag_probes_less(spark):
    long_, short = spark.range(5000), spark.range(0, 5000, 700)
    (a, x), (b, y) = intersect(long_, short), intersect(long_, short, "zigzag")
    assert a.count() == b.count() == 8 and y < x


# -- stages -----------------------------------------------------------------------------------------------------------------------------


def test_pipeline_goes_on_where_it_ended(spark, tmp_path):
    out = f"{tmp_path}/build"
    first = pipeline.run(spark, SF, out, until="page_scores").collect()
    assert len(first) == 4 and not any(r.resumed for r in first)
    second = pipeline.run(spark, SF, out).collect()
    assert [r.resumed for r in second] == [True] * 4 + [False] * 13
    third = pipeline.run(spark, SF, out).collect()
    assert all(r.resumed for r in third) and [r.rows for r in third] == [r.rows for r in second]


def test_resources_of_stages(spark, tmp_path):
    import json

    from linkloom.plans.eventlog import stage_resources

    end = lambda stage, run, cpu, out: json.dumps({"Event": "SparkListenerTaskEnd", "Stage ID": stage, "Task Metrics": {"Executor Run Time": run, "Executor CPU Time": cpu, "Shuffle Write Metrics": {"Shuffle Bytes Written": out}}})
    (tmp_path / "log").write_text("\n".join([end(1, 1000, 5 * 10**8, 10**6), end(1, 1000, 10**9, 0), end(2, 0, 0, 0), json.dumps({"Event": "Other"})]))
    got = {r.stage: r for r in stage_resources(spark, str(tmp_path / "log")).collect()}
    assert (got[1].tasks, got[1].run_s, got[1].cpu_s, got[1].cpu_pct, got[1].shuffle_out_mb) == (2, 2.0, 1.5, 75.0, 1.0) and got[2].cpu_pct is None


def test_colocated_join_has_no_exchange(spark, capsys):
    from linkloom.operators.storage import colocated

    colocated(spark, SF)[0].explain()
    assert "Exchange" not in capsys.readouterr().out


def test_scan_pushes_filters(spark, capsys):
    catalog.QUERIES["op_scan_pruned_pushed"](spark, SF).explain()
    plan = capsys.readouterr().out
    assert "LessThan(page_id,100)" in plan and "html" not in plan.split("ReadSchema")[1]


# -- oracles ----------------------------------------------------------------------------------------------------------------------------

SAMPLE = sorted(n for n in catalog.SQL if not n.startswith(("wl_", "stream_")))


@pytest.mark.parametrize("name", SAMPLE)
def test_query_against_oracle(spark, duck, name):
    assert compare(catalog.QUERIES[name](spark, SF).toPandas(), duck.execute(catalog.SQL[name]).df()) == ""


@pytest.mark.parametrize("name", ["stream_fetch_rate_tumbling", "stream_crawl_sessions", "stream_seen_dedup", "stream_host_politeness", "stream_incremental_index", "stream_parse"])
def test_stream_against_oracle(spark, duck, name):
    assert compare(catalog.QUERIES[name](spark, SF).toPandas(), duck.execute(catalog.SQL[name]).df()) == ""


def test_stream_goes_on_from_its_checkpoint(spark, tmp_path):
    src, out, check = (f"{tmp_path}/{x}" for x in ("src", "out", "check"))
    schema = "k long, v long"

    def run_once():
        s = spark.readStream.schema(schema).parquet(src).groupBy("k").agg(F.sum("v").alias("v"))
        s.writeStream.foreachBatch(lambda b, n: b.write.mode("overwrite").parquet(out)).outputMode("complete").option("checkpointLocation", check).trigger(availableNow=True).start().awaitTermination()
        return {r.k: r.v for r in spark.read.parquet(out).collect()}

    spark.createDataFrame([(1, 1), (2, 5)], schema).write.mode("append").parquet(src)
    assert run_once() == {1: 1, 2: 5}
    spark.createDataFrame([(1, 3)], schema).write.mode("append").parquet(src)
    assert run_once() == {1: 4, 2: 5}


def test_entry(spark):
    df = entry.entry(spark)
    assert df.columns == ["id", "score"] and df.count() == 50
