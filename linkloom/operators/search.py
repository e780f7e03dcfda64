"""Answering queries: leaves, connectives, ranking, early termination, clusters, snippets, views."""

from __future__ import annotations

from functools import partial

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from linkloom.catalog import query
from linkloom.functions import oracle as O
from linkloom.functions import text as T
from linkloom.operators import leaves as L
from linkloom.operators import querylang as Q
from linkloom.operators.indexing import POST, doc_codes, posting_table, postings
from linkloom.operators.keywords import all_evidence, evidence_sql, keyword_table, kw_sql
from linkloom.operators.phrases import posting_phrase
from linkloom.operators.similar import _LINKED, COMBINE, _text_sql, q_linked, similar_textual
from linkloom.sources.graphs import graph
from linkloom.sources.tables import cut, table

A, B, C = "licensed", "under", "version"


def hits(spark: SparkSession, sf: str) -> DataFrame:
    """(id, pos, sent, term, e) from the stored lists: a filter on the word reads only the row groups that hold it."""
    h = posting_table(spark, sf).select("id", "term", F.explode("hits").alias("h"))
    return h.select("id", "h.pos", "h.sent", "term", F.lit(1).cast("long").alias("e"))


#: The twin: global positions with sentence numbers.
HITS = f"""hits as (select id, row_number() over (partition by id order by sent, pos) pos, sent, term from stok)"""
BASE = f"{O.STOK}, {HITS}, a as (select * from hits where term = '{A}'), b as (select * from hits where term = '{B}'), c as (select * from hits where term = '{C}'), site as (select doc_id id, source site from documents)"


def run(spark: SparkSession, sf: str, text: str, of: str = "documents") -> DataFrame:
    """(id, evidence) of a query text over a collection."""
    h = Q.plan(Q.parse(text), partial(L.leaf, spark, sf, of), L.sites(spark, sf, of))
    return h.groupBy("id").agg(F.sum("e").alias("evidence"))


_IN = "where id in (select id from {0})"
CONN = {
    "and": ("a AND b", f"select id, count(*) evidence from (select * from a {_IN.format('b')} union all select * from b {_IN.format('a')}) group by id"),
    "or": ("a OR b", "select id, count(*) evidence from (select * from a union all select * from b) group by id"),
    "andnot": ("b ANDNOT a", "select id, count(*) evidence from b where id not in (select id from a) group by id"),
    "near": ("a NEAR/6 c", "select id, sum(2)::bigint evidence from a join c using (id) where abs(c.pos - a.pos) between 1 and 6 group by id"),
    "then": ("b THEN c", "select id, count(*) evidence from b join (select id, max(pos) last from c group by id) using (id) where pos < last group by id"),
    "adj": ("a ADJ b", "select id, sum(2)::bigint evidence from a join b using (id) where b.pos - a.pos = 1 group by id"),
    "within": ("b WITHIN/7 c", "select id, sum(2)::bigint evidence from b join c using (id) where c.pos - b.pos between 1 and 7 group by id"),
    "sentence": ("b SENTENCE c", "select id, sum(2)::bigint evidence from b join c using (id) where b.sent = c.sent and b.pos <> c.pos group by id"),
    "xor": ("b XOR c", "select id, count(*) evidence from (select * from b where id not in (select id from c) union all select * from c where id not in (select id from b)) group by id"),
    "atleast": ("ATLEAST/2(a, b, c)", "select id, count(*) evidence from (select id, 1 o from a union all select id, 2 from b union all select id, 3 from c) group by id having count(distinct o) >= 2"),
    "samesite": ("a SAMESITE c", "select id, count(*) evidence from (select a.id, site from a join site using (id) union all select c.id, site from c join site using (id)) where site in (select site from a join site using (id)) and site in (select site from c join site using (id)) group by id"),
    "boost": ("a BOOST c", f"select id, count(*) evidence from (select id from a union all select id from c {_IN.format('a')}) group by id"),
    "demote": ("b DEMOTE c", f"select id, sum(x)::bigint evidence from (select id, 1 x from b union all select id, -1 from c {_IN.format('b')}) group by id"),
}
for _n, (_q, _s) in CONN.items():
    for _x, _w in (("a", A), ("b", B), ("c", C)):
        _q = " ".join(_w if t == _x else t for t in _q.replace("(", "( ").replace(")", " )").replace(",", " ,").split())
    query(f"conn_{_n}", f"with {BASE} {_s}")(lambda spark, sf, q=_q: run(spark, sf, q))

NESTED = f'(({A} NEAR/6 {C}) OR "released under") ANDNOT ({B} ADJ cc) BOOST site:src3'


@query("query_nested", f"with {BASE}, n1 as (select id, 2 e from a join c using (id) where abs(c.pos - a.pos) between 1 and 6), r as (select x.id, 1 e from hits x join hits y on x.id = y.id and y.pos = x.pos + 1 where x.term = 'released' and y.term = 'under'), no as (select x.id from hits x join hits y on x.id = y.id and y.pos = x.pos + 1 where x.term = '{B}' and y.term = 'cc'), kept as (select * from (select * from n1 union all select * from r) where id not in (select id from no)) select id, sum(e)::bigint evidence from (select * from kept union all select doc_id, 1 from documents where source = 'src3' and doc_id in (select id from kept)) group by id")
def nested(spark: SparkSession, sf: str) -> DataFrame:
    return run(spark, sf, NESTED)


# -- basic query types, alone and combined; arguments are read from the text of the query ----------------------------------------------------

_one = lambda df: df.first()[0]
_hosts = lambda s, d: table(s, d, "pages").select(T.host(F.col("url")).alias("h"))
_hub = lambda s, d: _one(graph(s, d, "slug")[1].groupBy("dst").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "dst").select("dst"))
_HUB = "(select dst from e_slug group by dst order by count(*) desc, dst limit 1)"
_TOPSITE = "(select site from n_slug group by site order by count(*) desc, site limit 1)"
_FUZZY = "(select term from (select term, count(*) n from ptok group by term) where levenshtein(term, 'tthe') <= 2 order by levenshtein(term, 'tthe'), n desc, term limit 1)"
#: Name: text of the query (or a function that makes it), the CTEs besides those of pages, and the rows (id, e) it stands for.
LEAVES = {
    "word_anywhere": ("any:the", "", "select id, 1 e from (select id, term from ptok union all select * from plink union all select * from ptitle) where term = 'the'"),
    "word_text": ("the", "", "select id, 1 e from ptok where term = 'the'"),
    "word_link": ("anchor:the", "", "select id, 1 e from plink where term = 'the'"),
    "phrase": ('"of the"', "", "select a.id, 1 e from ptok a join ptok b on a.id = b.id and b.pos = a.pos + 1 where a.term = 'of' and b.term = 'the'"),
    "prominent": ("title:the", "", "select id, 1 e from ptitle where term = 'the'"),
    "prefix": ("prefix:tion", "", "select id, 1 e from ptok where starts_with(term, 'tion')"),
    "corrected_word": ("fuzzy:tthe", "", f"select id, 1 e from ptok where term = {_FUZZY}"),
    "exact_url": (lambda s, d: f'url:"{_one(table(s, d, "pages").agg(F.min("url")))}"', "", "select page_id id, 1 e from pages where url = (select min(url) from pages)"),
    "url_part": ("urlpart:/en/", "", "select page_id id, 1 e from pages where contains(url, '/en/')"),
    "host": (lambda s, d: f'host:"{_one(_hosts(s, d).agg(F.min("h")))}"', "", f"select page_id id, 1 e from pages where {O.HOST} = (select min({O.HOST}) from pages)"),
    "site": (lambda s, d: f'site:"{_one(_hosts(s, d).agg(F.min(T.canonical_host(F.col("h")))))}"', "", f"select page_id id, 1 e from pages where {O.CHOST} = (select min({O.CHOST}) from pages)"),
    "domain_suffix": ("domain:org", "", f"select page_id id, 1 e from pages where {O.HOST} like '%.org'"),
    "linking_to": (lambda s, d: f"linksto:{_hub(s, d)}", "", f"select src id, 1 e from e_slug where dst = {_HUB}"),
    "linked_from": (lambda s, d: f"linkedfrom:{_hub(s, d)}", "", f"select dst id, 1 e from e_slug where src = {_HUB}"),
    "foreign_to_site": (lambda s, d: f'foreign:"{_one(graph(s, d, "slug")[0].groupBy("site").count().orderBy(F.desc("count"), "site").select("site"))}"', "", f"select distinct src id, 1 e from e_slug join n_slug a on a.id = src join n_slug b on b.id = dst where b.site = {_TOPSITE} and a.site <> b.site"),
    "similar_to": (lambda s, d: f"similar:{_one(L.similar_linked(s, d).agg(F.min('src')))}", L.LINKED, "select dst id, 1 e from res where src = (select min(src) from res)"),
    "having_keyword": (lambda s, d: f'keyword:"{_one(L.page_keywords(s, d).groupBy("term").count().orderBy(F.desc("count"), "term").select("term"))}"', L.PAGE_KW, "select id, 1 e from kw where term = (select term from kw group by term order by count(*) desc, term limit 1)"),
    "listed_in": ("category:en", "", "select page_id id, 1 e from pages where regexp_extract(url, '^https?://[^/?#]+/([^/?#]+)/', 1) = 'en'"),
    "score_at_least": ("score:60", "", "select id, 1 e from pc where code >= 60"),
}
_IN_X, _IN_L = "where id in (select id from x)", "where id in (select id from lf)"
COMBINED = {
    "AND": f"select * from x {_IN_L} union all select * from lf {_IN_X}", "OR": "select * from x union all select * from lf", "ANDNOT": "select * from x where id not in (select id from lf)",
    "XOR": "select * from x where id not in (select id from lf) union all select * from lf where id not in (select id from x)", "BOOST": f"select * from x union all select * from lf {_IN_X}",
    "DEMOTE": f"select * from x union all select id, -e from lf {_IN_X}",
}


def _text_of(text, spark: SparkSession, sf: str) -> str:
    return text if isinstance(text, str) else text(spark, sf)


for _i, (_n, (_t, _c, _s)) in enumerate(LEAVES.items()):
    _ctes = f"with {L.PAGES}{', ' if _c else ''}{_c}, lf as ({_s})"
    query(f"leaf_{_n}", f"{_ctes} select id, sum(e)::bigint evidence from lf group by id")(lambda spark, sf, t=_t: run(spark, sf, _text_of(t, spark, sf), "pages"))
    _op = list(COMBINED)[_i % len(COMBINED)]
    query(f"combine_{_n}", f"{_ctes}, x as (select id, 1 e from ptok where term = 'and') select id, sum(e)::bigint evidence from ({COMBINED[_op]}) group by id")(
        lambda spark, sf, t=_t, op=_op: run(spark, sf, f"and {op} {_text_of(t, spark, sf)}", "pages")
    )

_SPELL = f"with {O.TOK}, w as (select term, count(*) n from tok group by term) select term, n, levenshtein(term, 'lisenced') d from w where levenshtein(term, 'lisenced') <= 2"
query("query_spelling", _SPELL)(lambda s, d: L.suggest(L.known_words(s, d, "documents"), "lisenced"))


# -- ranking ----------------------------------------------------------------------------------------------------------------------------

RANK = "n * 4 + code"


EVIDENCE_RANK = "n * 4 + k + code"
_ONE = evidence_sql()


@query("query_one_word", f"{_ONE} select id, {EVIDENCE_RANK} rank from wpost where term = '{A}' order by rank desc, id limit 10")
def one_word(spark: SparkSession, sf: str, word: str = A, k: int = 10) -> DataFrame:
    """The k best documents for a word, by its occurrences in the text, the codes of documents whose links say it, and the document's own code."""
    return all_evidence(spark, sf).where(F.col("term") == word).select("id", F.expr(EVIDENCE_RANK).alias("rank")).orderBy(F.desc("rank"), "id").limit(k)


@query("query_multi_word", f"with {POST} select id, x.n * 4 + y.n * 4 + x.code rank from post x join post y using (id) where x.term = '{A}' and y.term = '{C}' order by rank desc, id limit 10")
def multi_word(spark: SparkSession, sf: str, words: tuple[str, ...] = (A, C), k: int = 10) -> DataFrame:
    """The k best documents that have all words."""
    p = postings(spark, sf)
    j = p.where(F.col("term") == words[0]).select("id", "n", "code")
    for w in words[1:]:
        j = j.join(p.where(F.col("term") == w).select("id", F.col("n").alias("m")), "id").select("id", (F.col("n") + F.col("m")).alias("n"), "code")
    return j.select("id", F.expr("n * 4 + code").alias("rank")).orderBy(F.desc("rank"), "id").limit(k)


@query("query_union", f"with {POST} select id, sum(n * 4)::bigint + max(code) rank from post where term in ('{A}', '{C}') group by id order by rank desc, id limit 10")
def union_(spark: SparkSession, sf: str) -> DataFrame:
    p = postings(spark, sf).where(F.col("term").isin(A, C))
    return p.groupBy("id").agg((F.sum(F.col("n") * 4) + F.max("code")).alias("rank")).orderBy(F.desc("rank"), "id").limit(10)


def banded(lists: list[DataFrame], k: int, bands: int = 8) -> tuple[DataFrame, int, int]:
    """First k ids by code that are in all score-sorted lists (id, code, band), bands read, and postings read.

    Bands go from the best codes down; every document of an earlier band beats all of later ones, so reading stops as soon as k are found.  Only
    counts reach the driver.
    """
    got, read = None, 0
    for b in range(bands):
        part = [x.where(F.col("band") == b) for x in lists]
        read += sum(x.count() for x in part)
        both = part[0].select("id", "code")
        for x in part[1:]:
            both = both.join(x.select("id"), "id", "left_semi")
        got = cut(both if got is None else got.unionByName(both))
        if got.count() >= k:
            return got.orderBy(F.desc("code"), "id").limit(k), b + 1, read
    return got.orderBy(F.desc("code"), "id").limit(k), bands, read


def band_edges(codes: DataFrame, bands: int = 8) -> list[int]:
    """Codes at which bands begin, each holding about as many documents."""
    q = codes.agg(F.percentile_approx("code", [1 - (i + 1) / bands for i in range(bands - 1)], 10000)).first()[0] or []
    return sorted(set(q), reverse=True)


def with_bands(post: DataFrame, edges: list[int]) -> DataFrame:
    band = F.lit(len(edges))
    for i in reversed(range(len(edges))):
        band = F.when(F.col("code") >= edges[i], F.lit(i)).otherwise(band)
    return post.withColumn("band", band)


def first_by_code(spark: SparkSession, sf: str, words: list[str], k: int, bands: int = 8) -> tuple[DataFrame, int, int]:
    """First k documents by code that have all words, bands read, and postings read, from the stored lists.

    A band is a range of codes; the lists are laid out by word and falling code, so reading a band touches only its row groups.
    """
    edges = band_edges(doc_codes(spark, sf), bands)
    p, got, read = posting_table(spark, sf).select("term", "id", "code"), None, 0
    for b in range(len(edges) + 1):
        own = F.lit(True) if b == len(edges) else F.col("code") >= edges[b]
        own = own if b == 0 else own & (F.col("code") < edges[b - 1])
        part = cut(p.where(F.col("term").isin(*words) & own))
        both = part.groupBy("id", "code").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") == len(set(words))).select("id", "code")
        read += part.count()
        got = cut(both if got is None else got.unionByName(both))
        if got.count() >= k:
            break
    return got.orderBy(F.desc("code"), "id").limit(k), b + 1, read


@query("query_early_termination", f"with {POST} select id, x.code from post x join post y using (id) where x.term = 'the' and y.term = 'of' order by x.code desc, id limit 10")
def early(spark: SparkSession, sf: str) -> DataFrame:
    return first_by_code(spark, sf, ["the", "of"], 10)[0]


@query("query_early_termination_cost")
def early_cost(spark: SparkSession, sf: str) -> DataFrame:
    """Bands and postings read for the first k, beside the whole lists."""
    total = postings(spark, sf).where(F.col("term").isin("the", "of")).count()
    rows = [(k, *first_by_code(spark, sf, ["the", "of"], k)[1:], total) for k in (1, 10, 50)]
    return spark.createDataFrame(rows, "k int, bands int, read long, total long")


#: A list of at most so many ids is sent to where the other lies.
LOOKED_UP = 1_000_000


def intersect(long_: DataFrame, short: DataFrame, mode: str = "seq") -> tuple[DataFrame, int]:
    """Ids in both lists, and the postings or probes it takes: merged in order, or the short one looked up in the long one."""
    if mode == "seq":
        return long_.select("id").join(short.select("id").hint("merge"), "id"), long_.count() + short.count()
    n, m = short.count(), long_.count()
    few = F.broadcast(short.select("id")) if n <= LOOKED_UP else short.select("id")
    return long_.select("id").join(few, "id", "left_semi"), n * max(1, m.bit_length())


@query("query_zigzag")
def zigzag(spark: SparkSession, sf: str) -> DataFrame:
    p = postings(spark, sf)
    long_ = p.where("term = 'the'")
    rare = p.groupBy("term").count().where("count between 4 and 6").orderBy("term").limit(1).select("term")
    short, rows = cut(p.join(F.broadcast(rare), "term", "left_semi")), []
    for mode in ("seq", "zigzag"):
        df, cost = intersect(long_, short, mode)
        rows.append((mode, df.count(), cost))
    return spark.createDataFrame(rows, "mode string, found long, cost long")


@query("query_cluster_by_site", f"with {POST}, r as (select id, {RANK} rank, source site from post join documents on doc_id = id where term = '{B}') select site, id, rank, row_number() over w r, count(*) over (partition by site) n from r window w as (partition by site order by rank desc, id) qualify row_number() over w <= 2")
def by_site(spark: SparkSession, sf: str) -> DataFrame:
    """The two best of each site and how many there are."""
    r = postings(spark, sf).where(F.col("term") == B).join(L.sites(spark, sf), "id").select("id", "site", F.expr(RANK).alias("rank"))
    w = Window.partitionBy("site")
    return r.withColumns({"r": F.row_number().over(w.orderBy(F.desc("rank"), "id")), "n": F.count(F.lit(1)).over(w)}).where("r <= 2")


@query("query_snippets", f"with d as (select doc_id id, {O.WORDS.format('text')} w from documents), p as (select id, w, list_position(w, '{A}') p from d where list_contains(w, '{A}')) select id, array_to_string(w[greatest(p - 4, 1) : p - 1], ' ') || ' [' || w[p] || '] ' || array_to_string(w[p + 1 : p + 4], ' ') snippet from p")
def snippets(spark: SparkSession, sf: str) -> DataFrame:
    """Words around the first match, the match marked."""
    d = table(spark, sf, "documents").select(F.col("doc_id").alias("id"), T.words(F.col("text")).alias("w")).withColumn("p", F.array_position("w", F.lit(A)).cast("int")).where("p > 0")
    lo = F.greatest(F.col("p") - 4, F.lit(1))
    return d.select("id", F.concat(F.array_join(F.slice("w", lo, F.col("p") - lo), " "), F.lit(" ["), F.element_at("w", F.col("p")), F.lit("] "), F.array_join(F.slice("w", F.col("p") + 1, F.lit(4)), " ")).alias("snippet"))


@query("query_url_info", f"{_ONE}, top as (select id, {EVIDENCE_RANK} rank from wpost where term = '{A}' order by rank desc, id limit 10) select id, rank, lang, source, n_chars from top join documents on doc_id = id")
def url_info(spark: SparkSession, sf: str) -> DataFrame:
    """Records of the k best, fetched together: k ids are broadcast."""
    d = table(spark, sf, "documents").select(F.col("doc_id").alias("id"), "lang", "source", "n_chars")
    return d.join(F.broadcast(one_word(spark, sf)), "id").select("id", "rank", "lang", "source", "n_chars")


@query("query_phrase_accelerated", f"with {BASE} select a.id, count(*) evidence from a join b on a.id = b.id and b.pos = a.pos + 1 group by a.id")
def phrase_accelerated(spark: SparkSession, sf: str) -> DataFrame:
    """Adjacent words that make a phrase of the dictionary are answered from its own list."""
    known = frozenset(r[0] for r in posting_phrase(spark, sf).where(F.col("term") == f"{A} {B}").select("term").limit(1).collect())
    h = Q.plan(Q.with_phrases(Q.parse(f"{A} ADJ {B}"), known), partial(L.leaf, spark, sf, "documents"))
    return h.groupBy("id").agg(F.count(F.lit(1)).alias("evidence"))


@query("query_named_clusters", kw_sql(f", r as (select distinct id from tok where term = '{B}'), k as (select term, count(*) n, sum(kscore)::bigint w from kw join r using (id) group by term) select id, arg_max(term, (n, w, term)) cluster from kw join r using (id) join k using (term) group by id"))
def named(spark: SparkSession, sf: str) -> DataFrame:
    """Each result under the keyword that most of the results share."""
    r = postings(spark, sf).where(F.col("term") == B).select("id")
    k = keyword_table(spark, sf).join(r, "id").select("id", "term", "kscore")
    g = k.groupBy("term").agg(F.count(F.lit(1)).alias("n"), F.sum("kscore").alias("w"))
    return k.join(g, "term").groupBy("id").agg(F.max(F.struct("n", "w", "term")).alias("m")).select("id", F.col("m.term").alias("cluster"))


@query("view_page_keywords", kw_sql("select id, term, kscore from kw where r <= 10 and id = (select min(id) from kw)"))
def view_keywords(spark: SparkSession, sf: str) -> DataFrame:
    k = keyword_table(spark, sf)
    return k.join(F.broadcast(k.agg(F.min("id").alias("id"))), "id").where("r <= 10").select("id", "term", "kscore")


@query("view_linked_like", f"with {_LINKED}, {COMBINE} select src, dst, sim from res where src = (select min(src) from res)")
def view_linked(spark: SparkSession, sf: str) -> DataFrame:
    s = q_linked(spark, sf)
    return s.join(F.broadcast(s.agg(F.min("src").alias("src"))), "src").select("src", "dst", "sim")


@query("view_textually_like", _text_sql("select src, dst, sim from res where src = (select max(src) from res)"))
def view_textual(spark: SparkSession, sf: str) -> DataFrame:
    s = similar_textual(spark, sf)
    return s.join(F.broadcast(s.agg(F.max("src").alias("src"))), "src").select("src", "dst", "sim")


@query("keyword_to_pages", kw_sql("select term, count(*) pages, sum(kscore)::bigint weight from kw group by term"))
def keyword_of(spark: SparkSession, sf: str) -> DataFrame:
    return keyword_table(spark, sf).groupBy("term").agg(F.count(F.lit(1)).alias("pages"), F.sum("kscore").alias("weight"))


@query("query_cached")
def cached(spark: SparkSession, sf: str) -> DataFrame:
    """Seconds of a one-word query on the stored index, and on its lists kept in memory."""
    import time

    rows = []
    for policy in ("none", "persist"):
        p = postings(spark, sf)
        if policy == "persist":
            p = p.persist()
            p.count()
        t = time.time()
        n = len(p.where(F.col("term") == A).orderBy(F.desc("code"), "id").limit(10).collect())
        rows.append((policy, n, time.time() - t))
        if policy == "persist":
            p.unpersist()
    return spark.createDataFrame(rows, "policy string, results long, seconds double")


__all__ = ["run", "hits"]
