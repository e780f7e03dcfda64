"""The basic query types: each gives hits of one kind and argument, so all combine under every connective of the query language.

Two collections answer queries: the texts of ``documents`` (which have no addresses or titles), and ``pages``.  A hit is (id, pos, sent, e); what has
no place in a text has no pos and no sent, so connectives that compare places find nothing in it.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linkloom.functions import oracle as O
from linkloom.functions import text as T
from linkloom.operators.graph import scores
from linkloom.operators.indexing import PC, _codes, hits_of, posting_table
from linkloom.operators.keywords import KeywordSpec, cand_sql, candidates, choose, choose_sql, doc_listing, keyword_table, scored
from linkloom.operators.phrases import posting_phrase
from linkloom.operators.similar import COMBINE, combine, link_lists, linked, similar_textual
from linkloom.operators.statistics import df_bounds
from linkloom.sources.graphs import doc_links, graph
from linkloom.sources.tables import stored, table

GRAPH = {"documents": "doc", "pages": "slug"}
#: Name in a query text, and what it finds.
KINDS = {
    "any": "a word in text, title or links", "word": "a word of the text", "anchor": "a word of links to the page", "phrase": "words side by side", "title": "a prominent word", "prefix": "the beginning of a word",
    "fuzzy": "the known word nearest to a misspelt one", "url": "an address", "urlpart": "a part of the address", "host": "a host name", "site": "a site", "domain": "the end of the host name",
    "linksto": "pages that link to a page", "linkedfrom": "pages that a page links to", "foreign": "pages of other sites that link into a site", "similar": "pages similar to a page",
    "keyword": "pages with a keyword", "category": "pages listed in a category", "score": "pages of a score code or better",
}


def page_places(spark: SparkSession, sf: str) -> DataFrame:
    """(zone, term, id, code, hits) of pages: places in the visible text, in the title, and one empty place for each link whose text has the word."""

    def make() -> DataFrame:
        pages = table(spark, sf, "pages")
        none = F.struct(F.lit(None).cast("int").alias("pos"), F.lit(None).cast("int").alias("sent"))
        text = hits_of(pages.select(F.col("page_id").alias("doc_id"), T.visible(F.col("html")).alias("text"))).select(F.lit("text").alias("zone"), "term", "id", "hits")
        title = pages.select(F.col("page_id").alias("id"), F.explode(T.words(F.regexp_extract("html", "<title>([^<]*)", 1))).alias("term"))
        n = pages.agg(F.count(F.lit(1)).alias("n"))
        at = (T.hash32(F.concat("href", F.lit("|"), (F.col("src") % 31).cast("string"))) % F.col("n")).alias("id")
        link = T.links(pages).crossJoin(F.broadcast(n)).select("src", at, "anchor").where("src <> id").select("id", F.explode(T.words(F.col("anchor"))).alias("term"))
        out = text
        for zone, rows in (("title", title), ("link", link)):
            out = out.unionByName(rows.groupBy("term", "id").agg(F.collect_list(none).alias("hits")).select(F.lit(zone).alias("zone"), "term", "id", "hits"))
        return out.join(_codes(spark, sf, "slug"), "id").select("zone", "term", "id", "code", "code16", "hits")

    return stored(spark, sf, "page_places", make, ["zone", "term", F.desc("code16"), "id"])


def places(spark: SparkSession, sf: str, of: str, zone: str) -> DataFrame:
    """(id, term, pos, sent, e) of one zone."""
    if of == "documents" and zone == "link":
        e = doc_links(spark, sf)
        return e.select(F.col("dst").alias("id"), "term", F.lit(None).cast("int").alias("pos"), F.lit(None).cast("int").alias("sent"), F.lit(1).cast("long").alias("e"))
    p = posting_table(spark, sf) if of == "documents" else page_places(spark, sf).where(F.col("zone") == zone)
    return p.select("id", "term", F.explode("hits").alias("h")).select("id", "term", "h.pos", "h.sent", F.lit(1).cast("long").alias("e"))


def page_evidence(spark: SparkSession, sf: str) -> DataFrame:
    """(term, id, n, code, k) of pages: occurrences in the text, and the codes of the pages whose links say the word."""
    text = page_places(spark, sf).where("zone = 'text'").select("term", "id", F.size("hits").cast("long").alias("n"), F.lit(0).cast("long").alias("k"))
    pages = table(spark, sf, "pages")
    n = pages.agg(F.count(F.lit(1)).alias("n"))
    at = (T.hash32(F.concat("href", F.lit("|"), (F.col("src") % 31).cast("string"))) % F.col("n")).alias("id")
    link = T.links(pages).crossJoin(F.broadcast(n)).select("src", at, "anchor").where("src <> id").select("src", "id", F.explode(T.words(F.col("anchor"))).alias("term"))
    codes = _codes(spark, sf, "slug").select("id", "code")
    k = link.join(codes.withColumnRenamed("id", "src"), "src").groupBy("term", "id").agg(F.sum("code").alias("k"))
    both = text.unionByName(k.select("term", "id", F.lit(0).cast("long").alias("n"), "k")).groupBy("term", "id").agg(F.sum("n").alias("n"), F.sum("k").alias("k"))
    return both.join(codes, "id").select("term", "id", "n", "code", "k")


def page_keywords(spark: SparkSession, sf: str) -> DataFrame:
    """(id, term, kscore, r): keywords of pages, by the rules of the documents'."""

    def make() -> DataFrame:
        pages = table(spark, sf, "pages")
        return choose(candidates(scored(page_evidence(spark, sf), df_bounds(pages)), pages.count()))

    return stored(spark, sf, "page_keywords", make)


def suggest(words: DataFrame, wrong: str, most: int = 2) -> DataFrame:
    """(term, n, d): known words within ``most`` edits, nearest first, then most frequent.  Length cuts candidates before distances are taken."""
    c = words.where(F.length("term").between(len(wrong) - most, len(wrong) + most)).withColumn("d", F.levenshtein("term", F.lit(wrong)))
    return c.where(F.col("d") <= most).orderBy("d", F.desc("n"), "term")


def known_words(spark: SparkSession, sf: str, of: str) -> DataFrame:
    p = posting_table(spark, sf) if of == "documents" else page_places(spark, sf).where("zone = 'text'")
    return p.groupBy("term").agg(F.sum(F.size("hits")).alias("n"))


def _phrase(spark: SparkSession, sf: str, of: str, arg: str) -> DataFrame:
    """From the phrase's own list if it is one of the dictionary, else by the places of its words."""
    ws = arg.split()
    if of == "documents" and 2 <= len(ws) <= 4:
        own = posting_phrase(spark, sf).where(F.col("term") == " ".join(ws))
        if not own.isEmpty():
            return own.select("id", F.explode("positions").alias("pos")).select("id", "pos", F.lit(None).cast("int").alias("sent"), F.lit(1).cast("long").alias("e"))
    return by_words(spark, sf, of, ws)


def by_words(spark: SparkSession, sf: str, of: str, ws: list[str]) -> DataFrame:
    """Hits of words side by side, from the places of each."""
    h = places(spark, sf, of, "text")
    out = h.where(F.col("term") == ws[0]).drop("term")
    for i, w in enumerate(ws[1:], 1):
        out = out.join(h.where(F.col("term") == w).select("id", (F.col("pos") - i).alias("pos")), ["id", "pos"], "left_semi")
    return out


def _ids(df: DataFrame) -> DataFrame:
    none = F.lit(None).cast("int")
    return df.select("id").distinct().select("id", none.alias("pos"), none.alias("sent"), F.lit(1).cast("long").alias("e"))


def sites(spark: SparkSession, sf: str, of: str = "documents") -> DataFrame:
    """(id, site)"""
    if of == "documents":
        return table(spark, sf, "documents").select(F.col("doc_id").alias("id"), F.col("source").alias("site"))
    return table(spark, sf, "pages").select(F.col("page_id").alias("id"), T.canonical_host(T.host(F.col("url"))).alias("site"))


def leaf(spark: SparkSession, sf: str, of: str, kind: str, arg: str) -> DataFrame:
    """Hits of a basic query type over a collection."""
    if kind not in KINDS:
        raise ValueError(f"no basic query {kind}; there are {', '.join(KINDS)}")
    g = GRAPH[of]
    if kind in ("word", "anchor", "title"):
        zone = {"word": "text", "anchor": "link", "title": "title"}[kind]
        if of == "documents" and zone == "title":
            raise ValueError("documents have no titles")
        return places(spark, sf, of, zone).where(F.col("term") == arg.lower()).drop("term")
    if kind == "any":
        parts = [leaf(spark, sf, of, k, arg) for k in (("word", "anchor") if of == "documents" else ("word", "anchor", "title"))]
        out = parts[0]
        for p in parts[1:]:
            out = out.unionByName(p)
        return out
    if kind == "phrase":
        return _phrase(spark, sf, of, arg.lower())
    if kind == "prefix":
        return places(spark, sf, of, "text").where(F.col("term").startswith(arg.lower())).drop("term")
    if kind == "fuzzy":
        near = suggest(known_words(spark, sf, of), arg.lower()).first()
        return leaf(spark, sf, of, "word", near.term if near else arg)
    if kind in ("url", "urlpart", "host", "domain"):
        if of == "documents":
            raise ValueError("documents have no addresses")
        p = table(spark, sf, "pages").select(F.col("page_id").alias("id"), "url", T.host(F.col("url")).alias("host"))
        want = {"url": F.col("url") == arg, "urlpart": F.contains("url", F.lit(arg)), "host": F.col("host") == arg.lower(), "domain": F.endswith("host", F.lit("." + arg.lower()))}[kind]
        return _ids(p.where(want))
    if kind == "site":
        return _ids(sites(spark, sf, of).where(F.col("site") == arg))
    if kind == "linksto":
        return _ids(graph(spark, sf, g)[1].where(F.col("dst") == int(arg)).select(F.col("src").alias("id")))
    if kind == "linkedfrom":
        return _ids(graph(spark, sf, g)[1].where(F.col("src") == int(arg)).select(F.col("dst").alias("id")))
    if kind == "foreign":
        nodes, edges = graph(spark, sf, g)
        into = edges.join(nodes.where(F.col("site") == arg).select(F.col("id").alias("dst")), "dst", "left_semi")
        return _ids(into.join(nodes.where(F.col("site") != arg).select(F.col("id").alias("src")), "src", "left_semi").select(F.col("src").alias("id")))
    if kind == "similar":
        s = similar_textual(spark, sf) if of == "documents" else similar_linked(spark, sf)
        return _ids(s.where(F.col("src") == int(arg)).select(F.col("dst").alias("id")))
    if kind == "keyword":
        k = keyword_table(spark, sf) if of == "documents" else page_keywords(spark, sf)
        return _ids(k.where(F.col("term") == arg.lower()))
    if kind == "category":
        return _ids((doc_listing(spark, sf) if of == "documents" else page_listing(spark, sf)).where(F.col("key") == arg))
    return _ids(_codes(spark, sf, g).where(F.col("code") >= int(arg)))


def similar_linked(spark: SparkSession, sf: str) -> DataFrame:
    return stored(spark, sf, "similar_linked", lambda: combine(linked(link_lists(spark, sf), _codes(spark, sf, "slug").select("id", "code"))))


def page_listing(spark: SparkSession, sf: str) -> DataFrame:
    """(id, key): the category that lists a page is the first folder of its address."""
    return table(spark, sf, "pages").select(F.col("page_id").alias("id"), F.regexp_extract("url", "^https?://[^/?#]+/([^/?#]+)/", 1).alias("key"))


# -- twins ------------------------------------------------------------------------------------------------------------------------------

_W = O.WORDS.format
_SLUG_AT = O.h32("href || '|' || (src % 31)")
#: CTEs over pages: ptok (id, pos, term), ptitle and plink (id, term), plw (src, id, term), and what the graph has.
PAGES = f"""{PC}, ptok as (select id, unnest(range(1, len(w) + 1)) pos, unnest(w) term from (select page_id id, {_W(O.visible())} w from pages)),
ptitle as (select page_id id, unnest({_W("regexp_extract(html, '<title>([^<]*)', 1)")}) term from pages),
plw as (select src, id, unnest({_W('anchor')}) term from (select src, {_SLUG_AT} % n id, anchor from links, cnt) where src <> id), plink as (select id, term from plw)"""
#: Keywords of pages, as ``kw``.
PAGE_KW = f"""pe as (select term, id, sum(n)::bigint n, sum(k)::bigint k from (select term, id, count(*) n, 0 k from ptok group by term, id union all select term, plw.id, 0, sum(code) from plw join pc on pc.id = src group by term, plw.id) group by term, id),
wpost as (select term, id, n, k, code from pe join pc using (id)), {cand_sql(KeywordSpec()).replace('from documents', 'from pages')}, {choose_sql()}"""
LINKED = f"ll as (select src page, ord, {_SLUG_AT} % n dst from links, cnt), lc as (select page, ord, dst, code from ll join pc on id = page where code >= 1), ev as (select a.dst src, b.dst dst, a.code // abs(a.ord - b.ord) e from lc a join lc b on a.page = b.page and abs(a.ord - b.ord) between 1 and 2 and a.dst <> b.dst), {COMBINE}"

__all__ = ["leaf", "places", "scores", "sites", "suggest"]
