"""Parsing pages and texts, and the unsorted indexes that come of it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from linkloom.catalog import query
from linkloom.functions import oracle as O
from linkloom.functions import text as T
from linkloom.functions.htmlparse import links_in_context
from linkloom.sources.tables import table


@query("url_normalise", f"select page_id, {O.canon()} canonical from pages")
def url_normalise(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "pages").select("page_id", T.canonical_url(F.col("url")).alias("canonical"))


@query("html_visible_text", f"select page_id, length(v) n, md5(v) body from (select page_id, {O.visible()} v from pages)")
def html_visible(spark: SparkSession, sf: str) -> DataFrame:
    v = table(spark, sf, "pages").select("page_id", T.visible(F.col("html")).alias("v"))
    return v.select("page_id", F.length("v").alias("n"), F.md5("v").alias("body"))


_MAIN = O.visible("regexp_replace(regexp_replace(regexp_replace(html, '(?s)<nav>.*?</nav>', ' ', 'g'), '(?s)<div class=\"ad\">.*?</div>', ' ', 'g'), '(?s)<footer>.*?</footer>', ' ', 'g')")


@query("html_main_text", f"select page_id, length(v) n, md5(v) body from (select page_id, {_MAIN} v from pages)")
def html_main(spark: SparkSession, sf: str) -> DataFrame:
    v = table(spark, sf, "pages").select("page_id", T.main_text(F.col("html")).alias("v"))
    return v.select("page_id", F.length("v").alias("n"), F.md5("v").alias("body"))


@query("text_documents", f"select doc_id, length(text) chars, len(string_split(text, chr(10))) lines, len({O.WORDS.format('text')}) words from documents")
def text_documents(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "documents").select("doc_id", F.length("text").alias("chars"), F.size(F.split("text", "\n")).alias("lines"), F.size(T.words(F.col("text"))).alias("words"))


@query("tokenize_positions", f"with {O.STOK} select id, count(*) words, max(sent) last_sent, max(pos) longest, sum({O.h32('term')})::bigint checksum from stok group by id")
def tokenize(spark: SparkSession, sf: str) -> DataFrame:
    t = T.sentence_tokens(table(spark, sf, "documents"))
    return t.groupBy("id").agg(F.count(F.lit(1)).alias("words"), F.max("sent").alias("last_sent"), F.max("pos").alias("longest"), F.sum(T.hash32(F.col("term"))).alias("checksum"))


ZONES = (("title", 8), ("h1", 6), ("b", 3), ("p", 1))


def prominence(pages: DataFrame) -> DataFrame:
    """(page_id, term, weight): occurrences weighted by the zone they stand in."""
    out = None
    for zone, w in ZONES:
        body = F.array_join(F.regexp_extract_all("html", F.lit(f"<{zone}>([^<]*)"), F.lit(1)), " ")
        one = pages.select("page_id", F.explode(T.words(body)).alias("term"), F.lit(w).alias("w"))
        out = one if out is None else out.unionByName(one)
    return out.groupBy("page_id", "term").agg(F.sum("w").alias("weight"))


_ZONE_SQL = " union all ".join(f"select page_id, unnest({O.WORDS.format(f'array_to_string(regexp_extract_all(html, {chr(39)}<{z}>([^<]*){chr(39)}, 1), {chr(39)} {chr(39)})')}) term, {w} w from pages" for z, w in ZONES)


@query("prominence", f"select page_id, term, sum(w)::bigint weight from ({_ZONE_SQL}) group by page_id, term")
def q_prominence(spark: SparkSession, sf: str) -> DataFrame:
    return prominence(table(spark, sf, "pages"))


@query("links_extract", f"with {O.LINKS} select src, ord, href, anchor from links")
def links_extract(spark: SparkSession, sf: str) -> DataFrame:
    return T.links(table(spark, sf, "pages")).select("src", "ord", "href", "anchor")


@query("link_resolve", f"with {O.LINKS}, r as (select src, ord, regexp_extract(url, '^(https?://[^/?#]+)', 1) || href url from links) select src, ord, url target, {O.canon()} canonical from r")
def link_resolve(spark: SparkSession, sf: str) -> DataFrame:
    r = T.links(table(spark, sf, "pages")).withColumn("target", T.resolved(F.col("url"), F.col("href")))
    return r.select("src", "ord", "target", T.canonical_url(F.col("target")).alias("canonical"))


@query("link_context")
def link_context(spark: SparkSession, sf: str) -> DataFrame:
    return links_in_context(table(spark, sf, "pages")).select("src", "ord", "target", "anchor", F.array_join("context", " ").alias("context"))


@query("link_headers")
def link_headers(spark: SparkSession, sf: str) -> DataFrame:
    return links_in_context(table(spark, sf, "pages")).select("src", "ord", "target", F.size("headings").alias("n"), F.array_join("headings", " / ").alias("headings"))


@query("link_prominence", f"with {O.LINKS}, w as (select src, ord, 1000 // (ord + 1) w from links) select src, ord, w weight, w * 1000 // sum(w) over (partition by src) share from w")
def link_prominence(spark: SparkSession, sf: str) -> DataFrame:
    """A link weighs less the later it stands; share: per mille of the page's links."""
    w = T.links(table(spark, sf, "pages")).select("src", "ord", F.expr("1000 div (ord + 1)").alias("weight"))
    return w.withColumn("total", F.sum("weight").over(Window.partitionBy("src"))).select("src", "ord", "weight", F.expr("weight * 1000 div total").alias("share"))


def hot_dictionary(tokens: DataFrame, k: int) -> DataFrame:
    """The k most frequent words, small enough to resolve words where they are read."""
    return tokens.groupBy("term").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "term").limit(k)


@query("hot_dictionary", f"with {O.TOK} select term, count(*) n from tok group by term order by n desc, term limit 200")
def q_hot(spark: SparkSession, sf: str) -> DataFrame:
    return hot_dictionary(T.tokens(table(spark, sf, "documents")), 200)


@query("hot_dictionary_sketch")
def q_hot_sketch(spark: SparkSession, sf: str) -> DataFrame:
    """The same in one pass without a shuffle by word."""
    t = T.tokens(table(spark, sf, "documents"))
    return t.agg(F.expr("approx_top_k(term, 200, 20000)").alias("k")).select(F.explode("k").alias("e")).select(F.col("e.item").alias("term"), F.col("e.count").alias("n"))


@query("term_ids", f"with {O.TOK}, t as (select distinct term, {O.h32('term')} id from tok) select id % 2040 part, count(*) terms, count(*) - count(distinct id) collisions from t group by part")
def term_ids(spark: SparkSession, sf: str) -> DataFrame:
    """Words of each of 2040 parts by the hash of their name, and ids that more than one word got."""
    t = T.tokens(table(spark, sf, "documents")).select("term").distinct().withColumn("id", T.hash32(F.col("term")))
    return t.groupBy((F.col("id") % 2040).alias("part")).agg(F.count(F.lit(1)).alias("terms"), (F.count(F.lit(1)) - F.countDistinct("id")).alias("collisions"))


@query("inverted_unsorted", f"with {O.TOK} select term, id, count(*) n, min(pos) first, max(pos) last, string_agg(pos::varchar, ',' order by pos) positions from tok group by term, id")
def inverted(spark: SparkSession, sf: str) -> DataFrame:
    """Lists of words with the places in each document."""
    t = T.tokens(table(spark, sf, "documents")).groupBy("term", "id").agg(F.sort_array(F.collect_list("pos")).alias("p"))
    return t.select("term", "id", F.size("p").cast("long").alias("n"), F.get("p", F.lit(0)).alias("first"), F.element_at("p", -1).alias("last"), F.array_join(F.col("p").cast("array<string>"), ",").alias("positions"))


def link_words(pages: DataFrame) -> DataFrame:
    """(src, target, term) for each word of an anchor."""
    return T.links(pages).select("src", T.resolved(F.col("url"), F.col("href")).alias("target"), F.explode(T.words(F.col("anchor"))).alias("term"))


LINKW = f"{O.LINKS}, lw as (select src, regexp_extract(url, '^(https?://[^/?#]+)', 1) || href target, unnest({O.WORDS.format('anchor')}) term from links)"


@query("inverted_link_text", f"with {LINKW} select term, target, count(*) n, string_agg(distinct src::varchar, ',' order by src::varchar) srcs from lw group by term, target")
def inverted_links(spark: SparkSession, sf: str) -> DataFrame:
    w = link_words(table(spark, sf, "pages")).groupBy("term", "target").agg(F.count(F.lit(1)).alias("n"), F.sort_array(F.collect_set(F.col("src").cast("string"))).alias("s"))
    return w.select("term", "target", "n", F.array_join("s", ",").alias("srcs"))


@query("inverted_link_text_full")
def inverted_links_full(spark: SparkSession, sf: str) -> DataFrame:
    """(term, target, kind, n, pages): words of links, of the text around them and of the headings above them, each under its kind, with the pages that link."""
    c = links_in_context(table(spark, sf, "pages"))
    kinds = {"anchor": T.words(F.col("anchor")), "context": F.flatten(F.transform("context", T.words)), "heading": F.flatten(F.transform("headings", T.words))}
    out = None
    for kind, ws in kinds.items():
        one = c.select("src", "target", F.lit(kind).alias("kind"), F.explode(ws).alias("term"))
        out = one if out is None else out.unionByName(one)
    return out.groupBy("term", "target", "kind").agg(F.count(F.lit(1)).alias("n"), F.countDistinct("src").alias("pages"))


@query("forward_word_index", f"with {O.TOK} select id, count(distinct term) terms, md5(string_agg(term, ' ' order by pos)) body from tok group by id")
def forward(spark: SparkSession, sf: str) -> DataFrame:
    w = table(spark, sf, "documents").select(F.col("doc_id").alias("id"), T.words(F.col("text")).alias("w")).where("size(w) > 0")
    return w.select("id", F.size(F.array_distinct("w")).alias("terms"), F.md5(F.array_join("w", " ")).alias("body"))


@query("forward_link_word_index", f"with {LINKW} select src, string_agg(distinct term, ' ' order by term) terms from lw group by src")
def forward_links(spark: SparkSession, sf: str) -> DataFrame:
    w = link_words(table(spark, sf, "pages")).groupBy("src").agg(F.sort_array(F.collect_set("term")).alias("s"))
    return w.select("src", F.array_join("s", " ").alias("terms"))


@query("info_records", f"with {O.LINKS}, u as (select url, true fetched from pages union all select regexp_extract(url, '^(https?://[^/?#]+)', 1) || href, false from links), g as (select url, bool_or(fetched) f, count(*) seen from u group by url) select url, {O.HOST} host, {O.CHOST} site, f fetched, seen from g")
def info_records(spark: SparkSession, sf: str) -> DataFrame:
    """One record for each url ever seen."""
    pages = table(spark, sf, "pages")
    u = pages.select("url", F.lit(True).alias("f")).unionByName(T.links(pages).select(T.resolved(F.col("url"), F.col("href")).alias("url"), F.lit(False).alias("f")))
    u = u.groupBy("url").agg(F.bool_or("f").alias("fetched"), F.count(F.lit(1)).alias("seen"))
    h = T.host(F.col("url"))
    return u.select("url", h.alias("host"), T.canonical_host(h).alias("site"), "fetched", "seen")


@query("duplicate_pages", "select doc_id, min(doc_id) over (partition by md5(text)) keep from documents qualify row_number() over (partition by md5(text) order by doc_id) > 1")
def duplicates(spark: SparkSession, sf: str) -> DataFrame:
    """Exact copies and the smallest id of each; only hashes are shuffled."""
    d = table(spark, sf, "documents").select("doc_id", F.md5("text").alias("h"))
    return d.withColumn("keep", F.min("doc_id").over(Window.partitionBy("h"))).where("doc_id <> keep").select("doc_id", "keep")
