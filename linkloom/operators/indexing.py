"""Score codes, and indexes filled with them and sorted by them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from linkloom.catalog import query
from linkloom.functions import oracle as O
from linkloom.functions import text as T
from linkloom.operators import histogram as H
from linkloom.operators.graph import scores
from linkloom.operators.parsing import LINKW, link_words
from linkloom.sources.graphs import graph
from linkloom.sources.tables import stored, table


def code_of():
    return F.expr("score div 1000000")



def _codes(spark: SparkSession, sf: str, g: str) -> DataFrame:
    """(id, code, code16): whole millions of the score, and the code of two bytes that the histogram of all scores gives; both rise with the score."""

    def make() -> DataFrame:
        s = scores(spark, sf, g)
        h = H.fit(s, "score", buckets=64)
        return s.select("id", code_of().alias("code"), (H.code(F.col("score"), *H.quantiser(h)) if h else F.lit(0)).alias("code16"))

    return stored(spark, sf, f"codes_{g}", make)


def doc_codes(spark: SparkSession, sf: str) -> DataFrame:
    """(id, code) of documents."""
    return _codes(spark, sf, "doc").select("id", "code")


def page_codes(spark: SparkSession, sf: str) -> DataFrame:
    return _codes(spark, sf, "slug").select("id", "code")


def hits_of(docs: DataFrame) -> DataFrame:
    """(id, term, hits): the places of each word of a document, as (pos, sent); positions run through the text from 1, sentences are numbered."""
    d = docs.select(F.col("doc_id").alias("id"), F.transform(F.split("text", "[.?!\\n]+"), lambda s: T.words(s)).alias("s"))
    flat = F.flatten(F.transform("s", lambda w, i: F.transform(w, lambda t: F.struct(i.alias("sent"), t.alias("term")))))
    t = d.select("id", F.posexplode(flat).alias("p", "t")).select("id", "t.term", F.struct((F.col("p") + 1).alias("pos"), "t.sent").alias("h"))
    return t.groupBy("id", "term").agg(F.sort_array(F.collect_list("h")).alias("hits"))


def posting_table(spark: SparkSession, sf: str) -> DataFrame:
    """(term, id, n, first, code, code16, hits): the text index with all places, filled with score codes by one join on the document, each list by falling code."""

    def make() -> DataFrame:
        t = hits_of(table(spark, sf, "documents")).join(_codes(spark, sf, "doc"), "id")
        return t.select("term", "id", F.size("hits").cast("long").alias("n"), F.col("hits")[0]["pos"].alias("first"), "code", "code16", "hits")

    return stored(spark, sf, "posting", make, ["term", F.desc("code16"), "id"])


def postings(spark: SparkSession, sf: str) -> DataFrame:
    """(term, id, n, first, code) of the stored text index."""
    return posting_table(spark, sf).select("term", "id", "n", "first", "code")


DC = f"{O.vote('doc')}, dc as (select id, score // 1000000 code from s_doc)"
POST = f"{DC}, {O.TOK}, post as (select term, id, n, first, code from (select term, id, count(*) n, min(pos) first from tok group by term, id) join dc using (id))"
PC = f"{O.vote('slug')}, pc as (select id, score // 1000000 code from s_slug)"


@query("quantise_scores")
def quantise(spark: SparkSession, sf: str) -> DataFrame:
    """(id, score, code): 16-bit codes by the adaptive histogram of the scores."""
    s = scores(spark, sf, "part")
    return s.select("id", "score", H.code(F.col("score"), *H.quantiser(H.fit(s, "score", buckets=64))).alias("code"))


_Q = O.vote("part", rounds=5)


@query("quantise_linear", f"with {_Q} select id, (score - (select min(score) from s_part)) * 65535 // ((select max(score) from s_part) - (select min(score) from s_part)) code from s_part")
def quantise_linear(spark: SparkSession, sf: str) -> DataFrame:
    s = _part(spark, sf)
    ends = s.agg(F.min("score").alias("lo"), F.max("score").alias("hi"))
    return s.crossJoin(F.broadcast(ends)).select("id", F.expr("(score - lo) * 65535 div (hi - lo)").alias("code"))


def _part(spark: SparkSession, sf: str) -> DataFrame:
    from linkloom.operators.vote import VoteSpec

    return scores(spark, sf, "part", VoteSpec(rounds=5))


@query("quantise_log", f"with {_Q} select id, length(bin(score)) * 1024 + (score - (1::bigint << (length(bin(score)) - 1)::int)) * 1024 // (1::bigint << (length(bin(score)) - 1)::int) code from s_part where score > 0")
def quantise_log(spark: SparkSession, sf: str) -> DataFrame:
    """1024 codes to each doubling."""
    s = _part(spark, sf).where("score > 0").withColumn("b", F.length(F.bin("score")))
    return s.select("id", F.expr("b * 1024L + (score - shiftleft(1L, b - 1)) * 1024 div shiftleft(1L, b - 1)").alias("code"))


@query("quantise_equi_depth", f"with {_Q} select id, (rank() over (order by score) - 1) * 65535 // ((select count(*) from s_part) - 1) code from s_part")
def quantise_depth(spark: SparkSession, sf: str) -> DataFrame:
    """By rank; equal scores share a code.  Ranks come from counts of distinct scores, so one task sorts only those."""
    s = _part(spark, sf)
    n = s.groupBy("score").agg(F.count(F.lit(1)).alias("n"))
    below = F.sum("n").over(Window.orderBy("score").rowsBetween(Window.unboundedPreceding, -1))
    total = n.agg(F.sum("n").alias("total"))
    r = n.select("score", F.coalesce(below, F.lit(0)).alias("below")).crossJoin(F.broadcast(total))
    return s.join(r, "score").select("id", F.expr("below * 65535 div (total - 1)").alias("code"))


@query("quantiser_quality")
def quantiser_quality(spark: SparkSession, sf: str) -> DataFrame:
    """Distinct codes, pages that share a code, and inversions of order, of each quantiser."""
    s, out = _part(spark, sf), None
    coded = {"adaptive": s.select("id", H.code(F.col("score"), *H.quantiser(H.fit(s, "score", buckets=64))).cast("long").alias("code")), "linear": quantise_linear(spark, sf), "log": quantise_log(spark, sf), "equi_depth": quantise_depth(spark, sf)}
    for name, c in coded.items():
        j = c.join(s, "id").withColumn("before", F.max("code").over(Window.orderBy("score").rowsBetween(Window.unboundedPreceding, -1)))
        one = j.agg(F.lit(name).alias("quantiser"), F.countDistinct("code").alias("codes"), (F.countDistinct("score") - F.countDistinct("code")).alias("merged"), F.count_if(F.col("before") > F.col("code")).alias("inversions"))
        out = one if out is None else out.unionByName(one)
    return out


@query("fill_scores_text", f"with {POST} select term, id, n, first, code from post")
def fill_text(spark: SparkSession, sf: str) -> DataFrame:
    return postings(spark, sf)


@query("fill_scores_link", f"with {PC}, lw as (select src, regexp_extract(url, '^(https?://[^/?#]+)', 1) || href target, unnest({O.WORDS.format('anchor')}) term from links) select term, target, count(*) n, sum(code)::bigint weight from lw join pc on id = src group by term, target")
def fill_link(spark: SparkSession, sf: str) -> DataFrame:
    """Link-text index: the codes of the linking pages add up to the weight of word and target."""
    w = link_words(table(spark, sf, "pages")).join(page_codes(spark, sf), F.col("src") == F.col("id"))
    return w.groupBy("term", "target").agg(F.count(F.lit(1)).alias("n"), F.sum("code").alias("weight"))


@query("fill_scores_links", f"with {PC} select src, dst, a.code code_s, b.code code_d from e_slug join pc a on a.id = src join pc b on b.id = dst")
def fill_links(spark: SparkSession, sf: str) -> DataFrame:
    c, e = page_codes(spark, sf), graph(spark, sf, "slug")[1]
    return e.join(c.select(F.col("id").alias("src"), F.col("code").alias("code_s")), "src").join(c.select(F.col("id").alias("dst"), F.col("code").alias("code_d")), "dst")


@query("sort_link_index", f"with {PC}, lw as (select src, regexp_extract(url, '^(https?://[^/?#]+)', 1) || href target, unnest({O.WORDS.format('anchor')}) term from links), li as (select term, target, count(*) n, sum(code)::bigint weight from lw join pc on id = src group by term, target) select term, target, weight, row_number() over (partition by term order by weight desc, target) r from li")
def sort_links(spark: SparkSession, sf: str) -> DataFrame:
    """Each word's link targets by falling weight, from a table stored in that order."""
    t = stored(spark, sf, "link_index", lambda: fill_link(spark, sf), ["term", F.desc("weight"), "target"])
    return t.select("term", "target", "weight", F.row_number().over(Window.partitionBy("term").orderBy(F.desc("weight"), "target")).alias("r"))


@query("querier_list", f"with {POST} select term, id, n, first, code from post where term = 'licensed'")
def querier_list(spark: SparkSession, sf: str) -> DataFrame:
    """One stored list, for looking at by hand: the filter on the word is pushed to the row groups."""
    return postings(spark, sf).where("term = 'licensed'")


@query("sort_indexes", f"with {POST} select term, id, code, row_number() over (partition by term order by code desc, id) r from post")
def sort_indexes(spark: SparkSession, sf: str) -> DataFrame:
    """Each list by code falling, then id.  The stored index is laid out by word and falling code of two bytes; here the place is a column."""
    return postings(spark, sf).select("term", "id", "code", F.row_number().over(Window.partitionBy("term").orderBy(F.desc("code"), "id")).alias("r"))


__all__ = ["postings", "doc_codes", "page_codes", "POST", "DC", "PC", "LINKW"]
