"""Keywords of pages, sites and categories, chosen among the words and phrases for which a page would rank high."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from linkloom.catalog import query
from linkloom.functions import oracle as O
from linkloom.functions import text as T
from linkloom.operators import histogram as H
from linkloom.operators.indexing import PC, code_of, doc_codes, page_codes, postings
from linkloom.operators.parsing import link_words
from linkloom.operators.phrases import occ_sql, posting_phrase
from linkloom.operators.statistics import HI_SQL, LO_SQL, df_bounds
from linkloom.sources.graphs import doc_links
from linkloom.sources.tables import cut, stored, table


@dataclass(frozen=True)
class KeywordSpec:
    """wanted: candidates a document, which set the boundary; caps by page quality; gap: bits below the best; subsume: drop a word of a phrase of one magnitude.

    The bounds on the documents a word may be in follow the collection (``statistics.df_bounds``).
    """

    wanted: int = 60
    cap: tuple[int, int] = (30, 45)
    quality_step: int = 10
    gap: int = 4
    subsume: bool = True


#: Evidence of a page's own text (occurrences by its score code) and of the links to it (codes of the linking pages), over the pages that have the word.
KSCORE = "(n * code + k) * 1000 div df"


def mid_terms(post: DataFrame, bounds: tuple[int, int]) -> DataFrame:
    """(term, df) of words neither too frequent nor too rare."""
    return post.groupBy("term").agg(F.count(F.lit(1)).alias("df")).where(F.col("df").between(*bounds))


def scored(post: DataFrame, bounds: tuple[int, int]) -> DataFrame:
    """(id, term, kscore, code) of all words of the middle; post has (term, id, n, code, k)."""
    return post.join(mid_terms(post, bounds), "term").select("id", "term", F.expr(KSCORE).alias("kscore"), "code")


def candidates(scored: DataFrame, docs: int, spec: KeywordSpec = KeywordSpec()) -> DataFrame:
    """The part of scored at the common boundary or above, which is chosen so that ``wanted`` candidates a document are left, ties included.

    A word is attached to the documents where it would rank high, not each document to its best words.
    """
    bound = H.value_at_rank(scored, "kscore", spec.wanted * docs - 1)
    return scored.where(F.col("kscore") >= max(1, bound or 0))


def choose(cands: DataFrame, spec: KeywordSpec = KeywordSpec()) -> DataFrame:
    """(id, term, kscore, r): the keywords of each page, site or category."""
    c = cut(cands.withColumn("bits", F.length(F.bin("kscore"))))  # read twice below
    if spec.subsume:
        inside = c.where(F.instr("term", " ") > 0).select("id", "bits", F.explode(F.split("term", " ")).alias("term")).distinct()
        c = c.join(inside, ["id", "term", "bits"], "left_anti")
    w = Window.partitionBy("id")
    c = c.withColumns({"best": F.max("bits").over(w), "r": F.row_number().over(w.orderBy(F.desc("kscore"), "term"))})
    limit = F.lit(spec.cap[0]) + F.least(F.lit(spec.cap[1] - spec.cap[0]), F.expr(f"code div {spec.quality_step}"))
    return c.where((F.col("r") <= limit) & (F.col("bits") >= F.col("best") - spec.gap)).select("id", "term", "kscore", "r")


def link_evidence(spark: SparkSession, sf: str) -> DataFrame:
    """(term, id, k): words of links to a document, weighed by the codes of the linking ones."""
    e = doc_links(spark, sf).join(doc_codes(spark, sf).select(F.col("id").alias("src"), "code"), "src")
    return e.groupBy("term", F.col("dst").alias("id")).agg(F.sum("code").alias("k"))


def all_evidence(spark: SparkSession, sf: str) -> DataFrame:
    """(term, id, n, code, k) of words and dictionary phrases, by text and by links; stored, the words and phrases come from their stored lists."""

    def make() -> DataFrame:
        own = postings(spark, sf).select("term", "id", "n", F.lit(0).cast("long").alias("k")).unionByName(posting_phrase(spark, sf).select("term", "id", "n", F.lit(0).cast("long").alias("k")))
        both = own.unionByName(link_evidence(spark, sf).select("term", "id", F.lit(0).cast("long").alias("n"), "k")).groupBy("term", "id").agg(F.sum("n").alias("n"), F.sum("k").alias("k"))
        return both.join(doc_codes(spark, sf), "id").select("term", "id", "n", "code", "k")

    return stored(spark, sf, "evidence", make, ["term", F.desc("code"), "id"])


def all_scored(spark: SparkSession, sf: str) -> DataFrame:
    return stored(spark, sf, "scored_words", lambda: scored(all_evidence(spark, sf), df_bounds(table(spark, sf, "documents"))))


def chosen(spark: SparkSession, sf: str, spec: KeywordSpec = KeywordSpec()) -> DataFrame:
    return choose(candidates(all_scored(spark, sf), table(spark, sf, "documents").count(), spec), spec)


def keyword_table(spark: SparkSession, sf: str) -> DataFrame:
    return stored(spark, sf, "keywords", lambda: chosen(spark, sf))


DOCLINKS = f"dlw as (select distinct src, t dst, term from (select doc_id src, w term, {O.h32("w || '|' || (doc_id % 31)")} % n t from (select doc_id, unnest(list_distinct(f[1:6])) w from lead0), dcnt) where src <> t)"


def cand_sql(spec: KeywordSpec = KeywordSpec(), post: str = "wpost") -> str:
    return f"""mid as (select term, count(*) df from {post} group by term having count(*) between {LO_SQL} and {HI_SQL}),
cand0 as (select id, term, (n * code + k) * 1000 // df kscore, code from {post} join mid using (term)),
bnd as (select greatest(1, coalesce((select kscore from cand0 order by kscore desc limit 1 offset (select {spec.wanted} * count(*) - 1 from documents)), 1)) b),
cand as (select * from cand0, bnd where kscore >= b)"""


def choose_sql(spec: KeywordSpec = KeywordSpec(), name: str = "kw", cand: str = "cand", tag: str = "") -> str:
    sub = f"where (id, term, bits) not in (select id, unnest(string_split(term, ' ')), bits from cb{tag} where contains(term, ' '))" if spec.subsume else ""
    return f"""cb{tag} as (select id, term, kscore, code, length(bin(kscore)) bits from {cand}), cs{tag} as (select * from cb{tag} {sub}),
cr{tag} as (select *, max(bits) over (partition by id) best, row_number() over (partition by id order by kscore desc, term) r from cs{tag}),
{name} as (select id, term, kscore, r from cr{tag} where r <= {spec.cap[0]} + least({spec.cap[1] - spec.cap[0]}, code // {spec.quality_step}) and bits >= best - {spec.gap})"""


#: Words and phrases with the document's code, and the words of links to it.
WPOST = f""", {DOCLINKS}, le as (select term, dst id, sum(code)::bigint k from dlw join dc on dc.id = src group by term, dst),
we as (select term, id, sum(n)::bigint n, sum(k)::bigint k from (select term, id, count(*) n, 0 k from tok group by term, id union all select phrase, id, count(*), 0 from occ group by phrase, id union all select term, id, 0, k from le) group by term, id),
wpost as (select term, id, n, k, code from we join dc using (id))"""


def evidence_sql() -> str:
    """CTEs up to wpost, the text and link evidence."""
    return occ_sql(WPOST)


def kw_sql(tail: str, spec: KeywordSpec = KeywordSpec()) -> str:
    return occ_sql(f"{WPOST}, {cand_sql(spec)}, {choose_sql(spec)} {tail}")


@query("keyword_mid_terms", occ_sql(f"{WPOST} select term, count(*) df from wpost group by term having count(*) between {LO_SQL} and {HI_SQL}"))
def q_mid(spark: SparkSession, sf: str) -> DataFrame:
    return mid_terms(all_evidence(spark, sf), df_bounds(table(spark, sf, "documents")))


@query("keyword_candidates", occ_sql(f"{WPOST}, {cand_sql()} select id, term, kscore from cand"))
def q_cand(spark: SparkSession, sf: str) -> DataFrame:
    return candidates(all_scored(spark, sf), table(spark, sf, "documents").count()).select("id", "term", "kscore")


_TUNE = " union all ".join(f"select {w} wanted, b boundary, (select count(*) from cand0 where kscore >= b)::bigint candidates from (select greatest(1, coalesce((select kscore from cand0 order by kscore desc limit 1 offset (select {w} * count(*) - 1 from documents)), 1)) b)" for w in (10, 30, 60))


@query("keyword_boundary_tuning", occ_sql(f"{WPOST}, {cand_sql()} {_TUNE}"))
def q_tune(spark: SparkSession, sf: str) -> DataFrame:
    """Boundaries for a wanted number of candidates a document, and the candidates they leave."""
    c, docs, rows = all_scored(spark, sf), table(spark, sf, "documents").count(), []
    for want in (10, 30, 60):
        b = max(1, H.value_at_rank(c, "kscore", want * docs - 1) or 0)
        rows.append((want, b, c.where(F.col("kscore") >= b).count()))
    return spark.createDataFrame(rows, "wanted int, boundary long, candidates long")


@query("keyword_choose", kw_sql("select id, term, kscore, r from kw"))
def q_choose(spark: SparkSession, sf: str) -> DataFrame:
    return keyword_table(spark, sf)


for _n, _s in {"keyword_cap_only": KeywordSpec(gap=60, subsume=False), "keyword_gap_only": KeywordSpec(cap=(100000, 100000), subsume=False, gap=2), "keyword_subsume_only": KeywordSpec(cap=(100000, 100000), gap=60)}.items():
    query(_n, kw_sql("select id, count(*) n, sum(kscore)::bigint total from kw group by id", _s))(
        lambda spark, sf, s=_s: chosen(spark, sf, s).groupBy("id").agg(F.count(F.lit(1)).alias("n"), F.sum("kscore").alias("total"))
    )


def evidence(text: DataFrame, link: DataFrame, mode: str = "both") -> DataFrame:
    """(target, term, score): what a page's own text and the links to it say, joined in full."""
    t = text.select("target", "term", (F.col("n") * 4).alias("t"))
    k = link.select("target", "term", (F.col("weight") * 2).alias("k"))
    if mode == "text":
        return t.select("target", "term", F.col("t").alias("score"))
    if mode == "link":
        return k.select("target", "term", F.col("k").alias("score"))
    return t.join(k, ["target", "term"], "full").select("target", "term", (F.coalesce("t", F.lit(0)) + F.coalesce("k", F.lit(0))).alias("score"))


def _evidence_parts(spark: SparkSession, sf: str) -> tuple[DataFrame, DataFrame]:
    pages = table(spark, sf, "pages")
    text = pages.select(F.col("url").alias("target"), F.explode(T.words(T.visible(F.col("html")))).alias("term")).groupBy("target", "term").agg(F.count(F.lit(1)).alias("n"))
    link = link_words(pages).join(page_codes(spark, sf), F.col("src") == F.col("id")).groupBy("target", "term").agg(F.sum("code").alias("weight"))
    return text, link


EVID = f"""{PC}, lw as (select src, regexp_extract(url, '^(https?://[^/?#]+)', 1) || href target, unnest({O.WORDS.format('anchor')}) term from links),
lk as (select target, term, sum(code)::bigint * 2 k from lw join pc on id = src group by target, term),
tx as (select target, term, count(*) * 4 t from (select url target, unnest({O.WORDS.format(O.visible())}) term from pages) group by target, term)"""


@query("keyword_evidence_both", f"with {EVID} select target, term, coalesce(t, 0) + coalesce(k, 0) score from tx full join lk using (target, term)")
def q_evidence(spark: SparkSession, sf: str) -> DataFrame:
    return evidence(*_evidence_parts(spark, sf))


@query("keyword_evidence_text", f"with {EVID} select target, term, t score from tx")
def q_evidence_text(spark: SparkSession, sf: str) -> DataFrame:
    return evidence(*_evidence_parts(spark, sf), "text")


@query("keyword_evidence_link", f"with {EVID} select target, term, k score from lk")
def q_evidence_link(spark: SparkSession, sf: str) -> DataFrame:
    return evidence(*_evidence_parts(spark, sf), "link")


_UNFETCHED = f"uf as (select target id, term, sum(code)::bigint k, max(code) code from lw join pc on pc.id = src where target not in (select url from pages) group by target, term), ud as (select term, count(*) df from uf group by term), ucand as (select uf.id, term, k * 1000 // df kscore, max(code) over (partition by uf.id) code from uf join ud using (term) where k * 1000 // df >= 1)"


@query("keywords_unfetched", f"with {EVID}, {_UNFETCHED}, {choose_sql(cand='ucand')} select id target, term, kscore, r from kw")
def q_unfetched(spark: SparkSession, sf: str) -> DataFrame:
    """Pages nobody fetched, known by the words of links to them: scored over the pages that have the word, and chosen by the same rules; their quality is that of the best linking page."""
    pages = table(spark, sf, "pages")
    w = link_words(pages).join(page_codes(spark, sf), F.col("src") == F.col("id")).join(pages.select(F.col("url").alias("target")), "target", "left_anti")
    e = w.groupBy(F.col("target").alias("id"), "term").agg(F.sum("code").alias("k"), F.max("code").alias("code"))
    df = e.groupBy("term").agg(F.count(F.lit(1)).alias("df"))
    c = e.join(df, "term").select("id", "term", F.expr("k * 1000 div df").alias("kscore"), F.max("code").over(Window.partitionBy("id")).alias("code"))
    return choose(c.where("kscore >= 1")).withColumnRenamed("id", "target")


def of_groups(kw: DataFrame, member: DataFrame, codes: DataFrame) -> DataFrame:
    """Keywords of groups of pages, (id, term, kscore, r), from those of their members (id, key): summed, and pruned by the same rules as a page's; the best member's quality counts."""
    m = member.join(codes, "id")
    best = m.groupBy("key").agg(F.max("code").alias("code"))
    g = kw.select("id", "term", "kscore").join(member, "id").groupBy("key", "term").agg(F.sum("kscore").alias("kscore"))
    return choose(g.join(best, "key").select(F.col("key").alias("id"), "term", "kscore", "code"))


def doc_listing(spark: SparkSession, sf: str) -> DataFrame:
    """(id, key): the categories that list a document: its source under its language, the language, and the root, so each holds what is listed below it."""
    d = table(spark, sf, "documents")
    return d.select(F.col("doc_id").alias("id"), F.explode(F.array(F.lit("All"), F.concat(F.lit("All/"), "lang"), F.concat(F.lit("All/"), "lang", F.lit("/"), "source"))).alias("key"))


_GROUP = "gb as (select key, max(code) code from mb join dc using (id) group by key), gc as (select key id, term, sum(kscore)::bigint kscore from kw join mb using (id) group by key, term), gcand as (select gc.id, term, kscore, code from gc join gb on key = gc.id)"
_LISTING = "select doc_id id, unnest(['All', 'All/' || lang, 'All/' || lang || '/' || source]) as key from documents"


@query("keywords_site", kw_sql(f", mb as (select doc_id id, source as key from documents), {_GROUP}, {choose_sql(name='gk', cand='gcand', tag='g')} select id source, term, kscore, r from gk"))
def q_site(spark: SparkSession, sf: str) -> DataFrame:
    m = table(spark, sf, "documents").select(F.col("doc_id").alias("id"), F.col("source").alias("key"))
    return of_groups(keyword_table(spark, sf), m, doc_codes(spark, sf)).withColumnRenamed("id", "source")


@query("keywords_category", kw_sql(f", mb as ({_LISTING}), {_GROUP}, {choose_sql(name='gk', cand='gcand', tag='g')} select id category, term, kscore, r from gk"))
def q_category(spark: SparkSession, sf: str) -> DataFrame:
    return of_groups(keyword_table(spark, sf), doc_listing(spark, sf), doc_codes(spark, sf)).withColumnRenamed("id", "category")


@query("keyword_tf_baseline", f"with {O.TOK}, t as (select id, term, count(*) n from tok group by id, term) select id, term, n, row_number() over (partition by id order by n desc, term) r from t qualify r <= 10")
def q_tf(spark: SparkSession, sf: str) -> DataFrame:
    t = postings(spark, sf).select("id", "term", "n")
    return t.withColumn("r", F.row_number().over(Window.partitionBy("id").orderBy(F.desc("n"), "term"))).where("r <= 10")


@query("keyword_tfidf_baseline", f"with {O.TOK}, t as (select id, term, count(*) n from tok group by id, term), d as (select term, count(*) df from t group by term), s as (select id, term, n * length(bin((select count(*) from documents) // df)) s from t join d using (term)) select id, term, s, row_number() over (partition by id order by s desc, term) r from s qualify r <= 10")
def q_tfidf(spark: SparkSession, sf: str) -> DataFrame:
    """Count times the whole-number log of inverse document frequency."""
    docs, t = table(spark, sf, "documents"), postings(spark, sf).select("id", "term", "n")
    d = t.groupBy("term").agg(F.count(F.lit(1)).alias("df"))
    all_ = docs.agg(F.count(F.lit(1)).alias("docs"))
    s = t.join(d, "term").crossJoin(F.broadcast(all_)).select("id", "term", F.expr("n * length(bin(docs div df))").alias("s"))
    return s.withColumn("r", F.row_number().over(Window.partitionBy("id").orderBy(F.desc("s"), "term"))).where("r <= 10")


@query("page_info_view", kw_sql("select doc_id id, lang, source, n_chars, code, coalesce(string_agg(term, ',' order by r), '') keywords from documents join dc on dc.id = doc_id left join kw on kw.id = doc_id group by all"))
def q_info(spark: SparkSession, sf: str) -> DataFrame:
    """The record that is served for a document, with its keywords in order."""
    k = keyword_table(spark, sf).groupBy("id").agg(F.array_join(F.transform(F.sort_array(F.collect_list(F.struct("r", "term"))), lambda x: x["term"]), ",").alias("k"))
    d = table(spark, sf, "documents").select(F.col("doc_id").alias("id"), "lang", "source", "n_chars").join(doc_codes(spark, sf), "id")
    return d.join(k, "id", "left").select("id", "lang", "source", "n_chars", "code", F.coalesce("k", F.lit("")).alias("keywords"))


__all__ = ["keyword_table", "kw_sql", "code_of"]


@query("merge_word_indexes", occ_sql(", pp as (select phrase term, id from occ group by phrase, id), wt as (select term, id from tok group by term, id) select 'word' kind, term, count(*) df, sum(code)::bigint weight from wt join dc using (id) group by term union all select 'phrase', term, count(*), sum(code)::bigint from pp join dc using (id) group by term"))
def merge_indexes(spark: SparkSession, sf: str) -> DataFrame:
    """The stored lists of words and of the dictionary's phrases in one index."""
    both = postings(spark, sf).select(F.lit("word").alias("kind"), "term", "code").unionByName(posting_phrase(spark, sf).select(F.lit("phrase").alias("kind"), "term", "code"))
    return both.groupBy("kind", "term").agg(F.count(F.lit(1)).alias("df"), F.sum("code").alias("weight"))


@query("fill_scores_phrases", occ_sql(", pp as (select phrase term, id, count(*) n from occ group by phrase, id) select term, id, n, code from pp join dc using (id)"))
def fill_phrases(spark: SparkSession, sf: str) -> DataFrame:
    """The lists of phrases with the code of each document."""
    return posting_phrase(spark, sf).select("term", "id", "n", "code")


@query("fill_scores_keywords", kw_sql("select term, id, kscore, code from kw join dc using (id)"))
def fill_keywords(spark: SparkSession, sf: str) -> DataFrame:
    """The lists of keywords with the code of each document."""
    return keyword_table(spark, sf).join(doc_codes(spark, sf), "id").select("term", "id", "kscore", "code")


@query("sort_keyword_index", kw_sql("select term, id, code, row_number() over (partition by term order by code desc, id) r from kw join dc using (id)"))
def sort_keywords(spark: SparkSession, sf: str) -> DataFrame:
    """Each keyword's documents by falling code, from a table stored in that order."""
    t = stored(spark, sf, "keyword_index", lambda: fill_keywords(spark, sf), ["term", F.desc("code"), "id"])
    return t.select("term", "id", "code", F.row_number().over(Window.partitionBy("term").orderBy(F.desc("code"), "id")).alias("r"))
