"""Phrases of up to four words, grown stage by stage from the best documents, and their index."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from linkloom.catalog import query
from linkloom.functions import oracle as O
from linkloom.functions import text as T
from linkloom.operators.graph import scores
from linkloom.operators.indexing import DC, code_of
from linkloom.sources.tables import cut, stored, table


@dataclass(frozen=True)
class PhraseSpec:
    """top: share (1/top) of documents that phrases come from; support: documents a phrase needs, and at least one in ``per`` of those it may come from; weight: least sum of their score codes; both: extend on either side."""

    top: int = 5
    longest: int = 4
    support: int = 5
    per: int = 200
    weight: int = 0
    both: bool = True


def top_docs(scored: DataFrame, top: int = 5) -> DataFrame:
    """(id, code) of the best 1/top documents by score, then id.

    Counts by score code say in which code the limit falls; only the documents of that one are ranked.
    """
    s = scored.select("id", "score", code_of().alias("code"))
    by = s.groupBy("code").agg(F.count(F.lit(1)).alias("n"))
    upto = by.withColumn("upto", F.sum("n").over(Window.orderBy(F.desc("code"))))  # one row a code
    want = by.agg(F.expr(f"sum(n) div {top}").alias("want"))
    edge = upto.crossJoin(F.broadcast(want)).where("upto > want").agg(F.max(F.struct("code", (F.col("want") - F.col("upto") + F.col("n")).alias("room"))).alias("e"))
    j = s.crossJoin(F.broadcast(edge.select(F.col("e.code").alias("edge"), "e.room")))
    last = j.where("code = edge").withColumn("r", F.row_number().over(Window.orderBy(F.desc("score"), "id"))).where("r <= room")
    return j.where("edge is null or code > edge").select("id", "code").unionByName(last.select("id", "code"))


def grams(w: Column, n: int) -> Column:
    """All windows of n words, joined by blanks."""
    return F.when(F.size(w) >= n, F.transform(F.sequence(F.lit(1), F.size(w) - n + 1), lambda i: F.array_join(F.slice(w, i, n), " "))).otherwise(F.array().cast("array<string>"))


def _words(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").alias("id"), T.words(F.col("text")).alias("w"))


def extract(docs: DataFrame, scored: DataFrame | None, spec: PhraseSpec = PhraseSpec()) -> DataFrame:
    """(phrase, n_words, support, weight).  scored None: all documents count alike."""
    best = top_docs(scored, spec.top) if scored is not None else docs.select(F.col("doc_id").alias("id"), F.lit(1).cast("long").alias("code"))
    words = cut(_words(docs).join(best, "id").select("id", "code", "w"))
    support = max(spec.support, words.count() // spec.per)
    found, last = None, None
    for n in range(2, spec.longest + 1):
        cand = words.select("id", "code", F.explode(F.array_distinct(grams(F.col("w"), n))).alias("phrase"))
        if last is not None:
            head = F.regexp_extract("phrase", "^(.*) [^ ]+$", 1)
            tail = F.regexp_extract("phrase", "^[^ ]+ (.*)$", 1)
            a = cand.join(last.select(F.col("phrase").alias("h")), head == F.col("h"), "left")
            if spec.both:
                a = a.join(last.select(F.col("phrase").alias("t")), tail == F.col("t"), "left").where("h is not null or t is not null")
            else:
                a = a.where("h is not null")
            cand = a.select("id", "code", "phrase")
        last = cand.groupBy("phrase").agg(F.count(F.lit(1)).alias("support"), F.sum("code").alias("weight")).where(f"support >= {support} and weight >= {spec.weight}")
        last = cut(last.select("phrase", F.lit(n).alias("n_words"), "support", "weight"))
        found = last if found is None else found.unionByName(last)
    return found


def phrases_sql(spec: PhraseSpec = PhraseSpec(), scored: bool = True, tail: str = "select phrase, n_words, support, weight from ph") -> str:
    top = f"td as (select id, score // 1000000 code from s_doc qualify row_number() over (order by score desc, id) <= (select count(*) // {spec.top} from s_doc))" if scored else "td as (select doc_id id, 1::bigint code from documents)"
    out = [DC if scored else "x as (select 1)", O.TOK, top, "seq as (select id, code, term w1, lead(term, 1) over o w2, lead(term, 2) over o w3, lead(term, 3) over o w4 from tok join td using (id) window o as (partition by id order by pos))"]
    for n in range(2, spec.longest + 1):
        ws = " || ' ' || ".join(f"w{i}" for i in range(1, n + 1))
        where = f"w{n} is not null"
        if n > 2:
            h = " || ' ' || ".join(f"w{i}" for i in range(1, n))
            t = " || ' ' || ".join(f"w{i}" for i in range(2, n + 1))
            where += f" and ({h} in (select phrase from p{n - 1})" + (f" or {t} in (select phrase from p{n - 1})" if spec.both else "") + ")"
        out.append(f"p{n} as (select phrase, {n} n_words, count(*) support, sum(code)::bigint weight from (select distinct id, code, {ws} phrase from seq where {where}) group by phrase having count(*) >= greatest({spec.support}, (select count(*) // {spec.per} from td)) and sum(code) >= {spec.weight})")
    out.append("ph as (" + " union all ".join(f"select * from p{n}" for n in range(2, spec.longest + 1)) + ")")
    return f"with {', '.join(out)} {tail}"


def dictionary(spark: SparkSession, sf: str, spec: PhraseSpec = PhraseSpec()) -> DataFrame:
    return stored(spark, sf, f"phrases_{spec}", lambda: extract(table(spark, sf, "documents"), scores(spark, sf, "doc"), spec))


@query("phrase_extract", phrases_sql())
def q_extract(spark: SparkSession, sf: str) -> DataFrame:
    return dictionary(spark, sf)


for _name, _spec in {"phrase_max_two": PhraseSpec(longest=2), "phrase_max_three": PhraseSpec(longest=3), "phrase_right_only": PhraseSpec(both=False), "phrase_weight_bound": PhraseSpec(support=3, weight=700)}.items():
    query(_name, phrases_sql(_spec))(lambda spark, sf, s=_spec: extract(table(spark, sf, "documents"), scores(spark, sf, "doc"), s))

_PLAIN = PhraseSpec(support=20)


@query("phrase_unweighted", phrases_sql(_PLAIN, scored=False, tail="select phrase, n_words, support from ph"))
def q_unweighted(spark: SparkSession, sf: str) -> DataFrame:
    return extract(table(spark, sf, "documents"), None, _PLAIN).select("phrase", "n_words", "support")


@query("phrase_top_docs", f"with {DC} select id, score // 1000000 code from s_doc qualify row_number() over (order by score desc, id) <= (select count(*) // 5 from s_doc)")
def q_top(spark: SparkSession, sf: str) -> DataFrame:
    return top_docs(scores(spark, sf, "doc"))


def apply(docs: DataFrame, phrases: DataFrame, longest: int = 4) -> DataFrame:
    """(id, pos, phrase): every occurrence in all documents, overlaps included; pos is that of the first word."""
    out = None
    for n in range(2, longest + 1):
        one = _words(docs).select("id", F.posexplode(grams(F.col("w"), n)).alias("p", "phrase")).select("id", (F.col("p") + 1).alias("pos"), "phrase")
        out = one if out is None else out.unionByName(one)
    return out.join(phrases.select("phrase"), "phrase")


_OCC = "seqa as (select id, pos, term w1, lead(term, 1) over o w2, lead(term, 2) over o w3, lead(term, 3) over o w4 from tok window o as (partition by id order by pos)), occ as (select id, pos, phrase from (select id, pos, w1 || ' ' || w2 phrase from seqa union all select id, pos, w1 || ' ' || w2 || ' ' || w3 from seqa union all select id, pos, w1 || ' ' || w2 || ' ' || w3 || ' ' || w4 from seqa) where phrase in (select phrase from ph))"


def occ_sql(tail: str) -> str:
    return phrases_sql(tail=f", {_OCC} {tail}").replace(") , seqa", "), seqa")


@query("phrase_apply", occ_sql("select id, count(*) hits, count(distinct phrase) phrases, sum(pos)::bigint checksum from occ group by id"))
def q_apply(spark: SparkSession, sf: str) -> DataFrame:
    o = posting_phrase(spark, sf).select("id", "n", F.aggregate("positions", F.lit(0).cast("long"), lambda a, x: a + x).alias("sum"))
    return o.groupBy("id").agg(F.sum("n").alias("hits"), F.count(F.lit(1)).alias("phrases"), F.sum("sum").alias("checksum"))


def posting_phrase(spark: SparkSession, sf: str) -> DataFrame:
    """(term, id, n, first, code, code16, positions) of the dictionary's phrases, stored like the lists of words."""

    def make() -> DataFrame:
        from linkloom.operators.indexing import _codes

        p = apply(table(spark, sf, "documents"), dictionary(spark, sf)).groupBy(F.col("phrase").alias("term"), "id").agg(F.sort_array(F.collect_list("pos")).alias("positions"))
        p = p.join(_codes(spark, sf, "doc"), "id")
        return p.select("term", "id", F.size("positions").cast("long").alias("n"), F.col("positions")[0].alias("first"), "code", "code16", "positions")

    return stored(spark, sf, "posting_phrase", make, ["term", F.desc("code16"), "id"])


@query("phrase_inverted", occ_sql("select phrase, id, count(*) n, min(pos) first, string_agg(pos::varchar, ',' order by pos) positions from occ group by phrase, id"))
def q_inverted(spark: SparkSession, sf: str) -> DataFrame:
    return posting_phrase(spark, sf).select(F.col("term").alias("phrase"), "id", "n", "first", F.array_join(F.col("positions").cast("array<string>"), ",").alias("positions"))


STOPS = ("the", "of", "and", "in", "to", "a", "der", "die", "das", "und", "de", "la", "el", "le", "les", "et", "que", "y", "en", "con")
_STOPS = ", ".join(f"'{s}'" for s in STOPS)


@query("phrase_linguistic_filter", phrases_sql(tail=f"select phrase, n_words, support, weight from ph where string_split(phrase, ' ')[1] not in ({_STOPS}) and string_split(phrase, ' ')[-1] not in ({_STOPS})"))
def q_filter(spark: SparkSession, sf: str) -> DataFrame:
    """No phrase that begins or ends with a function word."""
    w = F.split("phrase", " ")
    return dictionary(spark, sf).where(~F.get(w, F.lit(0)).isin(*STOPS) & ~F.element_at(w, -1).isin(*STOPS))


@query("phrase_early_subset")
def q_early(spark: SparkSession, sf: str) -> DataFrame:
    """A dictionary from a quarter of the documents, chosen by hash before any score is known, and how much of the full one it has."""
    docs = table(spark, sf, "documents").where(F.pmod(F.xxhash64("doc_id"), F.lit(4)) == 0)
    early = extract(docs, None, PhraseSpec(support=5)).select("phrase", F.lit(1).alias("early"))
    full = dictionary(spark, sf).select("phrase", "n_words", F.lit(1).alias("full"))
    j = full.join(early, "phrase", "full")
    return j.groupBy(F.coalesce("n_words", F.size(F.split("phrase", " "))).alias("n_words")).agg(F.count("full").alias("full"), F.count("early").alias("early"), F.count_if(F.col("full").isNotNull() & F.col("early").isNotNull()).alias("both"))


def _base(n: int, s: int) -> tuple[str, object]:
    ws = " || ' ' || ".join(f"w{i}" for i in range(1, n + 1))
    sql = f"with {O.TOK}, seqa as (select id, pos, term w1, lead(term, 1) over o w2, lead(term, 2) over o w3, lead(term, 3) over o w4 from tok window o as (partition by id order by pos)) select phrase, count(distinct id) support from (select id, {ws} phrase from seqa) where phrase is not null group by phrase having count(distinct id) >= {s}"

    def run(spark: SparkSession, sf: str) -> DataFrame:
        g = _words(table(spark, sf, "documents")).select(F.explode(F.array_distinct(grams(F.col("w"), n))).alias("phrase"))
        return g.groupBy("phrase").agg(F.count(F.lit(1)).alias("support")).where(f"support >= {s}")

    return sql, run


for _n, _s in ((2, 20), (3, 10), (4, 8)):
    query(f"ngram_baseline_{_n}", _base(_n, _s)[0])(_base(_n, _s)[1])


@query("phrase_speedup", occ_sql(", pd as (select phrase, count(distinct id) phrase_rows from occ group by phrase order by phrase_rows desc, phrase limit 50), wd as (select term, count(distinct id) df from tok group by term) select phrase, any_value(phrase_rows) phrase_rows, sum(df)::bigint word_rows from (select phrase, phrase_rows, unnest(string_split(phrase, ' ')) term from pd) join wd using (term) group by phrase").replace("occ as (select id, pos, phrase from (", "occ as (select id, pos, phrase from (").replace(")) , pd", ")), pd"))
def q_speedup(spark: SparkSession, sf: str) -> DataFrame:
    """Postings read for the 50 commonest phrases: by the phrase's own list, and by merging its words' lists."""
    from linkloom.operators.indexing import postings

    pd_ = posting_phrase(spark, sf).groupBy(F.col("term").alias("phrase")).agg(F.count(F.lit(1)).alias("phrase_rows")).orderBy(F.desc("phrase_rows"), "phrase").limit(50)
    df = postings(spark, sf).groupBy("term").agg(F.count(F.lit(1)).alias("df"))
    w = pd_.select("phrase", "phrase_rows", F.explode(F.split("phrase", " ")).alias("term")).join(df, "term")
    return w.groupBy("phrase").agg(F.first("phrase_rows").alias("phrase_rows"), F.sum("df").alias("word_rows"))
