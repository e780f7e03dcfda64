"""Similar pages and sites by three criteria, with two knobs: what evidence is looked at, and what is stored."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from linkloom.catalog import query
from linkloom.functions import nearest as N
from linkloom.functions import oracle as O
from linkloom.functions import text as T
from linkloom.operators.graph import scores
from linkloom.operators.indexing import PC, page_codes
from linkloom.operators.keywords import keyword_table, kw_sql
from linkloom.sources.graphs import graph, trade_edges
from linkloom.sources.tables import cut, stored, table, written


@dataclass(frozen=True)
class SimilarSpec:
    """per_term: partners that a keyword offers; gap: places apart in a link list; linkers: partners that a common target offers; least: least evidence; keep: stored for a page; look: partners of a page whose evidence is added up in full."""

    per_term: int = 20
    gap: int = 2
    linkers: int = 30
    least: int = 1
    keep: int = 10
    look: int = 40


SPEC = SimilarSpec()

#: Queries for nearest vectors that a task holds at once, as doubles.
QUERY_BYTES = 32 << 20


def combine(evidence: DataFrame, keep: int = 10) -> DataFrame:
    """(src, dst, sim, r): evidence of a pair added up, the best of each page kept."""
    s = evidence.groupBy("src", "dst").agg(F.sum("e").alias("sim"))
    return s.withColumn("r", F.row_number().over(Window.partitionBy("src").orderBy(F.desc("sim"), "dst"))).where(F.col("r") <= keep)


COMBINE = "sm as (select src, dst, sum(e)::bigint sim from ev group by src, dst), res as (select src, dst, sim, row_number() over (partition by src order by sim desc, dst) r from sm qualify r <= 10)"


def link_lists(spark: SparkSession, sf: str) -> DataFrame:
    """(page, ord, dst) of the resolved link lists of pages."""
    pages = table(spark, sf, "pages")
    n = pages.agg(F.count(F.lit(1)).alias("n"))
    at = T.hash32(F.concat("href", F.lit("|"), (F.col("src") % 31).cast("string")))
    return T.links(pages).crossJoin(F.broadcast(n)).select(F.col("src").alias("page"), "ord", (at % F.col("n")).alias("dst"))


def linked(lists: DataFrame, codes: DataFrame, spec: SimilarSpec = SPEC) -> DataFrame:
    """(src, dst, e): well-scored pages link to both, at most ``gap`` places apart; the closer the more."""
    s = lists.join(codes.where(F.col("code") >= spec.least), F.col("page") == F.col("id")).select("page", "ord", "dst", "code")
    outs = s.groupBy("page", "code").agg(F.collect_list(F.struct("ord", "dst")).alias("o"))  # out-lists of single pages
    a = outs.select("code", "o", F.explode("o").alias("a"))
    b = a.select("code", "a", F.explode("o").alias("b")).where((F.abs(F.col("a.ord") - F.col("b.ord")) <= spec.gap) & (F.col("a.dst") != F.col("b.dst")))
    return b.select(F.col("a.dst").alias("src"), F.col("b.dst").alias("dst"), F.expr("code div abs(a.ord - b.ord)").alias("e"))


_LINKED = f"{PC}, ll as (select src page, ord, {O.h32("href || '|' || (src % 31)")} % n dst from links, cnt), lc as (select page, ord, dst, code from ll join pc on id = page where code >= 1), ev as (select a.dst src, b.dst dst, a.code // abs(a.ord - b.ord) e from lc a join lc b on a.page = b.page and abs(a.ord - b.ord) between 1 and 2 and a.dst <> b.dst)"


@query("similar_linked", f"with {_LINKED}, {COMBINE} select src, dst, sim, r from res")
def q_linked(spark: SparkSession, sf: str) -> DataFrame:
    return stored(spark, sf, "similar_linked", lambda: combine(linked(link_lists(spark, sf), page_codes(spark, sf))))


def by_features(rows: DataFrame, rank: Window, per: int, spec: SimilarSpec = SPEC) -> DataFrame:
    """(src, dst, e) of pages by shared features; rows has (f, id, w), a pair's evidence of a feature is the lesser of its two weights.

    Every page is a query with all its features.  A feature offers its ``per`` pages of highest evidence as partners, which for the pair's lesser weight are
    the best that it has; sums over what is offered choose ``look`` partners of a page, and only these are added up over all common features.
    Work is pages times features times ``per``, whatever a feature's number of pages.
    """
    top = rows.withColumn("k", F.row_number().over(rank)).where(F.col("k") <= per)
    b = top.select("f", F.col("id").alias("dst"), F.col("w").alias("y"))
    a = rows.select("f", F.col("id").alias("src"), F.col("w").alias("x"))
    part = a.join(b, "f").where("src <> dst").groupBy("src", "dst").agg(F.sum(F.least("x", "y")).alias("p"))
    first = part.withColumn("k", F.row_number().over(Window.partitionBy("src").orderBy(F.desc("p"), "dst"))).where(F.col("k") <= spec.look).select("src", "dst")
    own = rows.select(F.col("id").alias("dst"), F.struct("f", "w").alias("fw")).groupBy("dst").agg(F.map_from_entries(F.collect_list("fw")).alias("m"))
    both = first.join(own, "dst").join(own.select(F.col("dst").alias("src"), F.col("m").alias("n")), "src")
    shared = F.aggregate(F.map_entries("n"), F.lit(0).cast("long"), lambda s, e: s + F.coalesce(F.least(e["value"], F.element_at("m", e["key"])), F.lit(0)) * F.element_at("m", e["key"]).isNotNull().cast("long"))
    return both.select("src", "dst", shared.alias("e")).where(F.col("e") >= spec.least)


def _features_sql(rows: str, rank: str, per: int, look: int = SPEC.look) -> str:
    """CTEs up to res; rows: a query of (f, id, w)."""
    return f"""ft as ({rows}), top as (select * from ft qualify row_number() over (partition by f order by {rank}) <= {per}),
part as (select a.id src, b.id dst, sum(least(a.w, b.w)) p from ft a join top b using (f) where a.id <> b.id group by a.id, b.id),
pick as (select src, dst from part qualify row_number() over (partition by src order by p desc, dst) <= {look}),
ev as (select src, dst, least(a.w, b.w) e from pick join ft a on a.id = src join ft b on b.id = dst and b.f = a.f), {COMBINE}"""


def textual(kw: DataFrame, spec: SimilarSpec = SPEC) -> DataFrame:
    """(src, dst, e) of pages by shared keywords; the evidence of one is the lesser of the two keyword scores."""
    rows = kw.select(F.col("term").alias("f"), "id", F.col("kscore").alias("w"))
    return by_features(rows, Window.partitionBy("f").orderBy(F.desc("w"), "id"), spec.per_term, spec)


def _text_sql(tail: str, cap: int = SPEC.per_term) -> str:
    return kw_sql(f", {_features_sql('select term f, id, kscore w from kw', 'w desc, id', cap)} {tail}")


def similar_textual(spark: SparkSession, sf: str) -> DataFrame:
    return stored(spark, sf, "similar_textual", lambda: combine(textual(keyword_table(spark, sf))))


@query("similar_textual", _text_sql("select src, dst, sim, r from res"))
def q_textual(spark: SparkSession, sf: str) -> DataFrame:
    return similar_textual(spark, sf)


for _cap in (5, 10):
    query(f"similar_textual_cap_{_cap}", _text_sql("select src, count(*) n, sum(sim)::bigint total from res group by src", _cap))(
        lambda spark, sf, c=_cap: combine(textual(keyword_table(spark, sf), SimilarSpec(per_term=c))).groupBy("src").agg(F.count(F.lit(1)).alias("n"), F.sum("sim").alias("total"))
    )


def textual_all(kw: DataFrame, keep: int = 10) -> DataFrame:
    """The result without any bound on partners: quadratic in the pages of a keyword, to hold the other against."""
    a, b = kw.select("term", F.col("id").alias("src"), F.col("kscore").alias("x")), kw.select("term", F.col("id").alias("dst"), F.col("kscore").alias("y"))
    return combine(a.join(b, "term").where("src <> dst").select("src", "dst", F.least("x", "y").alias("e")), keep)


_ALL = "ev as (select a.id src, b.id dst, least(a.kscore, b.kscore) e from kw a join kw b using (term) where a.id <> b.id)"


@query("similar_textual_cap_none", kw_sql(f", {_ALL}, {COMBINE} select src, count(*) n, sum(sim)::bigint total from res group by src"))
def q_textual_all(spark: SparkSession, sf: str) -> DataFrame:
    return textual_all(keyword_table(spark, sf)).groupBy("src").agg(F.count(F.lit(1)).alias("n"), F.sum("sim").alias("total"))


@query("similar_textual_recall", kw_sql(f", {_features_sql('select term f, id, kscore w from kw', 'w desc, id', SPEC.per_term)}, eva as (select a.id src, b.id dst, least(a.kscore, b.kscore) e from kw a join kw b using (term) where a.id <> b.id), full_ as (select src, dst, sum(e)::bigint sim, row_number() over (partition by src order by sum(e) desc, dst) r from eva group by src, dst qualify r <= 10), lst as (select src, min(sim) least from res group by src having count(*) = 10), pages as (select count(distinct src) n from full_) select count(*) wanted, count(*) filter (where (src, dst) in (select src, dst from res)) found, count(*) filter (where (src, dst) in (select src, dst from res) or sim <= least) as_good, (select n from pages) pages, (select count(distinct src) from res) listed from full_ left join lst using (src)"))
def textual_recall(spark: SparkSession, sf: str) -> DataFrame:
    """Of the ten best partners without any bound, how many are listed, and how many are listed or no better than the least listed (ties); pages that have a list in either."""
    full, got = textual_all(keyword_table(spark, sf)), similar_textual(spark, sf)
    least = got.groupBy("src").agg(F.min("sim").alias("least"), F.count(F.lit(1)).alias("n")).where("n = 10").select("src", "least")
    j = full.join(got.select("src", "dst", F.lit(1).alias("hit")), ["src", "dst"], "left").join(least, "src", "left")
    out = j.agg(F.count(F.lit(1)).alias("wanted"), F.count("hit").alias("found"), F.count_if(F.col("hit").isNotNull() | (F.col("sim") <= F.col("least"))).alias("as_good"), F.countDistinct("src").alias("pages"))
    return out.crossJoin(got.agg(F.countDistinct("src").alias("listed")))


def colink(edges: DataFrame, rank: DataFrame | None = None, spec: SimilarSpec = SPEC) -> DataFrame:
    """(src, dst, e) of pages that link to the same targets, by the number of these.  rank (id, code): a target offers its linkers of highest code, by default those of fewest links."""
    rank = fewest_links(edges) if rank is None else rank
    rows = edges.join(rank, F.col("src") == F.col("id")).select(F.col("dst").alias("f"), "id", F.lit(1).cast("long").alias("w"), "code")
    return by_features(rows, Window.partitionBy("f").orderBy(F.desc("code"), "id"), spec.linkers, spec)


def fewest_links(edges: DataFrame) -> DataFrame:
    """(id, code): a page that links to fewer targets tells more about each."""
    return edges.groupBy(F.col("src").alias("id")).agg((-F.count(F.lit(1))).alias("code"))


def _co(e: str, rank: str) -> str:
    return _features_sql(f"select dst f, src id, 1::bigint w, code from {e} join {rank} rk on rk.id = src", "code desc, id", SPEC.linkers)


@query("similar_colink", f"with {PC}, {_co('e_slug', 'pc')} select src, dst, sim, r from res")
def q_colink(spark: SparkSession, sf: str) -> DataFrame:
    return combine(colink(graph(spark, sf, "slug")[1], page_codes(spark, sf)))


@query("similar_colink_trade", f"with {O.TRADE}, few as (select src id, -count(*) code from e_trade group by src), {_co('e_trade', 'few')} select src, dst, sim, r from res")
def q_colink_trade(spark: SparkSession, sf: str) -> DataFrame:
    e = stored(spark, sf, "e_trade", lambda: trade_edges(spark, sf))
    return combine(colink(e))


def _sites(pairs: DataFrame, site: DataFrame) -> DataFrame:
    a, b = site.select(F.col("id").alias("src"), F.col("site").alias("sa")), site.select(F.col("id").alias("dst"), F.col("site").alias("sb"))
    return pairs.join(a, "src").join(b, "dst").where("sa <> sb").select(F.col("sa").alias("src"), F.col("sb").alias("dst"), F.col("sim").alias("e"))


_SITE = ", se as (select a.site s, b.site d, sim from res join {n} a on a.id = src join {n} b on b.id = dst where a.site <> b.site), sg as (select s src, d dst, sum(sim)::bigint sim from se group by s, d) select src, dst, sim, row_number() over (partition by src order by sim desc, dst) r from sg qualify r <= 10"


@query("similar_sites_textual", _text_sql(_SITE.format(n="n_doc")))
def sites_textual(spark: SparkSession, sf: str) -> DataFrame:
    return combine(_sites(similar_textual(spark, sf), graph(spark, sf, "doc")[0]))


@query("similar_sites_linked", f"with {_LINKED}, {COMBINE} {_SITE.format(n='n_slug')}")
def sites_linked(spark: SparkSession, sf: str) -> DataFrame:
    return combine(_sites(q_linked(spark, sf), graph(spark, sf, "slug")[0]))


@query("similar_sites_colink", f"with {PC}, {_co('e_slug', 'pc')} {_SITE.format(n='n_slug')}")
def sites_colink(spark: SparkSession, sf: str) -> DataFrame:
    return combine(_sites(q_colink(spark, sf), graph(spark, sf, "slug")[0]))


def similar_to_set(similar: DataFrame, ids: DataFrame, k: int = 20) -> DataFrame:
    """The k pages outside a set (id) that are most similar to its pages together."""
    own = similar.join(ids.select(F.col("id").alias("src")), "src", "left_semi").join(ids.select(F.col("id").alias("dst")), "dst", "left_anti")
    return own.groupBy("dst").agg(F.sum("sim").alias("sim")).orderBy(F.desc("sim"), "dst").limit(k)


@query("similar_for_set", _text_sql(", st as (select id from s_doc order by score desc, id limit 10), s as (select dst, sum(sim)::bigint sim from res where src in (from st) and dst not in (from st) group by dst) select dst, sim from s order by sim desc, dst limit 20"))
def for_set(spark: SparkSession, sf: str) -> DataFrame:
    """Pages similar to the ten best-scored ones."""
    return similar_to_set(similar_textual(spark, sf), scores(spark, sf, "doc").orderBy(F.desc("score"), "id").limit(10).select("id"))


# -- baselines and measures -------------------------------------------------------------------------------------------------------------


@query("similar_jaccard_baseline", kw_sql(", c as (select id, count(*) n from kw group by id), b as (select a.id src, b.id dst, count(*) c from kw a join kw b using (term) where a.id < b.id group by a.id, b.id) select src, dst, c * 1000 // (x.n + y.n - c) jaccard from b join c x on x.id = src join c y on y.id = dst where c * 1000 // (x.n + y.n - c) >= 300"))
def jaccard(spark: SparkSession, sf: str) -> DataFrame:
    """All pairs by shared keywords, nothing capped."""
    kw = keyword_table(spark, sf)
    n = kw.groupBy("id").agg(F.count(F.lit(1)).alias("n"))
    b = kw.select("term", F.col("id").alias("src")).join(kw.select("term", F.col("id").alias("dst")), "term").where("src < dst").groupBy("src", "dst").agg(F.count(F.lit(1)).alias("c"))
    j = b.join(n.select(F.col("id").alias("src"), F.col("n").alias("x")), "src").join(n.select(F.col("id").alias("dst"), F.col("n").alias("y")), "dst")
    return j.select("src", "dst", F.expr("c * 1000 div (x + y - c)").alias("jaccard")).where("jaccard >= 300")


@query("similar_minhash_baseline")
def minhash_baseline(spark: SparkSession, sf: str) -> DataFrame:
    """Pairs within Jaccard distance 0.5 by the library's locality-sensitive hashing over keyword sets."""
    from pyspark.ml.feature import CountVectorizer, MinHashLSH

    kw = keyword_table(spark, sf).select("id", "term")
    shared = kw.groupBy("term").agg(F.count(F.lit(1)).alias("n")).where("n > 1")
    sets = kw.join(shared, "term", "left_semi").groupBy("id").agg(F.collect_set("term").alias("terms"))
    some = CountVectorizer(inputCol="terms", outputCol="v", binary=True).fit(sets).transform(sets).select("id", "v")
    m = MinHashLSH(inputCol="v", outputCol="h", numHashTables=8, seed=1).fit(some)
    j = m.approxSimilarityJoin(some, some, 0.5, "d").where("datasetA.id < datasetB.id")
    return j.select(F.col("datasetA.id").alias("src"), F.col("datasetB.id").alias("dst"), F.col("d"))


@query("embedding_knn", "with n as (select vec_id, embedding e, sqrt(list_dot_product(embedding::double[], embedding::double[])) l from embeddings), s as (select a.vec_id src, b.vec_id dst, round(list_dot_product(a.e::double[], b.e::double[]) / (a.l * b.l), 6) sim from n a join n b on a.vec_id <> b.vec_id) select src, dst, sim, row_number() over (partition by src order by sim desc, dst) r from s qualify r <= 5")
def knn(spark: SparkSession, sf: str) -> DataFrame:
    """Exact nearest vectors by cosine, all against all: what lists of similar pages are held against."""
    v = table(spark, sf, "embeddings").select(F.col("vec_id").alias("id"), F.col("embedding").alias("e"))
    return nearest(v, 5)


def nearest(v: DataFrame, k: int) -> DataFrame:
    """(src, dst, sim, r): of each vector of v (id, e) its k nearest of another id; work is that of all pairs.

    Queries are cut into parts of at most QUERY_BYTES, and every part meets all vectors in rising order of id, so a task holds its queries and a batch of partners,
    and what is sent is the table once for each part.  A null vector, one with a null, or two of unlike lengths have similarity null, which comes last, and a vector
    of length zero NaN, which comes first, as in SQL; rows of null id belong to no pair; of rows that share an id each is a query and a partner.
    """
    v = v.where("id is not null").select(F.col("id").cast("long").alias("id"), "e")
    n, d = v.agg(F.count(F.lit(1)), F.max(F.size("e"))).first()
    parts = max(1, -(-n * max(d or 0, 1) * 8 // QUERY_BYTES), min(v.sparkSession.sparkContext.defaultParallelism, -(-n // 1024)))
    queries = v.select(F.pmod(F.xxhash64("id", "e"), F.lit(parts)).cast("int").alias("part"), F.lit(False).alias("partner"), "id", "e")
    partners = v.select(F.explode(F.sequence(F.lit(0), F.lit(parts - 1))).alias("part"), F.lit(True).alias("partner"), "id", "e")
    rows = queries.unionByName(partners).repartitionById(parts, "part").sortWithinPartitions("part", "partner", "id")
    s = rows.mapInArrow(lambda batches: N.best(batches, k), "src long, dst long, sim double")
    return s.withColumn("r", F.row_number().over(Window.partitionBy("src").orderBy(F.desc("sim"), "dst"))).where(F.col("r") <= k)


@query("similar_recall", _text_sql(", cp as (select min(doc_id) over (partition by md5(text)) src, doc_id dst from documents), pr as (select src, dst from cp where src <> dst), ok as (select src, dst from pr where src in (select id from kw) and dst in (select id from kw)) select (select count(*) from pr) pairs, count(*) copies, count(*) filter (where (src, dst) in (select src, dst from res)) listed from ok"))
def recall(spark: SparkSession, sf: str) -> DataFrame:
    """Exact copies of a document, those of them that have keywords, and how many of these stand in the list of the first."""
    d = table(spark, sf, "documents").select(F.col("doc_id").alias("dst"), F.md5("text").alias("h")).withColumn("src", F.min("dst").over(Window.partitionBy("h"))).where("src <> dst").select("src", "dst")
    have = keyword_table(spark, sf).select("id").distinct()
    ok = d.join(have.withColumnRenamed("id", "src"), "src", "left_semi").join(have.withColumnRenamed("id", "dst"), "dst", "left_semi")
    hit = similar_textual(spark, sf).select("src", "dst", F.lit(1).alias("hit"))
    return d.agg(F.count(F.lit(1)).alias("pairs")).crossJoin(ok.join(hit, ["src", "dst"], "left").agg(F.count(F.lit(1)).alias("copies"), F.count("hit").alias("listed")))


@query("similar_evidence_linear", kw_sql(", t as (select term, count(*) n from kw group by term) select (select count(*) from documents) docs, sum(n * least(n, 20))::bigint looked_at, sum(n * (n - 1))::bigint uncapped from t"))
def evidence_linear(spark: SparkSession, sf: str) -> DataFrame:
    """Evidence rows looked at, and without the bound on what a keyword offers, beside the number of documents."""
    t = keyword_table(spark, sf).groupBy("term").agg(F.count(F.lit(1)).alias("n"))
    a = t.agg(F.sum(F.expr("n * least(n, 20)")).alias("looked_at"), F.sum(F.expr("n * (n - 1)")).alias("uncapped"))
    return table(spark, sf, "documents").agg(F.count(F.lit(1)).alias("docs")).crossJoin(a)


def min_label(pairs: DataFrame, limit: int = 100) -> DataFrame:
    """(id, cluster): smallest id reachable over undirected pairs (a, b).

    A round hangs each node's greater neighbours on its least one, then each node's lesser neighbours too, so that every cluster becomes a star in rounds that
    grow with the logarithm of its size.  Minima are combined before they are sent; more than ``limit`` rounds are an error.
    """
    edges = written(pairs.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).where("a < b").distinct())
    before = None
    for _ in range(limit):
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        hung = edges.join(both.groupBy("a").agg(F.least("a", F.min("b")).alias("m")), "a").select(F.col("m").alias("a"), "b").distinct()
        low = hung.groupBy("b").agg(F.min("a").alias("m"))
        edges = written(hung.join(low, "b").select(F.col("m").alias("a"), F.explode(F.array("a", "b")).alias("b")).where("a <> b").distinct())
        now = tuple(edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").bitwiseAND(F.lit((1 << 40) - 1)))).first())
        if now == before:
            return edges.select(F.col("b").alias("id"), F.col("a").alias("cluster")).unionByName(edges.select(F.col("a").alias("id"), F.col("a").alias("cluster"))).distinct()
        before = now
    raise RuntimeError(f"clusters are not settled after {limit} rounds")


@query("similar_clusters")
def clusters(spark: SparkSession, sf: str) -> DataFrame:
    """Components of pairs that are among each other's three most similar."""
    t = similar_textual(spark, sf).where("r <= 3")
    m = t.join(t.select(F.col("src").alias("dst"), F.col("dst").alias("src")), ["src", "dst"]).where("src < dst").select(F.col("src").alias("a"), F.col("dst").alias("b"))
    return min_label(m)


__all__ = ["similar_textual", "q_linked", "scores"]
