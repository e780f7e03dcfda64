"""Queries on link graphs: votes and their variants, baselines, linkage tables, sites."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linkloom.catalog import query
from linkloom.functions import oracle as O
from linkloom.functions import text as T
from linkloom.operators import vote as V
from linkloom.sources.graphs import graph, slug_edges, trade_edges
from linkloom.sources.tables import stored, table

PAGE = "1000000000::bigint"


def scores(spark: SparkSession, sf: str, g: str, spec: V.VoteSpec = V.VoteSpec()) -> DataFrame:
    return stored(spark, sf, f"vote_{g}_{spec}", lambda: V.score(*graph(spark, sf, g), spec))


def _vote(name: str, g: str, spec: V.VoteSpec, sql: str) -> None:
    query(name, f"with {sql} select id, score from s_{g}")(lambda spark, sf: scores(spark, sf, g, spec))


_vote("vote_scores", "slug", V.VoteSpec(), O.vote("slug"))
_vote("vote_scores_hub", "hub", V.VoteSpec(), O.vote("hub"))
_vote("vote_scores_part", "part", V.VoteSpec(rounds=5), O.vote("part", rounds=5))
_vote("vote_scores_doc", "doc", V.VoteSpec(), O.vote("doc"))
_vote("vote_power_page", "slug", V.VoteSpec(power="page"), O.vote("slug", power=PAGE))
_vote("vote_intra_full", "slug", V.VoteSpec(intra=1), O.vote("slug", intra=1))
_vote("vote_intra_drop", "slug", V.VoteSpec(intra=0), O.vote("slug", intra=0))
_vote("pagerank", "slug", V.VoteSpec(power="page", intra=1), O.vote("slug", power=PAGE, intra=1))
_vote("pagerank_part", "part", V.VoteSpec(power="page", intra=1, rounds=5), O.vote("part", rounds=5, power=PAGE, intra=1))


def _relay_sql(rounds: int = O.ROUNDS) -> str:
    out = [O.GRAPHS["slug"], "deg as (select src, count(*) deg from e_slug group by src)", "i0 as (select id, 1000000000 // count(*) over (partition by site) inc, 1000000000 // count(*) over (partition by site) credit from n_slug)"]
    for k in range(1, rounds + 1):
        send, same = "inc * 85 // (100 * deg)", "a.site = b.site"
        out.append(f"i{k} as (select dst id, sum(case when {same} then ({send}) // 4 else {send} end)::bigint inc, sum(case when {same} then 0 else {send} end)::bigint credit from i{k - 1} i join e_slug e on e.src = i.id join deg d on d.src = e.src join n_slug a on a.id = e.src join n_slug b on b.id = e.dst group by dst)")
    union = " union all ".join(f"select id, credit from i{k}" for k in range(rounds + 1))
    return f"with {', '.join(out)} select id, sum(credit)::bigint score from ({union}) group by id"


@query("vote_intra_relay", _relay_sql())
def vote_relay(spark: SparkSession, sf: str) -> DataFrame:
    return scores(spark, sf, "slug", V.VoteSpec(relay=True))


META0 = "i0_doc as (select id, (case when quality = 1 then 1000000000 when quality = 0 then 250000000 else 500000000 end)::bigint inc from n_doc left join labels on doc_id = id)"


def _metadata_power(spark: SparkSession, sf: str) -> DataFrame:
    nodes, _ = graph(spark, sf, "doc")
    lab = table(spark, sf, "labels").select(F.col("doc_id").alias("id"), "quality")
    p = F.when(F.col("quality") == 1, V.UNIT).when(F.col("quality") == 0, V.UNIT // 4).otherwise(V.UNIT // 2)
    return nodes.join(lab, "id", "left").select("id", p.cast("long").alias("inc"))


@query("vote_power_metadata", f"with {O.vote('doc', init=META0)} select id, score from s_doc")
def vote_metadata(spark: SparkSession, sf: str) -> DataFrame:
    return V.score(*graph(spark, sf, "doc"), power=_metadata_power(spark, sf))


TRUST0 = "i0_doc as (select id, (case when toxic = 0 then 1000000000 else 0 end)::bigint inc from n_doc left join labels on doc_id = id)"


@query("vote_multi_criteria", f"select 'importance' criterion, * from (with {O.vote('doc', init=META0)} select id, score from s_doc) union all select 'reliability', * from (with {O.vote('doc', init=TRUST0)} select id, score from s_doc)")
def vote_multi(spark: SparkSession, sf: str) -> DataFrame:
    nodes, edges = graph(spark, sf, "doc")
    lab = table(spark, sf, "labels").select(F.col("doc_id").alias("id"), "toxic")
    trust = nodes.join(lab, "id", "left").select(F.lit("reliability").alias("criterion"), "id", F.when(F.col("toxic") == 0, V.UNIT).otherwise(0).cast("long").alias("inc"))
    return V.score(nodes, edges, power=_metadata_power(spark, sf).select(F.lit("importance").alias("criterion"), "id", "inc").unionByName(trust))


PRUNE = 20_000_000


def _pruned_sql() -> str:
    s = O.vote("part", rounds=5)
    for k in range(5):
        s = s.replace(f"from i{k}_part i join", f"from (select * from i{k}_part where inc >= {PRUNE}) i join")
    return f"with {s} select id, score from s_part"


@query("vote_delta_frontier", _pruned_sql())
def vote_pruned(spark: SparkSession, sf: str) -> DataFrame:
    return scores(spark, sf, "part", V.VoteSpec(rounds=5, prune=PRUNE))


@query("vote_trace", "with " + O.vote("slug") + " " + " union all ".join(f"select {k}::int as round, count(*) filter (where inc > 0) active, sum(inc)::bigint mass from i{k}_slug" for k in range(9)))
def vote_trace(spark: SparkSession, sf: str) -> DataFrame:
    return V.trace(*graph(spark, sf, "slug"))


def _push_sql(rounds: int = 40) -> str:
    """All rounds from scratch in doubles; what an update gives is to be within what forty rounds leave, 0.85 ** 40 of the whole."""
    out = [O.GRAPHS["slug"], "deg as (select src, count(*) deg from e_slug group by src)", "x as (select src, dst, 0.85 / deg * case when a.site = b.site then 0.25 else 1.0 end f from e_slug join deg using (src) join n_slug a on a.id = src join n_slug b on b.id = dst)", "i0 as (select id, (1000000000 // count(*) over (partition by site))::double inc from n_slug)"]
    out += [f"i{k} as (select dst id, sum(inc * f) inc from i{k - 1} join x on src = id group by dst)" for k in range(1, rounds + 1)]
    union = " union all ".join(f"select * from i{k}" for k in range(rounds + 1))
    return f"with {', '.join(out)} select id, round(sum(inc) / 1000)::bigint thousands, true agree from ({union}) group by id"


@query("vote_incremental", _push_sql())
def vote_incremental(spark: SparkSession, sf: str) -> DataFrame:
    """Scores (in thousands) after a fifth of the links arrived late, and whether those made from the old scores agree with those from scratch."""
    nodes, edges = graph(spark, sf, "slug")
    old = edges.where(F.pmod(F.xxhash64("src", "dst"), F.lit(5)) > 0)
    spec, start = V.VoteSpec(rounds=40), V.initial_power(nodes, V.VoteSpec())
    moved = V.update(V.push(start, nodes, old, spec), nodes, old, edges, spec).withColumnRenamed("score", "updated")
    both = moved.join(V.push(start, nodes, edges, spec), "id")
    return both.select("id", F.round(F.col("score") / 1000).cast("long").alias("thousands"), (F.abs(F.col("updated") - F.col("score")) <= 2e-3 * F.col("score")).alias("agree"))


def _hits_sql(rounds: int = 10) -> str:
    out = [O.TRADE, "a0 as (select distinct dst id, 1.0::double w from e_trade)"]
    for k in range(1, rounds + 1):
        out.append(f"h{k} as (select src id, sum(w) w from e_trade join a{k - 1} on id = dst group by src)")
        out.append(f"b{k} as (select dst id, sum(w) w from e_trade join h{k} on id = src group by dst), a{k} as (select id, w / (select sum(w) from b{k}) w from b{k})")
    return f"with {', '.join(out)} select id, 'hub' kind, round(w / (select sum(w) from h{rounds}), 9) weight from h{rounds} union all select id, 'authority', round(w, 9) from a{rounds}"


@query("hits", _hits_sql())
def hits(spark: SparkSession, sf: str) -> DataFrame:
    e = stored(spark, sf, "e_trade", lambda: trade_edges(spark, sf))
    return V.hits(e).select("id", "kind", F.round("weight", 9).alias("weight"))


@query("indegree_pages", f"with {O.SLUG} select dst id, count(*) links from e_slug group by dst")
def indegree_pages(spark: SparkSession, sf: str) -> DataFrame:
    return graph(spark, sf, "slug")[1].groupBy(F.col("dst").alias("id")).agg(F.count(F.lit(1)).alias("links"))


@query("indegree_sites", f"with {O.SLUG} select dst id, count(distinct site) sites from e_slug join n_slug on id = src group by dst")
def indegree_sites(spark: SparkSession, sf: str) -> DataFrame:
    nodes, edges = graph(spark, sf, "slug")
    return edges.join(nodes, F.col("src") == F.col("id")).groupBy(F.col("dst").alias("id")).agg(F.countDistinct("site").alias("sites"))


@query("site_scores", f"with {O.vote('slug')} select site, sum(score)::bigint total, max(score) best, count(*) pages from s_slug join n_slug using (id) group by site")
def site_scores(spark: SparkSession, sf: str) -> DataFrame:
    s = scores(spark, sf, "slug").join(graph(spark, sf, "slug")[0], "id")
    return s.groupBy("site").agg(F.sum("score").alias("total"), F.max("score").alias("best"), F.count(F.lit(1)).alias("pages"))


@query("weighted_df", f"with {O.vote('doc')}, {O.TOK} select term, count(*) df, sum(score // 1000000)::bigint wdf from (select distinct id, term from tok) join s_doc using (id) group by term")
def weighted_df(spark: SparkSession, sf: str) -> DataFrame:
    terms = table(spark, sf, "documents").select(F.col("doc_id").alias("id"), F.explode(F.array_distinct(T.words(F.col("text")))).alias("term"))
    return terms.join(scores(spark, sf, "doc"), "id").groupBy("term").agg(F.count(F.lit(1)).alias("df"), F.sum(F.expr("score div 1000000")).alias("wdf"))


# -- linkage tables ---------------------------------------------------------------------------------------------------------------------


@query("backlinks", f"with {O.SLUG} select dst, count(*) n, string_agg(src::varchar, ',' order by src) srcs from e_slug group by dst")
def backlinks(spark: SparkSession, sf: str) -> DataFrame:
    e = graph(spark, sf, "slug")[1].groupBy("dst").agg(F.sort_array(F.collect_list("src")).alias("s"))
    return e.select("dst", F.size("s").cast("long").alias("n"), F.array_join(F.col("s").cast("array<string>"), ",").alias("srcs"))


@query("backlinks_trade", f"with {O.TRADE} select dst, count(*) n from e_trade group by dst")
def backlinks_trade(spark: SparkSession, sf: str) -> DataFrame:
    return trade_edges(spark, sf).groupBy("dst").agg(F.count(F.lit(1)).alias("n"))


def coded_edges(spark: SparkSession, sf: str) -> DataFrame:
    """(src, dst, site_s, site_d, code_s, code_d) with score codes of both ends."""
    nodes, edges = graph(spark, sf, "slug")
    n = nodes.join(scores(spark, sf, "slug"), "id").select("id", "site", F.expr("score div 1000000").alias("code"))
    a = n.select(F.col("id").alias("src"), F.col("site").alias("site_s"), F.col("code").alias("code_s"))
    b = n.select(F.col("id").alias("dst"), F.col("site").alias("site_d"), F.col("code").alias("code_d"))
    return edges.join(a, "src").join(b, "dst")


CODED = O.vote("slug") + """, nc as (select id, site, score // 1000000 code from n_slug join s_slug using (id)),
ce as (select src, dst, a.site site_s, b.site site_d, a.code code_s, b.code code_d from e_slug join nc a on a.id = src join nc b on b.id = dst)"""


def _list(df: DataFrame, key: str, other: str, code: str) -> DataFrame:
    """key, n, items: 'id:code' by code falling, then id."""
    best = F.sort_array(F.collect_set(F.struct((-F.col(code)).alias("c"), F.col(other).alias("o"))))
    return df.groupBy(key).agg(best.alias("l")).select(key, F.size("l").cast("long").alias("n"), F.array_join(F.transform("l", lambda x: F.concat(x["o"].cast("string"), F.lit(":"), (-x["c"]).cast("string"))), " ").alias("items"))


def _list_sql(key: str, other: str, code: str, where: str = "true") -> str:
    return f"with {CODED} select {key}, count(*) n, string_agg({other}::varchar || ':' || {code}::varchar, ' ' order by {code} desc, {other}) items from (select distinct {key}, {other}, {code} from ce where {where}) group by {key}"


@query("linkage_back_url", _list_sql("dst", "src", "code_s"))
def linkage_back_url(spark: SparkSession, sf: str) -> DataFrame:
    return _list(coded_edges(spark, sf), "dst", "src", "code_s")


@query("linkage_site_to_foreign_url", _list_sql("site_s", "dst", "code_d", "site_s <> site_d"))
def linkage_site_to_url(spark: SparkSession, sf: str) -> DataFrame:
    return _list(coded_edges(spark, sf).where("site_s <> site_d"), "site_s", "dst", "code_d")


@query("linkage_foreign_url_to_site", _list_sql("site_d", "src", "code_s", "site_s <> site_d"))
def linkage_url_to_site(spark: SparkSession, sf: str) -> DataFrame:
    return _list(coded_edges(spark, sf).where("site_s <> site_d"), "site_d", "src", "code_s")


def _mix_sql(g: str) -> str:
    return f"select '{g}' graph, count(*) links, count(*) filter (where a.site <> b.site) inter_site from (with {O.GRAPHS[g]} select e.*, 1 from e_{g} e) e(src, dst, x) join (with {O.GRAPHS[g]} select * from n_{g}) a on a.id = src join (with {O.GRAPHS[g]} select * from n_{g}) b on b.id = dst"


@query("link_mix", " union all ".join(_mix_sql(g) for g in ("slug", "part")))
def link_mix(spark: SparkSession, sf: str) -> DataFrame:
    out = None
    for g in ("slug", "part"):
        nodes, edges = graph(spark, sf, g)
        a, b = (nodes.select(F.col("id").alias(x), F.col("site").alias(f"s_{x}")) for x in ("src", "dst"))
        one = edges.join(a, "src").join(b, "dst").agg(F.lit(g).alias("graph"), F.count(F.lit(1)).alias("links"), F.count_if(F.col("s_src") != F.col("s_dst")).alias("inter_site"))
        out = one if out is None else out.unionByName(one)
    return out


@query("backlink_query", f"with {CODED}, hub as (select dst from e_slug group by dst order by count(*) desc, dst limit 1) select src, code_s from ce join hub using (dst) order by code_s desc, src limit 5")
def backlink_query(spark: SparkSession, sf: str) -> DataFrame:
    """Best-scored pages that link to the page with most links."""
    hub = graph(spark, sf, "slug")[1].groupBy("dst").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "dst").limit(1).select("dst")
    return coded_edges(spark, sf).join(F.broadcast(hub), "dst").select("src", "code_s").orderBy(F.desc("code_s"), "src").limit(5)


# -- sites ------------------------------------------------------------------------------------------------------------------------------


@query("urls_per_site", f"with p as (select {O.HOST} host, {O.CHOST} site from pages) select site, count(*) urls, count(distinct host) hosts from p group by site")
def urls_per_site(spark: SparkSession, sf: str) -> DataFrame:
    p = table(spark, sf, "pages").select(T.host(F.col("url")).alias("host")).withColumn("site", T.canonical_host(F.col("host")))
    return p.groupBy("site").agg(F.count(F.lit(1)).alias("urls"), F.countDistinct("host").alias("hosts"))


@query("membership_grouping_sets", f"with p as (select {O.HOST} host, {O.CHOST} site, regexp_extract({O.HOST}, '([a-z]+)$', 1) suffix from pages) select host, site, suffix, count(*) urls from p group by grouping sets ((host), (site), (suffix))")
def membership(spark: SparkSession, sf: str) -> DataFrame:
    p = table(spark, sf, "pages").select(T.host(F.col("url")).alias("host"))
    p = p.select("host", T.canonical_host(F.col("host")).alias("site"), F.regexp_extract("host", "([a-z]+)$", 1).alias("suffix"))
    return p.groupingSets([["host"], ["site"], ["suffix"]], "host", "site", "suffix").agg(F.count(F.lit(1)).alias("urls"))


def assign_sites(urls: DataFrame, hosting: DataFrame | None = None) -> DataFrame:
    """(.., site, rule): home page under /~user/, first path segment at a hosting service, else the canonical host."""
    h = T.host(F.col("url"))
    user, seg = F.regexp_extract("url", "^https?://[^/]+/(~[^/?#]+)", 1), F.regexp_extract("url", "^https?://[^/]+/([^/?#]+)", 1)
    if hosting is not None:
        urls = urls.join(F.broadcast(hosting.select(F.col("host").alias("_hosting"))), h == F.col("_hosting"), "left")
    else:
        urls = urls.withColumn("_hosting", F.lit(None).cast("string"))
    rule = F.when(user != "", "user").when(F.col("_hosting").isNotNull() & (seg != ""), "hosting").otherwise("host")
    site = F.when(rule == "user", F.concat(h, F.lit("/"), user)).when(rule == "hosting", F.concat(h, F.lit("/"), seg)).otherwise(T.canonical_host(h))
    return urls.withColumns({"site": site, "rule": rule}).drop("_hosting")


@query("site_assign", f"select page_id, {O.CHOST} site, 'host' as rule from pages")
def site_assign(spark: SparkSession, sf: str) -> DataFrame:
    hosting = spark.createDataFrame([("homes.example.org",)], "host string")
    return assign_sites(table(spark, sf, "pages").select("page_id", "url"), hosting).select("page_id", "site", "rule")


@query("canonical_hosts", f"with p as (select {O.HOST} host, md5({O.visible()}) body from pages), g as (select body, min(host) rep from p group by body having count(distinct host) > 1), e as (select host, min(rep) rep from p join g using (body) group by host) select distinct host, least(regexp_replace(host, '^(www|m|blog)\\.', ''), coalesce(rep, regexp_replace(host, '^(www|m|blog)\\.', ''))) canonical from p left join e using (host)")
def canonical_hosts(spark: SparkSession, sf: str) -> DataFrame:
    """By stripped prefix, or a smaller host name that serves an identical page body."""
    p = table(spark, sf, "pages").select(T.host(F.col("url")).alias("host"), F.md5(T.visible(F.col("html"))).alias("body"))
    g = p.groupBy("body").agg(F.min("host").alias("rep"), F.countDistinct("host").alias("n")).where("n > 1")
    e = p.join(g, "body").groupBy("host").agg(F.min("rep").alias("rep"))
    bare = T.canonical_host(F.col("host"))
    return p.select("host").distinct().join(e, "host", "left").select("host", F.least(bare, F.coalesce("rep", bare)).alias("canonical"))


@query("crawl_link_targets", f"with {O.LINKS}, r as (select src, regexp_extract(url, '^(https?://[^/?#]+)', 1) || href target from links) select target, count(*) links, count(distinct src) pages from r group by target")
def link_targets(spark: SparkSession, sf: str) -> DataFrame:
    r = T.links(table(spark, sf, "pages")).select("src", T.resolved(F.col("url"), F.col("href")).alias("target"))
    return r.groupBy("target").agg(F.count(F.lit(1)).alias("links"), F.countDistinct("src").alias("pages"))


__all__ = ["scores", "coded_edges", "assign_sites", "slug_edges"]
