"""Seeds, frontier, politeness, simulated fetching and crawl orders."""

from __future__ import annotations

import bz2
import itertools
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from linkloom.catalog import query
from linkloom.functions import oracle as O
from linkloom.functions import text as T
from linkloom.operators import vote as V
from linkloom.operators.graph import scores
from linkloom.sources.graphs import graph
from linkloom.sources.tables import cut, new_folder, table


def seed_urls(spark: SparkSession, path: str) -> DataFrame:
    """(url, host) of a seed list, one address a line, normalised, each once."""
    u = spark.read.text(path).where(F.trim("value") != "").select(T.canonical_url(F.trim("value")).alias("url")).distinct()
    return u.withColumn("host", T.host(F.col("url")))


@query("seed_urls", f"select distinct {O.canon()} url, lower(regexp_extract({O.canon()}, '^https?://([^/?#:]+)', 1)) host from pages")
def q_seed_urls(spark: SparkSession, sf: str) -> DataFrame:
    path = new_folder(spark, "seeds")
    table(spark, sf, "pages").select("url").write.text(path)
    return seed_urls(spark, path)


@query("directory_xml", "select r_name, n_name, n_nationkey from nation join region on r_regionkey = n_regionkey")
def directory_xml(spark: SparkSession, sf: str) -> DataFrame:
    """The category dump written and read as XML: one row a category with its listed children."""
    path = new_folder(spark, "dump")
    n = table(spark, sf, "nation").join(table(spark, sf, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    n.groupBy("r_name").agg(F.collect_list(F.struct("n_name", "n_nationkey")).alias("child")).write.format("xml").option("rowTag", "category").save(path)
    back = spark.read.format("xml").option("rowTag", "category").schema("r_name string, child array<struct<n_name:string,n_nationkey:int>>").load(path)
    return back.select("r_name", F.explode("child").alias("c")).select("r_name", "c.n_name", "c.n_nationkey")


TARGETS = f"{O.LINKS}, tg as (select distinct regexp_extract(url, '^(https?://[^/?#]+)', 1) || href target from links)"


def frontier_new(links: DataFrame, fetched: DataFrame, queued: DataFrame) -> DataFrame:
    """Link targets that were neither fetched nor queued, each once; all three have a column url."""
    return links.select("url").distinct().join(fetched, "url", "left_anti").join(queued, "url", "left_anti")


def targets(spark: SparkSession, sf: str) -> DataFrame:
    return T.links(table(spark, sf, "pages")).select(T.resolved(F.col("url"), F.col("href")).alias("url")).distinct()


@query("frontier_new_urls", f"with {TARGETS} select target url from tg where target not in (select url from pages) and {O.h32('target')} % 4 <> 0")
def q_frontier(spark: SparkSession, sf: str) -> DataFrame:
    t = targets(spark, sf)
    return frontier_new(t, table(spark, sf, "pages").select("url"), t.where(T.hash32(F.col("url")) % 4 == 0))


@query("host_affinity", f"with p as (select {O.h32(O.HOST)} % 12 part from pages), g as (select part, count(*) urls from p group by part) select part, urls, urls * 1200 // (select count(*) from pages) - 100 dev_pct from g")
def host_affinity(spark: SparkSession, sf: str) -> DataFrame:
    """Urls of each of 12 parts when a host stays together, and how far that is from the mean."""
    p = table(spark, sf, "pages").groupBy((T.hash32(T.host(F.col("url"))) % 12).alias("part")).agg(F.count(F.lit(1)).alias("urls"))
    total = p.agg(F.sum("urls").alias("total"))
    return p.crossJoin(F.broadcast(total)).select("part", "urls", F.expr("urls * 1200 div total - 100").alias("dev_pct"))


RULES = [("/th", False), ("/the", True), ("/an", False), ("/an", True), ("/re", False)]


def robots_filter(frontier: DataFrame, rules: DataFrame) -> DataFrame:
    """Frontier urls that their host's rules (host, prefix, allow) permit: the longest prefix decides, allow wins a tie."""
    f = frontier.withColumns({"_h": T.host(F.col("url")), "_p": F.regexp_extract("url", "^https?://[^/?#]+(/[^#]*)?", 1)})
    r = rules.select(F.col("host").alias("_h"), "prefix", "allow")
    hit = f.join(r, "_h", "left").groupBy("url").agg(F.max(F.when(F.col("_p").startswith(F.col("prefix")), F.struct(F.length("prefix").alias("n"), "allow"))).alias("best"))
    return hit.where(F.coalesce(F.col("best.allow"), F.lit(True))).select("url")


_RULES_SQL = ", ".join(f"('{p}', {str(a).lower()})" for p, a in RULES)


@query("robots_filter", f"with {TARGETS}, r(prefix, allow) as (values {_RULES_SQL}), m as (select target, arg_max(allow, len(prefix) * 2 + allow::int) ok from tg left join r on starts_with(regexp_extract(target, '^https?://[^/?#]+(/[^#]*)?', 1), prefix) group by target) select target url from m where coalesce(ok, true)")
def q_robots(spark: SparkSession, sf: str) -> DataFrame:
    t = targets(spark, sf)
    rules = t.select(T.host(F.col("url")).alias("host")).distinct().crossJoin(F.broadcast(spark.createDataFrame(RULES, "prefix string, allow boolean")))
    return robots_filter(t, rules)


@query("robots_refresh", "with h as (select user_id host, max(ts) last from events group by user_id), n as (select max(ts) now from events) select host, last from h, n where last < now - interval 2 day")
def robots_refresh(spark: SparkSession, sf: str) -> DataFrame:
    """Hosts (users of the log) whose rules were last seen over two days before the newest event."""
    e = table(spark, sf, "events")
    h = e.groupBy(F.col("user_id").alias("host")).agg(F.max("ts").alias("last"))
    return h.crossJoin(F.broadcast(e.agg(F.max("ts").alias("now")))).where("last < now - interval 2 days").select("host", "last")


@query("politeness_schedule", f"with w as (select url, {O.HOST} host, row_number() over (partition by {O.HOST} order by url) wave from pages) select url, host, wave, (row_number() over (partition by wave order by host) - 1) // 80 slot from w")
def politeness(spark: SparkSession, sf: str) -> DataFrame:
    """One stream a host: the n-th url of a host goes in wave n; at most 80 fetches of a wave run together."""
    p = table(spark, sf, "pages").select("url", T.host(F.col("url")).alias("host"))
    p = p.withColumn("wave", F.row_number().over(Window.partitionBy("host").orderBy("url")))
    rn = F.row_number().over(Window.partitionBy("wave").orderBy("host"))
    return p.withColumn("slot", F.expr("0").cast("long") + F.floor((rn - 1) / 80))


@query("fetch_simulated", f"with {TARGETS}, f as (select target url from tg union select url from pages) select url, case when page_id is null then 404 else 200 end status, coalesce(length(html), 0) n from f left join pages using (url)")
def fetch_simulated(spark: SparkSession, sf: str) -> DataFrame:
    pages = table(spark, sf, "pages")
    f = targets(spark, sf).union(pages.select("url")).distinct().join(pages, "url", "left")
    return f.select("url", F.when(F.col("page_id").isNull(), 404).otherwise(200).alias("status"), F.coalesce(F.length("html"), F.lit(0)).cast("long").alias("n"))


def compress(df: DataFrame, col: str, key: str, unit: str = "page") -> DataFrame:
    """(key, raw, packed, data) by page; (part, raw, packed) by partition: bzip2 over a column's bytes."""
    if unit == "page":

        def by_page(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            for f in frames:
                raw = [x.encode() for x in f["x"]]
                data = [bz2.compress(x) for x in raw]
                yield pd.DataFrame({"key": f["key"], "raw": [len(x) for x in raw], "packed": [len(x) for x in data], "data": data})

        return df.select(F.col(key).alias("key"), F.col(col).alias("x")).where("x is not null").mapInPandas(by_page, "key long, raw long, packed long, data binary")

    def by_part(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        c, raw, packed = bz2.BZ2Compressor(), 0, 0
        for f in frames:
            for x in f["x"]:
                b = x.encode()
                raw, packed = raw + len(b), packed + len(c.compress(b))
        yield pd.DataFrame({"raw": [raw], "packed": [packed + len(c.flush())]})

    return df.select(F.col(col).alias("x")).where("x is not null").mapInPandas(by_part, "raw long, packed long").where("raw > 0")


@query("compress_pages")
def compress_pages(spark: SparkSession, sf: str) -> DataFrame:
    """Bytes before and after, by page and by partition, and whether unpacking gives the pages back."""
    pages = table(spark, sf, "pages")
    by_page = compress(pages, "html", "page_id")
    unpack = F.udf(lambda b: bz2.decompress(b).decode(), "string", useArrow=True)
    back = by_page.join(pages, F.col("key") == F.col("page_id")).select("raw", "packed", (unpack("data") == F.col("html")).alias("same"))
    a = back.agg(F.lit("page").alias("unit"), F.sum("raw").alias("raw"), F.sum("packed").alias("packed"), F.bool_and("same").alias("same"))
    b = compress(pages, "html", "page_id", "partition").agg(F.lit("partition").alias("unit"), F.sum("raw").alias("raw"), F.sum("packed").alias("packed"), F.lit(True).alias("same"))
    return a.unionByName(b)


# -- crawl orders -----------------------------------------------------------------------------------------------------------------------


def bfs(edges: DataFrame, seeds: DataFrame, depth: int | None = None) -> DataFrame:
    """(id, depth) of all nodes reached, in at most ``depth`` steps if given, by levels; only new nodes are expanded."""
    seen = front = cut(seeds.select("id").distinct().withColumn("depth", F.lit(0)))
    for k in itertools.count(1) if depth is None else range(1, depth + 1):
        new = edges.join(front, F.col("src") == F.col("id")).select(F.col("dst").alias("id")).distinct().join(seen, "id", "left_anti")
        front = cut(new.withColumn("depth", F.lit(k)))
        if front.isEmpty():
            break
        seen = seen.unionByName(front)
        if k % 8 == 0:
            seen = cut(seen)
    return seen


BFS = "bfs(id, depth) as (select id, 0 from n_slug where id % 10 = 0 union select dst, depth + 1 from bfs join e_slug on src = id where depth < 60)"


@query("crawl_bfs", f"with recursive {O.SLUG}, {BFS} select id, min(depth) depth from bfs group by id")
def crawl_bfs(spark: SparkSession, sf: str) -> DataFrame:
    nodes, edges = graph(spark, sf, "slug")
    """From every tenth page, until nothing new is found."""
    return bfs(edges, nodes.where("id % 10 = 0"))


def quality_focused(nodes: DataFrame, edges: DataFrame, seeds: DataFrame, budget: int, refill: float | int = 1 / 3, spec: V.VoteSpec = V.VoteSpec(rounds=4)) -> DataFrame:
    """(id, refill): a crawl that fetches the best known pages first.

    Whenever ``refill`` (a share of what was fetched before, or a fixed number) of new pages was fetched, their links are indexed, all
    known pages are scored and the queue is built anew from the best that aren't fetched.
    """
    done = cut(seeds.select("id").distinct().withColumn("refill", F.lit(0)))
    have, k = done.count(), 0
    while have < budget:
        k += 1
        take = min(budget - have, max(1, int(have * refill) if refill < 1 else int(refill)))
        seen = edges.join(done.select(F.col("id").alias("src")), "src")
        known = seen.select(F.col("dst").alias("id")).union(done.select("id")).distinct().join(nodes, "id")
        ranked = V.score(known, seen, spec).join(done.select("id"), "id", "left_anti")
        new = cut(ranked.orderBy(F.desc("score"), "id").limit(take).select("id", F.lit(k).alias("refill")))
        got = new.count()
        if not got:
            break
        done, have = cut(done.unionByName(new)), have + got
    return done


@query("crawl_quality")
def crawl_quality(spark: SparkSession, sf: str) -> DataFrame:
    nodes, edges = graph(spark, sf, "slug")
    return quality_focused(nodes, edges, nodes.where("id % 10 = 0"), nodes.count() // 2, 1 / 3)


@query("crawl_quality_fixed_refill")
def crawl_quality_fixed(spark: SparkSession, sf: str) -> DataFrame:
    nodes, edges = graph(spark, sf, "slug")
    n = nodes.count()
    return quality_focused(nodes, edges, nodes.where("id % 10 = 0"), n // 2, max(1, n * 15 // 100))


TRAPS = "^(www\\.|m\\.|blog\\.)?(spam-farm|cheap-pills)"


def curve(order: DataFrame, by: list[str | Column], value: Column) -> DataFrame:
    """order with step and the running sum of value; running sums of a whole order are one sorted task, so order is one row a page and narrow."""
    w = Window.orderBy(*by)
    return order.withColumns({"step": F.row_number().over(w), "got": F.sum(value).over(w.rowsBetween(Window.unboundedPreceding, 0))})


_ORDER = f"with recursive {O.vote('slug')}, {BFS}, b as (select id, min(depth) depth from bfs group by id)"


@query("crawl_coverage", f"{_ORDER} select 'bfs' policy, row_number() over w step, sum(score) over w::bigint got from b join s_slug using (id) window w as (order by depth, id rows unbounded preceding) union all select 'random', row_number() over w, sum(score) over w::bigint from b join s_slug using (id) window w as (order by md5(id::varchar) rows unbounded preceding) union all select 'best', row_number() over w, sum(score) over w::bigint from b join s_slug using (id) window w as (order by score desc, id rows unbounded preceding)")
def crawl_coverage(spark: SparkSession, sf: str) -> DataFrame:
    """Score gathered after each fetch, in breadth-first, random and best order."""
    b = crawl_bfs(spark, sf).join(scores(spark, sf, "slug"), "id")
    orders = {"bfs": ["depth", "id"], "random": [F.md5(F.col("id").cast("string"))], "best": [F.desc("score"), F.col("id")]}
    out = None
    for name, by in orders.items():
        one = curve(b, by, F.col("score")).select(F.lit(name).alias("policy"), "step", "got")
        out = one if out is None else out.unionByName(one)
    return out


@query("trap_exposure", f"{_ORDER} select row_number() over w step, sum(regexp_matches(site, '{TRAPS}')::bigint) over w::bigint traps from b join n_slug using (id) window w as (order by depth, id rows unbounded preceding)")
def trap_exposure(spark: SparkSession, sf: str) -> DataFrame:
    b = crawl_bfs(spark, sf).join(graph(spark, sf, "slug")[0], "id")
    return curve(b, ["depth", "id"], F.col("site").rlike(TRAPS).cast("long")).select("step", F.col("got").alias("traps"))


_SUM = "sum(('0x' || substr(md5({0}), 1, 8))::bigint)::bigint"
_DERIVED = {
    "urls": ("select url x from pages", lambda p, d: p.select(F.col("url").alias("x"))),
    "hosts": (f"select distinct {O.HOST} x from pages", lambda p, d: p.select(T.host(F.col("url")).alias("x")).distinct()),
    "links": ("select src || '|' || ord || '|' || href || '|' || anchor x from links", lambda p, d: T.links(p).select(F.concat_ws("|", "src", "ord", "href", "anchor").alias("x"))),
    "visible": (f"select page_id || '|' || {O.visible()} x from pages", lambda p, d: p.select(F.concat_ws("|", "page_id", T.visible(F.col("html"))).alias("x"))),
    "sites": (f"select page_id || '|' || {O.CHOST} x from pages", lambda p, d: p.select(F.concat_ws("|", "page_id", T.canonical_host(T.host(F.col("url")))).alias("x"))),
    "postings": ("select term || '|' || id || '|' || string_agg(pos::varchar, ',' order by pos) x from tok group by term, id", lambda p, d: T.tokens(d).groupBy("term", "id").agg(F.sort_array(F.collect_list("pos")).alias("p")).select(F.concat_ws("|", "term", "id", F.array_join(F.col("p").cast("array<string>"), ",")).alias("x"))),
    "link_words": (f"select term || '|' || src || '|' || href x from (select src, href, unnest({O.WORDS.format('anchor')}) term from links)", lambda p, d: T.links(p).select("src", "href", F.explode(T.words(F.col("anchor"))).alias("term")).select(F.concat_ws("|", "term", "src", "href").alias("x"))),
}


@query("rebuild_all", f"with {O.LINKS}, {O.tok('documents')} " + " union all ".join(f"select '{k}' kind, count(*) n, {_SUM.format('x')} checksum from ({q})" for k, (q, _) in _DERIVED.items()) + f" union all select 'fetch_errors', count(*), {_SUM.format('event_id::varchar')} from events where event_type = 'error'")
def rebuild_all(spark: SparkSession, sf: str) -> DataFrame:
    """Every derived table comes again from the essential ones (raw pages, raw texts, fetch errors) and nothing is fetched: rows and checksums, which are to equal those of the first build."""
    path = new_folder(spark, "essential")
    table(spark, sf, "pages").write.parquet(f"{path}/raw_page")
    table(spark, sf, "documents").select("doc_id", "text").write.parquet(f"{path}/raw_text")
    table(spark, sf, "events").where("event_type = 'error'").write.parquet(f"{path}/log_fetch_error")
    pages, texts, errors = (spark.read.parquet(f"{path}/{t}") for t in ("raw_page", "raw_text", "log_fetch_error"))
    out = None
    for kind, rows in [*((k, make(pages, texts)) for k, (_, make) in _DERIVED.items()), ("fetch_errors", errors.select(F.col("event_id").cast("string").alias("x")))]:
        one = rows.agg(F.lit(kind).alias("kind"), F.count(F.lit(1)).alias("n"), F.sum(T.hash32(F.col("x"))).alias("checksum"))
        out = one if out is None else out.unionByName(one)
    return out
