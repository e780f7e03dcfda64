"""General relational operators a user of the methods needs: projections, filters, joins, aggregates, windows, sorts, sets."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from linkloom.catalog import query
from linkloom.functions import oracle as O
from linkloom.functions import text as T
from linkloom.sources.tables import table


def op(name: str, sql: str | None = None):
    return query(f"op_{name}", sql)


def t(s: SparkSession, d: str, name: str) -> DataFrame:
    return table(s, d, name)


def cents(c: str) -> Column:
    return F.round(F.col(c) * 100).cast("long")


one = lambda: F.count(F.lit(1))

# -- projections and filters -------------------------------------------------------------------------------------------------------------

op("project_struct", "select page_id, regexp_extract(url, '^([a-z]+):', 1) scheme, lower(regexp_extract(url, '^https?://([^/?#:]+)', 1)) host from pages")(
    lambda s, d: t(s, d, "pages").select("page_id", F.struct(F.parse_url("url", F.lit("PROTOCOL")).alias("scheme"), F.lower(F.parse_url("url", F.lit("HOST"))).alias("host")).alias("u")).select("page_id", "u.scheme", "u.host")
)


@op("pivot", "select user_id % 10 g, count(*) filter (where event_type = 'click') click, count(*) filter (where event_type = 'view') \"view\" from events group by g")
def pivot(s, d):
    return t(s, d, "events").groupBy((F.col("user_id") % 10).alias("g")).pivot("event_type", ["click", "view"]).agg(one()).na.fill(0)


@op("project_unpivot", "select vec_id, k, v from (select vec_id, label::bigint as label, vec_id % 7 as rest from embeddings) unpivot (v for k in (label, rest))")
def unpivot(s, d):
    return t(s, d, "embeddings").select("vec_id", F.col("label").cast("long").alias("label"), (F.col("vec_id") % 7).alias("rest")).unpivot(["vec_id"], ["label", "rest"], "k", "v")


op("filter_like_regex", f"select page_id from pages where {O.HOST} like 'blog.%' or regexp_matches(url, '/de/[0-9]+')")(lambda s, d: t(s, d, "pages").where(T.host(F.col("url")).like("blog.%") | F.col("url").rlike("/de/[0-9]+")).select("page_id"))


@op("filter_nullsafe", "select d.doc_id from documents d left join labels l using (doc_id) where l.toxic is not distinct from null")
def nullsafe(s, d):
    return t(s, d, "documents").join(t(s, d, "labels"), "doc_id", "left").where(F.col("toxic").eqNullSafe(F.lit(None))).select("doc_id")


@op("filter_exists_in_scalar", "select c_custkey from customer where exists (select 1 from orders where o_custkey = c_custkey and o_totalprice > (select avg(o_totalprice) from orders)) and c_nationkey in (select n_nationkey from nation where n_regionkey < 3)")
def exists_in(s, d):
    for n in ("customer", "orders", "nation"):
        t(s, d, n).createOrReplaceTempView(f"linkloom_{n}")
    return s.sql("select c_custkey from linkloom_customer c where exists (select 1 from linkloom_orders where o_custkey = c.c_custkey and o_totalprice > (select avg(o_totalprice) from linkloom_orders)) and c_nationkey in (select n_nationkey from linkloom_nation where n_regionkey < 3)")


# -- joins -------------------------------------------------------------------------------------------------------------------------------

op("join_inner_broadcast", "select doc_id, lang, quality from documents join labels using (doc_id)")(lambda s, d: t(s, d, "documents").select("doc_id", "lang").join(t(s, d, "labels").hint("broadcast"), "doc_id").select("doc_id", "lang", "quality"))
op("join_sort_merge", "select o_orderkey, count(*) n from orders join lineitem on o_orderkey = l_orderkey group by o_orderkey")(
    lambda s, d: t(s, d, "orders").select("o_orderkey").join(t(s, d, "lineitem").select("l_orderkey").hint("merge"), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderkey").agg(one().alias("n"))
)
op("join_shuffle_hash", "select o_orderkey, c_mktsegment from orders join customer on o_custkey = c_custkey")(
    lambda s, d: t(s, d, "orders").join(t(s, d, "customer").hint("shuffle_hash"), F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "c_mktsegment")
)


@op("join_nested_loop_theta", "with b(band, lo, hi) as (values (1, 0, 50), (2, 50, 100), (3, 100, 10000)) select band, count(*) n from events join b on value >= lo and value < hi group by band")
def theta(s, d):
    b = s.createDataFrame([(1, 0, 50), (2, 50, 100), (3, 100, 10000)], "band int, lo int, hi int")
    return t(s, d, "events").join(F.broadcast(b), (F.col("value") >= F.col("lo")) & (F.col("value") < F.col("hi"))).groupBy("band").agg(one().alias("n"))


for _k, _h in (("left", "left"), ("right", "right"), ("full", "full")):
    op(f"join_{_k}", f"select d.doc_id a, l.doc_id b from documents d {_h} join labels l on d.doc_id = l.doc_id")(
        lambda s, d, h=_h: (lambda x, y: x.join(y, F.col("a") == F.col("b"), h))(t(s, d, "documents").select(F.col("doc_id").alias("a")), t(s, d, "labels").select(F.col("doc_id").alias("b")))
    )
op("join_semi", "select doc_id from documents where doc_id in (select doc_id from labels)")(lambda s, d: t(s, d, "documents").join(t(s, d, "labels"), "doc_id", "left_semi").select("doc_id"))
op("join_anti", "select doc_id from documents where doc_id not in (select doc_id from labels)")(lambda s, d: t(s, d, "documents").join(t(s, d, "labels"), "doc_id", "left_anti").select("doc_id"))
op("join_cross", "select r_name, event_type from region, (select distinct event_type from events)")(lambda s, d: t(s, d, "region").select("r_name").crossJoin(t(s, d, "events").select("event_type").distinct()))


@op("join_range_positions", f"with {O.TOK}, x as (select id, pos from tok where term = 'of'), y as (select id, pos from tok where term = 'the') select x.id, count(*) n from x join y on x.id = y.id and abs(x.pos - y.pos) <= 4 group by x.id")
def range_positions(s, d):
    """Pairs within four words: an equality join on (document, cell of four), the neighbours' cells, then the exact test."""
    h = T.tokens(t(s, d, "documents"))
    x = h.where("term = 'of'").select("id", F.col("pos").alias("p"), F.explode(F.array(*[F.expr(f"pos div 4 + {k}") for k in (-1, 0, 1)])).alias("g"))
    y = h.where("term = 'the'").select("id", F.col("pos").alias("q"), F.expr("pos div 4").alias("g"))
    return x.join(y, ["id", "g"]).where("abs(p - q) <= 4").groupBy("id").agg(one().alias("n"))


@op("join_interval_time", "select v.event_id v, c.event_id c from events v join events c on v.user_id = c.user_id and c.ts > v.ts and c.ts <= v.ts + interval 1 hour where v.event_type = 'view' and c.event_type = 'click'")
def interval_join(s, d):
    e = t(s, d, "events").select("event_id", "user_id", "event_type", "ts")
    v, c = e.where("event_type = 'view'").toDF("v", "user_id", "k", "tv"), e.where("event_type = 'click'").toDF("c", "user_id", "l", "tc")
    return v.join(c, "user_id").where("tc > tv and tc <= tv + interval 1 hour").select("v", "c")


@op("join_asof", "select event_id, max(o_orderkey) last from (select event_id, o_orderkey, rank() over (partition by event_id order by o_orderdate desc) r from events join orders on user_id = o_custkey and o_orderdate <= ts + interval 10000 day) where r = 1 group by event_id")
def asof(s, d):
    """The last order at or before each event: both are put in one order and the last order's key is carried on, one shuffle by customer."""
    e = t(s, d, "events").select(F.col("user_id").alias("k"), (F.col("ts") + F.expr("interval 10000 days")).alias("at"), "event_id", F.lit(None).cast("struct<d:timestamp_ntz,o:bigint>").alias("o"), F.lit(1).alias("side"))
    o = t(s, d, "orders").select(F.col("o_custkey").alias("k"), F.col("o_orderdate").alias("at"), F.lit(None).cast("long").alias("event_id"), F.struct(F.col("o_orderdate").alias("d"), F.col("o_orderkey").alias("o")).alias("o"), F.lit(0).alias("side"))
    w = Window.partitionBy("k").orderBy("at", "side", "o").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    j = e.unionByName(o).withColumn("last", F.max("o").over(w)).where("side = 1 and last is not null")
    return j.select("event_id", F.col("last.o").alias("last"))


@op("join_self_colink", f"with {O.TRADE} select a.src a, b.src b, count(*) n from e_trade a join e_trade b on a.dst = b.dst and a.src < b.src group by a.src, b.src")
def self_join(s, d):
    from linkloom.sources.graphs import trade_edges

    e = trade_edges(s, d)
    a, b = e.select(F.col("src").alias("a"), "dst"), e.select(F.col("src").alias("b"), "dst")
    return a.join(b, "dst").where("a < b").groupBy("a", "b").agg(one().alias("n"))


STAR = "from lineitem join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey"


def star(s: SparkSession, d: str) -> DataFrame:
    j = t(s, d, "lineitem").join(t(s, d, "orders"), F.col("l_orderkey") == F.col("o_orderkey")).join(t(s, d, "customer"), F.col("o_custkey") == F.col("c_custkey"))
    return j.join(t(s, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(t(s, d, "region"), F.col("n_regionkey") == F.col("r_regionkey"))


op("join_star", f"select r_name, n_name, sum(round(l_extendedprice * 100)::bigint)::bigint revenue {STAR} group by r_name, n_name")(lambda s, d: star(s, d).groupBy("r_name", "n_name").agg(F.sum(cents("l_extendedprice")).alias("revenue")))


@op("join_salted", f"with {O.TOK}, f as (select term, count(*) df from tok group by term) select term, count(*) n, max(df) df from tok join f using (term) where df > 500 group by term")
def salted(s, d):
    """Hot words spread over eight salts on the long side; the short side is repeated for each."""
    h = T.tokens(t(s, d, "documents")).select("term", F.pmod(F.xxhash64("id", "pos"), F.lit(8)).cast("int").alias("salt"))
    f = h.groupBy("term", "salt").agg(one().alias("c")).groupBy("term").agg(F.sum("c").alias("df")).where("df > 500")
    f = f.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(7))))
    return h.join(f, ["term", "salt"]).groupBy("term", "salt").agg(one().alias("n"), F.max("df").alias("df")).groupBy("term").agg(F.sum("n").alias("n"), F.max("df").alias("df"))


@op("join_lateral_topn", "select c_custkey, o_orderkey from customer, lateral (select o_orderkey from orders where o_custkey = c_custkey order by o_totalprice desc, o_orderkey limit 3)")
def lateral(s, d):
    for n in ("customer", "orders"):
        t(s, d, n).createOrReplaceTempView(f"linkloom_{n}")
    return s.sql("select c_custkey, o_orderkey from linkloom_customer c, lateral (select o_orderkey from linkloom_orders where o_custkey = c.c_custkey order by o_totalprice desc, o_orderkey limit 3)")


# -- aggregates --------------------------------------------------------------------------------------------------------------------------

op("agg_basic_having", f"with {O.TOK} select term, count(distinct id) df from tok group by term having count(distinct id) >= 5")(
    lambda s, d: T.tokens(t(s, d, "documents")).select("term", "id").distinct().groupBy("term").agg(one().alias("df")).where("df >= 5")
)
op("agg_distinct_multi", f"select count(distinct {O.HOST}) hosts, count(distinct url) urls, count(*) n from pages")(lambda s, d: t(s, d, "pages").agg(F.countDistinct(T.host(F.col("url"))).alias("hosts"), F.countDistinct("url").alias("urls"), one().alias("n")))
op("agg_filter_clause", "select strftime(ts, '%Y-%m-%d') d, count(*) filter (where event_type = 'error') errors, count(*) filter (where event_type = 'view') views from events group by d")(
    lambda s, d: t(s, d, "events").groupBy(F.date_format("ts", "yyyy-MM-dd").alias("d")).agg(F.count_if(F.col("event_type") == "error").alias("errors"), F.count_if(F.col("event_type") == "view").alias("views"))
)
op("agg_rollup", "select r_name, n_name, count(*) n, grouping_id(r_name, n_name) g from customer join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey group by rollup (r_name, n_name)")(
    lambda s, d: t(s, d, "customer").join(t(s, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(t(s, d, "region"), F.col("n_regionkey") == F.col("r_regionkey")).rollup("r_name", "n_name").agg(one().alias("n"), F.grouping_id().alias("g"))
)
op("agg_cube", "select p_brand, p_type, count(*) n from part group by cube (p_brand, p_type)")(lambda s, d: t(s, d, "part").cube("p_brand", "p_type").agg(one().alias("n")))
op("agg_grouping_sets", "select lang, source, count(*) n from documents group by grouping sets ((lang), (source), ())")(lambda s, d: t(s, d, "documents").groupingSets([["lang"], ["source"], []], "lang", "source").agg(one().alias("n")))
op("agg_collect_sorted", "select o_custkey, string_agg(distinct o_orderpriority, ',' order by o_orderpriority) p from orders group by o_custkey")(
    lambda s, d: t(s, d, "orders").groupBy("o_custkey").agg(F.array_join(F.sort_array(F.collect_set("o_orderpriority")), ",").alias("p"))
)
op("agg_max_by", f"select {O.HOST} host, arg_max(page_id, length(html) * 100000 + page_id) best from pages group by 1")(lambda s, d: t(s, d, "pages").groupBy(T.host(F.col("url")).alias("host")).agg(F.max_by("page_id", F.struct(F.length("html"), "page_id")).alias("best")))
op("agg_mode", "select user_id, event_type kind from (select user_id, event_type, count(*) n from events group by user_id, event_type) qualify row_number() over (partition by user_id order by n desc, event_type) = 1")(
    lambda s, d: t(s, d, "events").groupBy("user_id", "event_type").agg(one().alias("n")).groupBy("user_id").agg(F.min(F.struct((-F.col("n")).alias("n"), "event_type")).alias("m")).select("user_id", F.col("m.event_type").alias("kind"))
)
op("agg_percentile", "select o_orderpriority p, quantile_disc(round(o_totalprice * 100)::bigint, 0.5) mid, round(quantile_cont(o_totalprice, 0.9), 4) high from orders group by p")(
    lambda s, d: t(s, d, "orders").groupBy(F.col("o_orderpriority").alias("p")).agg(F.expr("percentile_disc(0.5) within group (order by cast(round(o_totalprice * 100) as bigint))").cast("long").alias("mid"), F.round(F.expr("percentile_cont(0.9) within group (order by o_totalprice)"), 4).alias("high"))
)


@op("agg_sketches")
def sketches(s, d):
    """Exact numbers beside one-pass sketches: distinct words by two sketch kinds, a quantile, a count-min count."""
    h = T.tokens(t(s, d, "documents"))
    a = h.agg(F.countDistinct("term").alias("exact"), F.approx_count_distinct("term", 0.02).alias("hll"), F.hll_sketch_estimate(F.hll_sketch_agg("term", F.lit(14))).alias("datasketch"), F.expr("theta_sketch_estimate(theta_sketch_agg(term, 14))").alias("theta"))
    o = t(s, d, "orders").agg(F.expr("percentile(o_totalprice, 0.5)").alias("median"), F.percentile_approx("o_totalprice", 0.5).alias("approx"), F.expr("kll_sketch_get_quantile_double(kll_sketch_agg_double(o_totalprice), 0.5)").alias("kll"))
    return a.crossJoin(o)


op("agg_regr", "select round(regr_slope(l_extendedprice, l_quantity), 4) slope, round(corr(l_extendedprice, l_quantity), 6) corr from lineitem")(
    lambda s, d: t(s, d, "lineitem").agg(F.round(F.regr_slope("l_extendedprice", "l_quantity"), 4).alias("slope"), F.round(F.corr("l_extendedprice", "l_quantity"), 6).alias("corr"))
)
op("agg_two_phase_salted", f"with {O.TOK} select term, count(*) n from tok group by term")(
    lambda s, d: T.tokens(t(s, d, "documents")).groupBy("term", F.pmod(F.col("id"), F.lit(16)).alias("salt")).agg(one().alias("n")).groupBy("term").agg(F.sum("n").alias("n"))
)
op("agg_conditional_pivot", "select quality, sum((toxic = 1)::int)::bigint toxic, sum((toxic = 0)::int)::bigint clean from labels group by quality")(
    lambda s, d: t(s, d, "labels").groupBy("quality").agg(F.sum((F.col("toxic") == 1).cast("int")).alias("toxic"), F.sum((F.col("toxic") == 0).cast("int")).alias("clean"))
)

# -- windows -----------------------------------------------------------------------------------------------------------------------------

op("win_rank_family", "select doc_id, row_number() over w rn, rank() over (partition by source order by n_chars desc) rk, dense_rank() over (partition by source order by n_chars desc) dr from documents window w as (partition by source order by n_chars desc, doc_id)")(
    lambda s, d: (lambda w: t(s, d, "documents").select("doc_id", F.row_number().over(Window.partitionBy("source").orderBy(F.desc("n_chars"), "doc_id")).alias("rn"), F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr")))(Window.partitionBy("source").orderBy(F.desc("n_chars")))
)
op("win_ntile_cume", "select doc_id, ntile(5) over w tile, round(cume_dist() over w, 9) cd, round(percent_rank() over w, 9) pr from documents window w as (partition by lang order by n_chars, doc_id)")(
    lambda s, d: (lambda w: t(s, d, "documents").select("doc_id", F.ntile(5).over(w).alias("tile"), F.round(F.cume_dist().over(w), 9).alias("cd"), F.round(F.percent_rank().over(w), 9).alias("pr")))(Window.partitionBy("lang").orderBy("n_chars", "doc_id"))
)
op("win_lag_lead", "select event_id, lag(event_type) over w prev, lead(event_type) over w next from events window w as (partition by user_id order by ts, event_id)")(
    lambda s, d: (lambda w: t(s, d, "events").select("event_id", F.lag("event_type").over(w).alias("prev"), F.lead("event_type").over(w).alias("next")))(Window.partitionBy("user_id").orderBy("ts", "event_id"))
)
op("win_first_last_nth", "select event_id, first_value(event_id) over w f, last_value(case when event_type = 'error' then event_id end ignore nulls) over w e, nth_value(event_id, 2) over w n from events window w as (partition by user_id order by ts, event_id rows unbounded preceding)")(
    lambda s, d: (lambda w: t(s, d, "events").select("event_id", F.first("event_id").over(w).alias("f"), F.last(F.when(F.col("event_type") == "error", F.col("event_id")), ignorenulls=True).over(w).alias("e"), F.nth_value("event_id", 2).over(w).alias("n")))(Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0))
)
op("win_running_sum", "select doc_id, sum(n_chars) over (partition by lang order by doc_id rows unbounded preceding)::bigint s from documents")(
    lambda s, d: t(s, d, "documents").select("doc_id", F.sum("n_chars").over(Window.partitionBy("lang").orderBy("doc_id").rowsBetween(Window.unboundedPreceding, 0)).alias("s"))
)
op("win_sliding_rows", "select doc_id, sum(n_chars) over (partition by lang order by doc_id rows between 6 preceding and current row)::bigint s from documents")(
    lambda s, d: t(s, d, "documents").select("doc_id", F.sum("n_chars").over(Window.partitionBy("lang").orderBy("doc_id").rowsBetween(-6, 0)).alias("s"))
)
op("win_range_time", "select event_id, count(*) over (partition by user_id order by epoch_us(ts) // 1000000 range between 3600 preceding and current row) n from events")(
    lambda s, d: t(s, d, "events").select("event_id", one().over(Window.partitionBy("user_id").orderBy(F.unix_seconds(F.col("ts").cast("timestamp"))).rangeBetween(-3600, 0)).alias("n"))
)


@op("win_sessions", "with l as (select user_id, ts, event_id, coalesce(ts > lag(ts) over (partition by user_id order by ts, event_id) + interval 2 hour, true)::int n from events), g as (select user_id, ts, sum(n) over (partition by user_id order by ts, event_id) s from l) select user_id, s::bigint session, count(*) n from g group by user_id, s")
def sessions(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    e = t(s, d, "events").withColumn("new", F.coalesce(F.col("ts") > F.lag("ts").over(w) + F.expr("interval 2 hours"), F.lit(True)).cast("long"))
    return e.withColumn("session", F.sum("new").over(w.rowsBetween(Window.unboundedPreceding, 0))).groupBy("user_id", "session").agg(one().alias("n"))


op("win_topk_group", "select source, doc_id from documents qualify row_number() over (partition by source order by n_chars desc, doc_id) <= 3")(lambda s, d: t(s, d, "documents").withColumn("r", F.row_number().over(by_source())).where("r <= 3").select("source", "doc_id"))


def by_source():
    return Window.partitionBy("source").orderBy(F.desc("n_chars"), "doc_id")


# -- sorts, limits, sets -----------------------------------------------------------------------------------------------------------------

op("sort_global_nulls", "select doc_id, toxic, row_number() over (order by toxic desc nulls last, doc_id) r from documents left join labels using (doc_id) qualify r <= 50")(
    lambda s, d: (lambda x: x.orderBy(F.desc_nulls_last("toxic"), "doc_id").limit(50).withColumn("r", F.row_number().over(Window.orderBy(F.desc_nulls_last("toxic"), "doc_id"))))(t(s, d, "documents").join(t(s, d, "labels"), "doc_id", "left").select("doc_id", "toxic"))
)
op("sort_multi", "select doc_id, lang, source from documents order by lang, source desc, doc_id limit 40")(lambda s, d: t(s, d, "documents").select("doc_id", "lang", "source").orderBy("lang", F.desc("source"), "doc_id").limit(40))
op("topk_ties", "select doc_id, quality from labels qualify rank() over (order by quality, toxic desc) <= 10")(lambda s, d: (lambda l: l.join(F.broadcast(l.groupBy("quality", "toxic").agg(one().alias("n")).withColumn("b", F.coalesce(F.sum("n").over(Window.orderBy("quality", F.desc("toxic")).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).where("b < 10").select("quality", "toxic")), ["quality", "toxic"]).select("doc_id", "quality"))(t(s, d, "labels")))
op("limit_offset", "select o_orderkey, round(o_totalprice * 100)::bigint cents from orders order by o_totalprice desc, o_orderkey limit 10 offset 10")(lambda s, d: t(s, d, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(10).limit(10).select("o_orderkey", cents("o_totalprice").alias("cents")))
op("sample_hash", f"select doc_id from documents where {O.h32('doc_id::varchar')} % 10 = 0")(lambda s, d: t(s, d, "documents").where(T.hash32(F.col("doc_id").cast("string")) % 10 == 0).select("doc_id"))
_SETS = f"{O.TOK}, x as (select id from tok where term = 'of'), y as (select id from tok where term = 'que')"


def _xy(s: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    h = T.tokens(t(s, d, "documents"))
    return h.where("term = 'of'").select("id"), h.where("term = 'que'").select("id")


for _k, _f in {"union_all": lambda x, y: x.union(y), "union": lambda x, y: x.union(y).distinct(), "intersect": lambda x, y: x.intersect(y), "intersect_all": lambda x, y: x.intersectAll(y), "except": lambda x, y: x.subtract(y), "except_all": lambda x, y: x.exceptAll(y)}.items():
    op(f"set_{_k}", f"with {_SETS} select id from x {_k.replace('_', ' ')} select id from y")(lambda s, d, f=_f: f(*_xy(s, d)))
op("set_symmetric", f"with {_SETS} (select id from x except select id from y) union all (select id from y except select id from x)")(lambda s, d: (lambda x, y: x.subtract(y).union(y.subtract(x)))(*_xy(s, d)))
op("set_union_by_name", "select doc_id, quality, null::varchar lang from labels union all select doc_id, null, lang from documents")(lambda s, d: t(s, d, "labels").select("doc_id", "quality").unionByName(t(s, d, "documents").select("doc_id", "lang"), allowMissingColumns=True))

# -- SQL entry and general analytics ------------------------------------------------------------------------------------------------------


@op("cte_recursive", "select r_name root, count(*) n from region join nation on n_regionkey = r_regionkey join customer on c_nationkey = n_nationkey group by r_name")
def recursive(s, d):
    from linkloom.operators.directory import geo_edges

    geo_edges(s, d).createOrReplaceTempView("linkloom_geo")
    tree = s.sql("with recursive t(root, node) as (select child, child from linkloom_geo where parent = 'World' union all select root, child from t join linkloom_geo on parent = node) select * from t")
    c = t(s, d, "customer").join(t(s, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).select(F.concat(F.lit("n:"), "n_name").alias("node"))
    return tree.join(c, "node").groupBy("root").agg(one().alias("n"))


@op("sql_pipe_params", "select lang, count(*) n from documents where n_chars > 500 group by lang")
def pipe(s, d):
    t(s, d, "documents").createOrReplaceTempView("linkloom_documents")
    return s.sql("from linkloom_documents |> where n_chars > :least |> aggregate count(*) as n group by lang", args={"least": 500})


@op("merge_upsert", "select doc_id, case when doc_id % 5 = 0 then 'new' else lang end lang from documents")
def upsert(s, d):
    """A new version of a keyed table: of rows with one key the later wins."""
    old = t(s, d, "documents").select("doc_id", "lang", F.lit(0).alias("v"))
    new = old.where("doc_id % 5 = 0").select("doc_id", F.lit("new").alias("lang"), F.lit(1).alias("v"))
    return old.unionByName(new).groupBy("doc_id").agg(F.max_by("lang", "v").alias("lang"))


op("tpch_like_pricing", "select l_returnflag, l_linestatus, count(*) n, sum(l_quantity)::bigint qty, sum(round(l_extendedprice * 100)::bigint)::bigint base from lineitem where l_shipdate <= timestamp '1998-09-01' group by l_returnflag, l_linestatus")(
    lambda s, d: t(s, d, "lineitem").where("l_shipdate <= timestamp_ntz '1998-09-01'").groupBy("l_returnflag", "l_linestatus").agg(one().alias("n"), F.sum("l_quantity").cast("long").alias("qty"), F.sum(cents("l_extendedprice")).alias("base"))
)
op("tpch_like_shipping", "select l_orderkey, sum(round(l_extendedprice * 100)::bigint)::bigint rev from customer join orders on o_custkey = c_custkey join lineitem on l_orderkey = o_orderkey where c_mktsegment = 'BUILDING' group by l_orderkey order by rev desc, l_orderkey limit 10")(
    lambda s, d: star(s, d).where("c_mktsegment = 'BUILDING'").groupBy("l_orderkey").agg(F.sum(cents("l_extendedprice")).alias("rev")).orderBy(F.desc("rev"), "l_orderkey").limit(10)
)
op("tpch_like_volume", f"select n_name, year(o_orderdate)::bigint y, sum(round(l_extendedprice * 100)::bigint)::bigint rev {STAR} group by n_name, y")(lambda s, d: star(s, d).groupBy("n_name", F.year("o_orderdate").cast("long").alias("y")).agg(F.sum(cents("l_extendedprice")).alias("rev")))
op("tpch_like_forecast", "select sum(round(l_extendedprice * 100)::bigint * round(l_discount * 100)::bigint)::bigint v, count(*) n from lineitem where l_discount between 0.045 and 0.075 and l_quantity < 24")(
    lambda s, d: t(s, d, "lineitem").where("l_discount between 0.045 and 0.075 and l_quantity < 24").agg(F.sum(cents("l_extendedprice") * cents("l_discount")).alias("v"), one().alias("n"))
)
