"""Statistics before and after scoring: merged basics, adaptive histograms, power laws, word counts, the data-set report."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linkloom.catalog import query
from linkloom.functions import oracle as O
from linkloom.functions import text as T
from linkloom.operators import histogram as H
from linkloom.operators.graph import scores
from linkloom.operators.indexing import POST, postings
from linkloom.sources.graphs import graph
from linkloom.sources.tables import stored, table


def cents(col: str):
    return F.round(F.col(col) * 100).cast("long")


#: The skewed whole-number columns that histograms are tried on, each as (v).
COLUMNS = {
    "totalprice": lambda spark, sf: table(spark, sf, "orders").select(cents("o_totalprice").alias("v")),
    "event_value": lambda spark, sf: table(spark, sf, "events").select(cents("value").alias("v")).where("v is not null"),
    "score": lambda spark, sf: scores(spark, sf, "part").select(F.expr("score div 1000000").alias("v")),
    "word_df": lambda spark, sf: postings(spark, sf).groupBy("term").agg(F.count(F.lit(1)).alias("v")).select("v"),
    "indegree": lambda spark, sf: graph(spark, sf, "part")[1].groupBy("dst").agg(F.count(F.lit(1)).alias("v")).select("v"),
}


def columns(spark: SparkSession, sf: str) -> dict[str, DataFrame]:
    return {name: make(spark, sf) for name, make in COLUMNS.items()}


_CENTS = "select 'totalprice' col, round(o_totalprice * 100)::bigint v from orders union all select 'event_value', round(value * 100)::bigint from events where value is not null"


@query("stats_partition_merge", f"select col, count(*) n, min(v) lo, max(v) hi, sum(v)::bigint total from ({_CENTS}) group by col")
def basic(spark: SparkSession, sf: str) -> DataFrame:
    out = None
    for name in ("totalprice", "event_value"):
        one = COLUMNS[name](spark, sf).agg(F.lit(name).alias("col"), F.count(F.lit(1)).alias("n"), F.min("v").alias("lo"), F.max("v").alias("hi"), F.sum("v").alias("total"))
        out = one if out is None else out.unionByName(one)
    return out


@query("histogram_powers_of_two", f"select col, length(bin(v)) bits, count(*) n, sum(v)::bigint total from ({_CENTS}) where v > 0 group by col, bits")
def powers(spark: SparkSession, sf: str) -> DataFrame:
    """One pass with fixed geometric buckets: where the adaptive histogram starts from."""
    out = None
    for name in ("totalprice", "event_value"):
        one = COLUMNS[name](spark, sf).where("v > 0").groupBy(F.lit(name).alias("col"), F.length(F.bin("v")).alias("bits")).agg(F.count(F.lit(1)).alias("n"), F.sum("v").alias("total"))
        out = one if out is None else out.unionByName(one)
    return out


def value_counts(spark: SparkSession, sf: str) -> DataFrame:
    """(col, v, w): how often each value of each column occurs.  Skewed columns repeat values, so what the passes read is far shorter than the columns."""

    def make() -> DataFrame:
        out = None
        for name, df in columns(spark, sf).items():
            one = df.where("v is not null").groupBy(F.lit(name).alias("col"), "v").agg(F.count(F.lit(1)).alias("w"))
            out = one if out is None else out.unionByName(one)
        return out

    return stored(spark, sf, "value_counts", make)


@query("histogram_adaptive")
def adaptive(spark: SparkSession, sf: str) -> DataFrame:
    """All columns together: one job a pass."""
    rows = []
    for name, h in H.fit_all(value_counts(spark, sf)).items():
        rows += [(name, lo, hi, n, s) for lo, hi, n, s in zip(h.edges, h.edges[1:], h.counts, h.sums)]
    return spark.createDataFrame(rows, "col string, lo long, hi long, n long, total long")


def errors(df: DataFrame, h: H.Histogram, probes: int = 24) -> float:
    """Largest error of count_ge over values at even ranks, as a share of all rows; exact counts come from one pass."""
    total = sum(h.counts)
    xs = sorted({int(h.value_at(total * (i + 0.5) / probes)) for i in range(probes)})
    exact = df.agg(*[F.sum((F.col("v") >= x).cast("long")).alias(f"c{i}") for i, x in enumerate(xs)]).first()
    return max(abs(h.count_ge(x) - e) for x, e in zip(xs, exact)) / max(total, 1)


@query("histogram_count_ge")
def count_ge(spark: SparkSession, sf: str) -> DataFrame:
    """Estimated against exact numbers at or above a value; the exact ones of all columns in one job."""
    counts, rows = value_counts(spark, sf), []
    for name, h in H.fit_all(counts).items():
        total = sum(h.counts)
        for share in (0.01, 0.1, 0.2, 0.5, 0.9):
            x = int(h.value_at(total * share))
            rows.append((name, x, float(h.count_ge(x)), total))
    probes = F.broadcast(spark.createDataFrame(rows, "col string, x long, estimate double, total long").distinct())
    exact = counts.join(probes, "col").groupBy("col", "x", "estimate", "total").agg(F.sum(F.when(F.col("v") >= F.col("x"), F.col("w")).otherwise(0)).alias("exact"))
    return exact.select("col", "x", "estimate", "exact", "total")


@query("histogram_passes")
def passes(spark: SparkSession, sf: str) -> DataFrame:
    """Largest and mean error over values at even ranks, as shares of all rows, after one to five passes."""
    counts, probes = value_counts(spark, sf), []
    for p in range(1, 6):
        for name, h in H.fit_all(counts, passes=p).items():
            total = sum(h.counts)
            for x in sorted({int(h.value_at(total * (i + 0.5) / 24)) for i in range(24)}):
                probes.append((name, p, x, float(h.count_ge(x)), total))
    at = F.broadcast(spark.createDataFrame(probes, "col string, passes int, x long, estimate double, total long"))
    one = counts.join(at, "col").groupBy("col", "passes", "x", "estimate", "total").agg(F.sum(F.when(F.col("v") >= F.col("x"), F.col("w")).otherwise(0)).alias("exact"))
    off = F.abs(F.col("estimate") - F.col("exact")) / F.greatest("total", F.lit(1))
    return one.groupBy("col", "passes").agg(F.max(off).alias("error"), F.avg(off).alias("mean_error"))


@query("histogram_baselines")
def baselines(spark: SparkSession, sf: str) -> DataFrame:
    """Quantiles by the adaptive histogram, equal widths, a one-pass percentile sketch and KLL, beside the exact ones."""
    rows = []
    qs = [0.1, 0.5, 0.9, 0.99]
    for name, df in columns(spark, sf).items():
        df = df.persist()
        h = H.fit(df, "v")
        n, lo, hi = sum(h.counts), h.edges[0], h.edges[-1]
        wide = {r[0]: r[1] for r in df.groupBy(F.expr(f"width_bucket(v, {lo}, {hi}, 32)").alias("b")).count().collect()}
        exact, sketch, kll = df.agg(
            F.expr(f"percentile(v, array({', '.join(map(str, qs))}))"), F.percentile_approx("v", qs, 1000), F.expr(f"kll_sketch_get_quantile_bigint(kll_sketch_agg_bigint(v), array({', '.join(map(str, qs))}))")
        ).first()
        for q, e, s, k in zip(qs, exact, sketch, kll):
            cum, at = 0, hi
            for b in range(1, 33):
                cum += wide.get(b, 0)
                if cum >= q * n:
                    at = lo + (hi - lo) * b / 32
                    break
            rows.append((name, q, float(e), float(h.value_at(n * (1 - q))), float(at), float(s), float(k)))
        df.unpersist()
    return spark.createDataFrame(rows, "col string, q double, exact double, adaptive double, equal_width double, percentile_sketch double, kll double")


@query("powerlaw_fit")
def powerlaw(spark: SparkSession, sf: str) -> DataFrame:
    rows = []
    for name, df in columns(spark, sf).items():
        df = df.where("v > 0").persist()
        rows.append((name, *H.power_law(H.fit(df, "v"))))
        df.unpersist()
    return spark.createDataFrame(rows, "col string, slope double, intercept double")


#: Words in fewer than one in RARE documents (3 at least) or in more than one in FREQUENT are too rare or too frequent to tell documents apart.
RARE, FREQUENT = 2000, 10
LO_SQL, HI_SQL = f"greatest(3, (select count(*) // {RARE} from documents))", f"(select count(*) // {FREQUENT} from documents)"


def df_bounds(docs: DataFrame) -> tuple[int, int]:
    n = docs.count()
    return max(3, n // RARE), n // FREQUENT


@query("word_statistics", f"with {POST}, s as (select term, count(*) df, sum(n)::bigint occ, sum(code)::bigint wdf from post group by term) select term, df, occ, wdf, df < {LO_SQL} rare, df > {HI_SQL} frequent from s")
def word_statistics(spark: SparkSession, sf: str) -> DataFrame:
    """Documents, occurrences and weighted documents (score codes added up) of each word, from the stored lists; rare and frequent by the collection's size."""
    s = postings(spark, sf).groupBy("term").agg(F.count(F.lit(1)).alias("df"), F.sum("n").alias("occ"), F.sum("code").alias("wdf"))
    lo, hi = df_bounds(table(spark, sf, "documents"))
    return s.select("term", "df", "occ", "wdf", (F.col("df") < lo).alias("rare"), (F.col("df") > hi).alias("frequent"))


_AVERAGES = {"avg_words": ("text_words", "texts"), "avg_links": ("links", "documents"), "avg_page_chars": ("page_chars", "documents"), "avg_urls_per_site": ("urls_seen", "sites_seen"), "avg_word_chars": ("word_chars", "words")}


@query("dataset_report", f"with {O.SLUG}, {O.TOK}, t as (select regexp_extract(url, '^(https?://[^/?#]+)', 1) || href url from links), seen as (select url from t union select url from pages), r as ("
    f"select 'documents' item, count(*)::bigint n from pages union all select 'texts', count(*) from documents union all select 'urls_seen', count(*) from seen union all select 'links', count(*) from links "
    f"union all select 'inter_site_links', count(*) from e_slug join n_slug a on a.id = src join n_slug b on b.id = dst where a.site <> b.site "
    f"union all select 'sites', count(distinct {O.CHOST}) from pages union all select 'sites_seen', count(distinct {O.CHOST}) from seen union all select 'hosts', count(distinct {O.HOST}) from pages union all select 'hosts_seen', count(distinct {O.HOST}) from seen "
    f"union all select 'words', count(distinct term) from tok union all select 'word_chars', sum(length(term)) from (select distinct term from tok) union all select 'page_chars', sum(length(html)) from pages union all select 'text_chars', sum(length(text)) from documents union all select 'text_words', count(*) from tok) "
    f"select item, n::bigint n from r " + " ".join(f"union all select '{k}', ((select n from r where item = '{a}') // (select n from r where item = '{b}'))::bigint" for k, (a, b) in _AVERAGES.items()))  # fmt: skip
def dataset_report(spark: SparkSession, sf: str) -> DataFrame:
    """Sizes of the collection, and whole averages.  (Bytes of stored tables are in ``wl_stage_resources``.)"""
    pages, docs = table(spark, sf, "pages"), table(spark, sf, "documents")
    h = T.host(F.col("url"))
    links = T.links(pages)
    nodes, edges = graph(spark, sf, "slug")
    seen = links.select(T.resolved(F.col("url"), F.col("href")).alias("url")).union(pages.select("url")).distinct()
    a, b = (nodes.select(F.col("id").alias(x), F.col("site").alias(f"s_{x}")) for x in ("src", "dst"))
    one = F.count(F.lit(1))
    parts = [
        pages.agg(one.alias("documents"), F.countDistinct(T.canonical_host(h)).alias("sites"), F.countDistinct(h).alias("hosts"), F.sum(F.length("html")).alias("page_chars")),
        docs.agg(one.alias("texts"), F.sum(F.length("text")).alias("text_chars")),
        seen.agg(one.alias("urls_seen"), F.countDistinct(T.canonical_host(h)).alias("sites_seen"), F.countDistinct(h).alias("hosts_seen")),
        links.agg(one.alias("links")),
        edges.join(a, "src").join(b, "dst").agg(F.count_if(F.col("s_src") != F.col("s_dst")).alias("inter_site_links")),
        postings(spark, sf).groupBy("term").agg(F.sum("n").alias("n")).agg(one.alias("words"), F.sum(F.length("term")).cast("long").alias("word_chars"), F.sum("n").alias("text_words")),
    ]
    row = parts[0]
    for p in parts[1:]:
        row = row.crossJoin(F.broadcast(p))  # one row each
    row = row.withColumns({k: F.expr(f"{x} div {y}") for k, (x, y) in _AVERAGES.items()})
    return row.unpivot([], row.columns, "item", "n")
