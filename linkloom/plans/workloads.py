"""The experiment workloads over the given tables; each row is a timed item."""

from __future__ import annotations

import time
from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, Observation, SparkSession, Window
from pyspark.sql import functions as F

from linkloom import catalog
from linkloom.catalog import query
from linkloom.operators import leaves
from linkloom.operators.indexing import postings
from linkloom.operators.phrases import dictionary, posting_phrase
from linkloom.plans import pipeline
from linkloom.sources.tables import new_folder

RESULT = "item string, rows long, seconds double"


def timed(spark: SparkSession, items: dict[str, Callable[[], DataFrame]]) -> DataFrame:
    """Each item made and all its rows and columns produced, though kept nowhere; rows are counted on the way."""
    rows = []
    for name, make in items.items():
        seen, begun = Observation(), time.time()
        make().observe(seen, F.count(F.lit(1)).alias("n")).write.format("noop").mode("overwrite").save()
        rows.append((name, seen.get["n"], time.time() - begun))
    return spark.createDataFrame(rows, RESULT)


#: Which registered queries make up each workload.
PARTS = {
    "wl_crawl_quality": ["crawl_quality"], "wl_crawl_bfs": ["crawl_bfs"],
    "wl_parse_index": ["html_visible_text", "tokenize_positions", "prominence", "links_extract", "link_context", "inverted_unsorted", "inverted_link_text", "forward_word_index", "info_records", "site_assign"],
    "wl_pre_stats": ["stats_partition_merge", "histogram_adaptive"], "wl_scores": ["vote_scores", "vote_scores_part", "vote_scores_doc"],
    "wl_linkage": ["linkage_back_url", "linkage_site_to_foreign_url", "linkage_foreign_url_to_site"], "wl_phrases": ["phrase_extract", "phrase_inverted"],
    "wl_index_merge": ["merge_word_indexes"], "wl_fill_words": ["fill_scores_text"], "wl_fill_link_text": ["fill_scores_link"], "wl_fill_other": ["fill_scores_links"],
    "wl_word_stats": ["word_statistics"], "wl_keywords": ["keyword_choose", "keywords_site", "keywords_category"], "wl_directory": ["directory_facet_graph", "directory_inclusion_marking", "directory_closure"],
    "wl_sort_words": ["sort_indexes"], "wl_sort_other": ["linkage_back_url", "similar_colink"], "wl_similar": ["similar_linked", "similar_textual", "similar_colink"], "wl_compact": ["compaction"], "wl_rebuild": ["rebuild_all"],
    "wl_samples": ["query_one_word", "view_page_keywords", "view_linked_like", "view_textually_like"], "wl_scale_out": ["measure_scale_out"], "wl_batch_vs_point": ["batch_vs_point"],
}

for _w, _qs in PARTS.items():
    query(_w)(lambda spark, sf, qs=_qs: timed(spark, {q: partial(catalog.QUERIES[q], spark, sf) for q in qs}))


@query("wl_pipeline")
def wl_pipeline(spark: SparkSession, sf: str) -> DataFrame:
    """All stages from raw pages and texts to sorted indexes, with seconds and bytes of each."""
    return pipeline.run(spark, sf, new_folder(spark, "build"))


@query("wl_stage_resources")
def wl_stage_resources(spark: SparkSession, sf: str) -> DataFrame:
    """The whole build again: seconds, CPU, disk and network of each stage, bytes kept as the stage before's checkpoint and in all, documents a second."""
    return pipeline.run(spark, sf, new_folder(spark, "build")).select(*pipeline.RESOURCES)


def sample_words(p: DataFrame, n: int) -> list[str]:
    """n words, spread over how frequent words are."""
    t = p.groupBy("term").agg(F.count(F.lit(1)).alias("df")).withColumn("b", F.length(F.bin("df")))
    r = t.withColumn("r", F.row_number().over(Window.partitionBy("b").orderBy(F.xxhash64("term")))).orderBy("r", "b").limit(n)
    return [x.term for x in r.collect()]


def sample_pairs(p: DataFrame, words: list[str], n: int) -> list[list[str]]:
    """n pairs of a sample's words that some document has both of, in the words' order."""
    own = p.where(F.col("term").isin(*words)).select("id", "term")
    pairs = own.join(own.withColumnRenamed("term", "other"), "id").where("term < other").select("term", "other").distinct()
    return [[r.term, r.other] for r in pairs.orderBy(F.xxhash64("term", "other")).limit(n).collect()]


def _latencies(p: DataFrame, queries: list[list[str]], how: str) -> list[tuple]:
    rows = []
    for ws in queries:
        begun = time.time()
        df = p.where(F.col("term") == ws[0])
        for w in ws[1:]:
            df = df.join(p.where(F.col("term") == w).select("id"), "id", "left_semi")
        n = len(df.orderBy(F.desc("code"), "id").limit(10).collect())
        rows.append((f"{how} {' '.join(ws)}", n, time.time() - begun))
    return rows


def _cold_and_warm(spark: SparkSession, p: DataFrame, queries: list[list[str]]) -> DataFrame:
    """Seconds of queries on the stored index, read from disk and kept in memory."""
    cold = _latencies(p, queries, "cold")
    kept = p.persist()
    kept.count()
    warm = _latencies(kept, queries, "warm")
    kept.unpersist()
    return spark.createDataFrame(cold + warm, RESULT)


@query("wl_query_one")
def wl_query_one(spark: SparkSession, sf: str) -> DataFrame:
    """50 one-word queries."""
    p = postings(spark, sf)
    return _cold_and_warm(spark, p, [[w] for w in sample_words(p, 50)])


@query("wl_query_multi")
def wl_query_multi(spark: SparkSession, sf: str) -> DataFrame:
    """50 pairs of words that meet in some document."""
    p = postings(spark, sf)
    return _cold_and_warm(spark, p, sample_pairs(p, sample_words(p, 50), 50))


@query("wl_query_phrase")
def wl_query_phrase(spark: SparkSession, sf: str) -> DataFrame:
    """The 50 commonest phrases: by places of their words, and by their own list."""
    rows, own = [], posting_phrase(spark, sf)
    for r in dictionary(spark, sf).orderBy(F.desc("support"), "phrase").limit(50).collect():
        begun = time.time()
        n = leaves.by_words(spark, sf, "documents", r.phrase.split()).select("id").distinct().count()
        mid = time.time()
        m = own.where(F.col("term") == r.phrase).count()
        rows += [(f"words {r.phrase}", n, mid - begun), (f"list {r.phrase}", m, time.time() - mid)]
    return spark.createDataFrame(rows, RESULT)
