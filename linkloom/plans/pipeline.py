"""Stages that build the whole search collection, each written as an immutable table with a manifest, so a run can go on where one ended."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linkloom.functions import text as T
from linkloom.operators import histogram as H
from linkloom.operators import keywords as KW
from linkloom.operators import phrases as P
from linkloom.operators import similar as S
from linkloom.operators import vote as V
from linkloom.operators.directory import by_size, facet_members
from linkloom.operators.graph import assign_sites
from linkloom.operators.parsing import link_words
from linkloom.operators.statistics import columns
from linkloom.sources import graphs as G
from linkloom.sources.tables import mark_of, table

Tables = dict[str, DataFrame]


@dataclass(frozen=True)
class Stage:
    """make gets the source folder and the tables of the stages before, and gives the tables it writes."""

    name: str
    make: Callable[[SparkSession, str, Tables], Tables]


def _parse(s: SparkSession, d: str, t: Tables) -> Tables:
    pages, docs = table(s, d, "pages"), table(s, d, "documents")
    return {
        "page": pages.select("page_id", "url", T.main_text(F.col("html")).alias("text")),
        "link": T.links(pages).select("src", "ord", T.resolved(F.col("url"), F.col("href")).alias("target"), "anchor"),
        "forward": docs.select(F.col("doc_id").alias("id"), T.words(F.col("text")).alias("w")),
    }


def _index(s: SparkSession, d: str, t: Tables) -> Tables:
    p = t["forward"].select("id", F.posexplode("w").alias("pos", "term")).groupBy("term", "id").agg(F.count(F.lit(1)).alias("n"), F.min("pos").alias("first"))
    return {"posting": p, "posting_link": link_words(table(s, d, "pages")), "site": assign_sites(table(s, d, "pages").select("page_id", "url")), "edge": G.doc_edges(s, d), "edge_page": G.slug_edges(s, d)}


def _pre_stats(s: SparkSession, d: str, t: Tables) -> Tables:
    return {"degree": t["edge"].groupBy("dst").agg(F.count(F.lit(1)).alias("n")), "site_size": t["site"].groupBy("site").agg(F.count(F.lit(1)).alias("n"))}


def _scores(s: SparkSession, d: str, t: Tables) -> Tables:
    return {"score": V.score(G.doc_nodes(s, d), t["edge"]), "score_page": V.score(G.page_nodes(s, d), t["edge_page"])}


def _linkage(s: SparkSession, d: str, t: Tables) -> Tables:
    n = G.page_nodes(s, d).join(t["score_page"], "id")
    e = t["edge_page"].join(n.select(F.col("id").alias("src"), F.col("site").alias("site_s"), F.col("score").alias("score_s")), "src")
    return {"backlink": e.groupBy("dst").agg(F.count(F.lit(1)).alias("n"), F.countDistinct("site_s").alias("sites"), F.max("score_s").alias("best"))}


def _phrases(s: SparkSession, d: str, t: Tables) -> Tables:
    found = P.extract(table(s, d, "documents"), t["score"])
    return {"phrase": found, "posting_phrase": P.apply(table(s, d, "documents"), found).groupBy(F.col("phrase").alias("term"), "id").agg(F.count(F.lit(1)).alias("n"), F.min("pos").alias("first"))}


def _merge(s: SparkSession, d: str, t: Tables) -> Tables:
    return {"posting_all": t["posting"].unionByName(t["posting_phrase"])}


def coded(score: DataFrame, key: str = "id") -> DataFrame:
    """(key, code, code16): whole millions, and the code of two bytes that the histogram of all scores gives."""
    h = H.fit(score, "score", buckets=64)
    return score.select(F.col("id").alias(key), F.expr("score div 1000000").alias("code"), (H.code(F.col("score"), *H.quantiser(h)) if h else F.lit(0)).alias("code16"))


def _fill_words(s: SparkSession, d: str, t: Tables) -> Tables:
    return {"posting_coded": t["posting_all"].join(coded(t["score"]), "id")}


def _fill_links(s: SparkSession, d: str, t: Tables) -> Tables:
    c = coded(t["score_page"], "src")
    return {"posting_link_coded": t["posting_link"].join(c, "src").groupBy("term", "target").agg(F.count(F.lit(1)).alias("n"), F.sum("code").alias("weight"), F.max("code16").alias("code16"))}


def _word_stats(s: SparkSession, d: str, t: Tables) -> Tables:
    return {"term": t["posting_all"].groupBy("term").agg(F.count(F.lit(1)).alias("df"), F.sum("n").alias("occ"))}


def _keywords(s: SparkSession, d: str, t: Tables) -> Tables:
    docs = table(s, d, "documents")
    k = KW.doc_links(s, d).join(coded(t["score"]).select(F.col("id").alias("src"), "code"), "src").groupBy("term", F.col("dst").alias("id")).agg(F.sum("code").alias("k"))
    zero = F.lit(0).cast("long")
    both = t["posting_coded"].select("term", "id", "n", zero.alias("k")).unionByName(k.select("term", "id", zero.alias("n"), "k")).groupBy("term", "id").agg(F.sum("n").alias("n"), F.sum("k").alias("k"))
    rated = KW.cut(KW.scored(both.join(coded(t["score"]).select("id", "code"), "id"), KW.df_bounds(docs)))
    return {"keyword": KW.choose(KW.candidates(rated, docs.count()))}


def _directory(s: SparkSession, d: str, t: Tables) -> Tables:
    return {"category_edge": by_size(s, d), "category_listing": facet_members(s, d)}


def _sort_words(s: SparkSession, d: str, t: Tables) -> Tables:
    p = t["posting_coded"]
    return {"index": p.repartitionByRange("term", F.desc("code16"), "id").sortWithinPartitions("term", F.desc("code16"), "id")}


def _similar(s: SparkSession, d: str, t: Tables) -> Tables:
    return {"similar": S.combine(S.textual(t["keyword"]))}


def _fill_other(s: SparkSession, d: str, t: Tables) -> Tables:
    c = coded(t["score"])
    k = t["keyword"].join(c, "id")
    e = t["edge_page"].join(coded(t["score_page"], "src").drop("code"), "src")
    return {"similar_coded": t["similar"].join(c.withColumnRenamed("id", "dst"), "dst"), "keyword_coded": k, "backlink_coded": e}


def _sort_other(s: SparkSession, d: str, t: Tables) -> Tables:
    order = {"posting_link_coded": ("term", F.desc("weight"), "target"), "keyword_coded": ("term", F.desc("code16"), "id"), "backlink_coded": ("dst", F.desc("code16"), "src")}
    return {f"{x.removesuffix('_coded')}_index": t[x].repartitionByRange(*by).sortWithinPartitions(*by) for x, by in order.items()}


def _compact(s: SparkSession, d: str, t: Tables) -> Tables:
    return {"keyword_compact": t["keyword"].repartitionByRange(2, "id").sortWithinPartitions("id")}


STAGES = (
    Stage("parse_index", _parse), Stage("post_parsing_index", _index), Stage("pre_score_stats", _pre_stats), Stage("page_scores", _scores),
    Stage("linkage", _linkage), Stage("phrases", _phrases), Stage("word_index_merge", _merge), Stage("scores_into_words", _fill_words),
    Stage("scores_into_link_text", _fill_links), Stage("word_statistics", _word_stats), Stage("keywords", _keywords), Stage("directory", _directory),
    Stage("word_index_sort", _sort_words), Stage("similar_pages", _similar), Stage("scores_into_other", _fill_other), Stage("other_index_sort", _sort_other),
    Stage("compaction", _compact),
)


def _exists(spark: SparkSession, path: str) -> bool:
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark._jsc.hadoopConfiguration()).exists(p)


def _bytes(spark: SparkSession, path: str) -> int:
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark._jsc.hadoopConfiguration()).getContentSummary(p).getLength()


#: What a stage's tasks used, by the names of Spark's own metrics of stages.
USED = {"cpu_s": ("executorCpuTime", 1e-9), "busy_s": ("executorRunTime", 1e-3), "read_mb": ("inputBytes", 1e-6), "written_mb": ("outputBytes", 1e-6), "shuffle_out_mb": ("shuffleWriteBytes", 1e-6), "shuffle_in_mb": ("shuffleReadBytes", 1e-6), "spilled_mb": ("diskBytesSpilled", 1e-6)}
MANIFEST = "stage string, version long, seconds double, rows long, cloned long, sources array<string>, " + ", ".join(f"{x} double" for x in USED)
RESOURCES = ["stage", "seconds", "docs_per_second", *USED, "cpu_pct", "bytes", "cloned", "kept_bytes"]


def used(spark: SparkSession, since: int = -1) -> tuple[dict[str, float], int]:
    """Sums over the stages of the application with numbers above ``since``, by the names of USED, and the greatest number; from Spark's status store."""
    sc = spark.sparkContext
    sc._jsc.sc().listenerBus().waitUntilEmpty(60_000)
    none = sc._jvm.java.util.ArrayList
    stages = sc._jsc.sc().statusStore().stageList(none(), False, False, sc._gateway.new_array(sc._jvm.double, 0), none())
    out, last = dict.fromkeys(USED, 0.0), since
    for i in range(stages.size()):
        x = stages.apply(i)
        if x.stageId() > since:
            last = max(last, x.stageId())
            for name, (metric, unit) in USED.items():
                out[name] += getattr(x, metric)() * unit
    return out, last


def run(spark: SparkSession, sf_dir: str, out: str, stages: tuple[Stage, ...] = STAGES, until: str | None = None) -> DataFrame:
    """Build into ``out``; stages whose manifest is there are not run again.  A row a stage: seconds, what its tasks used, rows, bytes, what its checkpoint cloned, bytes kept.

    A stage's manifest is written after its tables, so a stage that was cut off is run anew from the tables before it.  It holds the version (the marks of the
    source tables), and how many bytes of earlier tables the stage's own repeat in another form, which stay as the checkpoint to go back to.
    """
    tables: Tables = {}
    rows, kept = [], 0
    version = abs(hash(mark_of(spark, sf_dir))) % (1 << 62)
    docs = table(spark, sf_dir, "documents").count() + table(spark, sf_dir, "pages").count()
    for st in stages:
        place = f"{out}/{st.name}"
        done, last, begun = _exists(spark, f"{place}/_manifest"), used(spark)[1], time.time()
        if not done:
            for name, df in st.make(spark, sf_dir, tables).items():
                df.write.mode("overwrite").parquet(f"{place}/{name}")
        seconds = time.time() - begun
        spent = used(spark, last)[0]
        names = [x for x in _children(spark, place) if not x.startswith("_")]
        new = {name: spark.read.parquet(f"{place}/{name}") for name in names}
        size = sum(_bytes(spark, f"{place}/{x}") for x in names)
        if not done:
            n = sum(x.count() for x in new.values())
            cloned = size if set(names) & CLONES else 0
            row = (st.name, version, seconds, n, cloned, sorted(tables), *(spent[x] for x in USED))
            spark.createDataFrame([row], MANIFEST).coalesce(1).write.mode("overwrite").json(f"{place}/_manifest")
        tables |= new
        m = spark.read.schema(MANIFEST).json(f"{place}/_manifest").first()
        kept += size
        rows.append((st.name, m.seconds, m.rows, size, kept, done, m.cloned, *(m[x] for x in USED), 100 * m.cpu_s / m.busy_s if m.busy_s else 0.0, docs / m.seconds if m.seconds else 0.0))
        if st.name == until:
            break
    return spark.createDataFrame(rows, "stage string, seconds double, rows long, bytes long, kept_bytes long, resumed boolean, cloned long, " + ", ".join(f"{x} double" for x in USED) + ", cpu_pct double, docs_per_second double")


#: Tables that hold an earlier one again: merged, filled with codes, sorted or compacted.
CLONES = {"posting_all", "posting_coded", "posting_link_coded", "index", "similar_coded", "keyword_coded", "backlink_coded", "posting_link_index", "keyword_index", "backlink_index", "keyword_compact"}


def _children(spark: SparkSession, path: str) -> list[str]:
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    fs = p.getFileSystem(spark._jsc.hadoopConfiguration())
    return sorted(x.getPath().getName() for x in fs.listStatus(p)) if fs.exists(p) else []


__all__ = ["run", "STAGES", "Stage", "columns"]
