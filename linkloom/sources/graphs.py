"""Stand-in graphs over the given tables: nodes (id, site) and distinct edges (src, dst) without self-links.

The given links never close, so a link's target is chosen by the hash of its name, the rule by which names are placed on partitions.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linkloom.functions import text as T
from linkloom.sources.tables import stored, table


def _targets(found: DataFrame, of: DataFrame, name) -> DataFrame:
    n = of.agg(F.count(F.lit(1)).alias("n"))  # one row
    e = found.crossJoin(F.broadcast(n)).select("src", (T.hash32(name) % F.col("n")).alias("dst"))
    return e.where("src <> dst").distinct()


def page_nodes(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "pages").select(F.col("page_id").alias("id"), T.host(F.col("url")).alias("site"))


def doc_nodes(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "documents").select(F.col("doc_id").alias("id"), F.col("source").alias("site"))


def part_nodes(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "part").select(F.col("p_partkey").alias("id"), F.col("p_brand").alias("site"))


def slug_edges(spark: SparkSession, sf: str) -> DataFrame:
    pages = table(spark, sf, "pages")
    return _targets(T.links(pages), pages, F.concat("href", F.lit("|"), (F.col("src") % 31).cast("string")))


def hub_edges(spark: SparkSession, sf: str) -> DataFrame:
    pages = table(spark, sf, "pages")
    return _targets(T.links(pages), pages, F.col("href"))


def doc_links(spark: SparkSession, sf: str) -> DataFrame:
    """(src, dst, term): the links of documents with the word that each is made of, which stands for the link's text."""
    docs = table(spark, sf, "documents")
    first = F.transform(F.split("text", "[.?!\\n]+"), lambda s: F.element_at(F.slice(F.concat(T.words(s), F.array(F.lit(""))), 1, 1), 1))
    lead = F.array_distinct(F.slice(F.filter(first, lambda x: x != ""), 1, 6))
    found = docs.select(F.col("doc_id").alias("src"), F.explode(lead).alias("term"))
    n = docs.agg(F.count(F.lit(1)).alias("n"))  # one row
    at = (T.hash32(F.concat("term", F.lit("|"), (F.col("src") % 31).cast("string"))) % F.col("n")).alias("dst")
    return found.crossJoin(F.broadcast(n)).select("src", at, "term").where("src <> dst")


def doc_edges(spark: SparkSession, sf: str) -> DataFrame:
    return doc_links(spark, sf).select("src", "dst").distinct()


def part_edges(spark: SparkSession, sf: str) -> DataFrame:
    li = table(spark, sf, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey")
    nxt = li.select("l_orderkey", (F.col("l_linenumber") - 1).alias("l_linenumber"), F.col("l_partkey").alias("dst"))
    return li.join(nxt, ["l_orderkey", "l_linenumber"]).select(F.col("l_partkey").alias("src"), "dst").where("src <> dst").distinct()


def trade_edges(spark: SparkSession, sf: str) -> DataFrame:
    o = table(spark, sf, "orders").select("o_orderkey", "o_custkey")
    li = table(spark, sf, "lineitem").select("l_orderkey", "l_suppkey")
    return o.join(li, F.col("o_orderkey") == F.col("l_orderkey")).select(F.col("o_custkey").alias("src"), F.col("l_suppkey").alias("dst")).distinct()


NODES = {"slug": page_nodes, "hub": page_nodes, "part": part_nodes, "doc": doc_nodes}
EDGES = {"slug": slug_edges, "hub": hub_edges, "part": part_edges, "doc": doc_edges}


def graph(spark: SparkSession, sf: str, name: str) -> tuple[DataFrame, DataFrame]:
    return NODES[name](spark, sf), stored(spark, sf, f"e_{name}", lambda: EDGES[name](spark, sf))
