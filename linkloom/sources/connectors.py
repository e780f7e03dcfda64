"""Sources and sinks: files of each kind written and read back, bucketed and partitioned tables, a source of our own."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from linkloom.catalog import query
from linkloom.functions import oracle as O
from linkloom.functions import text as T
from linkloom.sources.tables import new_folder, table

query("op_scan_pruned_pushed", "select page_id, url from pages where page_id < 100")(lambda s, d: table(s, d, "pages").where("page_id < 100").select("page_id", "url"))


@query("op_scan_partitioned", "select source, count(*) n from documents where lang = 'en' group by source")
def partitioned(s: SparkSession, d: str) -> DataFrame:
    """Only the folders of one language are read."""
    path = new_folder(s, "by-lang")
    table(s, d, "documents").select("doc_id", "source", "lang").repartition("lang").write.partitionBy("lang").parquet(path)
    return s.read.parquet(path).where("lang = 'en'").groupBy("source").agg(F.count(F.lit(1)).alias("n"))


def _round_trip(kind: str, name: str, cols: str, **opts) -> None:
    def run(s: SparkSession, d: str) -> DataFrame:
        path = new_folder(s, kind)
        df = table(s, d, name).selectExpr(*[c.strip() for c in cols.split(",")])
        w, r = df.write.format(kind), s.read.format(kind).schema(df.schema)
        for k, v in opts.items():
            w, r = w.option(k, v), r.option(k, v)
        w.save(path)
        return r.load(path)

    query(f"op_scan_{kind}", f"select {cols} from {name}")(run)


_round_trip("json", "region", "r_regionkey, r_name")
_round_trip("csv", "nation", "n_nationkey, n_name, n_regionkey", header="true")
_round_trip("orc", "supplier", "s_suppkey, s_name, s_nationkey")
_round_trip("xml", "nation", "n_nationkey, n_name", rowTag="nation")


@query("op_scan_text", "select url as value from pages")
def text(s: SparkSession, d: str) -> DataFrame:
    path = new_folder(s, "text")
    table(s, d, "pages").select("url").write.text(path)
    return s.read.text(path)


@query("op_scan_binary")
def binary(s: SparkSession, d: str) -> DataFrame:
    path = new_folder(s, "bin")
    table(s, d, "pages").select("html").write.text(path)
    return s.read.format("binaryFile").load(path).where("length > 0").agg(F.count(F.lit(1)).alias("files"), F.sum("length").alias("bytes"))


@query("op_sink_bucketed", f"with {O.TOK} select term, count(distinct id) df from tok group by term")
def bucketed(s: SparkSession, d: str) -> DataFrame:
    """Postings bucketed and sorted by word; counting by word then needs no shuffle."""
    name = f"linkloom_postings_{uuid.uuid4().hex[:12]}"
    p = T.tokens(table(s, d, "documents")).select("term", "id").distinct()
    p.write.bucketBy(8, "term").sortBy("term").option("path", new_folder(s, "bucketed")).saveAsTable(name)
    return s.table(name).groupBy("term").agg(F.count(F.lit(1)).alias("df"))


@query("op_sink_dynamic_overwrite", "select lang, count(*) n, count(*) filter (where lang = 'de') changed from documents group by lang")
def dynamic_overwrite(s: SparkSession, d: str) -> DataFrame:
    """One partition is replaced, the others stay."""
    path = new_folder(s, "dynamic")
    docs = table(s, d, "documents").select("doc_id", "lang", F.lit(0).alias("v"))
    docs.write.partitionBy("lang").parquet(path)
    docs.where("lang = 'de'").withColumn("v", F.lit(1)).select("doc_id", "v", "lang").write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("lang").parquet(path)
    return s.read.parquet(path).groupBy("lang").agg(F.count(F.lit(1)).alias("n"), F.sum("v").alias("changed"))


class PagesByHost(DataSource):
    """Pages of a Parquet folder, one partition for each residue of the page id."""

    @classmethod
    def name(cls) -> str:
        return "linkloom_pages"

    def schema(self) -> str:
        return "page_id long, url string, chars long"

    def reader(self, schema) -> DataSourceReader:
        return PagesReader(self.options["path"], int(self.options.get("parts", "4")))


class PagesReader(DataSourceReader):
    def __init__(self, path: str, parts: int):
        self.path, self.parts = path, parts

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(i) for i in range(self.parts)]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        import pyarrow.compute as pc
        import pyarrow.dataset as ds

        keep = ds.field("page_id") - pc.multiply(pc.floor(pc.divide(ds.field("page_id").cast("double"), float(self.parts))), float(self.parts)) == float(partition.value)
        for batch in ds.dataset(self.path).to_batches(columns=["page_id", "url", "html"], filter=keep):
            for i, u, h in zip(*(batch.column(c).to_pylist() for c in ("page_id", "url", "html"))):
                yield i, u, len(h or "")


@query("op_source_python", "select page_id, url, length(html) chars from pages")
def python_source(s: SparkSession, d: str) -> DataFrame:
    s.dataSource.register(PagesByHost)
    return s.read.format("linkloom_pages").option("path", f"{d}/pages.parquet").load()
