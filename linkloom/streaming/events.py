"""The crawl log as a stream: rates, sessions, joins, host state, incremental index.

``events`` is written as slices in time order and read as a file stream; with the available-now trigger a stream ends
and its result can be held against the batch answer.  Reading: view = page fetched, click = link followed, error = fetch failed.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from linkloom.catalog import query
from linkloom.functions import oracle as O
from linkloom.functions import text as T
from linkloom.functions.htmlparse import read_links
from linkloom.sources.tables import new_folder, table

SLICES = 4


def source(spark: SparkSession, sf: str) -> DataFrame:
    """Events as a stream of SLICES files, the oldest first; ts becomes an instant, which watermarks need."""
    path = new_folder(spark, "slices")
    e = table(spark, sf, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    lo, hi = e.agg(F.min(F.unix_seconds("ts")), F.max(F.unix_seconds("ts"))).first()
    step = ((hi - lo) // SLICES + 1) if lo is not None else 1
    for k in range(SLICES):  # files are read in the order of their times
        e.where(F.floor((F.unix_seconds("ts") - (lo or 0)) / step) == k).coalesce(1).write.mode("append").parquet(path)
    return spark.readStream.schema(e.schema).option("maxFilesPerTrigger", 1).parquet(path)


def run(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Rows that a stream gives until its input ends, from a Parquet sink (append) or from the last batch of the other modes."""
    spark = stream.sparkSession
    out, check = new_folder(spark, "stream-out"), new_folder(spark, "stream-check")
    w = stream.writeStream.option("checkpointLocation", check).trigger(availableNow=True)
    if mode == "append":
        w.format("parquet").option("path", out).outputMode("append").start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(out)

    def keep(batch: DataFrame, n: int) -> None:
        batch.withColumn("_batch", F.lit(n)).write.mode("overwrite").parquet(f"{out}/{n:06d}")

    w.outputMode(mode).foreachBatch(keep).start().awaitTermination()
    rows = spark.read.option("recursiveFileLookup", "true").parquet(out)
    if mode == "complete":
        last = rows.agg(F.max("_batch").alias("_last"))
        return rows.crossJoin(F.broadcast(last)).where("_batch = _last").drop("_batch", "_last")
    return rows


def _ntz(c: str):
    return F.col(c).cast("timestamp_ntz")




@query("stream_fetch_rate_tumbling", "with w as (select time_bucket(interval 1 hour, ts) s, event_type, count(*) n from events group by s, event_type) select s start, event_type, n from w where s + interval 1 hour <= (select max(ts) - interval 1 hour from events)")
def tumbling(spark: SparkSession, sf: str) -> DataFrame:
    s = source(spark, sf).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 hour"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return run(s.select(_ntz("window.start").alias("start"), "event_type", "n"))


@query("stream_fetch_rate_sliding", "with w as (select time_bucket(interval 1 hour, ts) - k * interval 1 hour s, count(*) n from events, range(0, 6) r(k) group by s) select s start, n from w where s + interval 6 hour <= (select max(ts) - interval 1 hour from events)")
def sliding(spark: SparkSession, sf: str) -> DataFrame:
    s = source(spark, sf).withWatermark("ts", "1 hour").groupBy(F.window("ts", "6 hours", "1 hour")).agg(F.count(F.lit(1)).alias("n"))
    return run(s.select(_ntz("window.start").alias("start"), "n"))


@query("stream_crawl_sessions", "with l as (select user_id, ts, coalesce(ts >= lag(ts) over (partition by user_id order by ts) + interval 2 hour, true)::int n from events), g as (select user_id, ts, sum(n) over (partition by user_id order by ts rows unbounded preceding) k from l), s as (select user_id, min(ts) start, max(ts) + interval 2 hour stop, count(*) n from g group by user_id, k) select user_id, start, n from s where stop <= (select max(ts) - interval 1 hour from events)")
def sessions(spark: SparkSession, sf: str) -> DataFrame:
    s = source(spark, sf).withWatermark("ts", "1 hour").groupBy(F.session_window("ts", "2 hours").alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return run(s.select("user_id", _ntz("w.start").alias("start"), "n"))


@query("stream_seen_dedup", "select distinct user_id, event_type from events")
def dedup(spark: SparkSession, sf: str) -> DataFrame:
    return run(source(spark, sf).select("user_id", "event_type").dropDuplicates(["user_id", "event_type"]))


@query("stream_late_data")
def late(spark: SparkSession, sf: str) -> DataFrame:
    """Hours counted when the youngest slice comes first: what is behind the watermark is dropped."""
    path = new_folder(spark, "late")
    e = table(spark, sf, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    for keep in ("day(ts) > 20", "day(ts) <= 20"):
        e.where(keep).coalesce(1).write.mode("append").parquet(path)
    s = spark.readStream.schema(e.schema).option("maxFilesPerTrigger", 1).parquet(path).withWatermark("ts", "1 hour")
    return run(s.groupBy(F.window("ts", "1 hour")).agg(F.count(F.lit(1)).alias("n")).select(_ntz("window.start").alias("start"), "n"))


@query("stream_static_enrich", "select event_id, c_mktsegment from events join customer on user_id = c_custkey")
def enrich(spark: SparkSession, sf: str) -> DataFrame:
    c = table(spark, sf, "customer").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    return run(source(spark, sf).join(c, "user_id").select("event_id", "c_mktsegment"))


def _sides(spark: SparkSession, sf: str) -> tuple[DataFrame, DataFrame]:
    v = source(spark, sf).where("event_type = 'view'").select(F.col("event_id").alias("v"), F.col("user_id").alias("u"), F.col("ts").alias("tv")).withWatermark("tv", "1 hour")
    p = source(spark, sf).where("event_type = 'purchase'").select(F.col("event_id").alias("p"), F.col("user_id").alias("w"), F.col("ts").alias("tp")).withWatermark("tp", "1 hour")
    return v, p


@query("stream_view_then_purchase", "select v.event_id v, p.event_id p from events v join events p on v.user_id = p.user_id and p.ts between v.ts and v.ts + interval 1 hour where v.event_type = 'view' and p.event_type = 'purchase'")
def view_purchase(spark: SparkSession, sf: str) -> DataFrame:
    v, p = _sides(spark, sf)
    return run(v.join(p, F.expr("u = w and tp between tv and tv + interval 1 hour")).select("v", "p"))


@query("stream_left_outer_no_purchase", "with m as (select least(max(ts) filter (where event_type = 'view'), max(ts) filter (where event_type = 'purchase')) - interval 1 hour w from events) select event_id v from events v, m where event_type = 'view' and ts + interval 1 hour < w and not exists (select 1 from events p where p.event_type = 'purchase' and p.user_id = v.user_id and p.ts between v.ts and v.ts + interval 1 hour)")
def no_purchase(spark: SparkSession, sf: str) -> DataFrame:
    """Views without a purchase within the hour, given once the watermark is past it."""
    v, p = _sides(spark, sf)
    return run(v.join(p, F.expr("u = w and tp between tv and tv + interval 1 hour"), "leftOuter").where("p is null").select("v"))


@query("stream_host_politeness", "with l as (select user_id, count(*) n, max(ts) last from events group by user_id) select user_id, n, epoch_us(last) // 1000000 + 3600 next from l")
def politeness(spark: SparkSession, sf: str) -> DataFrame:
    """For each host (user) how often it was asked and the earliest second at which it may be asked again."""

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n, last = state.get if state.exists else (0, 0)
        for f in frames:
            n += len(f)
            last = max(last, int(f["sec"].max()))
        state.update((n, last))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "next": [last + 3600]})

    s = source(spark, sf).select("user_id", F.unix_seconds("ts").alias("sec")).groupBy("user_id")
    rows = run(s.applyInPandasWithState(step, "user_id long, n long, next long", "n long, last long", "update", GroupStateTimeout.NoTimeout), "update")
    return rows.groupBy("user_id").agg(F.max("n").alias("n"), F.max("next").alias("next"))


@query("stream_incremental_index", f"with {O.tok('conversations', 'conv_id', 'text')} select term, id, count(*) n from tok group by term, id")
def incremental_index(spark: SparkSession, sf: str) -> DataFrame:
    """Postings of each batch appended under the batch's number, so a batch that runs again replaces its own; readers add up."""
    src, out, check = new_folder(spark, "texts"), new_folder(spark, "postings"), new_folder(spark, "check")
    conv = table(spark, sf, "conversations").select("conv_id", "text")
    conv.repartition(4, "conv_id").write.parquet(src)

    def add(batch: DataFrame, n: int) -> None:
        T.tokens(batch, "conv_id").groupBy("term", "id").agg(F.count(F.lit(1)).alias("n")).write.mode("overwrite").parquet(f"{out}/batch={n}")

    s = spark.readStream.schema(conv.schema).option("maxFilesPerTrigger", 1).parquet(src)
    s.writeStream.foreachBatch(add).option("checkpointLocation", check).trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(out).groupBy("term", "id").agg(F.sum("n").alias("n"))


@query("stream_running_top", "select user_id, count(*) n from events group by user_id order by n desc, user_id limit 10")
def running_top(spark: SparkSession, sf: str) -> DataFrame:
    s = source(spark, sf).groupBy("user_id").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "user_id").limit(10)
    return run(s, "complete")


@query("stream_incremental_scores")
def incremental_scores(spark: SparkSession, sf: str) -> DataFrame:
    """Links arrive in batches; each batch pushes on only what it changes (see vote.update)."""
    from linkloom.operators import vote as V
    from linkloom.sources.graphs import graph
    from linkloom.sources.tables import cut

    nodes, edges = graph(spark, sf, "slug")
    src, check, spec = new_folder(spark, "links"), new_folder(spark, "check"), V.VoteSpec(rounds=20)
    for k in (0, 1):
        edges.where(F.pmod(F.xxhash64("src", "dst"), F.lit(2)) == k).coalesce(1).write.mode("append").parquet(src)
    state: dict[str, DataFrame] = {"edges": edges.limit(0), "score": V.initial_power(nodes, spec).select("id", F.col("inc").cast("double").alias("score"))}

    def add(batch: DataFrame, n: int) -> None:
        new = cut(state["edges"].unionByName(batch))
        state["score"] = cut(V.update(state["score"], nodes, state["edges"], new, spec))
        state["edges"] = new

    s = spark.readStream.schema(edges.schema).option("maxFilesPerTrigger", 1).parquet(src)
    s.writeStream.foreachBatch(add).option("checkpointLocation", check).trigger(availableNow=True).start().awaitTermination()
    return state["score"]


@query("stream_update_counts", "select event_type, count(*) n from events group by event_type")
def update_counts(spark: SparkSession, sf: str) -> DataFrame:
    rows = run(source(spark, sf).groupBy("event_type").agg(F.count(F.lit(1)).alias("n")), "update")
    return rows.groupBy("event_type").agg(F.max("n").alias("n"))


@query("stream_parse", f"with {O.LINKS} select src, count(*) n from links group by src")
def parse(spark: SparkSession, sf: str) -> DataFrame:
    """Pages parsed as they come: links leave the parser while later pages are still read."""
    path = new_folder(spark, "pages")
    pages = table(spark, sf, "pages").select("page_id", "url", "html")
    pages.repartition(3).write.parquet(path)

    def links(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            for i, u, h in zip(f["page_id"], f["url"], f["html"]):
                yield pd.DataFrame([(i, x[0], x[1]) for x in read_links(h, u)], columns=["src", "ord", "target"])

    s = spark.readStream.schema(pages.schema).option("maxFilesPerTrigger", 1).parquet(path).mapInPandas(links, "src long, ord int, target string")
    return run(s).groupBy("src").agg(F.count(F.lit(1)).alias("n"))


