"""Operator 5: repeated passages of lines, by content-defined chunks and windows of lines.

A document's lines are cut into chunks where a hash rolling over the last ``WINDOW`` line hashes is divisible by ``DIVISOR``; a line
inserted above therefore moves no boundary further down.  Chunks of at least ``MIN_LINES`` lines whose hash occurs more than once in
the corpus are candidates; their bytes are compared before any is removed, and the first occurrence (smallest document id, then first
line) stays.

Chunks alone leave the ends of a repeated passage, and any passage within one chunk.  ``whole`` therefore adds, for each line, the
shortest run that begins with it and the shortest that ends with it and has ``MIN_WORDS`` words or ``MIN_BYTES`` bytes (one line may
be enough).  Every line of a passage of that length lies in a run inside the passage, so a line goes exactly if a passage of that
length, or a repeated chunk, holds it and occurs earlier without overlap.

Only hashes and line numbers are shuffled to find candidates.  Of a document's candidates as few are compared as cover the same lines,
each with its first occurrence; the comparison is an aggregate (all texts of a hash are equal when the least is the greatest), so a
passage in millions of documents is combined before it is sent.

Defined results: a null text stays null, an empty one is one empty line and stays; a text of any length is cut whole; a null id is an id like another (rows of
null id differ by their text); rows that share id and text are one document, so nothing of one is removed for the other, and each row is returned; ties: of
occurrences in rows that share an id the one of the smaller text hash is first; an empty table stays empty; a word is what stands between blanks.  Further columns,
whatever their names, are not looked at.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from linkloom.llm import textkern as K
from linkloom.llm.common import cut, narrow, table

WINDOW = 2
DIVISOR = 3
MIN_LINES = 2
MIN_WORDS = 51
MIN_BYTES = 500
NO_ID = -(1 << 63)


def line_spans(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Document, number in it, first byte and end of every line."""
    stop = np.union1d(np.flatnonzero(data == 10), offsets[1:] - 1)  # a line ends at its newline or at the document's end
    start = np.concatenate([[0], stop[:-1] + 1])
    doc = np.searchsorted(offsets, start, side="right") - 1
    first_of_doc = np.searchsorted(doc, np.arange(len(offsets)))
    return doc, np.arange(len(doc)) - first_of_doc[doc], start, stop


def chunk_ends(data: np.ndarray, doc: np.ndarray, line: np.ndarray, start: np.ndarray, stop: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """First and last line of every chunk."""
    h = K.span_hashes(data, start, stop)
    roll = h.copy()
    for back in range(1, WINDOW):
        before = np.roll(h, back) * np.uint64(pow(31, back))
        roll += np.where(line >= back, before, np.uint64(0))
    last = np.flatnonzero((K.mix64(roll) % np.uint64(DIVISOR) == 0) | (np.append(doc[1:], -1) != doc))
    return np.concatenate([[0], last[:-1] + 1]) if len(last) else last, last


def chunk_table(texts: pa.Array) -> tuple[np.ndarray, ...]:
    """Document, first line, lines and hash of every chunk of a slice."""
    data, offsets = K.buffer_of(texts)
    doc, line, start, stop = line_spans(data, offsets)
    begin, last = chunk_ends(data, doc, line, start, stop)
    return doc[begin], line[begin], last - begin + 1, K.span_hashes(data, start[begin], stop[last]).view(np.int64)


def passage_table(texts: pa.Array) -> tuple[np.ndarray, ...]:
    """Document, first line, lines and hash of every chunk of several lines and of every shortest run of enough words or bytes."""
    data, offsets = K.buffer_of(texts)
    doc, line, start, stop = line_spans(data, offsets)
    begin, last = chunk_ends(data, doc, line, start, stop)
    several = last - begin + 1 >= MIN_LINES
    solid = K.BYTE_CLASS[data] > 0
    before = np.concatenate([[0], np.cumsum(solid & ~np.concatenate([[False], solid[:-1]]))])  # words that begin before a byte
    upto = np.append(before[start], before[-1])
    m, at = len(doc), np.arange(len(doc))
    to = np.minimum(np.searchsorted(upto, upto[:-1] + MIN_WORDS) - 1, np.searchsorted(stop, start + MIN_BYTES))
    down = (to < m) & (doc[np.minimum(to, m - 1)] == doc)
    since = np.maximum(np.searchsorted(upto, upto[1:] - MIN_WORDS, side="right"), np.searchsorted(start, stop - MIN_BYTES, side="right")) - 1
    up = (since >= 0) & (doc[np.maximum(since, 0)] == doc)
    code = np.unique(np.concatenate([begin[several] * m + last[several], at[down] * m + to[down], since[up] * m + at[up]]))
    begin, last = code // max(m, 1), code % max(m, 1)
    return doc[begin], line[begin], last - begin + 1, K.span_hashes(data, start[begin], stop[last]).view(np.int64)


def chunks(docs: DataFrame, whole: bool = False) -> DataFrame:
    """(id, h, at, n, chunk) of each chunk of several lines, and with whole of each run; docs has (id, h, text)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, hs, texts = (K.column(batch, c) for c in ("id", "h", "text"))
            for lo, hi in K.slices(texts):
                doc, at, n, chunk = (passage_table if whole else chunk_table)(texts.slice(lo, hi - lo))
                keep = n >= (1 if whole else MIN_LINES)
                take = pa.array(doc[keep] + lo)
                yield pa.RecordBatch.from_arrays(
                    [ids.take(take), hs.take(take), pa.array(at[keep].astype(np.int32)), pa.array(n[keep].astype(np.int32)), pa.array(chunk[keep])],
                    names=["id", "h", "at", "n", "chunk"],
                )

    return docs.where("text is not null").mapInArrow(run, "id long, h long, at int, n int, chunk long")


def cover(spans: list[dict]) -> list[dict]:
    """As few of the spans as hold the same lines."""
    spans = sorted(spans, key=lambda s: s["at"])
    out, end, k = [], 0, 0
    while k < len(spans):
        end, best = max(end, spans[k]["at"]), None
        while k < len(spans) and spans[k]["at"] <= end:  # of those that leave no gap, the one that reaches furthest
            best = max(best, spans[k], key=lambda s: s["at"] + s["n"] if s else 0)
            k += 1
        if best["at"] + best["n"] > end:
            out.append(best)
            end = best["at"] + best["n"]
    return out


def covering(spans: DataFrame) -> DataFrame:
    """(id, h, at, n, chunk, first) of the spans that cover; spans has (id, h, spans)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            picked = [cover(s) for s in K.column(batch, "spans").to_pylist()]
            yield pa.RecordBatch.from_arrays([K.column(batch, "id"), K.column(batch, "h"), pa.array(picked, K.column(batch, "spans").type)], names=["id", "h", "spans"])

    kind = "array<struct<at:int,n:int,chunk:long,first:struct<id:long,h:long,at:int>>>"
    return spans.mapInArrow(run, f"id long, h long, spans {kind}").select("id", "h", F.inline("spans"))


def keyed(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    return narrow(docs, id_col, text_col).select(F.coalesce("id", F.lit(NO_ID)).alias("id"), F.xxhash64("text").alias("h"), "text")


def removals(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", whole: bool = False) -> DataFrame:
    """(id, h, at, n): the passages to remove; id and h name the document."""
    docs = keyed(docs, id_col, text_col)
    found, place = chunks(docs, whole), F.struct("id", "h", "at")
    again = found.groupBy("chunk").agg(F.min(place).alias("first"), F.max(place).alias("final")).where("first <> final")
    again = cut(again.select("chunk", "first"))
    later = (place != F.col("first")) & ~((F.col("id") == F.col("first.id")) & (F.col("h") == F.col("first.h")) & (F.col("at") < F.col("first.at") + F.col("n")))
    spans = found.join(again, "chunk").where(later).groupBy("id", "h").agg(F.collect_set(F.struct("at", "n", "chunk", "first")).alias("spans"))
    picked = cut(covering(spans))
    cand = picked.select("id", "h", "at", "n", "chunk")
    seen = cand.union(picked.select("first.id", "first.h", "first.at", "n", "chunk"))
    spans = seen.groupBy("id", "h").agg(F.collect_set(F.struct("at", "n", "chunk")).alias("spans"))

    def bodies(lines):  # a text is split once for all its spans, and only their own lines leave the row
        return F.transform("spans", lambda s: F.struct(s["chunk"].alias("chunk"), s["at"].alias("at"), F.array_join(F.slice(lines, s["at"] + 1, s["n"]), "\n").alias("bytes")))

    texts = docs.join(spans, ["id", "h"]).select("id", "h", F.inline(F.flatten(F.transform(F.array(F.split("text", "\n")), bodies))))
    texts = texts.select("chunk", F.struct("id", "h", "at").alias("place"), "bytes")
    by = texts.groupBy("chunk").agg(F.min("bytes").alias("least"), F.max("bytes").alias("most"), F.min("place").alias("first"))
    by = cut(by.select("chunk", (F.col("least") == F.col("most")).alias("equal"), "first"))
    out = cand.join(by.where("equal"), "chunk").where(F.struct("id", "h", "at") != F.col("first")).select("id", "h", "at", "n")
    mixed = by.where("not equal").select("chunk")
    if not mixed.isEmpty():  # unlike texts under one hash: compare them one by one
        own = texts.join(mixed, "chunk").withColumn("first", F.min("place").over(Window.partitionBy("chunk", "bytes"))).where("place <> first")
        own = own.select("chunk", "place.id", "place.h", "place.at").join(cand, ["chunk", "id", "h", "at"])
        out = out.unionByName(own.select("id", "h", "at", "n"))
    return out


def dedup_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", whole: bool = False) -> DataFrame:
    """(doc_id, text, n_lines, removed_lines) of every row, repeated chunks taken out, and with whole all repeated passages."""
    gone = removals(docs, id_col, text_col, whole).withColumn("line", F.explode(F.sequence("at", F.col("at") + F.col("n") - 1)))
    gone = gone.groupBy("id", "h").agg(F.collect_set("line").alias("gone"))
    rows = keyed(docs, id_col, text_col).join(gone, ["id", "h"], "left")
    lines = F.split("text", "\n")

    def left(ls):  # by a hash of the lines that go: linear in lines
        return F.array_join(F.transform(F.array_except(F.sequence(F.lit(0), F.size(ls) - 1), "gone"), lambda i: F.get(ls, i)), "\n")

    kept = F.get(F.transform(F.array(lines), left), F.lit(0))
    return rows.select(
        F.nullif("id", F.lit(NO_ID)).alias("doc_id"),
        F.when(F.col("gone").isNull(), F.col("text")).otherwise(kept).alias("text"),
        F.coalesce(F.size(lines), F.lit(0)).cast("long").alias("n_lines"),
        F.coalesce(F.size("gone"), F.lit(0)).cast("long").alias("removed_lines"),
    )


def op5_line_chunk_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dedup_lines(table(spark, sf_dir, "documents"), whole=True)
