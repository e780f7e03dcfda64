"""Operator 2: what changed between two versions of a document, from invertible Bloom lookup sketches.

A paragraph is a line that isn't blank; its digest is 60 bits of its md5.  A document's sketch has a fixed number of
cells; each distinct digest is added to three of them (count, xor of digests, xor of check hashes).  The sketches of
two versions subtract cell by cell, whatever they share cancels, and cells that then hold one digest are peeled off
until nothing is left.  A pair whose peeling gets stuck is tried again with four times the cells and other hash functions; only such pairs are sketched again.

Versions are documents of one source and language that begin with the same paragraph, in the order of their ids; each is compared
with the one before it.  The order is found by ranges, so a group of any size (a banner as first paragraph) is cut into
pieces and only the ends of pieces meet.  What is held in memory at once is bounded by ``SLICE_BYTES`` of cells, however large sketches have grown.

Defined results: rows with null id or text, an empty text, or without a paragraph, have no versions; null source or language is a group of its own; rows
that share an id are one document (the smallest in first paragraph, then digests), so there are no ties in the order; a paragraph that a document repeats counts
once.  A text of any length is hashed whole and only its digests go on.  An empty table gives an empty result.  Further columns, whatever their
names, are not looked at.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from linkloom.llm import textkern as K
from linkloom.llm.common import cut, table

CELLS = 36
GROWTH = 4
ATTEMPTS = 16
#: Bytes of cells that are made or peeled at once.
SLICE_BYTES = 16 << 20
CELL = np.dtype([("count", "<i4"), ("key", "<u8"), ("check", "<u8")])


def digests(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, source, lang, first, digs): distinct digests, sorted."""
    lines = F.filter(F.split(F.col(f"`{text_col}`").cast("string"), "\n"), lambda x: F.trim(x) != "")
    digs = F.transform(F.col("lines"), lambda x: F.conv(F.substring(F.md5(x), 1, 15), 16, 10).cast("long"))
    rows = docs.select(F.col(f"`{id_col}`").cast("long").alias("id"), F.col("source").cast("string"), F.col("lang").cast("string"), lines.alias("lines"))
    rows = rows.where("id is not null and size(lines) > 0").select("id", "source", "lang", digs.alias("d"))
    rows = rows.select("id", F.struct(F.element_at("d", 1).alias("first"), F.array_sort(F.array_distinct("d")).alias("digs"), "source", "lang").alias("s"))
    return rows.groupBy("id").agg(F.min("s").alias("s")).select("id", "s.source", "s.lang", "s.first", "s.digs")


def version_pairs(rows: DataFrame) -> DataFrame:
    """(new, old): each document and the one before it in its group.

    Rows are ordered by ranges of (group, id).  Inside a range the one before is found by itself; the first of a group in a range
    follows the last of that group in the range before, which one row a group and range tells.
    """
    own = rows.select("id", "source", "lang", "first").repartitionByRange("source", "lang", "first", "id").withColumn("piece", F.spark_partition_id())
    own = cut(own)  # a row's range is settled here
    group = ["source", "lang", "first"]
    inside = Window.partitionBy("piece", *group).orderBy("id")
    ends = own.groupBy("piece", *group).agg(F.min("id").alias("new"), F.max("id").alias("final"))
    ends = ends.select("new", F.lag("final").over(Window.partitionBy(*group).orderBy("piece")).alias("old"))
    near = own.select(F.col("id").alias("new"), F.lag("id").over(inside).alias("old"))
    return near.unionByName(ends).where("old is not null")


def slice_rows(cells: int) -> int:
    """Sketches of so many cells that are held at once."""
    return max(1, SLICE_BYTES // (cells * CELL.itemsize))


def _places(digs: np.ndarray, cells: int, salt: int) -> np.ndarray:
    """Three cells, one in each third."""
    third = cells // 3
    return np.stack([j * third + (K.mix64(digs * np.uint64(2 * j + 3) + np.uint64(salt * 97 + j)) % np.uint64(third)).astype(np.int64) for j in range(3)], 1)


def _check(digs: np.ndarray) -> np.ndarray:
    return K.mix64(digs ^ np.uint64(0xA0761D6478BD642F))


def sketch(digs: np.ndarray, owner: np.ndarray, n: int, cells: int, salt: int) -> np.ndarray:
    """n x cells sketches of the digests of each owner."""
    out = np.zeros(n * cells, CELL)
    at = (owner[:, None] * cells + _places(digs, cells, salt)).ravel()
    np.add.at(out["count"], at, 1)
    np.bitwise_xor.at(out["key"], at, np.repeat(digs, 3))
    np.bitwise_xor.at(out["check"], at, np.repeat(_check(digs), 3))
    return out.reshape(n, cells)


def peel(new: np.ndarray, old: np.ndarray, salt: int) -> tuple[np.ndarray, list[np.ndarray], list[np.ndarray]]:
    """Whether each pair came apart, and its added and removed digests; all pairs in step."""
    n, cells = new.shape
    count, key, check = new["count"] - old["count"], new["key"] ^ old["key"], new["check"] ^ old["check"]
    found = []
    while True:
        pair, cell = np.nonzero((np.abs(count) == 1) & (check == _check(key)))
        if not len(pair):
            break
        got = np.unique(np.rec.fromarrays([pair, key[pair, cell], count[pair, cell]], names="pair,key,sign"))
        got = got[np.concatenate([[True], (got.pair[1:] != got.pair[:-1]) | (got.key[1:] != got.key[:-1])])]
        found.append(got)
        at = (got.pair[:, None] * cells + _places(got.key, cells, salt)).ravel()
        np.subtract.at(count.reshape(-1), at, np.repeat(got.sign, 3))
        np.bitwise_xor.at(key.reshape(-1), at, np.repeat(got.key, 3))
        np.bitwise_xor.at(check.reshape(-1), at, np.repeat(_check(got.key), 3))
        if len(found) > 4 * cells:
            break
    ok = ~((count != 0) | (key != 0) | (check != 0)).any(axis=1)
    if not found:
        return ok, [np.zeros(0, np.int64)] * n, [np.zeros(0, np.int64)] * n
    pair, keys, sign = (np.concatenate([getattr(g, f) for g in found]) for f in ("pair", "key", "sign"))
    order = np.lexsort((keys, pair))
    pair, keys, sign = pair[order], keys[order].astype(np.int64), sign[order]
    side = []
    for s in (1, -1):
        p, k = pair[sign == s], keys[sign == s]
        side.append(np.split(k, np.searchsorted(p, np.arange(1, n))))
    return ok, side[0], side[1]


def sketches(rows: DataFrame, cells: int, salt: int) -> DataFrame:
    """(id, cells): the sketch of each document as bytes."""
    step = slice_rows(cells)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo in range(0, len(batch), step):
                part = batch.slice(lo, step)
                digs = K.column(part, "digs")
                owner = np.repeat(np.arange(len(part)), digs.value_lengths().to_numpy(zero_copy_only=False))
                made = sketch(digs.flatten().to_numpy(zero_copy_only=False).view(np.uint64), owner, len(part), cells, salt)
                yield pa.RecordBatch.from_arrays([K.column(part, "id"), pa.array([r.tobytes() for r in made], pa.binary())], names=["id", "cells"])

    return rows.select("id", "digs").mapInArrow(run, "id long, cells binary")


def attempt(pairs: DataFrame, rows: DataFrame, cells: int, salt: int) -> DataFrame:
    """(new, old, ok, added, removed) of pairs, by sketches of so many cells."""
    step = slice_rows(2 * cells)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kind = pa.list_(pa.int64())
        for batch in batches:
            for lo in range(0, len(batch), step):
                part = batch.slice(lo, step)
                a, b = (np.frombuffer(b"".join(K.column(part, c).to_pylist()), CELL).reshape(len(part), cells) for c in ("a", "b"))
                ok, added, removed = peel(a, b, salt)
                yield pa.RecordBatch.from_arrays(
                    [K.column(part, "new"), K.column(part, "old"), pa.array(ok), pa.array(added, kind), pa.array(removed, kind)], names=["new", "old", "ok", "added", "removed"]
                )

    ids = pairs.select(F.col("new").alias("id")).unionByName(pairs.select(F.col("old").alias("id"))).distinct()
    made = sketches(rows.join(ids, "id", "left_semi"), cells, salt)
    both = pairs.join(made.select(F.col("id").alias("new"), F.col("cells").alias("a")), "new")
    both = both.join(made.select(F.col("id").alias("old"), F.col("cells").alias("b")), "old")
    return both.select("new", "old", "a", "b").mapInArrow(run, "new long, old long, ok boolean, added array<long>, removed array<long>")


def differences(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", cells: int = CELLS) -> DataFrame:
    """(doc_id, prev_doc_id, cells, added, removed) for every document with a version before it."""
    rows = cut(digests(docs, id_col, text_col))
    left, done = cut(version_pairs(rows)), None
    for salt in range(ATTEMPTS):
        tried = cut(attempt(left, rows, cells, salt))
        good = tried.where("ok").select(F.col("new").alias("doc_id"), F.col("old").alias("prev_doc_id"), F.lit(cells).alias("cells"), "added", "removed")
        done = good if done is None else done.unionByName(good)
        left = tried.where("not ok").select("new", "old")
        if left.isEmpty():
            return done
        cells *= GROWTH
    raise RuntimeError("pairs are left that no sketch took apart")


def op2_iblt_versions(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = differences(table(spark, sf_dir, "documents"))
    text = {c: F.array_join(F.col(c).cast("array<string>"), ",").alias(c) for c in ("added", "removed")}
    return d.select("doc_id", "prev_doc_id", F.size("added").cast("long").alias("n_added"), F.size("removed").cast("long").alias("n_removed"), *text.values())


OP2_SQL = """
with l as (select doc_id, source, lang, list_filter(string_split(text, chr(10)), lambda x: trim(x, ' ') <> '') ls from documents where doc_id is not null and text is not null),
d as (select doc_id, source, lang, list_transform(ls, lambda x: ('0x' || substr(md5(x), 1, 15))::bigint) ds from l where len(ls) > 0),
v as (select doc_id, list_sort(list_distinct(ds)) s, lag(doc_id) over w p, lag(list_sort(list_distinct(ds))) over w ps from d window w as (partition by source, lang, ds[1] order by doc_id)),
x as (select doc_id, p, list_filter(s, lambda e: not list_contains(ps, e)) a, list_filter(ps, lambda e: not list_contains(s, e)) r from v where p is not null)
select doc_id, p as prev_doc_id, len(a)::bigint as n_added, len(r)::bigint as n_removed, array_to_string(a, ',') as added, array_to_string(r, ',') as removed from x
"""
