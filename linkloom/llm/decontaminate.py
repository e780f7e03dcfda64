"""Operator 6: benchmark decontamination by Wu-Manber search for many strings at once.

Texts and items are folded by the same function: lower case, no accents and other marks, one form of sigma, and one blank between words.  The strings searched for are all windows of
``WORDS`` words of every benchmark item (an item with fewer words is one string), so part of an item is found as well as the whole.  A
block of characters that ends a stretch of the shortest string's length tells how far no string can end;
where that is zero, the strings that share the block are compared directly.  Strings of unlike length are searched
apart, so that a short one does not shorten the jumps of all.

The tables of at most ``GROUP`` strings are broadcast together; a larger benchmark is searched group after group, so
what is broadcast is bounded while the work stays one reading of the documents a group.

Defined results: null or empty texts and items, and rows of null id, match nothing (``remove`` judges rows of null id by their text); a text of any length is
searched whole; equal items each get their own row, and a string that several items share counts for each; rows
that share an id and hits are reported once by ``matches``, and each judged alone by ``remove``.  An empty table of documents gives an empty
result, an empty benchmark no match.  Further columns, whatever their names, are kept as they are by ``remove`` and not looked at otherwise.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linkloom.llm import textkern as K
from linkloom.llm.common import narrow, table

WORDS = 13
GROUP = 200_000
SHORT = 24
BLOCK = 8


def folded(texts: pa.Array) -> pa.Array:
    """' w1 w2 ... ' of each text; both sides go through here."""
    words = pc.fill_null(texts.cast(pa.large_string()), "")
    if not pc.all(pc.string_is_ascii(words), min_count=0).as_py():
        words = pc.utf8_lower(pc.utf8_normalize(words, form="NFD"))
        words = pc.replace_substring(pc.replace_substring_regex(words, "\\pM+", ""), "ς", "σ")
    words = pc.utf8_trim(pc.replace_substring_regex(pc.utf8_lower(words), "[^\\pL\\pN]+", " "), " ")
    blank = pa.scalar(" ", pa.large_string())
    return pc.binary_join_element_wise(blank, words, blank, pa.scalar("", pa.large_string()))


def strings(items: DataFrame, id_col: str = "item_id", text_col: str = "text", words: int = WORDS) -> DataFrame:
    """(item, s): the distinct strings to search for, with a blank on either side."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            text = pc.utf8_trim(folded(K.column(batch, "text")), " ")
            yield pa.RecordBatch.from_arrays([K.column(batch, "id"), text.cast(pa.string())], names=["item", "text"])

    each = narrow(items, id_col, text_col).where("id is not null and text is not null").mapInArrow(run, "item long, text string")
    each = each.where("text <> ''").select("item", F.split("text", " ").alias("w"))
    starts = F.sequence(F.lit(0), F.greatest(F.size("w") - words, F.lit(0)))
    windows = each.select("item", F.explode(F.transform(starts, lambda i: F.array_join(F.slice("w", i + 1, words), " "))).alias("s"))
    return windows.select("item", F.concat(F.lit(" "), "s", F.lit(" ")).alias("s")).distinct()


class Searcher:
    """Shift table and suffix buckets of a set of strings."""

    def __init__(self, found: list[str]):
        self.parts = []
        for part in ([s for s in found if len(s) < SHORT], [s for s in found if len(s) >= SHORT]):
            if part:
                m = min(map(len, part))
                b = min(BLOCK, m)
                shift: dict[str, int] = {}
                bucket: dict[str, list[str]] = {}
                for s in part:
                    for end in range(b, m + 1):
                        block = s[end - b : end]
                        if m - end < shift.get(block, m):
                            shift[block] = m - end
                    bucket.setdefault(s[m - b : m], []).append(s)
                self.parts.append((m, b, shift, bucket))

    def __call__(self, text: str) -> set[str]:
        """The strings that occur in text."""
        out = set()
        for m, b, shift, bucket in self.parts:
            at, n, far, get = m, len(text), m - b + 1, shift.get
            while at <= n:
                step = get(text[at - b : at], far)
                if step:
                    at += step
                else:
                    for s in bucket[text[at - b : at]]:
                        if text.startswith(s, at - m):
                            out.add(s)
                    at += 1
        return out


def grouped(items: DataFrame, words: int = WORDS, group: int = GROUP, id_col: str = "item_id", text_col: str = "text") -> Iterator[dict[str, list[int]]]:
    """String to items, at most about ``group`` strings at a time; equal strings fall into one group."""
    s = strings(items, id_col, text_col, words)
    n = s.select(F.approx_count_distinct("s")).first()[0]
    k = -(-n * 11 // 10 // group) or 1
    for i in range(k):
        part = s if k == 1 else s.where(F.pmod(F.xxhash64("s"), F.lit(k)) == i)
        out: dict[str, list[int]] = {}
        for item, x in part.toLocalIterator():
            out.setdefault(x, []).append(item)
        if out:
            yield out


def matches(docs: DataFrame, items: DataFrame, words: int = WORDS, group: int = GROUP, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, item_id, windows): how many distinct strings of the item the document has, if any."""
    spark = docs.sparkSession
    found = None
    for owners in grouped(items, words, group):
        shared = spark.sparkContext.broadcast(owners)
        cache: dict = {}

        def run(batches: Iterator[pa.RecordBatch], shared=shared, cache=cache) -> Iterator[pa.RecordBatch]:
            owners = shared.value
            if "search" not in cache:
                cache["search"] = Searcher(list(owners))
            search = cache["search"]
            for batch in batches:
                ids, texts = K.column(batch, "id").to_numpy(zero_copy_only=False), K.column(batch, "text")
                out = []
                for lo, hi in K.slices(texts):
                    for i, text in enumerate(folded(texts.slice(lo, hi - lo)).to_pylist(), lo):
                        hits: dict[int, int] = {}
                        for s in search(text):
                            for item in owners[s]:
                                hits[item] = hits.get(item, 0) + 1
                        out += [(ids[i], item, n) for item, n in hits.items()]
                cols = np.array(out, np.int64).reshape(-1, 3)
                yield pa.RecordBatch.from_arrays([pa.array(cols[:, j]) for j in range(3)], names=["doc_id", "item_id", "windows"])

        some = narrow(docs, id_col, text_col).where("id is not null and text is not null").mapInArrow(run, "doc_id long, item_id long, windows long").distinct()
        found = some if found is None else found.unionByName(some)
    if found is None:
        return spark.createDataFrame([], "doc_id long, item_id long, windows long")
    return found.groupBy("doc_id", "item_id").agg(F.sum("windows").alias("windows"))


def remove(docs: DataFrame, items: DataFrame, words: int = WORDS, group: int = GROUP, text_col: str = "text") -> DataFrame:
    """The rows of docs in which no string of the benchmark occurs, with all their columns, without a join."""
    spark = docs.sparkSession
    for owners in grouped(items, words, group):
        shared = spark.sparkContext.broadcast(list(owners))
        cache: dict = {}

        def run(batches: Iterator[pa.RecordBatch], shared=shared, cache=cache) -> Iterator[pa.RecordBatch]:
            if "search" not in cache:
                cache["search"] = Searcher(shared.value)
            for batch in batches:
                texts = K.column(batch, text_col)
                for lo, hi in K.slices(texts):
                    keep = [not cache["search"](text) for text in folded(texts.slice(lo, hi - lo)).to_pylist()]
                    yield batch.slice(lo, hi - lo).filter(pa.array(keep, pa.bool_()))

        docs = docs.mapInArrow(run, docs.schema)
    return docs


def op6_decontaminate_wu_manber(spark: SparkSession, sf_dir: str) -> DataFrame:
    return matches(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


OP6_SQL = """
with d as (select doc_id, string_split(trim(regexp_replace(replace(strip_accents(lower(text)), 'ς', 'σ'), '[^\\p{L}\\p{N}]+', ' ', 'g')), ' ') w from documents where text is not null),
b as (select item_id, string_split(trim(regexp_replace(replace(strip_accents(lower(text)), 'ς', 'σ'), '[^\\p{L}\\p{N}]+', ' ', 'g')), ' ') w from benchmark where text is not null),
bs as (select distinct item_id, len(w) n, unnest(list_transform(range(0, greatest(len(w) - 13, 0) + 1), lambda i: array_to_string(w[i + 1 : i + 13], ' '))) s from b where w[1] <> ''),
sizes as (select distinct least(len(w), 13) k from b where w[1] <> ''),
ds as (select distinct doc_id, unnest(list_transform(range(0, greatest(len(w) - k, 0) + 1), lambda i: array_to_string(w[i + 1 : i + k], ' '))) s from d, sizes where w[1] <> '')
select doc_id, item_id, count(*) as windows from (select distinct doc_id, item_id, s from ds join bs using (s)) group by doc_id, item_id
"""
