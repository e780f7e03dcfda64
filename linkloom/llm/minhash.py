"""Operator 4: near duplicates by b-bit MinHash signatures and a multi-index Hamming join.

A document's signature has 128 bits, one of the minimum of its word set under each of 128 hash functions.  It is cut into
``len(WIDTHS)`` chunks.  If two signatures differ in at most ``radius`` bits, then by the pigeonhole principle some chunk
differs in at most ``errors = radius // chunks`` bits; each signature is filed under every value within half of
those errors of each of its chunks, so the two meet in at least one file.  With 14 bits, 5 chunks and 2 errors that
is each chunk's own value and its 25 or 26 one-bit neighbours: 133 files, linear in the input, and a file holds
unrelated signatures only by an accident of 26 bits.

Copies with equal signatures are one node before the join.  Inside a file, comparison is exact without looking at all
pairs of a large group: see ``_edges_of_bucket``.

Defined results: documents whose id is null, or whose text is null, empty or without a word, are compared with none.  Rows that
share an id count as one document (its smallest signature).  A text of any length is read whole, a slice of its own if it is long.  Ties: of
a group the smallest id stays, whatever the distances.  An empty table gives an empty result.  Further columns, whatever their names, are kept
as they are by ``dedup`` and not looked at otherwise.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from linkloom.llm import textkern as K
from linkloom.llm.common import broadcast_up_to, cut, narrow, table, unused, written

RADIUS = 14
WIDTHS = (26, 26, 26, 25, 25)
BITS = sum(WIDTHS)
SMALL_BUCKET = 48
#: Ids of documents that go are broadcast up to this number; beyond it the documents are shuffled by id.
BROADCAST_IDS = 4_000_000


def signatures(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 1) -> DataFrame:
    """(id, hi, lo): one row for each row that has an id and at least one word.

    A text with fewer words than ``shingle`` has all its words as its one shingle.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seeds = K.seeds(BITS)
        for batch in batches:
            ids, texts = K.column(batch, "id"), K.column(batch, "text")
            for lo, hi in K.slices(texts):
                tok = K.Tokens(texts.slice(lo, hi - lo))
                n = tok.count
                if shingle == 1:
                    h, ok, first = tok.hash, n > 0, tok.first
                else:
                    h, doc = K.ngram_hashes(tok.hash, tok.doc, shingle)
                    short = np.flatnonzero((n > 0) & (n < shingle))
                    whole = np.array([K.mix64(tok.hash[tok.first[i] : tok.first[i + 1]]).sum() for i in short], np.uint64)
                    order = np.argsort(np.concatenate([doc, short]), kind="stable")
                    h = np.concatenate([h, whole])[order]
                    c = np.bincount(np.concatenate([doc, short]), minlength=len(n))
                    ok, first = c > 0, np.concatenate([[0], np.cumsum(c)])
                if not ok.any():
                    continue
                bits = K.minhash_bits(h, np.append(first[:-1][ok], len(h)), seeds)
                pair = np.ascontiguousarray(np.packbits(bits, axis=1)).view(">u8").astype(np.uint64)
                yield pa.RecordBatch.from_arrays(
                    [ids.slice(lo, hi - lo).filter(pa.array(ok)), pa.array(pair[:, 0].view(np.int64)), pa.array(pair[:, 1].view(np.int64))],
                    names=["id", "hi", "lo"],
                )

    return narrow(docs, id_col, text_col).where("id is not null and text is not null").mapInArrow(run, "id long, hi long, lo long")


SIG = np.dtype([("node", "<i8"), ("hi", "<u8"), ("lo", "<u8")])
#: Rows that are compared together in memory: about so many, besides those that share one key.
ROWS_TOGETHER = 500_000


def _reach(radius: int) -> int:
    """Bits that are flipped on either side: half of the errors that a chunk may have."""
    reach = (radius // len(WIDTHS) + 1) // 2
    if reach > 2:
        raise ValueError("more than 24 bits of radius would need more chunks")
    return reach


def _flips(bits: int, most: int) -> np.ndarray:
    """All patterns of at most ``most`` of so many bits."""
    out = [0]
    if most >= 1:
        out += [1 << i for i in range(bits)]
    if most >= 2:
        out += [(1 << i) | (1 << j) for i in range(bits) for j in range(i)]
    return np.array(out, np.uint32)


def chunk(hi: np.ndarray, lo: np.ndarray, c: int) -> np.ndarray:
    """Chunk c of signatures.  Bit 0 of a signature is the highest of ``hi``."""
    end, w = sum(WIDTHS[: c + 1]), WIDTHS[c]
    if end <= 64:
        v = hi >> np.uint64(64 - end)
    elif end - w >= 64:
        v = lo >> np.uint64(128 - end)
    else:
        v = (hi << np.uint64(end - 64)) | (lo >> np.uint64(128 - end))
    return (v & np.uint64((1 << w) - 1)).astype(np.uint32)


def keys_of(hi: np.ndarray, lo: np.ndarray, radius: int = RADIUS) -> np.ndarray:
    """signatures x files: the key of every file that a signature is in."""
    reach = _reach(radius)
    return np.concatenate([(chunk(hi, lo, c)[:, None] ^ _flips(w, reach)[None, :]) | np.uint32(c << 29) for c, w in enumerate(WIDTHS)], axis=1)


def prefix_bits(n_nodes: int, radius: int = RADIUS) -> int:
    """Bits of a chunk that name a part, so that a part's files hold about ROWS_TOGETHER rows."""
    rows = n_nodes * sum(len(_flips(w, _reach(radius))) for w in WIDTHS)
    return min(min(WIDTHS) - 2, max(0, (rows // (ROWS_TOGETHER * len(WIDTHS))).bit_length()))


def filed(nodes: DataFrame, bits: int, radius: int = RADIUS) -> DataFrame:
    """(part, rows): packed (node, hi, lo), sent to every part that has one of its files.

    A part is all files of one chunk whose keys begin with the same ``bits`` bits.  A flip of a later bit stays in the part, so
    a signature goes to 1 + bits parts of a chunk instead of to each of its 26 or 27 files; the part's own task derives the keys.
    """
    moves = _flips(bits, _reach(radius))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            base = np.empty(len(batch), SIG)
            for c in SIG.names:
                base[c] = K.column(batch, c).to_numpy(zero_copy_only=False).view(SIG[c])
            for c, w in enumerate(WIDTHS):
                part = (((chunk(base["hi"], base["lo"], c) >> np.uint32(w - bits))[:, None] ^ moves[None, :]) | np.uint32(c << bits)).ravel().astype(np.int64)
                order = np.argsort(part, kind="stable")
                part, rows = part[order], base[order // len(moves)]
                starts = np.flatnonzero(np.diff(part, prepend=-1))
                blobs = [rows[a:b].tobytes() for a, b in zip(starts, np.append(starts[1:], len(rows)))]
                yield pa.RecordBatch.from_arrays([pa.array(part[starts]), pa.array(blobs, pa.binary())], names=["part", "rows"])

    return nodes.select("node", "hi", "lo").mapInArrow(run, "part long, rows binary")


def _far(hi: np.ndarray, lo: np.ndarray, i, j) -> np.ndarray:
    return np.bitwise_count(hi[i] ^ hi[j]).astype(np.int16) + np.bitwise_count(lo[i] ^ lo[j])


def _edges_of_bucket(hi: np.ndarray, lo: np.ndarray, radius: int) -> list[tuple[np.ndarray, np.ndarray]]:
    """Edges that join exactly what all pairs within the radius would join.

    The first signature left takes all within the radius of it.  One left over that is near a taken one is, by the
    triangle inequality, within twice the radius of the taker; only such are compared with the taken, and one meeting
    each suffices.  A tight group of any size costs one pass.
    """
    out = []
    rest = np.arange(len(hi))
    while len(rest) > 1:
        head = rest[0]
        far = _far(hi, lo, head, rest)
        ball, rest, far = rest[far <= radius], rest[far > radius], far[far > radius]
        if len(ball) > 1:
            out.append((np.full(len(ball) - 1, head), ball[1:]))
            ring = rest[far <= 2 * radius]
            step = max(1, 4_000_000 // len(ball))
            for a in range(0, len(ring), step):
                part = ring[a : a + step]
                near = _far(hi, lo, part[:, None], ball[None, :]) <= radius
                hit = near.any(axis=1)
                out.append((ball[near.argmax(axis=1)[hit]], part[hit]))
    return out


def solve(key: np.ndarray, rows: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """Edges within files: rows of equal key."""
    order = np.argsort(key, kind="stable")
    key = key[order]
    same = key[1:] == key[:-1]
    keep = np.append(same, False) | np.insert(same, 0, False) if len(key) else same  # nearly all files hold one signature
    key, rows = key[keep], rows[order[keep]]
    node, hi, lo = (np.ascontiguousarray(rows[c]) for c in SIG.names)
    starts = np.flatnonzero(np.insert(key[1:] != key[:-1], 0, True)) if len(key) else np.zeros(0, np.int64)
    sizes = np.diff(np.append(starts, len(key)))
    found: list[tuple[np.ndarray, np.ndarray]] = []
    left = np.flatnonzero(np.repeat(sizes <= SMALL_BUCKET, sizes))
    last = np.repeat(starts + sizes, sizes)
    k = 1
    while len(left):
        left = left[left + k < last[left]]
        near = left[_far(hi, lo, left, left + k) <= radius]
        found.append((node[near], node[near + k]))
        k += 1
    for s, n in zip(starts[sizes > SMALL_BUCKET], sizes[sizes > SMALL_BUCKET]):
        at = slice(s, s + n)
        found += [(node[at][i], node[at][j]) for i, j in _edges_of_bucket(hi[at], lo[at], radius)]
    if not found:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    a, b = (np.concatenate(x) for x in zip(*found))
    pair = np.unique(np.stack([np.minimum(a, b), np.maximum(a, b)], 1)[a != b], axis=0)
    return pair[:, 0], pair[:, 1]


def expanded(rows: np.ndarray, part: int, bits: int, radius: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(keys, rows) of a part's files, in portions that never divide a file."""
    c, reach = part >> bits, _reach(radius)
    low = WIDTHS[c] - bits
    v = chunk(rows["hi"], rows["lo"], c)
    off = (v >> np.uint32(low)) ^ np.uint32(part & ((1 << bits) - 1))
    v ^= off << np.uint32(low)
    used = np.bitwise_count(off)
    groups = [(np.flatnonzero(used == d), _flips(low, reach - d)) for d in range(reach + 1)]
    portions = -(-sum(len(i) * len(f) for i, f in groups) // ROWS_TOGETHER) or 1
    for p in range(portions):
        keys, take = [], []
        for i, f in groups:
            key = (v[i][:, None] ^ f[None, :]).ravel()
            who = np.repeat(i, len(f))
            if portions > 1:
                mine = K.mix64(key.astype(np.uint64)) % np.uint64(portions) == np.uint64(p)
                key, who = key[mine], who[mine]
            keys.append(key)
            take.append(who)
        yield np.concatenate(keys), rows[np.concatenate(take)]


def bucket_edges(files: DataFrame, bits: int, radius: int = RADIUS) -> DataFrame:
    """(a, b) with a < b: edges whose components are those of the pairs within the radius."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, held = None, []

        def out():
            for key, rows in expanded(np.concatenate(held), part, bits, radius):
                a, b = solve(key, rows, radius)
                yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], names=["a", "b"])

        for batch in batches:
            for p, blob in zip(K.column(batch, "part").to_pylist(), K.column(batch, "rows")):
                if p != part:
                    if held:
                        yield from out()
                    part, held = p, []
                held.append(np.frombuffer(blob.as_buffer(), SIG))
        if held:
            yield from out()

    return files.repartition("part").sortWithinPartitions("part").mapInArrow(run, "a long, b long").distinct()


def hamming_pairs(sigs: DataFrame, radius: int = RADIUS) -> DataFrame:
    """(a, b, distance) for all pairs of ids within the radius, each once: the join itself, for users who want pairs.

    The result has as many rows as there are pairs; for groups use ``groups``.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            node = K.column(batch, "node")
            key = keys_of(*(K.column(batch, c).to_numpy(zero_copy_only=False).view(np.uint64) for c in ("hi", "lo")), radius)
            yield pa.RecordBatch.from_arrays([node.take(pa.array(np.repeat(np.arange(len(node)), key.shape[1]))), pa.array(key.ravel().astype(np.int64))], names=["node", "key"])

    own = sigs.select(F.col("id").alias("node"), "hi", "lo").distinct()
    files = own.mapInArrow(run, "node long, key long")
    pairs = files.select("key", F.col("node").alias("a")).join(files.select("key", F.col("node").alias("b")), "key").where("a < b").select("a", "b").distinct()
    far = F.bit_count(F.col("hi_a").bitwiseXOR(F.col("hi_b"))) + F.bit_count(F.col("lo_a").bitwiseXOR(F.col("lo_b")))
    for x in ("a", "b"):
        pairs = pairs.join(own.select(F.col("node").alias(x), F.col("hi").alias(f"hi_{x}"), F.col("lo").alias(f"lo_{x}")), x)
    return pairs.select("a", "b", far.cast("int").alias("distance")).where(F.col("distance") <= radius)


def components(edges: DataFrame, limit: int = 50) -> DataFrame:
    """(node, root): smallest node of each component, by alternating large and small stars.

    Only two numbers of each round reach the driver.  Rounds grow with the logarithm of the longest path; more than ``limit`` are an
    error, never an unfinished result.  A node's smallest neighbour is an aggregate that is combined before it is sent and then joined, so a
    hub of millions of neighbours is split like any skewed join and gathered nowhere.
    """
    edges, before = cut(edges), None
    for _ in range(limit):
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy("a").agg(F.least("a", F.min("b")).alias("m"))
        large = both.where("b > a").join(low, "a").select(F.col("m").alias("a"), "b").distinct()
        low = large.groupBy(F.col("b").alias("u")).agg(F.min("a").alias("m"))
        small = large.select(F.col("b").alias("u"), F.col("a").alias("v")).join(low, "u")
        small = small.select(F.col("m").alias("a"), F.explode(F.array("u", "v")).alias("b")).where("a <> b").distinct()
        edges = written(small)
        now = tuple(edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").bitwiseAND(F.lit((1 << 40) - 1)))).first())
        if now == before:
            return edges.select(F.col("b").alias("node"), F.col("a").alias("root")).distinct()
        before = now
    raise RuntimeError(f"groups are not settled after {limit} rounds")


def assign(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 1, radius: int = RADIUS) -> DataFrame:
    """(id, root, n_rows): each compared document with the smallest id of its group; alone, it is its own root."""
    sigs = signatures(docs, id_col, text_col, shingle)
    sigs = cut(sigs.groupBy("id").agg(F.min(F.struct("hi", "lo")).alias("s"), F.count(F.lit(1)).alias("n_rows")).select("id", "s.hi", "s.lo", "n_rows"))
    nodes = sigs.groupBy("hi", "lo").agg(F.min("id").alias("node"))
    bits = prefix_bits(sigs.count(), radius)
    roots = components(bucket_edges(filed(nodes, bits, radius), bits, radius))
    named = nodes.join(roots, "node", "left").select("hi", "lo", F.coalesce("root", "node").alias("root"))
    return sigs.join(named, ["hi", "lo"]).select("id", "root", "n_rows")


def groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 1, radius: int = RADIUS) -> DataFrame:
    """(group_id, n, doc_ids) for each group of two or more documents; group_id is the smallest id, the one to keep."""
    found = assign(docs, id_col, text_col, shingle, radius).groupBy(F.col("root").alias("group_id"))
    found = found.agg(F.sort_array(F.collect_set("id")).alias("doc_ids"))
    return found.select("group_id", F.size("doc_ids").cast("long").alias("n"), "doc_ids").where("n > 1")


def dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 1, radius: int = RADIUS) -> DataFrame:
    """The rows of docs with one document of each group, and one row of each repeated id among those compared.

    Rows that are compared with none (null id, no word) stay as they are.
    """
    found, gone_id, again_id = cut(assign(docs, id_col, text_col, shingle, radius)), unused(docs, "_gone"), unused(docs, "_again")
    gone = broadcast_up_to(found.where("id <> root").select(F.col("id").alias(gone_id)), BROADCAST_IDS)
    kept = docs.join(gone, F.col(f"`{id_col}`") == F.col(gone_id), "left_anti")
    again = found.where("id = root and n_rows > 1").select(F.col("id").alias(again_id))
    if again.isEmpty():
        return kept
    own = F.col(f"`{id_col}`") == F.col(again_id)
    once = kept.join(again, own, "left_semi").dropDuplicates([id_col])
    return kept.join(again, own, "left_anti").unionByName(once)


def op4_minhash_hamming(spark: SparkSession, sf_dir: str) -> DataFrame:
    return groups(table(spark, sf_dir, "documents"))
