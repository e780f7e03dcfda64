"""Operator 9: token ids under a canonical, length-limited Huffman code of their global counts.

Texts are tokenised once with a public vocabulary; ids go to a checkpoint as numbers of 16 bits, or of 32 if the vocabulary has ids of 65,536 and
more, with one row of counts for each task.  The summed counts give code lengths of at most ``MAX_BITS`` (package-merge; more if the used ids need it), and
the lengths alone give the canonical code, so the codebook is a list of lengths.  Each document's bits stand for themselves, and every ``BLOCK``
tokens the bit offset is written down: decoding can start at any block, and a table of 2**MAX_BITS entries yields one
id a step.

Defined results: null and empty texts have no tokens, no blocks and an empty payload; a text of any length is coded whole; a null id stays null; rows that share
an id are coded each.  Ties of counts: the smaller id gets the code that isn't longer.  An empty table gives the codebook row alone.  Further columns,
whatever their names, are not looked at.
"""

from __future__ import annotations

import base64
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linkloom.llm import textkern as K
from linkloom.llm.common import cut, narrow, table

VOCABULARY = "/opt/tokenizers/byte_bpe_50k.tiktoken"
SPLIT = "'s|'t|'re|'ve|'m|'ll|'d| ?\\p{L}+| ?\\p{N}+| ?[^\\s\\p{L}\\p{N}]+|\\s+(?!\\S)|\\s+"
MAX_BITS = 20
BLOCK = 1024
SCHEMA = "kind string, doc_id long, n_tokens long, n_bits long, block_offsets array<long>, payload binary"


def encoder(raw: bytes):
    import tiktoken

    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, raw.splitlines())}
    return tiktoken.Encoding("own", pat_str=SPLIT, mergeable_ranks=ranks, special_tokens={})


def read_vocabulary(path: str) -> tuple[bytes, int]:
    """The file and the number of places for ids, one more than the greatest."""
    with open(path, "rb") as f:
        raw = f.read()
    return raw, max(int(x.split()[1]) for x in raw.splitlines()) + 1


def id_type(places: int) -> type:
    return np.uint16 if places <= 1 << 16 else np.uint32


def token_ids(docs: DataFrame, vocabulary: str = VOCABULARY, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n, ids): ids little-endian, of 16 or 32 bits.  One further row a task has n = -1 and, as 64-bit numbers, the ids it met and how often."""
    raw, places = read_vocabulary(vocabulary)
    kind = id_type(places)
    shared = docs.sparkSession.sparkContext.broadcast(raw)
    cache: dict = {}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if "e" not in cache:
            cache["e"] = encoder(shared.value)
        encode = cache["e"].encode_ordinary
        counts = np.zeros(places, np.int64)
        names = ["id", "n", "ids"]
        for batch in batches:
            ids, texts = K.column(batch, "id"), K.column(batch, "text")
            for lo, hi in K.slices(texts):
                rows = [np.array(encode(t) if t else [], kind) for t in texts.slice(lo, hi - lo).to_pylist()]
                if rows:
                    counts += np.bincount(np.concatenate(rows), minlength=places)
                n = pa.array(np.fromiter(map(len, rows), np.int64, len(rows)))
                yield pa.RecordBatch.from_arrays([ids.slice(lo, hi - lo), n, pa.array([r.tobytes() for r in rows], pa.binary())], names=names)
        at = np.flatnonzero(counts)
        if len(at):
            yield pa.RecordBatch.from_arrays([pa.array([None], pa.int64()), pa.array([-1], pa.int64()), pa.array([np.concatenate([at, counts[at]]).tobytes()], pa.binary())], names=names)

    return narrow(docs, id_col, text_col).mapInArrow(run, "id long, n long, ids binary")


def global_counts(tokens: DataFrame, places: int = 1 << 16) -> np.ndarray:
    """Count of each id; at most one row an id reaches the driver."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(places, np.int64)
        for batch in batches:
            for blob in K.column(batch, "ids").to_pylist():
                at, n = np.frombuffer(blob, np.int64).reshape(2, -1)
                total[at] += n
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(at.astype(np.int32)), pa.array(total[at])], names=["token", "n"])

    out = np.zeros(places, np.int64)
    found = tokens.where("n = -1").select("ids").mapInArrow(run, "token int, n long").groupBy("token").agg(F.sum("n").alias("n")).toPandas()
    out[found["token"].to_numpy(np.int64)] = found["n"].to_numpy(np.int64)
    return out


def code_lengths(counts: np.ndarray, most: int = MAX_BITS) -> np.ndarray:
    """Optimal lengths of at most ``most`` bits for ids with a count, of as many bits as so many ids need at least; 0 for the others.  Ties: smaller id first."""
    used = np.flatnonzero(counts)
    lengths = np.zeros(len(counts), np.uint8)
    if len(used) < 2:
        lengths[used] = 1
        return lengths
    most = max(most, (len(used) - 1).bit_length())
    used = used[np.argsort(counts[used], kind="stable")]
    leaf = counts[used].astype(np.int64)
    flags, pack = [], np.zeros(0, np.int64)
    for _ in range(most):
        both = np.concatenate([leaf, pack])
        order = np.argsort(both, kind="stable")
        flags.append(order < len(leaf))
        both = both[order]
        pack = both[: len(both) // 2 * 2].reshape(-1, 2).sum(axis=1)
    take = 2 * len(used) - 2
    for is_leaf in reversed(flags):
        own = int(is_leaf[:take].sum())
        lengths[used[:own]] += 1
        take = 2 * (take - own)
    return lengths


def canonical(lengths: np.ndarray) -> np.ndarray:
    """Codes by (length, id), each the successor of the one before."""
    codes = np.zeros(len(lengths), np.uint64)
    order = np.lexsort((np.arange(len(lengths)), lengths))
    order = order[lengths[order] > 0]
    code = prev = 0
    for i in order:
        code <<= int(lengths[i]) - prev
        prev = int(lengths[i])
        codes[i] = code
        code += 1
    return codes


def pack(rows: list[np.ndarray], codes: np.ndarray, lengths: np.ndarray, block: int = BLOCK) -> tuple[list[bytes], np.ndarray, list[np.ndarray]]:
    """Payload, bits and block offsets of each row of ids."""
    n = np.fromiter(map(len, rows), np.int64, len(rows))
    ids = np.concatenate(rows) if len(rows) else np.zeros(0, np.uint16)
    size = lengths[ids].astype(np.int64)
    after = np.cumsum(size)
    end = np.cumsum(n)
    before = np.concatenate([[0], after])[end - n]
    bits = np.concatenate([[0], after])[end] - before
    words = (bits + 63) // 64
    base = (np.cumsum(words) - words) * 64
    off = after - size + np.repeat(base - before, n)
    word, pos = off >> 6, (off & 63).astype(np.uint64)
    left = codes[ids] << (np.uint64(64) - size.astype(np.uint64))
    out = np.zeros(int(words.sum()) + 1, np.uint64)
    if len(ids):
        starts = np.flatnonzero(np.diff(word, prepend=-1))
        out[word[starts]] = np.bitwise_or.reduceat(left >> pos, starts)
        over = pos.astype(np.int64) + size > 64
        out[word[over] + 1] |= left[over] << (np.uint64(64) - pos[over])
    raw = out.astype(">u8").tobytes()
    payload = [raw[b // 8 : b // 8 + -(-s // 8)] for b, s in zip(base.tolist(), bits.tolist())]
    offsets = [off[e - k : e : block] - b for e, k, b in zip(end.tolist(), n.tolist(), base.tolist())]
    return payload, bits, offsets


class Decoder:
    """Table-driven decoding; blocks of all rows go in step, one id of each at a time."""

    def __init__(self, lengths: np.ndarray):
        self.bits = max(1, int(lengths.max(initial=0)))
        codes = canonical(lengths)
        used = np.flatnonzero(lengths)
        self.token, self.size = np.zeros(1 << self.bits, id_type(len(lengths))), np.zeros(1 << self.bits, np.uint8)
        order = used[np.lexsort((used, lengths[used]))]
        at = (codes[order] << (self.bits - lengths[order]).astype(np.uint64)).astype(np.int64)
        for i, a in zip(order, at):
            span = slice(a, a + (1 << (self.bits - int(lengths[i]))))
            self.token[span], self.size[span] = i, lengths[i]

    def __call__(self, payloads: list[bytes], n: list[int], offsets: list, block: int = BLOCK) -> list[np.ndarray]:
        buf = np.frombuffer(b"".join(payloads) + bytes(8), np.uint8).astype(np.uint64)
        start = np.cumsum([0, *map(len, payloads)][:-1]) * 8 if payloads else []
        pos = np.concatenate([np.asarray(o, np.int64) + s for o, s in zip(offsets, start)] or [np.zeros(0, np.int64)])
        left = np.concatenate([np.minimum(block, k - np.arange(0, k, block)) for k in n] or [np.zeros(0, np.int64)]).astype(np.int64)
        out = np.zeros((len(pos), block), self.token.dtype)
        live = np.arange(len(pos))
        for t in range(block):
            live = live[left[live] > t]
            if not len(live):
                break
            p = pos[live]
            b = p >> 3
            peek = np.zeros(len(p), np.uint64)
            for k in range(5):
                peek = (peek << np.uint64(8)) | buf[b + k]
            at = ((peek >> (40 - self.bits - (p & 7)).astype(np.uint64)) & np.uint64((1 << self.bits) - 1)).astype(np.int64)
            out[live, t] = self.token[at]
            pos[live] = p + self.size[at]
        flat = out[np.arange(block)[None, :] < left[:, None]]
        return np.split(flat, np.cumsum(n)[:-1]) if len(n) else []


def encode(docs: DataFrame, vocabulary: str = VOCABULARY, id_col: str = "doc_id", text_col: str = "text", block: int = BLOCK) -> DataFrame:
    """One row of kind 'document' for each row of docs, and one of kind 'codebook' whose payload holds the length of each id's code."""
    spark = docs.sparkSession
    places = read_vocabulary(vocabulary)[1]
    kind = id_type(places)
    tokens = cut(token_ids(docs, vocabulary, id_col, text_col))
    lengths = code_lengths(global_counts(tokens, places))
    shared = spark.sparkContext.broadcast((canonical(lengths), lengths))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codes, lengths = shared.value
        for batch in batches:
            blobs = K.column(batch, "ids")
            for lo, hi in K.slices(blobs):
                payload, bits, offsets = pack([np.frombuffer(b, kind) for b in blobs.slice(lo, hi - lo).to_pylist()], codes, lengths, block)
                own = batch.slice(lo, hi - lo)
                cols = [
                    pa.array(["document"] * len(own), pa.string()), K.column(own, "id"), K.column(own, "n"), pa.array(bits.astype(np.int64)),
                    pa.array(offsets, pa.list_(pa.int64())), pa.array(payload, pa.binary()),
                ]
                yield pa.RecordBatch.from_arrays(cols, names=["kind", "doc_id", "n_tokens", "n_bits", "block_offsets", "payload"])

    book = spark.createDataFrame([("codebook", None, int((lengths > 0).sum()), None, None, bytearray(lengths.tobytes()))], SCHEMA)
    return tokens.where("n >= 0").mapInArrow(run, SCHEMA).unionByName(book)


def decode(encoded: DataFrame, block: int = BLOCK) -> DataFrame:
    """(doc_id, ids) from what ``encode`` returned."""
    book = encoded.where("kind = 'codebook'").select("payload").first()[0]
    shared = encoded.sparkSession.sparkContext.broadcast(bytes(book))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        decoder = Decoder(np.frombuffer(shared.value, np.uint8))
        for batch in batches:
            rows = decoder(*(K.column(batch, c).to_pylist() for c in ("payload", "n_tokens", "block_offsets")), block)
            yield pa.RecordBatch.from_arrays([K.column(batch, "doc_id"), pa.array([r.astype(np.int32) for r in rows], pa.list_(pa.int32()))], names=["doc_id", "ids"])

    return encoded.where("kind = 'document'").mapInArrow(run, "doc_id long, ids array<int>")


def op9_huffman_tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode(table(spark, sf_dir, "documents"))
