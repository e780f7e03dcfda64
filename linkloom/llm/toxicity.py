"""Operator 3: toxicity by FTRL-proximal logistic regression over hashed word n-grams and skip-grams.

Features are the presence of unigrams, bigrams and pairs with one or two words between, hashed to 2**20 places.  Every
coordinate has its own learning rate, and L1 sets most weights to exactly zero, so the model is a short list of
(place, weight) that is broadcast.

Training uses at most ``MAX_TRAIN`` labelled documents of either class, those with the smallest hash of their id, and of these, in that order,
as many as have at most ``TRAIN_BYTES`` of features together; it is one Spark task.  Scoring reads every document whole.

Defined results: a null or empty text has no features and gets the base rate's score; a text of any length is scored whole, on its own if it
is long; rows with a null id or label train nothing, nor do ids whose labels contradict each other, and rows that share an id train as one document (the least
in features); without both classes all scores are 0.0 and nothing is toxic.  A score of exactly ``CUT`` is toxic.  Every row is scored, also those of null or
repeated ids.  An empty table gives an empty result.  Further columns, whatever their names, are kept as they are by ``keep_clean`` and not looked at
otherwise.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from linkloom.llm import textkern as K
from linkloom.llm.common import cut, narrow, table

PLACES = 1 << 20
MAX_TRAIN = 6000
TRAIN_BYTES = 256 << 20
ALPHA, BETA, L1, L2, EPOCHS = 0.1, 1.0, 1.5, 1.0, 4
CUT = 0.5


def hashed(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Places and documents of all features of a slice, with repetitions."""
    tok = K.Tokens(texts)
    doc = tok.doc
    found = [(tok.hash, doc), *(K.ngram_hashes(tok.hash, doc, 2, skip) for skip in (0, 1, 2))]
    mask = np.uint64(PLACES - 1)
    return np.concatenate([(h & mask).astype(np.int64) for h, _ in found]), np.concatenate([d for _, d in found])


def presence(texts: pa.Array) -> list[np.ndarray]:
    """Sorted places of each document."""
    place, doc = hashed(texts)
    both = np.unique(doc * PLACES + place)
    return np.split(both % PLACES, np.searchsorted(both // PLACES, np.arange(1, len(texts))))


def fit_ftrl(rows: list[np.ndarray], y: np.ndarray, alpha=ALPHA, beta=BETA, l1=L1, l2=L2, epochs=EPOCHS) -> tuple[np.ndarray, float]:
    """Weights and bias.  The order of the rows is the order of the updates."""
    z, n = np.zeros(PLACES), np.zeros(PLACES)
    bias_z = bias_n = bias = 0.0
    for _ in range(epochs):
        for at, t in zip(rows, y):
            zi, ni = z[at], n[at]
            root = np.sqrt(ni)
            w = np.where(np.abs(zi) <= l1, 0.0, (np.sign(zi) * l1 - zi) / ((beta + root) / alpha + l2))
            g = 1.0 / (1.0 + np.exp(-np.clip(w.sum() + bias, -35, 35))) - t
            n[at] = ni + g * g
            z[at] = zi + g - (np.sqrt(ni + g * g) - root) / alpha * w
            bias_z += g - (np.sqrt(bias_n + g * g) - np.sqrt(bias_n)) / alpha * bias
            bias_n += g * g
            bias = -bias_z / ((beta + np.sqrt(bias_n)) / alpha)
    w = np.where(np.abs(z) <= l1, 0.0, (np.sign(z) * l1 - z) / ((beta + np.sqrt(n)) / alpha + l2))
    return w, float(bias)


def labelled(docs: DataFrame, labels: DataFrame, label: str, most: int, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, text, y) of the rows of at most ``most`` documents of either class; the labels are cut first, so only ids of a known number are broadcast."""
    y = labels.select(F.col(f"`{id_col}`").cast("long").alias("id"), F.col(f"`{label}`").cast("int").alias("y")).where("id is not null and y in (0, 1)")
    y = y.groupBy("id").agg(F.min("y").alias("y"), F.max("y").alias("y2")).where("y = y2").select("id", "y")
    part = [y.where(F.col("y") == v).orderBy(F.xxhash64("id"), "id").limit(most) for v in (0, 1)]
    return narrow(docs, id_col, text_col).join(F.broadcast(part[0].unionByName(part[1])), "id")


def bounded(sample: DataFrame, most: int = TRAIN_BYTES) -> DataFrame:
    """Of sample (id, y, places) one row an id, and of these, in the order of the id's hash, those whose places together have at most so many bytes."""
    sample = cut(sample.groupBy("id").agg(F.first("y").alias("y"), F.min("places").alias("places")))
    size = F.sum(F.octet_length("places")).over(Window.orderBy(F.xxhash64("id"), "id").rowsBetween(Window.unboundedPreceding, 0))
    few = sample.select("id", size.alias("upto")).where(F.col("upto") <= most).select("id")
    return sample.join(F.broadcast(few), "id", "left_semi")


def gathered(batches: Iterator[pa.RecordBatch]) -> tuple[list[np.ndarray], np.ndarray]:
    """Rows of places and their labels, in an order that depends on the rows only; the places stay where Arrow put them."""
    rows, y, key = [], [], []
    for batch in batches:
        ids = K.column(batch, "id").to_numpy(zero_copy_only=False)
        rows += [np.frombuffer(b.as_buffer(), np.int32) for b in K.column(batch, "places")]
        y += K.column(batch, "y").to_pylist()
        key += zip(K.mix64(ids.view(np.uint64)).tolist(), ids.tolist())
    order = sorted(range(len(rows)), key=lambda i: (*key[i], len(rows[i]), int(rows[i].sum(dtype=np.int64))))
    return [rows[i] for i in order], np.array([y[i] for i in order], np.int64)


def train(docs: DataFrame, labels: DataFrame, most: int = MAX_TRAIN, **how) -> tuple[np.ndarray, np.ndarray, float, bool]:
    """Places, weights, bias, and whether there was anything to learn."""

    def featured(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, texts, y = (K.column(batch, c) for c in ("id", "text", "y"))
            for lo, hi in K.slices(texts):
                rows = presence(texts.slice(lo, hi - lo))
                blobs = [r.astype(np.int32).tobytes() for r in rows]
                yield pa.RecordBatch.from_arrays([ids.slice(lo, hi - lo), y.slice(lo, hi - lo), pa.array(blobs, pa.binary())], names=["id", "y", "places"])

    def fit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows, y = gathered(batches)
        if 0 < y.sum() < len(y):
            w, bias = fit_ftrl(rows, y, **how)
            at = np.flatnonzero(w)
            yield pa.RecordBatch.from_arrays([pa.array(np.append(at, -1)), pa.array(np.append(w[at], bias))], names=["place", "weight"])

    sample = labelled(docs, labels, "toxic", most).mapInArrow(featured, "id long, y int, places binary")
    model = bounded(sample).repartition(1).mapInArrow(fit, "place long, weight double").toPandas()
    if not len(model):
        return np.zeros(0, np.int64), np.zeros(0), 0.0, False
    on = model["place"].to_numpy(np.int64) >= 0
    return model["place"].to_numpy(np.int64)[on], model["weight"].to_numpy(float)[on], float(model["weight"][~on].iloc[0]), True


def scorer(spark: SparkSession, model: tuple):
    """A function from an Arrow array of texts to scores; the model is broadcast."""
    at, weight, bias, ok = model
    shared = spark.sparkContext.broadcast((at.astype(np.int32), weight.astype(np.float64), bias, ok))
    cache: dict = {}

    def score(texts: pa.Array) -> np.ndarray:
        at, weight, bias, ok = shared.value
        if not ok:
            return np.zeros(len(texts))
        if "w" not in cache:
            cache["w"] = np.zeros(PLACES)
            cache["w"][at] = weight
        w, out = cache["w"], np.full(len(texts), bias)
        for lo, hi in K.slices(texts):
            place, doc = hashed(texts.slice(lo, hi - lo))
            live = w[place] != 0
            both = np.unique(doc[live] * PLACES + place[live])
            out[lo:hi] += np.bincount(both // PLACES, w[both % PLACES], hi - lo)
        return 1.0 / (1.0 + np.exp(-np.clip(out, -35, 35)))

    return score


def classify(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", most: int = MAX_TRAIN) -> DataFrame:
    """(doc_id, score, toxic) for every row of docs."""
    score = scorer(docs.sparkSession, train(docs, labels, most))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            s = score(K.column(batch, "text"))
            yield pa.RecordBatch.from_arrays([K.column(batch, "id"), pa.array(s), pa.array(s >= CUT)], names=["doc_id", "score", "toxic"])

    return narrow(docs, id_col, text_col).mapInArrow(run, "doc_id long, score double, toxic boolean")


def keep_clean(docs: DataFrame, labels: DataFrame, text_col: str = "text", most: int = MAX_TRAIN, train_docs: DataFrame | None = None) -> DataFrame:
    """The rows of docs that aren't toxic, with all their columns, in one pass without a join.

    train_docs: where the labelled texts are, if not in docs.
    """
    score = scorer(docs.sparkSession, train(docs if train_docs is None else train_docs, labels, most))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = K.column(batch, text_col)
            for lo, hi in K.slices(texts):  # small portions, so that no second copy of a batch is held
                yield batch.slice(lo, hi - lo).filter(pa.array(score(texts.slice(lo, hi - lo)) < CUT))

    return docs.mapInArrow(run, docs.schema)


def op3_toxicity_ftrl(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
