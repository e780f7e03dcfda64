"""Operator 10: quality by naive-Bayes-scaled support vectors.

Features are the presence of token n-grams (words and runs of punctuation, one and two in a row) and of n-grams, up to
three, of token shapes (case, digits, punctuation, repetition of the token before), hashed to 2**20 places.  Each is scaled by the log ratio of its
share in good and in bad documents; a document's vector then has length 1.  A linear hinge-loss model is fitted
on these by dual coordinate descent.

Training uses at most ``MAX_TRAIN`` labelled documents of either class (smallest hash of the id, ``toxicity.TRAIN_BYTES`` of features at most) in one Spark
task.  Scoring reads every document whole.

Defined results: a null, empty or blank text has no features and its score is the bias; a text of any length is scored whole, on its own if it is
long; null ids and labels and ids whose labels contradict each other train nothing, and rows that share an id train as one document (the least in features); without
both classes all scores are 0.0 and every document is kept.  A margin of exactly 0 is kept.  Every row is scored, also those of null or repeated ids.  An empty
table gives an empty result.  Further columns, whatever their names, are not looked at.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from linkloom.llm import textkern as K
from linkloom.llm.common import narrow, table
from linkloom.llm.toxicity import bounded, gathered, labelled

PLACES = 1 << 20
MAX_TRAIN = 6000
SMOOTH, COST, EPOCHS = 1.0, 4.0, 12


def shapes(tok: K.Tokens) -> np.ndarray:
    """A small code of each token's form."""
    data = tok.data
    upper = np.concatenate([[0], np.cumsum((data >= 65) & (data <= 90), dtype=np.int64)])
    lower = np.concatenate([[0], np.cumsum(((data >= 97) & (data <= 122)) | (data >= 128), dtype=np.int64)])
    digit = np.concatenate([[0], np.cumsum((data >= 48) & (data <= 57), dtype=np.int64)])
    s, e = tok.starts, tok.ends
    up, low, dig = upper[e] - upper[s], lower[e] - lower[s], digit[e] - digit[s]
    code = (up > 0) * 1 + (up > 1) * 2 + (low > 0) * 4 + (dig > 0) * 8 + (tok.kind == 2) * 16
    same = np.zeros(len(s), bool)
    same[1:] = tok.hash[1:] == tok.hash[:-1]
    return (code + same * 32 + np.where(tok.kind == 2, np.minimum(e - s, 3) * 64, 0)).astype(np.uint64)


def hashed(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    tok = K.Tokens(texts, words_only=False, lower=False)
    doc, form = tok.doc, K.mix64(shapes(tok) + np.uint64(1 << 40))
    found = [(tok.hash, doc), K.ngram_hashes(tok.hash, doc, 2), (form, doc), K.ngram_hashes(form, doc, 2), K.ngram_hashes(form, doc, 3)]
    mask = np.uint64(PLACES - 1)
    return np.concatenate([(h & mask).astype(np.int64) for h, _ in found]), np.concatenate([d for _, d in found])


def present(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Distinct (document, place) pairs of a slice."""
    place, doc = hashed(texts)
    both = np.unique(doc * PLACES + place)
    return both // PLACES, both % PLACES


def log_ratios(rows: list[np.ndarray], y: np.ndarray, smooth: float = SMOOTH) -> np.ndarray:
    p, q = np.full(PLACES, smooth), np.full(PLACES, smooth)
    for at, good in zip(rows, y):
        (p if good else q)[at] += 1
    return np.log(p / p.sum()) - np.log(q / q.sum())


def fit_hinge(rows: list[np.ndarray], y: np.ndarray, r: np.ndarray, cost: float = COST, epochs: int = EPOCHS, seed: int = 1) -> tuple[np.ndarray, float]:
    """Weights on scaled unit vectors, and bias, by dual coordinate descent; the dual variables stay between 0 and cost."""
    w, bias = np.zeros(PLACES), 0.0
    dual = np.zeros(len(rows))
    xs = []
    for at in rows:
        x = r[at]
        xs.append(x / (np.sqrt((x * x).sum()) or 1.0))
    sign = np.where(np.asarray(y) > 0, 1.0, -1.0)
    rng = np.random.default_rng(seed)
    for _ in range(epochs):
        moved = 0.0
        for i in rng.permutation(len(rows)):
            at, x, s = rows[i], xs[i], sign[i]
            grad = s * (w[at] @ x + bias) - 1.0
            new = min(max(dual[i] - grad / (1.0 + (1.0 if len(at) else 0.0)), 0.0), cost)
            step = (new - dual[i]) * s
            if step:
                dual[i] = new
                w[at] += step * x
                bias += step
                moved = max(moved, abs(step))
        if moved < 1e-3:
            break
    return w, bias


def train(docs: DataFrame, labels: DataFrame, most: int = MAX_TRAIN) -> tuple:
    """Log ratios and weights as bytes, and bias; None when there is nothing to learn."""

    def featured(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, texts, y = (K.column(batch, c) for c in ("id", "text", "y"))
            for lo, hi in K.slices(texts):
                doc, place = present(texts.slice(lo, hi - lo))
                blobs = [p.astype(np.int32).tobytes() for p in np.split(place, np.searchsorted(doc, np.arange(1, hi - lo)))]
                yield pa.RecordBatch.from_arrays([ids.slice(lo, hi - lo), y.slice(lo, hi - lo), pa.array(blobs, pa.binary())], names=["id", "y", "places"])

    def fit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows, y = gathered(batches)
        if 0 < y.sum() < len(y):
            r = log_ratios(rows, y)
            w, bias = fit_hinge(rows, y, r)
            yield pa.RecordBatch.from_arrays([pa.array([np.concatenate([r, w]).astype(np.float32).tobytes()], pa.binary()), pa.array([bias], pa.float64())], names=["model", "bias"])

    sample = labelled(docs, labels, "quality", most).mapInArrow(featured, "id long, y int, places binary")
    model = bounded(sample).repartition(1).mapInArrow(fit, "model binary, bias double").first()
    if model is None:
        return None, 0.0
    return bytes(model[0]), float(model[1])


def scorer(spark: SparkSession, model: tuple):
    """A function from an Arrow array of texts to margins; the broadcast model is 8 MB whatever the corpus."""
    shared = spark.sparkContext.broadcast(model)

    def score(texts: pa.Array) -> np.ndarray:
        blob, bias = shared.value
        out = np.zeros(len(texts))
        if blob is None:
            return out
        r, w = np.frombuffer(blob, np.float32).reshape(2, PLACES)
        for lo, hi in K.slices(texts):
            doc, place = present(texts.slice(lo, hi - lo))
            x = r[place].astype(np.float64)
            norm = np.sqrt(np.bincount(doc, x * x, hi - lo))
            out[lo:hi] = np.bincount(doc, x * w[place], hi - lo) / np.where(norm > 0, norm, 1.0) + bias
        return out

    return score


def classify(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", most: int = MAX_TRAIN) -> DataFrame:
    """(doc_id, margin, keep) for every row of docs."""
    score = scorer(docs.sparkSession, train(docs, labels, most))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            s = score(K.column(batch, "text"))
            yield pa.RecordBatch.from_arrays([K.column(batch, "id"), pa.array(s), pa.array(s >= 0)], names=["doc_id", "margin", "keep"])

    return narrow(docs, id_col, text_col).mapInArrow(run, "doc_id long, margin double, keep boolean")


def op10_quality_nbsvm(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
