"""Corpus pipeline: each stage takes what the one before kept, written as Parquet and read again.

Toxic documents go, one document of each near-duplicate group stays, documents that hold benchmark text go, sources are
mixed by tempered weights (each document at least once, those of small sources oftener), and what is left becomes Huffman-coded token ids.

Defined results of all stages: null and empty texts go through every stage (no word is toxic, copied or of the benchmark; they have no tokens) and texts of any
length are read whole; rows of null id are kept, judged by their text, and rows that share an id are judged each, but that near-duplicate removal keeps one of
them; ties are settled by the smaller id; an empty table gives an empty table, and after the last stage the codebook's row; further columns, whatever their names,
are kept up to the last stage.  The tables between stages are deleted when the application ends.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from linkloom.llm import decontaminate, huffman, minhash, mixing, toxicity
from linkloom.llm.common import new_folder, table

TEMPER = 0.9


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents that the classifier, trained on the labels of sf_dir, doesn't reject.

    Without labels of both classes nothing is rejected.  A text without a word has the score of the base rate, so it goes only if most labelled texts are toxic.
    """
    return toxicity.keep_clean(docs, table(spark, sf_dir, "labels"), train_docs=table(spark, sf_dir, "documents"))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document, that of the smallest id, of each group; texts without a word and rows of null id belong to none."""
    return minhash.dedup(docs)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents without a string of the benchmark, rows of null id included."""
    return decontaminate.remove(docs, table(spark, sf_dir, "benchmark"))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document once or oftener, at most mixing.MAX_EPOCHS times, so that leaves weigh their tokens to the power TEMPER.

    The target weights are those tempered shares, the total the least at which no document is dropped: a stage that keeps clean documents can't give
    a large leaf less than itself, as fixed weights and total (``mixing.op7_mixing_budgets``) do.
    """
    return mixing.mixed(docs, temper=TEMPER)


def token_output(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Coded ids, one row for each of docs and one of the codebook; the last stage, with columns of its own."""
    return huffman.encode(docs)


STAGES = [
    ("toxicity", drop_toxic),
    ("near_duplicates", drop_near_duplicates),
    ("decontamination", drop_contaminated),
    ("mixing", mix_sources),
    ("token_output", token_output),
]

#: Training, signatures and coding aren't SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, place = table(spark, sf_dir, "documents"), new_folder(spark, "pipeline")
    for name, stage in STAGES:
        stage(spark, docs, sf_dir).write.parquet(f"{place}/{name}")
        docs = spark.read.parquet(f"{place}/{name}")
    return docs
