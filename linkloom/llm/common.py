"""What the operators of this folder share: reading tables, cutting lineage, Arrow plumbing.

Every operator takes the columns it needs under names of its own at once, so further columns of the input, whatever
they are called, can't clash with the names used inside.
"""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder that all executors share: the cluster's ``spark.checkpoint.dir``.

    Only a local session may go without one; there a temporary folder serves.
    """
    sc = spark.sparkContext
    have = sc._jsc.sc().getCheckpointDir()
    if have.isEmpty():
        place = spark.conf.get("spark.checkpoint.dir", None)
        if place is None:
            if not sc.master.startswith("local[") and sc.master != "local":
                raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
            place = tempfile.mkdtemp(prefix="linkloom-checkpoint-")
            forget_at_end(spark, place)
        sc.setCheckpointDir(place)
        have = sc._jsc.sc().getCheckpointDir()
        forget_at_end(spark, have.get())
    return have.get()


def forget_at_end(spark: SparkSession, path: str) -> str:
    """path, marked so that the application's file system deletes it when the application ends: until then a result may still read it."""
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(p)
    return path


def new_folder(spark: SparkSession, what: str) -> str:
    """A name in the shared folder for an intermediate table of this application."""
    return forget_at_end(spark, f"{shared_folder(spark)}/{what}-{uuid.uuid4().hex}")


def cut(df: DataFrame) -> DataFrame:
    """Reliable checkpoint: lineage ends, and a lost executor costs nothing that lies before it."""
    shared_folder(df.sparkSession)
    return df.checkpoint()


def written(df: DataFrame) -> DataFrame:
    """df as a compressed columnar table in the shared folder, read back: for rows with long texts, where a checkpoint is several
    times as large, and for loops that join a result with itself, where a checkpoint carries along the optimiser's guess of its size, squared each round.
    """
    path = new_folder(df.sparkSession, "table")
    df.write.option("compression", "zstd").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def broadcast_up_to(df: DataFrame, rows: int) -> DataFrame:
    """df marked for broadcast if it has at most so many rows, else as it is, so a join with it shuffles.  df should be cut: it is counted."""
    return F.broadcast(df) if df.count() <= rows else df


def unused(df: DataFrame, name: str) -> str:
    """name, lengthened until no column of df has it."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def narrow(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, text) and nothing else."""
    return df.select(F.col(f"`{id_col}`").cast("long").alias("id"), F.col(f"`{text_col}`").cast("string").alias("text"))
