"""Reading the given tables, shared folders, and tables that are written once and read by many queries."""

from __future__ import annotations

import re
import tempfile
import uuid
from collections.abc import Callable, Sequence

from pyspark.sql import Column, DataFrame, SparkSession

ROW_GROUP = 8 << 20

#: What is stored: by application, source and name the mark of the source, the folder and the schema.
_STORED: dict[tuple, tuple] = {}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The cluster's ``spark.checkpoint.dir``; a temporary folder only for a local session that names none."""
    sc = spark.sparkContext
    have = sc._jsc.sc().getCheckpointDir()
    if have.isEmpty():
        place = spark.conf.get("spark.checkpoint.dir", None)
        if place is None:
            if not sc.master.startswith("local[") and sc.master != "local":
                raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
            place = forget_at_end(spark, tempfile.mkdtemp(prefix="linkloom-"))
        sc.setCheckpointDir(place)
        have = sc._jsc.sc().getCheckpointDir()
        forget_at_end(spark, have.get())
    return have.get()


def _fs(spark: SparkSession, path: str) -> tuple:
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark._jsc.hadoopConfiguration()), p


def forget_at_end(spark: SparkSession, path: str) -> str:
    """path, which the application's file system deletes when the application ends."""
    fs, p = _fs(spark, path)
    fs.deleteOnExit(p)
    return path


def new_folder(spark: SparkSession, what: str) -> str:
    return forget_at_end(spark, f"{shared_folder(spark)}/{what}-{uuid.uuid4().hex}")


def cut(df: DataFrame) -> DataFrame:
    """Reliable checkpoint in the shared folder."""
    shared_folder(df.sparkSession)
    return df.checkpoint()


def written(df: DataFrame) -> DataFrame:
    """df as a table in the shared folder, read back.  For loops whose rounds join a result with itself: a checkpoint carries the optimiser's guess of its size
    along, which squares each round until the number itself takes minutes to multiply; a table has its true size.
    """
    path = new_folder(df.sparkSession, "written")
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def mark_of(spark: SparkSession, path: str) -> tuple:
    """Names, lengths and times of what lies in a source folder: a stored table is built anew when they change."""
    fs, p = _fs(spark, path)
    return tuple(sorted((x.getPath().getName(), x.getLen(), x.getModificationTime()) for x in fs.listStatus(p)))


def stored(spark: SparkSession, sf_dir: str, what: str, make: Callable[[], DataFrame], by: Sequence[str | Column] = ()) -> DataFrame:
    """A result that several queries of an application share, written once as a table in the shared folder and read from there.

    by: the table is laid out in this order over all its files (ranges, so a heavy first value is spread over files), with small
    row groups, so a filter on the order's beginning reads few of them.  Nothing stays in executors' memory, plans that read the table hold none
    of its making, and its size is known to the optimiser.
    """
    key, mark = (spark.sparkContext.applicationId, sf_dir, what), mark_of(spark, sf_dir)
    if key in _STORED and _STORED[key][0] != mark:
        fs, p = _fs(spark, _STORED.pop(key)[1])
        fs.delete(p, True)
    if key not in _STORED:
        df, path = make(), new_folder(spark, re.sub("[^A-Za-z0-9]+", "_", what))
        if by:
            df = df.repartitionByRange(*by).sortWithinPartitions(*by)
        df.write.option("parquet.block.size", ROW_GROUP if by else 128 << 20).parquet(path)
        _STORED[key] = mark, path, df.schema
    _, path, schema = _STORED[key]
    return spark.read.schema(schema).parquet(path)


def stored_folder(spark: SparkSession, sf_dir: str, what: str) -> str:
    """Where a stored table lies."""
    return _STORED[spark.sparkContext.applicationId, sf_dir, what][1]
