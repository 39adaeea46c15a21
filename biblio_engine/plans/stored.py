"""Tables that many plans share, written once to the folder that driver and executors share.

A plan that reads a written table starts at its rows and its size: vectors, token masses,
samples and blocks are derived once and not again by every consumer, Spark knows how large
they are, and a lost executor costs no recomputation.  Tables are known by name within one
Spark application and input folder; ``forget`` deletes them, after the input has changed.
"""

from __future__ import annotations

import gc
import tempfile
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.types import StructType

#: Tables written for the slice that is being made, if one is.
_scratch: list[str] | None = None
_written: dict[tuple[str, str, str], tuple[str, StructType]] = {}


def shared_folder(spark: SparkSession) -> str:
    """``spark.checkpoint.dir``; only where it is unset (tests on one machine) a fresh local folder."""
    given = spark.conf.get("spark.checkpoint.dir", None)
    if not given:
        given = f"file://{tempfile.mkdtemp(prefix='biblio-shared-')}"
        spark.conf.set("spark.checkpoint.dir", given)
    return given.rstrip("/")


def write(df: DataFrame) -> DataFrame:
    """The same rows, read from a table of their own: cuts the lineage."""
    path = f"{shared_folder(df.sparkSession)}/stored-{uuid.uuid4().hex}"
    df.write.parquet(path)
    if _scratch is not None:
        _scratch.append(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


#: Slices that a large table is made in.
SLICES = 4


def in_slices(rows: int, large: int) -> int:
    """How many slices a table of so many rows is made in."""
    return SLICES if rows > large else 1


def release(spark: SparkSession) -> None:
    """Lets go of the shuffle files of plans that nobody holds any more: Spark deletes them once they are collected."""
    gc.collect()
    spark._jvm.System.gc()


def _fill(spark: SparkSession, path: str, part: Callable[[int, int], DataFrame], of: int) -> StructType:
    """Slices 0 to of - 1 in one folder; after each, what was written for it is deleted and its shuffle files may go."""
    global _scratch
    for k in range(of):
        outer, _scratch = _scratch, [] if of > 1 else _scratch
        try:
            df = part(k, of)
            schema = df.schema
            df.write.mode("append").parquet(path)
            done = _scratch if of > 1 else []
        finally:
            _scratch = outer
        del df
        for p in done:
            fs, folder = _file(spark, p)
            fs.delete(folder, True)
        release(spark)
    return schema


def write_slices(spark: SparkSession, part: Callable[[int, int], DataFrame], of: int) -> DataFrame:
    """The rows of all ``part(k, of)`` as one table, so that only one slice's shuffle files are needed at a time."""
    path = f"{shared_folder(spark)}/stored-{uuid.uuid4().hex}"
    schema = _fill(spark, path, part, of)
    if _scratch is not None:
        _scratch.append(path)
    return spark.read.schema(schema).parquet(path)


def _file(spark: SparkSession, path: str):
    """A path and its file system, by Hadoop."""
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark._jsc.hadoopConfiguration()), p


def once(spark: SparkSession, sf_dir: str, name: str, build: Callable[..., DataFrame], of: int = 0) -> DataFrame:
    """The table of this name, written at its first use, and again if its folder has been emptied since.

    With ``of`` it is made of the slices build(k, of).
    """
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key in _written:
        fs, done = _file(spark, f"{_written[key][0]}/_SUCCESS")
        if not fs.exists(done):
            del _written[key]
    if key not in _written:
        path = f"{shared_folder(spark)}/stored-{uuid.uuid4().hex}"
        _written[key] = path, _fill(spark, path, build if of else lambda k, n: build(), max(1, of))
    path, schema = _written[key]
    return spark.read.schema(schema).parquet(path)


def forget(spark: SparkSession, sf_dir: str | None = None) -> None:
    """Deletes the tables of an input folder, or all of this application."""
    app = spark.sparkContext.applicationId
    for key in [k for k in _written if k[0] == app and sf_dir in (None, k[1])]:
        fs, path = _file(spark, _written.pop(key)[0])
        fs.delete(path, True)
