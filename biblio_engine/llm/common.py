"""Helpers shared by the training-data operators: tables, lineage cuts, running totals."""

from __future__ import annotations

import gc
import tempfile
import uuid
from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: ASCII blanks that separate words; everything else belongs to a word.
BLANKS = r"[\x20\x09-\x0D]+"
WORD = r"[^\x20\x09-\x0D]+"


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir``.

    Only where it is unset (single-machine tests) a fresh local folder is chosen.
    """
    given = spark.conf.get("spark.checkpoint.dir", None)
    if not given:
        given = f"file://{tempfile.mkdtemp(prefix='biblio-checkpoint-')}"
        spark.conf.set("spark.checkpoint.dir", given)
    return given.rstrip("/")


class Table:
    """A DataFrame written to the shared folder; ``drop`` frees the space early."""

    def __init__(self, df: DataFrame):
        self.spark = df.sparkSession
        self.path = f"{shared_dir(self.spark)}/biblio-{uuid.uuid4().hex}"
        df.write.parquet(self.path)
        self.schema = df.schema

    @property
    def df(self) -> DataFrame:
        return self.spark.read.schema(self.schema).parquet(self.path)

    def drop(self) -> None:
        jvm = self.spark._jvm
        path = jvm.org.apache.hadoop.fs.Path(self.path)
        path.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(path, True)


def release(spark: SparkSession) -> None:
    """Lets go of the shuffle files of plans that nobody holds any more: Spark deletes them once they are collected."""
    gc.collect()
    spark._jvm.System.gc()


def cut(df: DataFrame) -> DataFrame:
    """Cuts the lineage with a table in the shared folder, so that lost executors cost no recomputation."""
    return Table(df).df


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def words_of(text: Column) -> Column:
    """Lower-cased words of a text; null gives an empty array."""
    return F.array_remove(F.split(F.lower(F.coalesce(text, F.lit(""))), BLANKS), "")


def running_before(df: DataFrame, keys: Sequence[str], bucket: str, order: Sequence[str], sums: dict[str, str]) -> DataFrame:
    """Adds, per key, the total of each ``sums`` column over all earlier rows under its new name.

    ``bucket`` is a coarse prefix of ``order``.  Totals of whole buckets are summed
    first and joined back, so that a hot key is spread over its buckets and no
    task ever holds a key as a whole.
    """
    keys = [*keys]
    per = df.groupBy(*keys, bucket).agg(*[F.sum(c).alias(f"_t_{n}") for c, n in sums.items()])
    over = (Window.partitionBy(*keys) if keys else Window.partitionBy(F.lit(0))).orderBy(bucket).rowsBetween(Window.unboundedPreceding, -1)
    per = per.select(*keys, bucket, *[F.coalesce(F.sum(f"_t_{n}").over(over), F.lit(0)).alias(f"_o_{n}") for n in sums.values()])
    inside = Window.partitionBy(*keys, bucket).orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    out = df.join(per, [*keys, bucket])
    for c, n in sums.items():
        out = out.withColumn(n, F.col(f"_o_{n}") + F.coalesce(F.sum(c).over(inside), F.lit(0)))
    return out.drop(*[f"_o_{n}" for n in sums.values()])
