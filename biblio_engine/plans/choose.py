"""Choices made before Spark plans: naive or sampled, broadcast or not, salted or not."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


#: Pairs up to which the literal pairing is allowed.
MOST_PAIRS = 50_000_000


def guarded_cross(left: DataFrame, right: DataFrame, most: int = MOST_PAIRS) -> DataFrame:
    """A cross join that refuses to make more pairs than ``most``."""
    pairs = left.count() * right.count()
    if pairs > most:
        raise ValueError(f"{pairs} pairs are more than {most}: use the sampled way")
    return left.crossJoin(right)


def broadcast_if_small(df: DataFrame, most_rows: int = 1_000_000) -> DataFrame:
    """A broadcast hint behind a count."""
    return F.broadcast(df) if df.limit(most_rows + 1).count() <= most_rows else df


def salted_join(left: DataFrame, right: DataFrame, on: str, salts: int = 8, hot: int = 1000) -> DataFrame:
    """Equi-join in which keys with more than ``hot`` rows on the left are spread over ``salts`` tasks."""
    often = left.groupBy(on).count().filter(F.col("count") > hot).select(on, F.lit(salts).alias("k"))
    spread = left.join(often, on, "left").withColumn("salt", F.when(F.col("k").isNull(), 0).otherwise(F.pmod(F.xxhash64(*left.columns), F.lit(salts)))).drop("k")
    copies = right.join(often, on, "left").withColumn("salt", F.explode(F.sequence(F.lit(0).cast("long"), F.coalesce(F.col("k") - 1, F.lit(0)).cast("long")))).drop("k")
    return spread.join(copies, [on, "salt"]).drop("salt")
