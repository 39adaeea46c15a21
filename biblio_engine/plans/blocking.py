"""Blocking besides the sampled join: by key, and canopies."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import textjoin
from .stored import write


def by_key(left: DataFrame, right: DataFrame, key: Column) -> DataFrame:
    """(query, id) of names (query, name) and (id, name) that share a blocking key, e.g. F.soundex('name')."""
    return left.withColumn("k", key).select("query", "k").join(right.withColumn("k", key).select("id", "k"), "k").select("query", "id")


def _alike(vectors: DataFrame, tight: float) -> DataFrame:
    """(id, rep): the least id of equal vectors.

    Only it can be a center: what closes or takes it closes the others with it.  A ``tight``
    that equal vectors may miss by rounding leaves each id by itself.
    """
    if tight > 1 - 1e-9:
        return vectors.select("id", F.col("id").alias("rep")).distinct()
    entry = F.struct("token", F.round("w", 12).alias("w"))
    whole = vectors.groupBy("id").agg(F.sort_array(F.collect_list(entry)).alias("v"))
    return whole.join(whole.groupBy("v").agg(F.min("id").alias("rep")), "v").select("id", "rep")


def canopies(vectors: DataFrame, loose: float, tight: float) -> DataFrame:
    """(center, id): canopies of unit vectors (id, token, w).

    Vectors within ``tight`` of a center stop being centers themselves, those within
    ``loose`` join its canopy.  Instead of one center after another, every round takes
    all open ids that are the least among their tight, open neighbours; the result is
    that of the greedy pass in order of id.  Equal vectors are compared and closed as one.
    """
    members = write(_alike(vectors, tight))
    own = members.select(F.col("rep").alias("id")).distinct()
    once = textjoin.self_join(vectors.join(own, "id", "left_semi"), loose)  # written already
    pairs = once.unionByName(once.select(F.col("id").alias("query"), F.col("query").alias("id"), "score"))
    # Ids beyond any tight neighbour are centers at once; only the others take part in rounds.
    near = write(pairs.filter(F.col("score") >= tight).select(F.col("query").alias("a"), F.col("id").alias("b")))
    centers = write(own.join(near.select(F.col("a").alias("id")).distinct(), "id", "left_anti"))
    open_ = write(near.select(F.col("a").alias("id")).distinct())
    while not open_.isEmpty():
        # Both ends of ``near`` are open; a round closes every least id and all around it.
        beaten = near.filter("b < a").select(F.col("a").alias("id")).distinct()
        now = write(open_.join(beaten, "id", "left_anti"))
        centers = centers.unionByName(now)
        gone = near.join(now.withColumnRenamed("id", "a"), "a", "left_semi").select(F.col("b").alias("id")).unionByName(now).distinct()
        gone = write(gone)
        open_ = write(open_.join(gone, "id", "left_anti"))
        near = write(near.join(gone.withColumnRenamed("id", "a"), "a", "left_anti").join(gone.withColumnRenamed("id", "b"), "b", "left_anti").select("a", "b"))
    around = pairs.join(centers.withColumnRenamed("id", "query"), "query", "left_semi").select(F.col("query").alias("center"), F.col("id").alias("rep"))
    return centers.select(F.col("id").alias("center"), F.col("id").alias("rep")).unionByName(around).join(members, "rep").select("center", "id")
