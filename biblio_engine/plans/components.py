"""Connected components by star contraction: rounds grow with the logarithm of the nodes, not with the diameter."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .stored import write


def _contract(edges: DataFrame, larger: bool) -> DataFrame:
    """Every node's larger neighbours (or its smaller ones and itself) point at the least node around it."""
    u, v = F.col("u"), F.col("v")
    if larger:
        edges = edges.select(F.explode(F.array(F.struct(u, v), F.struct(v.alias("u"), u.alias("v")))).alias("e")).select("e.*")
    # A minimum is a partial aggregate and is joined back: no node's neighbours meet in one list.
    least = write(edges.groupBy("u").agg(F.least("u", F.min("v")).alias("m")))
    moved = edges.join(least, "u")
    if larger:
        return write(moved.filter("v > u").select(v.alias("u"), F.col("m").alias("v")).filter("u <> v").distinct())
    own = least.select("u", F.col("m").alias("v"))
    return write(moved.select(v.alias("u"), F.col("m").alias("v")).unionByName(own).filter("u <> v").distinct())


def components(edges: DataFrame) -> DataFrame:
    """(node, component): the least node that each node of the edges (a, b) reaches."""
    a, b = F.col("a"), F.col("b")
    now = write(edges.filter("a <> b").select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).distinct())
    sign = None
    while True:
        # Unchanged by both stars: two sums of hashes tell edge sets apart.
        got = now.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")), F.sum(F.hash("v", "u").cast("long"))).first()
        if tuple(got) == sign or not got[0]:
            break
        sign = tuple(got)
        now = _contract(_contract(now, True), False)
    return now.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(now.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())
