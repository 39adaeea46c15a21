"""Connected components by alternating large-star and small-star rounds.

Edges live in tables of the shared folder; every round joins and aggregates, and
none collects edges or components.  A node of very many neighbours never becomes
one task's list: its minimum is a partial aggregate, joined back to its edges.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Table, release


#: Rounds on at most so many edges run in one task (a few MB): dealing them out would cost more than the work.
FEW = 250_000


def rooted(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """The least connected position of each position, by repeated minima."""
    root = np.arange(n)
    while len(a):
        low = np.minimum(root[a], root[b])
        before = root.copy()
        np.minimum.at(root, a, low)
        np.minimum.at(root, b, low)
        root = root[root]
        if (root == before).all():
            break
    return root


def _star(edges: DataFrame, large: bool, few: bool) -> Table:
    """Both stars: point a node's neighbours (the larger ones, or all smaller ones and itself) at the least of them.

    ``few`` edges stay in one task, which needs no exchange.  Otherwise the minima are
    written first: a join of two plain exchanges is one whose hot keys Spark can split.
    """
    a, b = F.col("a"), F.col("b")
    if large:
        both = edges.select(F.explode(F.array(F.struct(a.alias("u"), b.alias("v")), F.struct(b.alias("u"), a.alias("v")))).alias("e")).select("e.u", "e.v")
    else:
        both = edges.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v"))
    both = both.coalesce(1) if few else both
    least = both.groupBy("u").agg(F.min("v").alias("m")).withColumn("m", F.least("u", "m"))
    written = None if few else Table(least)
    least = least if few else written.df
    out = both.join(least, "u")
    if large:
        out = out.filter("v > u").select(F.col("v").alias("a"), F.col("m").alias("b"))
    else:  # a node's own edge comes with the row of its least neighbour
        to_least = F.struct(F.col("u").alias("a"), F.col("m").alias("b"))
        moved = F.struct(F.col("v").alias("a"), F.col("m").alias("b"))
        out = out.select(F.explode(F.when(F.col("v") == F.col("m"), F.array(to_least)).otherwise(F.array(moved))).alias("e")).select("e.a", "e.b")
    out = Table(out.filter("a <> b").distinct())
    if written:
        written.drop()
    return out


def components(edges: DataFrame, few: int = FEW) -> DataFrame:
    """(node, component) for all nodes of ``edges`` (a, b longs); component: the least node reachable."""
    now = Table(edges.select("a", "b").filter("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct())
    sign, size = None, now.df.count()
    while size:
        # Stable when neither star changes the edges; two independent sums tell edge sets apart.
        after = _star(now.df, True, size <= few)
        now.drop()
        now = _star(after.df, False, size <= few)
        after.drop()
        if size > few:
            release(now.spark)
        row = now.df.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")), F.sum(F.hash("b", "a").cast("long"))).first()
        if tuple(row) == sign:
            break
        sign, size = tuple(row), row[0]
    stars = now.df
    return stars.select(F.col("a").alias("node"), F.col("b").alias("component")).unionByName(stars.select(F.col("b").alias("node"), F.col("b").alias("component")).distinct())
