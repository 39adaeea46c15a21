"""Accuracy and cost measures."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Bibliography
from .mixed import strip_owner

CUTS = tuple(i / 10 for i in range(1, 11))


def rank_curve(ranked: DataFrame, truth: DataFrame) -> DataFrame:
    """(cut, share): planted false works among the lowest cut of their own collection."""
    hits = ranked.join(truth.select("citation_id"), "citation_id")
    cols = [F.avg((F.col("pct_rank") <= round(c + 1e-9, 6)).cast("double")).alias(f"c{i}") for i, c in enumerate(CUTS)]
    wide = hits.agg(*cols)
    pairs = F.array(*[F.struct(F.lit(c).alias("cut"), F.round(f"c{i}", 6).alias("share")) for i, c in enumerate(CUTS)])
    return wide.select(F.explode(pairs).alias("p")).select("p.cut", "p.share").filter("share is not null")


def topk_accuracy(scores: DataFrame, truth: DataFrame, ks: tuple[int, ...] = (1, 5, 10)) -> DataFrame:
    """(k, matches, accuracy): names whose planted variant is among their k best; the base is all names."""
    from .split import top_k

    best = top_k(scores, max(ks)).select("x", "y", "rnk")
    hit = truth.join(best, (F.col("query") == F.col("x")) & (F.col("id") == F.col("y")), "left")
    cols = [F.sum(F.when(F.col("rnk") <= k, 1).otherwise(0)).alias(f"k{k}") for k in ks]
    wide = hit.agg(F.count("*").alias("n"), *cols)
    pairs = F.array(*[F.struct(F.lit(k).alias("k"), F.col(f"k{k}").alias("matches")) for k in ks])
    return wide.select("n", F.explode(pairs).alias("p")).select("p.k", "p.matches", F.round(F.col("p.matches") / F.col("n"), 6).alias("accuracy"))


def prf(found: DataFrame, truth: DataFrame, on: list[str]) -> DataFrame:
    """One row: found, true, right, precision, recall, f1."""
    f, t = found.select(*on).distinct(), truth.select(*on).distinct()
    both = f.withColumn("f", F.lit(1)).join(t.withColumn("t", F.lit(1)), on, "full_outer")
    out = both.agg(F.count("f").alias("n_found"), F.count("t").alias("n_true"), F.count(F.when(F.col("f").isNotNull() & F.col("t").isNotNull(), 1)).alias("n_right"))
    out = out.withColumn("precision", F.round(F.expr("try_divide(n_right, n_found)"), 6)).withColumn("recall", F.round(F.expr("try_divide(n_right, n_true)"), 6))
    return out.withColumn("f1", F.round(F.expr("try_divide(2.0D * n_right, n_found + n_true)"), 6))


def blocking(cands: DataFrame, exact: DataFrame, n_left: DataFrame, n_right: DataFrame) -> DataFrame:
    """One row: kept pairs, pairs of the exact join, shared ones, recall, reduction, mean block size."""
    c, e = cands.select("query", "id"), exact.select("query", "id")
    both = c.withColumn("c", F.lit(1)).join(e.withColumn("e", F.lit(1)), ["query", "id"], "full_outer")
    counts = both.agg(F.count("c").alias("kept"), F.count("e").alias("exact_pairs"), F.count(F.when(F.col("c").isNotNull() & F.col("e").isNotNull(), 1)).alias("shared"))
    sizes = n_left.agg(F.count("*").alias("n1")).join(F.broadcast(n_right.agg(F.count("*").alias("n2"))))
    out = counts.join(F.broadcast(sizes))
    return out.select("kept", "exact_pairs", "shared", F.round(F.col("shared") / F.col("exact_pairs"), 6).alias("recall"), F.round(1 - F.col("kept") / (F.col("n1") * F.col("n2")), 6).alias("reduction"), F.round(F.col("kept") / F.col("n1"), 6).alias("mean_block"))


def comparisons(n_left: DataFrame, n_right: DataFrame, cands: DataFrame) -> DataFrame:
    """(method, pairs): comparisons of the naive and of the sampled way."""
    sizes = n_left.agg(F.count("*").alias("a")).join(F.broadcast(n_right.agg(F.count("*").alias("b")))).join(F.broadcast(cands.agg(F.count("*").alias("c"))))
    naive, two = F.struct(F.lit("naive").alias("method"), (F.col("a") * F.col("b")).alias("pairs")), F.struct(F.lit("sampled").alias("method"), (F.col("a") + F.col("b") + F.col("c")).alias("pairs"))
    return sizes.select(F.explode(F.array(naive, two)).alias("p")).select("p.method", "p.pairs")


def profile(b: Bibliography) -> DataFrame:
    """One row: authors, works, and mean, median, deviation of coauthors and of coauthor name words of an author."""
    held = b.citations.select("citation_id", F.col("collection_id").alias("id"))
    co = strip_owner(b).join(held, "citation_id").select("id", "author_id").distinct()
    size = F.size(F.split("name", " ")).cast("long")
    per = co.join(b.authors, "author_id").groupBy("id").agg(F.count("*").alias("n"), F.sum(size).alias("t"))
    every = b.citations.select(F.col("collection_id").alias("id")).distinct().join(per, "id", "left").fillna(0, ["n", "t"])
    stats = every.agg(F.count("*").alias("n_authors"), *[f for c, k in (("n", "coauthors"), ("t", "tokens")) for f in (F.round(F.avg(c), 4).alias(f"{k}_avg"), F.round(F.expr(f"percentile({c}, 0.5)"), 4).alias(f"{k}_med"), F.round(F.stddev(c), 4).alias(f"{k}_std"))])
    return stats.join(F.broadcast(b.citations.agg(F.count("*").alias("n_works"))))


def overlap(b: Bibliography, truth: DataFrame) -> DataFrame:
    """One row: works an author times coauthors a work, and the share of split pairs with a common coauthor."""
    held = b.citations.select("citation_id", F.col("collection_id").alias("id"))
    co = strip_owner(b).join(held, "citation_id")
    sizes = held.groupBy("id").agg(F.count("*").alias("w")).join(co.groupBy("id").agg(F.count_distinct("author_id").alias("c")), "id", "left").fillna(0, ["c"])
    mean = sizes.agg(F.round(F.avg("w"), 4).alias("works"), F.round(F.avg("c"), 4).alias("coauthors"))
    own = co.select("id", "author_id").distinct()
    a, b2 = own.select(F.col("id").alias("query"), "author_id"), own
    common = truth.join(a, "query").join(b2, ["id", "author_id"]).select("query").distinct().agg(F.count("*").alias("hit"))
    share = common.join(F.broadcast(truth.agg(F.count("*").alias("n")))).select("hit", F.round(F.col("hit") / F.col("n"), 6).alias("share_common"))
    return mean.withColumn("expected", F.round(F.col("works") * F.col("coauthors"), 4)).join(F.broadcast(share))


def estimator_error(cands: DataFrame, exact: DataFrame) -> DataFrame:
    """One row: mean and largest error and mean signed error of estimates, over pairs of either side."""
    both = cands.join(exact, ["query", "id"], "full_outer").fillna(0.0, ["est", "score"])
    d = F.col("est") - F.col("score")
    return both.agg(F.count("*").alias("pairs"), F.round(F.avg(F.abs(d)), 6).alias("mean_abs"), F.round(F.max(F.abs(d)), 6).alias("max_abs"), F.round(F.avg(d), 6).alias("bias"))


def timed(df: DataFrame) -> float:
    """Seconds to make all rows, without writing them."""
    began = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began
