"""Approximate TF-IDF text join by weighted sampling, its exact counterpart and its planner.

Vectors are long tables (id, token, w).  The searched side is ``right`` (id), the
queries are ``left`` (query).  Every join is an equi-join on the token, so nothing
depends on how many pairs of ids exist.
"""

from __future__ import annotations

from zlib import crc32

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.text import uniform
from . import tiles
from .stored import write

S, THETA = 64, 0.1


def renamed(df: DataFrame, key: str, to: str) -> DataFrame:
    return df.withColumnRenamed(key, to)


def exact(left: DataFrame, right: DataFrame, theta: float = THETA) -> DataFrame:
    """(query, id, score): all pairs of dot product >= theta."""
    pairs = left.select("query", "token", F.col("w").alias("wq")).join(right.select("id", "token", "w"), "token")
    return pairs.groupBy("query", "id").agg(F.sum(F.col("wq") * F.col("w")).alias("score")).filter(F.round("score", 9) >= theta)


def token_mass(right: DataFrame) -> DataFrame:
    """(token, mass): total weight of a token on the searched side."""
    return right.groupBy("token").agg(F.sum("w").alias("mass"))


def sample_once(right: DataFrame, mass: DataFrame, s: int = S, seed: str = "42", rounding: str = "hash") -> DataFrame:
    """(id, token, c): one scan gives every weight an integer number of draws of mean s * w / mass.

    rounding 'hash': a hashed uniform decides on the fraction (repeatable anywhere),
    'bernoulli': Spark's own seeded hash, cheaper than md5, 'floor': none (biased low).
    """
    share = F.round(F.lit(float(s)) * F.col("w") / F.col("mass"), 9)
    u = {"hash": uniform(F.lit(seed), F.col("id").cast("string"), "token"), "floor": F.lit(0.0)}.get(rounding)
    if u is None:  # of the entry itself and not of its place, so that any layout of the rows draws the same
        u = F.pmod(F.xxhash64(F.lit(crc32(seed.encode())), "id", "token"), F.lit(1 << 53)) / float(1 << 53)
    return right.join(mass, "token").select("id", "token", F.floor(share + u).alias("c")).filter("c > 0")


def estimate(left: DataFrame, sample: DataFrame, mass: DataFrame, s: int = S, theta: float = THETA) -> DataFrame:
    """(query, id, est): sampled pairs whose estimated similarity reaches theta."""
    probe = left.select("query", "token", "w").join(mass, "token").withColumn("weight", F.col("w") * F.col("mass") / float(s))
    pairs = probe.select("query", "token", "weight").join(sample, "token")
    out = pairs.groupBy("query", "id").agg(F.sum(F.col("weight") * F.col("c")).alias("est"))
    return out.filter(F.round("est", 9) >= theta)


def estimate_of(pairs: DataFrame, left: DataFrame, sample: DataFrame, mass: DataFrame, s: int = S, theta: float = THETA) -> DataFrame:
    """(query, id): those of the given pairs whose estimated similarity reaches theta."""
    probe = left.select("query", "token", "w").join(mass, "token").select("query", "token", (F.col("w") * F.col("mass") / float(s)).alias("weight"))
    out = pairs.select("query", "id").join(probe, "query").join(sample, ["id", "token"]).groupBy("query", "id").agg(F.sum(F.col("weight") * F.col("c")).alias("est"))
    return out.filter(F.round("est", 9) >= theta).select("query", "id")


def sample_index(right: DataFrame, s: int = S, seed: str = "42", rounding: str = "hash") -> tuple[DataFrame, DataFrame]:
    """(mass, sample) of the searched side: what queries are answered from; written, it serves many of them."""
    mass = token_mass(right)
    return mass, sample_once(right, mass, s, seed, rounding)


def candidates(left: DataFrame, right: DataFrame, s: int = S, theta: float = THETA, seed: str = "42", rounding: str = "hash", index: tuple[DataFrame, DataFrame] | None = None) -> DataFrame:
    mass, sample = sample_index(right, s, seed, rounding) if index is None else index
    return estimate(left, sample, mass, s, theta)


def total_mass(left: DataFrame, mass: DataFrame) -> DataFrame:
    """(query, tv): the sum of similarities to all ids, without making the pairs."""
    return left.join(mass, "token").groupBy("query").agg(F.sum(F.col("w") * F.col("mass")).alias("tv"))


def verify(pairs: DataFrame, left: DataFrame, right: DataFrame) -> DataFrame:
    """(query, id, score): the exact dot product of given pairs only."""
    wide = pairs.select("query", "id").join(left.select("query", "token", F.col("w").alias("wq")), "query")
    return wide.join(right.select("id", "token", "w"), ["id", "token"]).groupBy("query", "id").agg(F.sum(F.col("wq") * F.col("w")).alias("score"))


def prefixes(vectors: DataFrame, theta: float) -> DataFrame:
    """(id, token, upto): of each unit vector (id, token, w) the rarest tokens, without those whose weights together stay below theta.

    Two vectors of dot product theta share a token of both prefixes: were their rarest common
    token beyond one's prefix, all of them were, and those weigh less than theta there.
    ``upto`` is the squared weight of a token and all commoner ones.
    """
    df = vectors.groupBy("token").agg(F.count("*").alias("df"))
    common_first = Window.partitionBy("id").orderBy(F.desc("df"), "token").rowsBetween(Window.unboundedPreceding, 0)
    upto = F.sum(F.col("w") * F.col("w")).over(common_first)
    return vectors.join(df, "token").withColumn("upto", upto).filter(F.round("upto", 9) >= theta * theta - 1e-9).select("id", "token", "upto")


def self_join(vectors: DataFrame, theta: float) -> DataFrame:
    """(query, id, score), query < id: all pairs of vectors of dot product >= theta.

    Pairs are made and looked up in tiles of two blocks of vectors (``tiles``): what a pair
    of common words would write stays inside a task, and only pairs that qualify leave it.
    """
    return tiles.pairs(vectors, theta).filter(F.round("score", 9) >= theta)


#: What a bound may miss by rounding; tags whose norms are told apart.
SLACK, TAGS = 1e-8, 8


def fitting(left: DataFrame, right: DataFrame, low: DataFrame | float) -> DataFrame:
    """(query, id, score): all pairs of dot product >= low, a number or one of each query (query, low); without one, all above 0.

    A query's commonest tokens are left out of the join while all that they can add stays below
    ``low``; pairs whose other tokens leave too much to them are dropped before theirs are looked
    up.  What tokens of one tag ('tag:token') add stays below the product of norms of both sides' parts.
    """
    tag = F.when(F.col("token").contains(":"), F.substring_index("token", ":", 1)).otherwise("")
    sizes = right.groupBy("id", tag.alias("tag")).agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("n")).groupBy("tag").agg(F.max("n").alias("n"))
    norms = {r.tag: r.n for r in sizes.limit(TAGS + 1).collect()}
    stats = right.groupBy("token").agg(F.count("*").alias("df"), F.max("w").alias("top"))
    rows = left.join(stats, "token")
    rows = rows.join(low, "query", "left").fillna(0.0, ["low"]) if isinstance(low, DataFrame) else rows.withColumn("low", F.lit(float(low)))
    common_first = Window.partitionBy("query").orderBy(F.desc("df"), "token").rowsBetween(Window.unboundedPreceding, 0)
    of = lambda value, t: F.sum(F.when(tag == t, value).otherwise(0.0)).over(common_first)
    if len(norms) > TAGS:
        parts = [F.sum(F.col("w") * F.col("top")).over(common_first)]
    else:
        parts = [F.least(of(F.col("w") * F.col("top"), t), F.sqrt(of(F.col("w") * F.col("w"), t)) * n) for t, n in sorted(norms.items())]
    rows = rows.withColumn("upto", sum(parts, F.lit(0.0)))
    rows = write(rows.withColumn("skipped", F.col("upto") < F.col("low") - SLACK).select("query", "token", "w", "low", "upto", "skipped"))
    need = rows.groupBy("query").agg((F.max("low") - F.coalesce(F.max(F.when(F.col("skipped"), F.col("upto"))), F.lit(0.0)) - SLACK).alias("need"))
    met = rows.filter("not skipped").select("query", "token", F.col("w").alias("wq")).join(right.select("id", "token", "w"), "token")
    met = met.select("query", "id", (F.col("wq") * F.col("w")).alias("part"))
    met = met.repartition("query").groupBy("query", "id").agg(F.sum("part").alias("score"))  # dealt out as ``need`` is: one exchange
    open_ = write(met.join(need, "query").filter(F.col("score") >= F.col("need")).select("query", "id", "score"))
    rest = verify(open_, rows.filter("skipped").select("query", "token", "w"), right)
    out = open_.unionByName(rest).groupBy("query", "id").agg(F.sum("score").alias("score"))
    if not isinstance(low, DataFrame):
        return out.filter(F.round("score", 9) >= low)
    return out.join(low, "query", "left").filter(F.col("low").isNull() | (F.col("score") >= F.col("low") - SLACK)).select("query", "id", "score")


def rarest(left: DataFrame, right: DataFrame) -> DataFrame:
    """(query, id): every query with what holds its rarest token."""
    df = right.groupBy("token").agg(F.count("*").alias("df"))
    first = left.join(df, "token").groupBy("query").agg(F.min(F.struct("df", "token")).alias("m")).select("query", F.col("m.token").alias("token"))
    return first.join(right.select("id", "token"), "token").select("query", "id")


def highest(scores: DataFrame) -> DataFrame:
    """(query, low): the best score of each query."""
    return scores.groupBy("query").agg(F.max("score").alias("low"))


BINS = 256
#: Slices of a part's items that are summed apart, so that a token of very many ids is no task's window.
SLICES = 1024


def _bands(rows: DataFrame, part: str, weight: str) -> DataFrame:
    """Half-open ranges [lo, hi) of a running share inside each part, and the bins that they touch.

    Items are ordered by slice (a hash), then by themselves; running sums start from the
    totals of the slices before, which are at most SLICES rows a part.
    """
    rows = rows.withColumn("slice", F.floor(uniform(F.lit("slice"), F.col("item").cast("string")) * SLICES))
    sums = rows.groupBy(part, "slice").agg(F.sum(weight).alias("own"))
    by = Window.partitionBy(part)
    before = by.orderBy("slice").rowsBetween(Window.unboundedPreceding, -1)
    sums = sums.withColumn("from", F.coalesce(F.sum("own").over(before), F.lit(0.0))).withColumn("total", F.sum("own").over(by)).drop("own")
    upto = Window.partitionBy(part, "slice").orderBy("item").rowsBetween(Window.unboundedPreceding, 0)
    running = F.col("from") + F.sum(weight).over(upto)
    out = rows.join(sums, [part, "slice"]).withColumn("hi", F.round(running / F.col("total"), 12))
    out = out.withColumn("lo", F.round((running - F.col(weight)) / F.col("total"), 12)).drop("slice", "from", "total")
    return out.withColumn("bin", F.explode(F.sequence(F.floor(F.col("lo") * BINS), F.least(F.floor(F.col("hi") * BINS), F.lit(BINS - 1)))))


def _landed(draws: DataFrame, bands: DataFrame, part: str, u: Column) -> DataFrame:
    """Draws joined with the range they fall into: an equi-join on bins, never a raw range join."""
    d = draws.withColumn("u", u).withColumn("bin", F.floor(F.col("u") * BINS))
    return d.join(bands.select(part, "item", "lo", "hi", "bin"), [part, "bin"]).filter("u >= lo and u < hi").drop("bin", "u", "lo", "hi")


def sample_per_query(left: DataFrame, right: DataFrame, s: int = S, theta: float = THETA, seed: str = "42") -> DataFrame:
    """(query, id, est) by s independent draws for each query: first a token, then an id, each by weight."""
    mass = token_mass(right)
    probe = left.join(mass, "token").select("query", F.col("token").alias("item"), (F.col("w") * F.col("mass")).alias("m"))
    draws = probe.select("query").distinct().withColumn("r", F.explode(F.sequence(F.lit(1), F.lit(s))))
    key = F.col("query").cast("string")
    first = _landed(draws, _bands(probe, "query", "m"), "query", uniform(F.lit(f"{seed}a"), key, F.col("r").cast("string")))
    second = first.withColumnRenamed("item", "token")
    ids = right.select("token", F.col("id").alias("item"), "w")
    hit = _landed(second, _bands(ids, "token", "w"), "token", uniform(F.lit(f"{seed}b"), key, F.col("r").cast("string")))
    tv = probe.groupBy("query").agg(F.sum("m").alias("tv"))
    out = hit.groupBy("query", F.col("item").alias("id")).agg(F.count("*").alias("n")).join(tv, "query")
    return out.select("query", "id", (F.col("n") * F.col("tv") / s).alias("est")).filter(F.round("est", 9) >= theta)


def sample_both(left: DataFrame, right: DataFrame, s: int = S, theta: float = THETA, seed: str = "42") -> DataFrame:
    """(query, id, est): both sides are sampled; the mean of the two estimates, missing ones counting as 0."""
    forward = candidates(left, right, s, 0.0, seed).withColumnRenamed("est", "e1")
    back = candidates(right.select(F.col("id").alias("query"), "token", "w"), left.select(F.col("query").alias("id"), "token", "w"), s, 0.0, seed)
    back = back.select(F.col("id").alias("query"), F.col("query").alias("id"), F.col("est").alias("e2"))
    both = forward.join(back, ["query", "id"], "full_outer")
    est = (F.coalesce("e1", F.lit(0.0)) + F.coalesce("e2", F.lit(0.0))) / 2
    return both.select("query", "id", est.alias("est")).filter(F.round("est", 9) >= theta)


def plan_sample_size(left: DataFrame, mass: DataFrame, theta: float = THETA, eps: float = 0.5, delta: float = 0.05, mode: str = "chernoff") -> DataFrame:
    """(query, s): draws that keep a pair of similarity theta.

    'chernoff': with chance 1 - delta, for independent draws; 'additive': with an
    error of eps * theta at most for certain, for the one-scan sampler.
    """
    tv = total_mass(left, mass)
    need = F.lit(2.0) * F.log(F.lit(1 / delta)) * F.col("tv") / (eps**2 * theta) if mode == "chernoff" else F.col("tv") / (eps * theta)
    return tv.select("query", F.ceil(F.round(need, 6)).alias("s"))
