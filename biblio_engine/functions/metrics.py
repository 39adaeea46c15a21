"""Similarity measures for pairs of entities, all in a declared range, higher is more alike.

``pairs`` is (x, y); token tables are (id, token[, w or tf]).  Pairs without any
shared token get 0 and are kept.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


def _shared(pairs: DataFrame, left: DataFrame, right: DataFrame, value: Column) -> DataFrame:
    """(x, y, s): a sum over shared tokens of the pairs only."""
    a = left.select(F.col("id").alias("x"), "token", *[F.col(c).alias(f"{c}1") for c in left.columns if c not in ("id", "token")])
    b = right.select(F.col("id").alias("y"), "token", *[F.col(c).alias(f"{c}2") for c in right.columns if c not in ("id", "token")])
    return pairs.join(a, "x").join(b, ["y", "token"]).groupBy("x", "y").agg(F.sum(value).alias("s"))


def _scored(pairs: DataFrame, score: DataFrame) -> DataFrame:
    return pairs.join(score, ["x", "y"], "left").select("x", "y", F.coalesce("score", F.lit(0.0)).alias("score"))


def jaccard(pairs: DataFrame, left: DataFrame, right: DataFrame | None = None, kind: str = "jaccard") -> DataFrame:
    """Share of common tokens: of all ('jaccard'), of the mean ('dice'), of the smaller ('overlap'), of x's ('containment')."""
    left = left.select("id", "token").distinct()
    right = left if right is None else right.select("id", "token").distinct()
    s = _shared(pairs, left, right, F.lit(1))
    na = left.groupBy(F.col("id").alias("x")).agg(F.count("*").alias("nx"))
    nb = right.groupBy(F.col("id").alias("y")).agg(F.count("*").alias("ny"))
    base = {"jaccard": F.col("nx") + F.col("ny") - F.col("s"), "dice": (F.col("nx") + F.col("ny")) / 2, "overlap": F.least("nx", "ny"), "containment": F.col("nx")}[kind]
    return _scored(pairs, s.join(na, "x").join(nb, "y").select("x", "y", (F.col("s") / base).alias("score")))


def tfidf(pairs: DataFrame, left: DataFrame, right: DataFrame | None = None) -> DataFrame:
    """Dot product of weight vectors (id, token, w)."""
    s = _shared(pairs, left, left if right is None else right, F.col("w1") * F.col("w2"))
    return _scored(pairs, s.withColumnRenamed("s", "score"))


def cosine(pairs: DataFrame, left: DataFrame, right: DataFrame | None = None, weight: str = "count") -> DataFrame:
    """Cosine of count or binary vectors (id, token, tf); for other weights give unit vectors to ``tfidf``."""
    value = F.lit(1.0) if weight == "binary" else F.col("tf").cast("double")
    unit = lambda t: t.select("id", "token", value.alias("w"))
    a = unit(left)
    b = a if right is None else unit(right)
    s = _shared(pairs, a, b, F.col("w1") * F.col("w2"))
    norm = lambda t, k: t.groupBy(F.col("id").alias(k)).agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias(f"n{k}"))
    return _scored(pairs, s.join(norm(a, "x"), "x").join(norm(b, "y"), "y").select("x", "y", (F.col("s") / F.col("nx") / F.col("ny")).alias("score")))


def vector_cosine(a: Column, b: Column) -> Column:
    """Cosine of two array columns."""
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q), F.lit(0.0), lambda s, v: s + v)
    return dot(a, b) / F.sqrt(dot(a, a)) / F.sqrt(dot(b, b))


def as_strings(tokens: DataFrame) -> DataFrame:
    """(id, s): an entity's tokens in order, joined by blanks."""
    return tokens.groupBy("id").agg(F.array_join(F.array_sort(F.collect_set("token")), " ").alias("s"))


def jaro_of(a: str, b: str, form: str = "standard") -> float:
    """Jaro similarity; 'printed' halves the whole third term instead of the number of transposed characters."""
    if not a or not b:
        return 0.0
    window = max(max(len(a), len(b)) // 2 - 1, 0)
    places: dict[str, list[int]] = {}
    for j, c in enumerate(b):
        places.setdefault(c, []).append(j)
    begin = dict.fromkeys(places, 0)
    free = [True] * len(b)
    got: list[str] = []
    for i, c in enumerate(a):
        own = places.get(c)
        if own is None:
            continue
        k = begin[c]
        while k < len(own) and own[k] < i - window:  # out of reach for all later characters too
            k += 1
        begin[c] = k
        while k < len(own) and own[k] <= i + window:
            if free[own[k]]:
                free[own[k]] = False
                got.append(c)
                break
            k += 1
    m = len(got)
    if not m:
        return 0.0
    other = [c for c, f in zip(b, free, strict=True) if not f]
    moved = sum(x != y for x, y in zip(got, other, strict=True))
    third = (m - moved) / (2 * m) if form == "printed" else (m - moved // 2) / m
    return (m / len(a) + m / len(b) + third) / 3


def boosted(jaro: Column, a: Column, b: Column, form: str = "standard") -> Column:
    """Jaro-Winkler: the common prefix, up to 4 (or, as printed, at least 4) characters, lifts Jaro towards 1."""
    size = F.least(F.length(a), F.length(b)).cast("int")
    same = F.filter(F.sequence(F.lit(0), size), lambda n: F.substring(a, F.lit(1), n) == F.substring(b, F.lit(1), n))
    prefix = F.coalesce(F.array_max(same), F.lit(0))
    return jaro + (F.greatest(prefix, F.lit(4)) if form == "printed" else F.least(prefix, F.lit(4))) / 10 * (1 - jaro)


def _codes(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Code points of strings as rows of a matrix, and their lengths."""
    n = np.array([len(t) for t in texts], np.int64)
    out = np.zeros((len(texts), int(n.max(initial=0))), np.uint32)
    flat = np.frombuffer("".join(texts).encode("utf-32-le", "surrogatepass"), np.uint32)
    out[np.repeat(np.arange(len(texts)), n), np.arange(len(flat)) - np.repeat(np.cumsum(n) - n, n)] = flat
    return out, n


def _low_bits(n: np.ndarray) -> np.ndarray:
    """Words of 64 bits whose lowest n are set."""
    n = np.clip(n, 0, 64).astype(np.uint64)
    return np.where(n == 64, ~np.uint64(0), (np.uint64(1) << np.minimum(n, np.uint64(63))) - np.uint64(1))


def jaro_many(a: list[str], b: list[str], form: str = "standard") -> np.ndarray:
    """Jaro of many pairs of strings of at most 64 characters: a word of bits for the places taken, a step for each character of ``a``."""
    x, nx = _codes(a)
    y, ny = _codes(b)
    window = np.maximum(np.maximum(nx, ny) // 2 - 1, 0)
    used, got = np.zeros(len(a), np.uint64), np.zeros(len(a), np.uint64)
    wide = np.zeros((len(a), 64), bool)
    for i in range(x.shape[1]):
        wide[:, : y.shape[1]] = y == x[:, i : i + 1]
        same = np.packbits(wide, axis=1, bitorder="little").view(np.uint64)[:, 0]
        lo = np.maximum(i - window, 0)
        reach = _low_bits(np.minimum(i + window + 1, ny)) & ~_low_bits(lo)
        free = np.where(i < nx, same & reach & ~used, np.uint64(0))
        first = free & (~free + np.uint64(1))
        used |= first
        got |= (first > 0).astype(np.uint64) << np.uint64(i)
    m = np.bitwise_count(used).astype(np.int64)
    moved, row = np.zeros(len(a), np.int64), np.arange(len(a))
    for _ in range(int(m.max(initial=0))):
        p, q = (v & (~v + np.uint64(1)) for v in (got, used))
        i, j = (np.bitwise_count(np.where(v > 0, v - np.uint64(1), np.uint64(0))) for v in (p, q))
        moved += (p > 0) & (x[row, i] != y[row, j])
        got, used = got & ~p, used & ~q
    some = np.maximum(m, 1)
    third = (m - moved) / (2 * some) if form == "printed" else (m - moved // 2) / some
    return np.where(m > 0, (m / np.maximum(nx, 1) + m / np.maximum(ny, 1) + third) / 3, 0.0)


def jaro_all(a: pd.Series, b: pd.Series, form: str = "standard") -> pd.Series:
    """Jaro of a batch of pairs: short ones together, long ones one by one; a null string has no similarity."""
    a, b = a.fillna("").to_numpy(object), b.fillna("").to_numpy(object)
    out = np.zeros(len(a))
    short = np.array([len(x) <= 64 and len(y) <= 64 for x, y in zip(a, b, strict=True)], bool)
    for i in range(0, len(some := np.flatnonzero(short)), 4096):
        at = some[i : i + 4096]
        out[at] = jaro_many(list(a[at]), list(b[at]), form)
    for i in np.flatnonzero(~short):
        out[i] = jaro_of(a[i], b[i], form)
    return pd.Series(out)


@F.pandas_udf(T.DoubleType())
def jaro_udf(a: pd.Series, b: pd.Series) -> pd.Series:
    return jaro_all(a, b)


@F.pandas_udf(T.DoubleType())
def jaro_printed_udf(a: pd.Series, b: pd.Series) -> pd.Series:
    return jaro_all(a, b, "printed")


def jaro_expr(a: Column, b: Column) -> Column:
    """Jaro for short strings without leaving the JVM: a fold over the characters of ``a``."""
    la, lb = F.length(a), F.length(b)
    window = F.greatest(F.floor(F.greatest(la, lb) / 2) - 1, F.lit(0)).cast("int")
    start = F.struct(F.array().cast("array<string>").alias("got"), F.array().cast("array<int>").alias("at"))

    def step(s: Column, i: Column) -> Column:
        lo, hi = F.greatest(i - window, F.lit(1)), F.least(i + window, lb)
        reach = F.when(lo <= hi, F.sequence(lo, hi)).otherwise(F.array().cast("array<int>"))
        c = F.substring(a, i, F.lit(1))
        j = F.array_min(F.filter(reach, lambda p: (F.substring(b, p, F.lit(1)) == c) & ~F.array_contains(s["at"], p)))
        return F.when(j.isNull(), s).otherwise(F.struct(F.array_append(s["got"], c).alias("got"), F.array_append(s["at"], j).alias("at")))

    end = F.aggregate(F.sequence(F.lit(1), la), start, step)
    other = F.transform(F.array_sort(end["at"]), lambda p: F.substring(b, p, F.lit(1)))
    m = F.size(end["got"])
    moved = F.size(F.filter(F.zip_with(end["got"], other, lambda x, y: x != y), lambda z: z))
    value = (m / la + m / lb + (m - F.floor(moved / 2)) / m) / 3
    return F.when((la == 0) | (lb == 0), 0.0).when(m == 0, 0.0).otherwise(value)


def string_measure(pairs: DataFrame, left: DataFrame, right: DataFrame | None, metric: str) -> DataFrame:
    """Edit-type measures of strings (id, s): jaro, jaro_winkler, levenshtein.  Pairs come distinct from blocks."""
    a = left.select(F.col("id").alias("x"), F.col("s").alias("sx"))
    b = (left if right is None else right).select(F.col("id").alias("y"), F.col("s").alias("sy"))
    both = pairs.join(a, "x").join(b, "y")
    longest = F.greatest(F.length("sx"), F.length("sy"), F.lit(1))
    jaro = jaro_udf("sx", "sy")
    score = {"jaro": jaro, "jaro_winkler": boosted(F.col("j"), F.col("sx"), F.col("sy")), "levenshtein": 1 - F.levenshtein("sx", "sy") / longest}[metric]
    both = both.withColumn("j", jaro) if metric == "jaro_winkler" else both
    return _scored(pairs, both.select("x", "y", score.alias("score")))


def blend(parts: list[tuple[DataFrame, float]]) -> DataFrame:
    """Weighted sum of scores (x, y, score); a missing score counts as 0."""
    out = None
    for df, weight in parts:
        one = df.select("x", "y", (F.col("score") * weight).alias("score"))
        out = one if out is None else out.unionByName(one)
    return out.groupBy("x", "y").agg(F.sum("score").alias("score"))


def as_distance(scores: DataFrame) -> DataFrame:
    return scores.withColumn("score", 1 - F.col("score"))
