"""Language ID by nearest centroid.

A text is a TF-IDF vector of hashed byte n-grams (2 and 3 bytes, lower-cased ASCII,
everything but letters folded into one blank), normalised to unit length.  Each
language has several centroids, found by spherical k-means over its training
vectors; the language of the closest centroid by cosine wins.  A text further from
that centroid than almost all training texts of the language are from theirs is flagged
by distance.

The IDF comes from all training texts.  Centroids are found in one task a language from
a bounded sample: about ``most`` of its texts, each of at most ``max_chars`` characters
(of a language that has only longer ones, those).  Scoring reads every text whole.

Defined results: null texts and texts without a letter are ``und`` with score 0;
without training rows everything is ``und``; repeated rows are scored each.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import load
from .labelled import held_out
from .textnp import pieces, small_batches

BITS = 12
DIMS = 1 << BITS
UND = "und"


def _folded() -> np.ndarray:
    out = np.arange(256, dtype=np.uint32)
    out[65:91] = out[97:123]
    for b in range(128):
        if not chr(b).isalpha():
            out[b] = 32
    return out


FOLD = _folded()


def counts(data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """n-gram counts of the texts: a row each, DIMS columns."""
    n = len(offsets) - 1
    text = np.repeat(np.arange(n, dtype=np.int64), np.diff(offsets))
    b = FOLD[data]
    out = np.zeros(n * DIMS, np.float64)
    gram, shift = b.copy(), np.uint32(32 - BITS)
    for k in (1, 2):
        if len(b) <= k:
            break
        gram = gram[:-1] * np.uint32(257) + b[k:]
        inside = text[k:] == text[:-k]
        cell = text[k:] * DIMS + ((gram * np.uint32(2654435769)) >> shift)
        out += np.bincount(cell[inside], minlength=n * DIMS)
    return out.reshape(n, DIMS)


@dataclass
class Model:
    langs: list[str]  #: of each centroid
    centroids: np.ndarray
    idf: np.ndarray
    least: np.ndarray  #: of each centroid: the cosine below which a text is far from its language

    def vectors(self, texts: pa.Array) -> np.ndarray:
        return np.concatenate([self.weigh(counts(data, at)) for _, _, data, at in pieces(texts, 1 << 19)] or [np.zeros((0, DIMS), np.float32)])

    def weigh(self, c: np.ndarray) -> np.ndarray:
        v = (np.log1p(c) * self.idf).astype(np.float32)
        return v / np.maximum(np.linalg.norm(v, axis=1, keepdims=True), 1e-12)

    def closest(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        if not self.langs:
            return np.full(len(texts), -1), np.zeros(len(texts))
        best, score = [], []
        for _, _, data, at in pieces(texts, 1 << 19):
            cos = self.weigh(counts(data, at)) @ self.centroids.T
            best.append(cos.argmax(1))
            score.append(np.clip(cos.max(1), 0, 1).astype(np.float64))
        return (np.concatenate(best), np.concatenate(score)) if best else (np.zeros(0, int), np.zeros(0))


def k_means(v: np.ndarray, k: int, rounds: int = 8) -> np.ndarray:
    """Unit centroids of unit vectors by cosine; started far apart, so that nothing is random."""
    first = v.mean(0)
    start = [v[(v @ first).argmax()]]
    while len(start) < min(k, len(v)):
        start.append(v[(v @ np.array(start).T).max(1).argmin()])
    c = np.array(start)
    for _ in range(rounds):
        near = (v @ c.T).argmax(1)
        c = np.array([v[near == i].mean(0) if (near == i).any() else c[i] for i in range(len(c))])
        c /= np.maximum(np.linalg.norm(c, axis=1, keepdims=True), 1e-12)
    return c


def idf_of(texts: DataFrame) -> np.ndarray:
    """Inverse document frequencies over all texts: a row for each task and dimension, summed before the driver sees them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        df = np.zeros(DIMS + 1, np.int64)
        for batch in batches:
            for _, _, data, at in pieces(batch.column(0), 1 << 19):
                df[:DIMS] += (counts(data, at) > 0).sum(0)
            df[DIMS] += batch.num_rows
        some = np.flatnonzero(df)
        yield pa.RecordBatch.from_arrays([pa.array(some, pa.int32()), pa.array(df[some], pa.int64())], ["dim", "n"])

    out = np.zeros(DIMS + 1)
    for dim, n in texts.select("text").mapInArrow(run, "dim int, n long").groupBy("dim").agg(F.sum("n")).collect():  # DIMS + 1 rows at most
        out[dim] = n
    return (np.log((1 + out[DIMS]) / (1 + out[:DIMS])) + 0.05).astype(np.float32)


def fit(docs: DataFrame, most: int = 600, max_chars: int = 20_000, clusters: int = 3) -> Model:
    small_batches(docs.sparkSession)
    rows = docs.select("doc_id", "lang", "text").filter("lang is not null and text is not null").filter(~held_out(4, 2))
    rows = rows.withColumn("long", F.length("text") > max_chars)
    per = rows.groupBy("lang").agg(F.min("long").alias("only_long"), F.count(F.when(~F.col("long"), 1)).alias("short"), F.count("*").alias("n"))
    # A row for each language, of which the model holds ``clusters`` centroids in every task.
    u = F.pmod(F.xxhash64(F.lit("fit"), F.coalesce(F.col("doc_id"), F.xxhash64("text"))), F.lit(1 << 30)) / float(1 << 30)
    some = rows.join(F.broadcast(per), "lang").filter((F.col("long") == F.col("only_long")) & (u * F.when(F.col("only_long"), F.col("n")).otherwise(F.col("short")) < most))
    model = Model([], np.zeros((0, DIMS), np.float32), idf_of(rows), np.zeros(0))

    def solve(key, t):
        v = model.weigh(np.concatenate([counts(data, at).astype(np.float32) for _, _, data, at in pieces(t.sort_by([("doc_id", "ascending"), ("text", "ascending")])["text"].combine_chunks(), 1 << 19)]))
        c = k_means(v, clusters).astype(np.float32)
        least = float(np.quantile((v @ c.T).max(1), 0.005) * 0.8)
        return pa.table({"lang": pa.array([key[0].as_py()] * len(c), pa.string()), "nth": pa.array(np.arange(len(c)), pa.int32()), "centroid": pa.array([x.tobytes() for x in c], pa.binary()), "least": pa.array([least] * len(c))})

    found = some.select("doc_id", "lang", "text").groupBy("lang").applyInArrow(solve, "lang string, nth int, centroid binary, least double")
    found = sorted(found.collect(), key=lambda r: (r.lang, r.nth))
    if found:
        model.langs = [r.lang for r in found]
        model.centroids = np.stack([np.frombuffer(r.centroid, np.float32) for r in found])
        model.least = np.array([r.least for r in found])
    return model


def predict(docs: DataFrame, model: Model, keep: tuple[str, ...]) -> DataFrame:
    """The kept columns, lang_pred, score (cosine) and rejected (by distance)."""
    small_batches(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n = batch.num_columns
            best, score = model.closest(batch.column(n - 2))
            ok = batch.column(n - 1).to_numpy(zero_copy_only=False).astype(bool) & (best >= 0)
            names = pa.array([model.langs[i] if k else UND for i, k in zip(best, ok, strict=True)], pa.string())
            score = np.where(ok, score, 0.0)
            yield pa.RecordBatch.from_arrays([*batch.columns[:-2], names, pa.array(score), pa.array(~ok | (score < (model.least[best] if model.langs else 0.0)))], [*batch.schema.names[:-2], "lang_pred", "score", "rejected"])

    letter = F.coalesce(F.col("text").rlike(r"\p{L}"), F.lit(False))
    slim = docs.select(*keep, F.col("text").alias("_text"), letter.alias("_letter"))
    schema = slim.drop("_text", "_letter").withColumn("lang_pred", F.lit("")).withColumn("score", F.lit(0.0)).withColumn("rejected", F.lit(False)).schema
    return slim.mapInArrow(run, schema)


def query(spark, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    return predict(docs.withColumn("held_out", held_out(4, 2)), fit(docs), ("doc_id", "held_out"))
