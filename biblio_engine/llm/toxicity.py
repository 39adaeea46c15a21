"""Toxicity: a convolutional text classifier on hashed words, fitted in numpy.

Words are hashed into an embedding table, each as a whole and by its first bytes
(so that inflected and compound forms share weights), convolved by filters of
widths 1 to 3 and max-pooled over overlapping chunks that cover the whole text.  A fifth of the training rows, by hash, is
set aside: all of them are scored over the cluster, and the counts of their scores
calibrate one decision threshold a language; the score itself sees the text only.

Fitting, in one task, uses a bounded sample of the others: at most about ``most`` labelled
rows of each label, each of at most ``max_chars`` characters; the two labels are weighed back
to their shares among all training rows by shifting the output's bias, so that the
score does not depend on how much was sampled.  Scoring reads every text whole.

Defined results: null and empty texts get the score of a text without words;
repeated rows are scored each; without any labelled row of both kinds every score
is 0.5 and nothing is rejected; extra columns are kept by ``reject``.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import load
from .convnet import ConvNet
from .labelled import aside, fitted, held_out, training_rows, training_texts
from .textnp import pieces, small_batches, table, words

VOCAB = 1 << 15
PREFIXES = (5, 7)
HALF = 32
CODES = table("letters")
#: Steps a unit of log odds in which scores are counted for calibration.
STEPS = 50


@dataclass
class Model:
    net: ConvNet | None
    thresholds: dict[str, float]  #: by language; "" is for all others

    def score(self, texts: pa.Array) -> np.ndarray:
        out = np.full(len(texts), 0.5)
        if self.net is not None:
            for a, b, data, offsets in pieces(texts):
                h, at = words(data, offsets, CODES, PREFIXES)
                out[a:b] = self.net.score(word_ids(h), at)
        return out


def word_ids(h: np.ndarray) -> np.ndarray:
    return (h % np.uint64(VOCAB - 1)).astype(np.int32) + 1


def calibrate(counts: list[tuple[str | None, int, int, int]]) -> dict[str, float]:
    """The threshold of best F1 for every language with enough rows of both labels, and over all.

    ``counts``: language, label, step of the log odds, rows.
    """

    def best(rows: list[tuple[int, int, int]]) -> float:
        y, step, n = np.array(rows, np.int64).T
        steps, at = np.unique(-step, return_inverse=True)
        every, hits = np.bincount(at, n), np.bincount(at, n * y)
        f1 = 2 * np.cumsum(hits) / (np.cumsum(every) + hits.sum())
        top = np.flatnonzero(f1 >= f1.max() - 1e-12)
        low = -steps[top[len(top) // 2]] / STEPS  # the lower edge of the last step that is rejected
        return float(1 / (1 + np.exp(-low)))

    def of(rows: list[tuple[int, int, int]], label: int) -> int:
        return sum(n for y, _, n in rows if y == label)

    by = {"": [(y, step, n) for _, y, step, n in counts]}
    out = {"": best(by[""]) if min(of(by[""], 0), of(by[""], 1)) else 0.5}
    for lang, y, step, n in counts:
        if lang:
            by.setdefault(lang, []).append((y, step, n))
    return out | {x: best(rows) for x, rows in by.items() if x and min(of(rows, 0), of(rows, 1)) >= 20}


def score_counts(docs: DataFrame, known: DataFrame, model: Model) -> list[tuple[str | None, int, int, int]]:
    """How many rows set aside have each language, label and step of the score: bounded by the steps, whatever the rows."""
    lang = F.col("lang") if "lang" in docs.columns else F.lit(None).cast("string")
    # Texts are filtered by id before the join: only those set aside are moved.
    texts = docs.select("doc_id", lang.alias("lang"), "text").filter(aside() & ~held_out(5, 0))
    rows = texts.join(known.filter(aside()), "doc_id").select("lang", F.col("label").cast("int").alias("label"), "text")
    s = F.greatest(F.least("score", F.lit(1 - 1e-9)), F.lit(1e-9))
    step = F.floor(F.log(s / (1 - s)) * STEPS).alias("step")
    return [tuple(r) for r in scored(rows, model, ("lang", "label")).groupBy("lang", "label", step).count().collect()]


def fit(docs: DataFrame, labels: DataFrame, most: int = 1500, max_chars: int = 30_000, epochs: int = 5, limits: bool = True) -> Model:
    """The network and, with ``limits``, the decision thresholds."""
    def solve(got: pa.Table) -> tuple[ConvNet, float] | None:
        y = got["label"].to_numpy().astype(np.float32)
        if y.min() == y.max():
            return None
        texts = []
        for _, _, data, offsets in pieces(got["text"].combine_chunks()):
            h, at = words(data, offsets, CODES, PREFIXES)
            ids = word_ids(h)
            texts += [ids[i:j] for i, j in zip(at[:-1], at[1:], strict=True)]
        return ConvNet(VOCAB, half=HALF).fit(texts, y, epochs), float(y.mean())

    small_batches(docs.sparkSession)
    if (found := fitted(training_texts(docs, labels, "toxic", most, max_chars, aside()), solve)) is None:
        return Model(None, {"": 0.5})
    net, mine = found
    known = training_rows(labels, "toxic")
    share = known.agg(F.avg(F.col("label").cast("double"))).first()[0]
    net.weights["bias"] += np.float32(np.log(share / (1 - share)) - np.log(mine / (1 - mine)))
    model = Model(net, {"": 0.5})
    if limits:
        model.thresholds = calibrate(score_counts(docs, known, model))
    return model


def scored(docs: DataFrame, model, keep: tuple[str, ...]) -> DataFrame:
    """The kept columns and ``score`` of every whole text."""
    small_batches(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            s = model.score(batch.column(batch.num_columns - 1))
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(s, pa.float64())], [*batch.schema.names[:-1], "score"])

    slim = docs.select(*keep, F.col("text").alias("_text"))
    return slim.mapInArrow(run, slim.drop("_text").withColumn("score", F.lit(0.0)).schema)


def reject(docs: DataFrame, model: Model) -> DataFrame:
    """The documents whose score stays below the threshold of their language, all columns kept."""
    small_batches(docs.sparkSession)
    at, lang_at = docs.columns.index("text"), docs.columns.index("lang") if "lang" in docs.columns else None

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            s = model.score(batch.column(at))
            langs = batch.column(lang_at).to_pylist() if lang_at is not None else [None] * len(s)
            limit = np.array([model.thresholds.get(x or "", model.thresholds[""]) for x in langs])
            yield batch.filter(pa.array((s < limit) | (model.net is None)))

    return docs.mapInArrow(run, docs.schema)


def query(spark, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    model = fit(docs, load(spark, sf_dir, "labels"), limits=False)
    out = scored(docs.withColumn("held_out", held_out(5, 0)), model, ("doc_id", "held_out"))
    return out.withColumn("predicted", (F.col("score") >= 0.5).cast("int"))
