"""Bounded, repeatable samples of labelled rows for fitting classifiers."""

from __future__ import annotations

import pickle
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def held_out(parts: int, rest: int) -> Column:
    """Rows whose crc32 of the id as text leaves ``rest``; a null id is never held out."""
    return F.coalesce(F.crc32(F.col("doc_id").cast("string")) % parts == rest, F.lit(False))


def aside() -> Column:
    """A fifth of all ids, by a hash of its own: kept out of fitting, for calibration."""
    return F.coalesce(F.pmod(F.xxhash64(F.lit("aside"), "doc_id"), F.lit(5)) == 4, F.lit(False))


def training_rows(labels: DataFrame, label: str) -> DataFrame:
    """doc_id and label of every labelled row that is not held out, each id once."""
    rows = labels.select("doc_id", F.col(label).alias("label")).filter("doc_id is not null and label in (0, 1)")
    return rows.filter(~held_out(5, 0)).dropDuplicates(["doc_id"])


def sample_ids(rows: DataFrame, by: str, most: int, salt: str = "fit") -> DataFrame:
    """About ``most`` ids at most of every value of ``by``: those whose hash is below most / count.  No row is moved."""
    counts = rows.groupBy(by).agg(F.count("*").alias("_n"))
    u = F.pmod(F.xxhash64(F.lit(salt), "doc_id"), F.lit(1 << 30)) / float(1 << 30)
    return rows.join(counts, by).filter(u * F.col("_n") < most).drop("_n")


def training_texts(docs: DataFrame, labels: DataFrame, label: str, most: int, max_chars: int, spare: Column | None = None) -> DataFrame:
    """doc_id, text and label of at most about ``most`` training rows of each label but the ``spare`` ones, longest ``max_chars``."""
    rows = training_rows(labels, label)
    chosen = sample_ids(rows if spare is None else rows.filter(~spare), "label", most)
    texts = docs.select("doc_id", "text").filter(F.length("text") <= max_chars)
    # The ids are bounded by ``most`` for each of two labels: they are sent to the scan.
    return texts.join(F.broadcast(chosen), "doc_id").select("doc_id", "text", "label")


def fitted(sample: DataFrame, solve: Callable[[pa.Table], object]) -> object | None:
    """What ``solve`` makes of a bounded sample, ordered by all its columns, in one task: the driver gets the model alone.

    None for an empty sample.  A lost executor costs the task, which is begun anew.
    """
    order = [(c, "ascending") for c in sample.columns]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        got = [b for b in batches if b.num_rows]
        if got:
            model = pickle.dumps(solve(pa.Table.from_batches(got).sort_by(order)))
            yield pa.RecordBatch.from_arrays([pa.array([model], pa.binary())], ["model"])

    found = sample.repartition(1).mapInArrow(run, "model binary").collect()
    return pickle.loads(found[0][0]) if found else None
