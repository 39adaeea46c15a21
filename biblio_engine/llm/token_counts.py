"""Exact token counts: a histogram of encoded lengths with suffix sums.

Documents are aggregated by encoded length; running sums from either end then
answer totals, quantiles and truncated totals for every context limit without a
second look at the text.

Defined results: null and empty texts have length 0; repeated rows count each;
an empty table gives an empty histogram; special-token strings are ordinary text.
"""

from __future__ import annotations

import base64
import os
from collections.abc import Iterator, Sequence

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import cut, load, running_before

TOKENIZER = "/opt/tokenizers/byte_bpe_50k.tiktoken"
#: How the byte-level vocabulary cuts text before merging (a fixed format of that public tokenizer).
PATTERN = r"""'(?:[sdmt]|ll|ve|re)| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
LENGTHS_A_BUCKET = 256
_encoders: dict[int, object] = {}


def encoder(ranks: bytes, pattern: str = PATTERN):
    import tiktoken

    if (key := hash(ranks)) not in _encoders:
        pairs = (line.split() for line in ranks.splitlines() if line)
        _encoders[key] = tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks={base64.b64decode(a): int(b) for a, b in pairs}, special_tokens={})
    return _encoders[key]


def with_lengths(df: DataFrame, text: str = "text", keep: Sequence[str] = (), tokenizer: str = TOKENIZER) -> DataFrame:
    """The kept columns and ``n_tokens``.  The vocabulary file (under 1 MB) is read once, by the driver, and sent to the tasks."""
    if not os.path.isfile(tokenizer):
        raise FileNotFoundError(f"no vocabulary file at {tokenizer}: give its path on the driver as tokenizer=")
    with open(tokenizer, "rb") as f:
        ranks = f.read()

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(ranks)
        for batch in batches:
            lengths = [len(enc.encode_to_numpy(x)) if (x := t.as_py()) else 0 for t in batch.column(0)]
            yield pa.RecordBatch.from_arrays([*batch.columns[1:], pa.array(lengths, pa.int64())], [*batch.schema.names[1:], "n_tokens"])

    slim = df.select(F.col(text).alias("_text"), *keep)
    schema = slim.drop("_text").withColumn("n_tokens", F.lit(0).cast("long")).schema
    return slim.mapInArrow(count, schema)


def histogram(lengths: DataFrame) -> DataFrame:
    """One row a length: its documents and tokens, and what every context limit of that length keeps.

    docs_up_to, tokens_up_to: prefix sums, the row included; docs_over: suffix sum,
    excluded; truncated_total: tokens left when texts are cut at this length;
    quantile: share of documents no longer than this.
    """
    flat = lengths.groupBy("n_tokens").agg(F.count("*").alias("n_docs")).withColumn("tokens", F.col("n_tokens") * F.col("n_docs"))
    # Written once, so that texts are encoded once for the prefix sums and the totals.
    flat = cut(flat.withColumn("bucket", F.floor(F.col("n_tokens") / LENGTHS_A_BUCKET)))
    out = running_before(flat, [], "bucket", ["n_tokens"], {"n_docs": "_docs", "tokens": "_tokens"})
    every = flat.agg(F.sum("n_docs").alias("all_docs"), F.sum("tokens").alias("all_tokens"))
    out = out.join(F.broadcast(every)).withColumn("docs_up_to", F.col("_docs") + F.col("n_docs")).withColumn("tokens_up_to", F.col("_tokens") + F.col("tokens"))
    out = out.withColumn("docs_over", F.col("all_docs") - F.col("docs_up_to"))
    out = out.withColumn("truncated_total", F.col("tokens_up_to") + F.col("docs_over") * F.col("n_tokens"))
    return out.select("n_tokens", "n_docs", "tokens", "docs_up_to", "tokens_up_to", "docs_over", "truncated_total", (F.col("docs_up_to") / F.col("all_docs")).alias("quantile"), "all_docs", "all_tokens")


def quantiles(hist: DataFrame, shares: Sequence[float]) -> DataFrame:
    """The least length that covers each share of the documents."""
    asked = hist.sparkSession.createDataFrame([(float(x),) for x in shares], "share double")
    return hist.join(F.broadcast(asked), F.col("quantile") >= F.col("share")).groupBy("share").agg(F.min("n_tokens").alias("n_tokens"))


def truncated(hist: DataFrame, limits: Sequence[int]) -> DataFrame:
    """Documents over each limit and tokens that remain when texts are cut there."""
    asked = hist.sparkSession.createDataFrame([(int(x),) for x in limits], "context long")
    kept: Column = F.least("n_tokens", "context") * F.col("n_docs")
    over = F.when(F.col("n_tokens") > F.col("context"), F.col("n_docs")).otherwise(0)
    return hist.join(F.broadcast(asked)).groupBy("context").agg(F.sum(kept).alias("tokens"), F.sum(over).alias("docs_over"))


def query(spark, sf_dir: str) -> DataFrame:
    return histogram(with_lengths(load(spark, sf_dir, "documents")))
