"""Quality: a byte-level convolution network in numpy.

Every byte is embedded; learned filters run over overlapping chunks that cover the
whole document; each chunk's responses are max-pooled, and maximum and mean over
the chunks are combined into one probability.

Fitting, in one task, uses a bounded sample: at most about ``most`` labelled rows of each label,
each of at most ``max_chars`` characters; the two labels are weighed back to their
shares among all labelled rows by shifting the output's bias.  Scoring reads every
text whole.

Defined results: null and empty texts get the score of a text of one pad byte;
repeated rows are scored each; without labelled rows of both kinds every score is
0.5; extra columns are ignored.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import load
from .convnet import ConvNet
from .labelled import fitted, held_out, training_rows, training_texts
from .textnp import flat, pieces, small_batches
from .toxicity import scored

HALF = 256


@dataclass
class Model:
    net: ConvNet | None

    def score(self, texts: pa.Array) -> np.ndarray:
        out = np.full(len(texts), 0.5)
        if self.net is not None:
            tables = self.net.tables()
            for a, b, data, offsets in pieces(texts, 1 << 19):
                out[a:b] = self.net.score(data.astype(np.int32) + 1, offsets, tables)
        return out


def fit(docs: DataFrame, labels: DataFrame, most: int = 1200, max_chars: int = 10_000, epochs: int = 5) -> Model:
    small_batches(docs.sparkSession)

    def solve(got: pa.Table) -> tuple[ConvNet, float] | None:
        y = got["label"].to_numpy().astype(np.float32)
        if y.min() == y.max():
            return None
        data, offsets = flat(got["text"].combine_chunks())
        texts = [data[i:j].astype(np.int32) + 1 for i, j in zip(offsets[:-1], offsets[1:], strict=True)]
        net = ConvNet(257, embed=8, widths=(5,), filters=12, half=HALF, scale=0.5)
        return net.fit(texts, y, epochs, rate=0.01), float(y.mean())

    if (found := fitted(training_texts(docs, labels, "quality", most, max_chars), solve)) is None:
        return Model(None)
    net, mine = found
    share = training_rows(labels, "quality").agg(F.avg(F.col("label").cast("double"))).first()[0]
    net.weights["bias"] += np.float32(np.log(share / (1 - share)) - np.log(mine / (1 - mine)))
    return Model(net)


def query(spark, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    model = fit(docs, load(spark, sf_dir, "labels"))
    out = scored(docs.withColumn("held_out", held_out(5, 0)), model, ("doc_id", "held_out"))
    return out.withColumn("predicted", (F.col("score") >= 0.3).cast("int"))
