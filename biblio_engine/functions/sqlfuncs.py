"""Functions for SQL users: Arrow scalar functions, an aggregate, table functions, SQL functions, method views."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .metrics import jaro_of, jaro_udf


@F.pandas_udf(T.DoubleType())
def jaro_winkler_udf(a: pd.Series, b: pd.Series) -> pd.Series:
    def one(x: str, y: str) -> float:
        j, n = jaro_of(x, y), 0
        while n < min(4, len(x), len(y)) and x[n] == y[n]:
            n += 1
        return j + n / 10 * (1 - j)

    return pd.Series([one(x, y) for x, y in zip(a, b, strict=True)], dtype="float64")


@F.pandas_udf(T.DoubleType())
def weighted_mean(v: pd.Series, w: pd.Series) -> float:
    return float((v * w).sum() / w.sum()) if w.sum() else float("nan")


class QGrams:
    """Rows of q-grams of a padded, lower-cased text."""

    def eval(self, text: str, q: int) -> Iterator[tuple[str]]:
        p = "#" * (q - 1) + (text or "").lower() + "$" * (q - 1)
        for i in range(len(p) - q + 1):
            yield (p[i : i + q],)


class Variants:
    """One row for each kind of error that a three-part name can have."""

    def eval(self, name: str) -> Iterator[tuple[str, str]]:
        parts = (name or "").split(" ")
        if len(parts) < 3:
            return
        given, middle, last = parts[0], parts[1], " ".join(parts[2:])
        yield "abbreviation", f"{given[:1]} {middle} {last}"
        yield "alternation", f"{last}, {given} {middle}"
        yield "contraction", f"{given}{middle} {last}"
        yield "omission", f"{given} {last}"


def register(spark: SparkSession) -> None:
    spark.udf.register("jaro", jaro_udf)
    spark.udf.register("jaro_winkler", jaro_winkler_udf)
    spark.udtf.register("qgrams", F.udtf(QGrams, returnType="gram string"))
    spark.udtf.register("variants_of", F.udtf(Variants, returnType="kind string, variant string"))
    # Inlined by Catalyst: no function call is left in the plan.
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION set_jaccard(a ARRAY<STRING>, b ARRAY<STRING>) RETURNS DOUBLE RETURN size(array_intersect(a, b)) / size(array_union(a, b))")


def register_methods(spark: SparkSession, sf_dir: str, kind: str = "cs") -> None:
    """The two problems as views that SQL can query: split_variants and mixed_suspects."""
    from ..plans import mixed, split
    from ..plans.prepared import Prepared

    p = Prepared(spark, sf_dir)
    split.top_k(p.two_step(kind=kind), 10).createOrReplaceTempView("split_variants")
    found = mixed.label_sampled(*p.fused("med", "false"), index=p.fused_index("med", "false"), held=mixed.held_by(p.bib("med", "false")))
    mixed.detect(p.bib("med", "false"), found).createOrReplaceTempView("mixed_suspects")
