"""What the findings of round 3 named: each of these failed before."""

from __future__ import annotations

import numpy as np
import pytest

from pyspark.sql import functions as F

from biblio_engine.plans import blocking, mixed, stored, textjoin, tiles
from biblio_engine.plans.prepared import Prepared


def _vectors(spark, n=90, seed=7):
    """(id, token, w) of unit vectors, some of them equal and some nearly so; t0 is held by all."""
    rng = np.random.default_rng(seed)
    out = []
    for i in range(n):
        own = {"t0": 1.0} | {f"t{int(k)}": float(rng.integers(1, 4)) for k in rng.integers(1, 40, 6)}
        if i % 3 == 2:
            own = dict(last) if i % 2 else dict(last) | {f"é{i}": 1.0}  # noqa: F821
        last = own
        norm = sum(w * w for w in own.values()) ** 0.5
        out += [(i, t, w / norm) for t, w in own.items()]
    return spark.createDataFrame(out, "id long, token string, w double")


@pytest.mark.parametrize("theta", [0.3, 0.6, 0.8, 0.95])
def test_f1_pairs_are_looked_up_inside_tiles(spark, theta):
    v = _vectors(spark)
    want = {(r.query, r.id, round(r.score, 9)) for r in textjoin.exact(v.withColumnRenamed("id", "query"), v, theta).collect() if r.query < r.id}
    assert want
    for ids, cells in ((16_384, 2_000_000), (20, 300)):
        with pytest.MonkeyPatch.context() as m:
            m.setattr(textjoin, "verify", None)  # no row for every token of every pair
            m.setattr(tiles, "IDS", ids)
            m.setattr(tiles, "CELLS", cells)
            m.setattr(tiles, "LARGE", 100)
            got = [(r.query, r.id, round(r.score, 9)) for r in textjoin.self_join(v, theta).collect()]
        assert len(got) == len(set(got)) and set(got) == want


def test_f1_passages_in_slices_are_the_same(spark, sf, tmp_path):
    docs = spark.read.parquet(f"{sf}/documents.parquet").limit(60)
    docs = docs.unionByName(docs.filter("doc_id < 5"))  # rows of one id are one document
    docs.write.parquet(str(tmp_path / "documents.parquet"))
    spark.read.parquet(f"{sf}/benchmark.parquet").write.parquet(str(tmp_path / "benchmark.parquet"))
    rows = lambda df: sorted((r[0], r[1], round(r[2], 12)) for r in df.collect())
    whole = [rows(df) for df in Prepared(spark, str(tmp_path)).passages()]
    stored.forget(spark, str(tmp_path))
    made = []
    with pytest.MonkeyPatch.context() as m:
        m.setattr(tiles, "LARGE", 10)
        m.setattr(stored, "release", lambda s: made.append(s))
        assert [rows(df) for df in Prepared(spark, str(tmp_path)).passages()] == whole
    assert len(made) == 3 + stored.SLICES and len(whole[1]) > 1000  # three tables in one piece, and the slices
    lengths = spark.createDataFrame(whole[1], "id long, token string, w double").groupBy("id").agg(F.sum(F.col("w") * F.col("w")).alias("n"))
    assert all(abs(r.n - 1) < 1e-9 for r in lengths.collect())


@pytest.mark.parametrize("tight", [0.7, 0.9, 1.0])
def test_f4_equal_vectors_are_compared_as_one(spark, tight):
    v = _vectors(spark)
    both = {(r.query, r.id): r.score for r in textjoin.exact(v.withColumnRenamed("id", "query"), v, 0.5).collect()}
    ids = sorted({r.id for r in v.select("id").distinct().collect()})
    open_, want = dict.fromkeys(ids), set()
    for c in ids:  # one center after another
        if c in open_:
            around = [i for i in ids if i != c and both.get((c, i), 0) >= 0.5]
            want |= {(c, i) for i in [c, *around]}
            for i in [c, *[i for i in around if both[c, i] >= tight]]:
                open_.pop(i, None)
    asked = []
    with pytest.MonkeyPatch.context() as m:
        real = textjoin.self_join
        m.setattr(textjoin, "self_join", lambda vectors, theta: (asked.append(vectors.select("id").distinct().count()), real(vectors, theta))[1])
        got = sorted(tuple(r) for r in blocking.canopies(v, 0.5, tight).collect())
    if tight < 1:  # at 1 it is up to rounding whether equal vectors are within reach
        assert got == sorted(want) and asked[0] < len(ids)
    assert {i for _, i in got} == set(ids)


def test_f2_f3_labels_are_made_in_slices_of_works(spark, tmp_path):
    works = _vectors(spark, 60, 3).withColumnRenamed("id", "query")
    authors = _vectors(spark, 40, 5)
    held = spark.createDataFrame([(i, i % 40) for i in range(50)], "query long, id long")
    want = {tuple(r) for r in mixed.best(textjoin.exact(works, authors, 0.0)).collect()}
    sizes = []
    real = textjoin.fitting
    for h in (held, None):
        with pytest.MonkeyPatch.context() as m:
            m.setattr(mixed, "LARGE", 10)
            m.setattr(stored, "shared_folder", lambda s: f"file://{tmp_path}")
            m.setattr(textjoin, "fitting", lambda left, right, low: (sizes.append(left.select("query").distinct().count()), real(left, right, low))[1])
            assert {tuple(r) for r in mixed.label_naive(works, authors, held=h).collect()} == want
    assert len(sizes) == 2 * stored.SLICES and max(sizes) < 40 and sum(sizes) == 2 * 60
    assert len(list(tmp_path.iterdir())) == 2  # what a slice wrote is deleted with it
