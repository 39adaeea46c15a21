"""What the findings of round 2 named: each of these failed before."""

from __future__ import annotations

import tracemalloc

import numpy as np
import pyarrow as pa
import pytest

from pyspark.sql import functions as F

import __spark_entry__ as entry
from biblio_engine.llm import induced, repeats, textnp
from biblio_engine.plans import blocking, choose, mixed, split, textjoin


def test_f19_equal_balances_take_the_least_key(spark, tmp_path):
    rows = [(k, k % 2, b) for k, b in ((5, 7.0), (3, 7.0), (1, 7.0), (9, None), (2, 1.0), (4, 1.0))]
    spark.createDataFrame(rows, "c_custkey long, c_nationkey int, c_acctbal double").coalesce(1).write.parquet(str(tmp_path / "customer.parquet"))
    from biblio_engine.sources import tables

    load = tables.load
    with pytest.MonkeyPatch.context() as m:
        m.setattr(tables, "register", lambda s, d: load(s, d, "customer").createOrReplaceTempView("customer"))
        got = {tuple(r) for r in entry.queries()["o45_arg_max"](spark, str(tmp_path)).collect()}
    assert got == {(1, 1, 1), (0, 2, 2)}


def _vectors(spark, n_left=60, n_right=40, seed=5):
    """Works (query) and authors (id) with tagged tokens; token t:0 is held by all, some authors are equal."""
    rng = np.random.default_rng(seed)

    def rows(n, per):
        out = []
        for i in range(n):
            own = {"t:0": 1.0} | {f"{'ctv'[int(k) % 3]}:{k}": float(rng.integers(1, 4)) for k in rng.integers(1, 30, per)}
            norm = sum(w * w for w in own.values()) ** 0.5
            out += [(i, t, w / norm) for t, w in own.items()]
        return out

    right = rows(n_right, 8)
    right += [(n_right + 1, t, w) for i, t, w in right if i == 3]  # a tie
    works = spark.createDataFrame(rows(n_left, 4), "query long, token string, w double")
    return works, spark.createDataFrame(right, "id long, token string, w double"), spark.createDataFrame([(i, i % n_right) for i in range(n_left)], "query long, id long")


def test_f9_f10_naive_labels_without_all_pairs(spark):
    works, authors, held = _vectors(spark)
    want = {tuple(r) for r in mixed.best(textjoin.exact(works, authors, 0.0)).collect()}
    with pytest.MonkeyPatch.context() as m:
        m.setattr(textjoin, "exact", None)  # nothing joins every pair
        for h in (held, held.filter("query > 9"), None):
            assert {tuple(r) for r in mixed.label_naive(works, authors, held=h).collect()} == want


def test_f3_to_f8_sampled_labels_with_own_collections_as_bounds(spark):
    works, authors, held = _vectors(spark)
    for s in (2, 16, 64):
        want = {tuple(r) for r in mixed.label_sampled(works, authors, s).collect()}
        assert {tuple(r) for r in mixed.label_sampled(works, authors, s, held=held).collect()} == want


def test_f11_pairs_beyond_a_threshold_without_common_words(spark):
    works, authors, _ = _vectors(spark)
    for low in (0.2, 0.4, 0.7):
        want = {(r.query, r.id, round(r.score, 9)) for r in textjoin.exact(works, authors, low).collect()}
        assert want and {(r.query, r.id, round(r.score, 9)) for r in textjoin.fitting(works, authors, low).collect()} == want


@pytest.mark.parametrize("metric", ["jaccard", "tfidf", "cosine", "jaro", "jaro_winkler", "levenshtein"])
def test_f13_to_f18_every_pair_of_a_short_list_without_a_limit(spark, metric):
    names = ["anna b miller", "a b miller", "anna miller", "Anna, B Miller", "bo c diaz", "", "zoe", None]
    x = spark.createDataFrame([(i, n) for i, n in enumerate(names[:5])], "query long, name string")
    y = spark.createDataFrame([(i, n) for i, n in enumerate(names)], "id long, name string")
    pairs = y.select(F.col("id").alias("y")).crossJoin(x.select(F.col("query").alias("x"))).filter("x <> y")
    want = {(r.x, r.y): r.score for r in split.measure_names(pairs, x, y, metric).collect()}
    with pytest.MonkeyPatch.context() as m:
        m.setattr(choose, "MOST_PAIRS", 3)
        m.setattr(choose.guarded_cross, "__defaults__", (3,))
        m.setattr(split.naive, "__defaults__", tuple(3 if v == 50_000_000 else v for v in split.naive.__defaults__))
        got = {(r.x, r.y): r.score for r in split.naive(x, y, metric).collect()}
    assert got.keys() == want.keys() and len(got) == 5 * 7
    assert all(abs(got[k] - want[k]) < 1e-12 for k in want)


def test_f2_pages_of_one_title_are_members_and_not_all_pairs(spark, tmp_path):
    titles = ["red apple pie", "red apple pie", "red apple pie", "red apple pie", "pie apple red", "blue moon", "", None, "apple"]
    rows = [(i, f"http://h/{i}", f"<title>{t}</title>" if t is not None else None) for i, t in enumerate(titles)]
    spark.createDataFrame(rows, "page_id long, url string, html string").write.parquet(str(tmp_path / "pages.parquet"))
    got = sorted(tuple(r) for r in entry.queries()["w16_neardup"](spark, str(tmp_path)).collect())
    assert got == [(0, 1, 1.0), (0, 2, 1.0), (0, 3, 1.0), (0, 4, 1.0)]


def test_f12_f1_self_join_drops_what_common_tokens_alone_cannot_carry(spark):
    works, authors, _ = _vectors(spark)
    for theta in (0.3, 0.6, 0.8):
        want = {(r.query, r.id) for r in textjoin.exact(authors.withColumnRenamed("id", "query"), authors, theta).collect() if r.query < r.id}
        assert {(r.query, r.id) for r in textjoin.self_join(authors, theta).collect()} == want
        with pytest.MonkeyPatch.context() as m:
            m.setattr(textjoin, "exact", None)
            centers = blocking.canopies(authors, theta, 0.8)
        assert {r.id for r in centers.collect()} == {r.id for r in authors.select("id").distinct().collect()}


def test_second_pass_f1_a_text_is_shuffled_once_and_worked_on_in_small_pieces(spark):
    docs = spark.createDataFrame([(i, "word " * 120, "a") for i in range(3)], "doc_id long, text string, source string")
    plan = repeats.with_spans(docs, (repeats.BYTES, repeats.PASSAGES))._jdf.queryExecution().optimizedPlan().toString()
    assert "encode(" in plan and plan.rindex("encode(") < plan.index("Join")
    text = pa.array(["".join(chr(97 + c) for c in np.random.default_rng(i).integers(0, 26, 60_000)) for i in range(40)])
    textnp._power(1 << 21)  # kept between pieces
    tracemalloc.start()
    for _, _, data, offsets in textnp.pieces(text):
        repeats.chunk_rows(data, offsets, repeats.BYTES)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 45e6


@pytest.mark.parametrize("form", [repeats.BYTES, repeats.PASSAGES])
def test_second_pass_f2_only_stretches_that_may_recur_are_sorted(form):
    r = np.random.default_rng(8)
    words = lambda n: b" ".join(b"w%d" % x for x in r.integers(0, 900, n))
    near, long, twice = words(45 if form.words else 65), words(130), words(120)
    parts = [words(70) + b" " + near + b" " + words(70) for _ in range(30)]
    parts += [words(60) + b" " + long + b" " + words(60), long + b" " + words(5), twice + b" " + twice, words(9)]
    tail = b" \0" if form.words else b"\0"
    raw = np.frombuffer(b"".join(x + tail for x in parts), np.uint8)
    size = np.array([len(x) + len(tail) - 1 for x in parts])
    want = sorted(zip(*map(list, repeats.shard_ranges(raw, size, form)), strict=True))
    for piece in (textnp.PIECE, 2000):
        with pytest.MonkeyPatch.context() as m:
            m.setattr(repeats, "PIECE", piece)
            chunk, first, begin, end = repeats.hopeful(raw, size, form)
        assert 0 < (end - begin).sum() < 0.5 * len(raw)
        some = np.frombuffer(b"".join(raw[i:j].tobytes() + tail for i, j in zip(begin, end, strict=True)), np.uint8)
        of, a, b = repeats.shard_ranges(some, end - begin + len(tail) - 1, form)
        assert sorted(zip(chunk[of], a + first[of], b + first[of], strict=True)) == want and len(want) >= 3
    alone = np.frombuffer(words(200) + tail, np.uint8)
    assert not len(repeats.hopeful(alone, np.array([len(alone) - 1]), form)[0])


def test_second_pass_f2_suffixes_without_an_equal_one_are_not_sorted_again(monkeypatch):
    r = np.random.default_rng(9)
    part = r.integers(0, 60, 200)
    names = np.concatenate([r.integers(0, 60, 3000), part, r.integers(0, 60, 900), part, [3, 3, 3]])
    sizes, real = [], np.argsort
    monkeypatch.setattr(np, "argsort", lambda x, *a, **k: (sizes.append(len(x)), real(x, *a, **k))[1])
    order, shared = induced.by_doubling(names, 256)
    monkeypatch.undo()
    x = names.tolist()
    assert order.tolist() == sorted(range(len(x)), key=lambda i: x[i:])
    assert shared.max() == 200 and sum(sizes) < 4 * len(names)
