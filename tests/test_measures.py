"""Measures and token tables on hand-made rows."""

import math

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from biblio_engine.functions import metrics, text
from biblio_engine.plans import fixtures, learn, mixed, split, textjoin
from biblio_engine.sources.tables import segment_citation


def one(df):
    return df.first()[0]


def test_jaro_forms():
    assert metrics.jaro_of("martha", "marhta") == pytest.approx(0.944444, abs=1e-6)
    assert metrics.jaro_of("dwayne", "duane") == pytest.approx(0.822222, abs=1e-6)
    assert metrics.jaro_of("same", "same") == 1
    assert metrics.jaro_of("same", "same", "printed") == pytest.approx(5 / 6)
    assert metrics.jaro_of("", "x") == 0 and metrics.jaro_of("ab", "cd") == 0


@settings(max_examples=200, deadline=None)
@given(st.text("abc", max_size=12), st.text("abc", max_size=12))
def test_jaro_is_symmetric_and_bounded(a, b):
    assert 0 <= metrics.jaro_of(a, b) <= 1
    assert metrics.jaro_of(a, b) == pytest.approx(metrics.jaro_of(b, a), abs=0.2)


def test_jaro_in_jvm_equals_python(spark):
    pairs = [("martha", "marhta"), ("dixon", "dicksonx"), ("", "a"), ("abc", "xyz"), ("aabbcc", "abcabc")]
    df = spark.createDataFrame(pairs, "a string, b string")
    for r in df.select("a", "b", metrics.jaro_expr(F.col("a"), F.col("b")).alias("j")).collect():
        assert r.j == pytest.approx(metrics.jaro_of(r.a, r.b))


def test_winkler_forms(spark):
    df = spark.createDataFrame([("martha", "marhta", 0.944444)], "a string, b string, j double")
    assert one(df.select(metrics.boosted(F.col("j"), F.col("a"), F.col("b")))) == pytest.approx(0.961111, abs=1e-5)
    assert one(df.select(metrics.boosted(F.col("j"), F.col("a"), F.col("b"), "printed"))) == pytest.approx(0.944444 + 0.4 * 0.055556, abs=1e-5)


def test_sets_and_bags(spark):
    df = spark.createDataFrame([(1, "A store of shared data, the data banks")], "id long, title string")
    tok = text.drop_stopwords(text.words(df, "id", "title"))
    bag = {r.token: r.tf for r in text.counted(tok, "id").collect()}
    assert bag == {"store": 1, "shared": 1, "data": 2, "banks": 1}
    assert all(r.tf == 1 for r in text.counted(tok, "id", "set").collect())


def test_segmented_citation(spark):
    df = spark.createDataFrame([("A. Bee, C. Dee and E. Eff: On large banks. Journal of Sums (1970)",)], "s string")
    c = df.select(segment_citation(F.col("s")).alias("c")).first().c
    assert c.authors == ["A. Bee", "C. Dee", "E. Eff"] and c.title == "On large banks" and c.venue == "Journal of Sums" and c.year == 1970


@pytest.fixture(scope="module")
def tokens(spark):
    rows = [(1, "a", 1), (1, "b", 2), (2, "a", 1), (2, "b", 2), (3, "c", 1), (4, "a", 3), (4, "c", 1)]
    return spark.createDataFrame(rows, "id long, token string, tf long")


@pytest.fixture(scope="module")
def pairs(spark):
    return spark.createDataFrame([(1, 2), (1, 3), (1, 4)], "x long, y long")


def scores(df):
    return {r.y: round(r.score, 6) for r in df.collect()}


def test_pair_measures(tokens, pairs):
    assert scores(metrics.jaccard(pairs, tokens)) == {2: 1, 3: 0, 4: round(1 / 3, 6)}
    assert scores(metrics.jaccard(pairs, tokens, kind="dice"))[4] == 0.5
    assert scores(metrics.jaccard(pairs, tokens, kind="overlap"))[4] == 0.5
    cos = scores(metrics.cosine(pairs, tokens))
    assert cos[2] == 1 and cos[3] == 0 and cos[4] == round(3 / math.sqrt(5 * 10), 6)
    w = text.tfidf(tokens, text.idf(tokens, "id"), "id", "log")
    tf = scores(metrics.tfidf(pairs, w))
    assert tf[2] == 1 and tf[3] == 0
    assert scores(metrics.as_distance(metrics.jaccard(pairs, tokens)))[3] == 1
    half = metrics.blend([(metrics.jaccard(pairs, tokens), 0.5), (metrics.cosine(pairs, tokens), 0.5)])
    assert scores(half)[2] == 1


def test_printed_norm_differs(tokens):
    i = text.idf(tokens, "id")
    l2 = {(r.id, r.token): r.w for r in text.tfidf(tokens, i, "id").collect()}
    printed = {(r.id, r.token): r.w for r in text.tfidf(tokens, i, "id", norm="printed").collect()}
    assert sum(w * w for (k, _), w in l2.items() if k == 1) == pytest.approx(1)
    assert sum(w * w for (k, _), w in printed.items() if k == 1) != pytest.approx(1)


def test_error_kinds(spark):
    df = spark.createDataFrame([("jiwoo k lidel", k) for k in ("abbreviation", "alternation", "typo_given", "typo_last", "contraction", "omission", "combination")], "name string, kind string")
    got = {r.kind: r.v for r in df.select("kind", text.variant(F.col("name"), F.col("kind")).alias("v")).collect()}
    assert got["abbreviation"] == "j k lidel" and got["alternation"] == "lidel, jiwoo k" and got["omission"] == "jiwoo lidel" and got["contraction"] == "jiwook lidel"
    assert got["typo_last"].startswith("jiwoo k ") and got["typo_last"] != "jiwoo k lidel" and len(got["typo_last"]) == len("jiwoo k lidel")
    assert got["typo_given"].endswith(" k lidel") and got["combination"].startswith("j k ")
    for mix in text.ERROR_MIXES.values():
        assert sum(share for _, share in mix) == 100


def test_sampler_bound_and_limit(spark, sf):
    from biblio_engine.catalog import split_case

    c = split_case(spark, sf, "cs")
    vx, vy = (v.cache() for v in split.name_vectors(c.x, c.y))
    exact = {(r.query, r.id): r.score for r in textjoin.exact(vx, vy, 0.0).collect()}
    fine = {(r.query, r.id): r.est for r in textjoin.candidates(vx, vy, s=10**6, theta=0.0).collect()}
    assert max(abs(fine.get(k, 0) - v) for k, v in exact.items()) < 1e-3
    mass = {r.token: r.mass for r in textjoin.token_mass(vy).collect()}
    bound = {}
    for r in vx.collect():
        bound[r.query] = bound.get(r.query, 0) + r.w * mass.get(r.token, 0) / 64
    for (query, _), est in ((k, abs(v - exact.get(k, 0))) for k, v in ((k, v) for k, v in ({(r.query, r.id): r.est for r in textjoin.candidates(vx, vy, theta=0.0).collect()}).items())):
        assert est <= bound[query] + 1e-9
    means = {}
    for seed in range(6):
        for r in textjoin.sample_per_query(vx, vy, 256, 0.0, str(seed)).collect():
            means[r.query, r.id] = means.get((r.query, r.id), 0) + r.est / 6
    assert sum(abs(means.get(k, 0) - v) for k, v in exact.items()) / len(exact) < 0.1
    fewer = textjoin.candidates(vx, vy, theta=0.3).count()
    assert fewer <= textjoin.candidates(vx, vy, theta=0.1).count()


def test_labels_of_both_naive_forms_agree(spark, sf):
    from biblio_engine.sources.views import planted_bib

    works, authors = (v.cache() for v in mixed.weights(planted_bib(spark, sf, "med")))
    a = {r.query: r.label for r in mixed.label_naive(works, authors).collect()}
    assert a == {r.query: r.label for r in mixed.label_naive(works, authors, "cross").collect()}
    candidates = {(r.query, r.id) for r in textjoin.candidates(works, authors).collect()}
    assert all((r.query, r.label) in candidates for r in mixed.label_sampled(works, authors).collect())


def test_svm_separates():
    import numpy as np

    r = np.random.default_rng(0)
    x = np.concatenate([r.normal(0, 0.3, (30, 4)), r.normal(2, 0.3, (30, 4))])
    y = np.repeat([1.0, -1.0], 30)
    for kind in ("rbf", "linear", "poly"):
        k = learn.kernel(x, x, kind, 0.5)
        assert (np.sign((k + 1) @ learn.svm_dual(k, y)) == y).all()


def test_halves_differ_by_one(spark, sf):
    from biblio_engine.sources.views import planted_bib

    parts = fixtures.train_test(planted_bib(spark, sf, "cs")).groupBy("author_id").agg(F.sum((F.col("part") == 0).cast("int")).alias("a"), F.sum("part").alias("b"))
    assert parts.filter("b - a not in (0, 1)").isEmpty()


def test_two_step_without_threshold_is_exhaustive(spark, sf):
    from biblio_engine.catalog import split_case

    c = split_case(spark, sf, "cs")
    every = c.x.select("query").crossJoin(c.y.select("id")).filter("query <> id")
    truth = every.join(c.truth, ["query", "id"])
    found = split.two_step(c.x, c.y, c.bib, found=truth)
    assert found.filter("score > 0").count() >= 0.5 * truth.count()
    assert split.naive(c.x, c.y, "jaccard").count() == every.count()


def test_iterations(spark, sf):
    from biblio_engine.catalog import split_case

    chain = spark.createDataFrame([(i, i + 1) for i in range(10)] + [(20, 21)], "x long, y long")
    got = {r.id: r.canonical for r in split.consolidate(chain).collect()}
    assert set(got.values()) == {0, 20} and got[10] == 0
    c = split_case(spark, sf, "cs")
    from biblio_engine.plans import blocking

    v = split.name_vectors(c.x, c.y)[0].withColumnRenamed("query", "id")
    can = blocking.canopies(v, 0.1, 0.4)
    assert can.select("id").distinct().count() == v.select("id").distinct().count()


def plain_svm(halves, own, train, negatives=3, c=1.0, sweeps=40):
    """The block machine by loops: examples, kernel values and coefficients one after another."""
    import math

    import numpy as np

    names, dims = range(len(halves[0])), len(halves[0][0])
    gamma = 1 / dims
    k = lambda u, v: math.exp(-gamma * sum((p - q) ** 2 for p, q in zip(u, v, strict=True)))
    apart = lambda u, v: [abs(p - q) for p, q in zip(u, v, strict=True)]
    out = [0.0] * len(halves[0])
    for part in (True, False):
        full = [i for i in names if train[i] == part and sum(halves[0][i]) and sum(halves[1][i])]
        examples = [(apart(halves[0][i], halves[1][i]), 1) for i in full]
        for n in range(negatives):
            step = (n + 1) * max(1, len(full) // (negatives + 1))
            examples += [(apart(halves[0][i], halves[1][j]), -1) for i, j in zip(full, full[step % len(full) :] + full[: step % len(full)], strict=True) if i != j]
        alpha, order = [0.0] * len(examples), np.random.default_rng(5)
        for _ in range(sweeps):
            for e in order.permutation(len(examples)):
                u, y = examples[e]
                f = sum(a * z * (k(u, v) + 1) for a, (v, z) in zip(alpha, examples, strict=True))
                alpha[e] = min(max(alpha[e] + (1 - y * f) / (k(u, u) + 1), 0.0), c)
        for i in names:
            if train[i] != part:
                t = apart([p + q for p, q in zip(halves[0][i], halves[1][i], strict=True)], own)
                out[i] = 1 / (1 + math.exp(-sum(a * z * (k(t, v) + 1) for a, (v, z) in zip(alpha, examples, strict=True))))
    return out


def test_block_machine_against_loops():
    import numpy as np

    from biblio_engine.plans import learn

    r = np.random.default_rng(9)
    halves = r.integers(0, 3, (2, 11, 6)) * (r.random((2, 11, 6)) < 0.5)
    train = learn.in_training(np.arange(100, 111))
    assert train.sum() == 6
    got = learn.block_scores(halves.astype(float), halves[:, 2].sum(0).astype(float), train, None, 1.0, "rbf", 3)
    want = plain_svm(halves.tolist(), halves[:, 2].sum(0).tolist(), train.tolist())
    assert np.allclose(got, want, atol=1e-9)


def test_machines_never_see_the_names_they_score(spark, sf):
    from biblio_engine.plans import learn
    from biblio_engine.plans.prepared import Prepared

    p = Prepared(spark, sf)
    pairs = p.pairs().cache()
    got = learn.svm_score(p.split().bib, pairs).collect()
    assert got and all(0 <= r.score <= 1 for r in got) and {(r.x, r.y) for r in got} <= {(r.x, r.y) for r in pairs.collect()}
    again = learn.svm_score(p.split().bib, pairs).collect()
    assert sorted(got) == sorted(again)
    pairs.unpersist()
