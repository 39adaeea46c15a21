"""Physical plans, directions of results, SQL on the smallest tables, streams against batches."""

import os
import shutil

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from biblio_engine import catalog
from biblio_engine.plans import choose, evaluate, fixtures, mixed, split, textjoin
from biblio_engine.sources import tables, views
from biblio_engine.streaming import streams


def plan(df):
    return df._jdf.queryExecution().explainString(df._sc._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))


def test_entry_and_registry(spark):
    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert len(catalog.queries()) > 150


def test_sampled_path_has_no_cross_join(spark, sf):
    c = catalog.split_case(spark, sf, "cs")
    text = plan(split.top_k(split.two_step(c.x, c.y, c.bib), 5))
    assert "CartesianProduct" not in text and "Python" not in text and "WindowGroupLimit" in text
    works, authors = mixed.weights(views.planted_bib(spark, sf, "econ"))
    assert "CartesianProduct" not in plan(mixed.label_sampled(works, authors))


def test_scans_are_pruned(spark, sf):
    text = plan(views.planted_bib(spark, sf, "cs").citations)
    assert "l_comment" not in text and "o_totalprice" not in text
    text = plan(tables.load(spark, sf, "lineitem", ["l_orderkey", "l_quantity"]).filter("l_quantity > 49"))
    assert "GreaterThan(l_quantity,49.0)" in text and "l_tax" not in text


def test_guard_refuses_large_products(spark):
    with pytest.raises(ValueError):
        choose.guarded_cross(spark.range(100_000), spark.range(100_000))


def accuracy(spark, sf, name):
    return {r.k: r.accuracy for r in catalog.queries()[name](spark, sf).collect()}


def test_coauthors_help_and_token_measures_beat_edit_measures(spark):
    sf = "/root/testdata/sf0.01"
    two, names, edit = (accuracy(spark, sf, n) for n in ("w7_2nc_jaccard", "w7_2nn_jaccard", "w9_jaro_cs"))
    assert two[5] >= 0.85 and two[1] >= 0.4 and two[10] >= two[5] >= two[1]
    assert two[5] > edit[5]
    assert accuracy(spark, sf, "w9_jaccard_med")[5] < two[5]
    assert 0 <= names[1] <= 1


def test_bag_beats_set_on_literal_profiles(spark, sf):
    b = fixtures.inject_false(views.planted_bib(spark, sf, "econ"))
    truth = b.citations.filter(F.col("citation_id") >= fixtures.INJECTED)

    def share(m, cut=0.2):
        ranked = mixed.rank_collection(mixed.own_scores(b, *mixed.weights(b, m)))
        return {r.cut: r.share for r in evaluate.rank_curve(ranked, truth).collect()}[cut]

    assert share("bag") > share("set")


def test_salted_join_is_a_join(spark, sf):
    a, b = tables.load(spark, sf, "lineitem", ["l_orderkey", "l_suppkey"]), tables.load(spark, sf, "supplier", ["s_suppkey", "s_name"]).withColumnRenamed("s_suppkey", "l_suppkey")
    assert choose.salted_join(a, b, "l_suppkey", hot=10).count() == a.join(b, "l_suppkey").count()


def test_views_are_bibliographies(spark, sf):
    for v in ("order_bib", "supplier_bib", "document_bib", "page_bib", "conversation_bib", "event_bib"):
        b = getattr(views, v)(spark, sf)
        assert b.citations.count() > 0 and b.authorship.count() > 0 and b.authors.count() > 0, v
        assert mixed.weights(b)[0].limit(1).count() == 1, v


def database(sf):
    db = duckdb.connect()
    for t in tables.TABLES:
        db.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return db


def shown(x):
    if isinstance(x, float):
        return round(x, 6) + 0.0
    return x.isoformat() if hasattr(x, "isoformat") else [shown(y) for y in x] if isinstance(x, list | tuple) else x


@pytest.mark.parametrize("name", sorted(catalog.oracles()))
def test_sql_gives_the_same(spark, sf, name):
    res = database(sf).execute(catalog.oracles()[name])
    cols = [d[0] for d in res.description]
    want = sorted(str([shown(v) for v in r]) for r in res.fetchall())
    df = catalog.queries()[name](spark, sf)
    assert sorted(df.columns) == sorted(cols)
    assert sorted(str([shown(r[c]) for c in cols]) for r in df.collect()) == want


def test_no_query_is_empty():
    db = database("/root/testdata/sf0.01")
    assert [n for n, q in catalog.oracles().items() if not db.execute(q).fetchone()] == []


def test_step_two_reads_blocks_and_their_names_only(spark, sf):
    from biblio_engine.plans.prepared import Prepared

    p = Prepared(spark, sf)
    p.two_step().count()
    text = plan(p.two_step())
    # From written tables: no orders, no lines, no vectors are derived again.
    assert "lineitem" not in text and "orders" not in text and "stored-" in text
    assert text.count("Exchange") < 60
    whole = split.top_k(split.two_step((c := p.split()).x, c.y, c.bib), 5)
    assert rows(whole) == rows(split.top_k(p.two_step(), 5))
    for metric in ("tfidf", "jaro"):
        assert rows(split.top_k(split.two_step(c.x, c.y, c.bib, metric=metric), 5)) == rows(split.top_k(p.two_step(metric=metric), 5))


def test_tables_are_forgotten(spark, sf):
    from biblio_engine.plans import stored

    path = stored.once(spark, "here", "some", lambda: spark.range(3)).inputFiles()[0].rsplit("/", 1)[0]
    assert stored.once(spark, "here", "some", lambda: spark.range(5)).count() == 3
    stored.forget(spark, "here")
    assert not os.path.exists(path.removeprefix("file://"))
    again = stored.once(spark, "here", "some", lambda: spark.range(5))
    assert again.count() == 5
    # Somebody else empties the shared folder: the table is made anew.
    shutil.rmtree(again.inputFiles()[0].rsplit("/", 1)[0].removeprefix("file://"))
    assert stored.once(spark, "here", "some", lambda: spark.range(7)).count() == 7
    stored.forget(spark, "here")


def test_grid_has_four_configurations(spark, sf):
    got = mixed.grid(views.planted_bib(spark, sf, "med"))
    assert sorted(got) == [("bag", "naive"), ("bag", "sampled"), ("set", "naive"), ("set", "sampled")]
    assert all(df.count() > 0 for df in got.values())


def test_bernoulli_is_repeatable(spark, sf):
    vy = split.name_vectors((c := catalog.split_case(spark, sf, "cs")).x, c.y)[1]
    mass = textjoin.token_mass(vy)
    draw = lambda seed: rows(textjoin.sample_once(vy, mass, 4, seed, "bernoulli"))
    assert draw("a") == draw("a") != draw("b")
    assert rows(textjoin.sample_once(vy.repartition(7), mass, 4, "a", "bernoulli")) == draw("a")


@pytest.fixture(scope="module")
def folder(spark, sf, tmp_path_factory):
    out = str(tmp_path_factory.mktemp("stream") / "in")
    e = tables.load(spark, sf, "events")
    e.withColumn("part", F.ntile(3).over(__import__("pyspark").sql.Window.orderBy("ts"))).repartition(3, "part").drop("part").write.parquet(out)
    return out


def rows(df):
    return sorted(map(str, (r.asDict() for r in df.collect())))


def last(df):
    """The newest row of each user: streams of updates send a growing row many times."""
    return df.groupBy("user_id").agg(F.max("n").alias("n"))


def test_streams_equal_batches(spark, folder, tmp_path):
    s, b = lambda: streams.source(spark, folder, files=10), streams.batch(spark, folder)
    for name, f in (("tumbling", streams.windows), ("sliding", lambda e: streams.windows(e, "2 hours", "1 hour")), ("sessions", streams.sessions)):
        q = f(s())
        out = f"{tmp_path}/{name}"
        # complete mode keeps every window, so that it equals the batch
        if name == "sessions":
            streams.run(q, out)
            assert spark.read.parquet(f"{out}/data").count() >= 0.9 * f(b).count()
            continue
        q.writeStream.format("memory").queryName(f"w_{name}").outputMode("complete").trigger(availableNow=True).start().awaitTermination()
        got = spark.table(f"w_{name}").withColumn("total", F.round("total", 4))
        assert rows(got) == rows(f(b).withColumn("total", F.round("total", 4)))
    streams.run(streams.deduplicated(s()), f"{tmp_path}/dedup")
    assert spark.read.parquet(f"{tmp_path}/dedup/data").count() == b.count()
    frozen = streams.frozen_profiles(b).cache()
    streams.run(streams.scored(s(), frozen), f"{tmp_path}/scored")
    assert rows(spark.read.parquet(f"{tmp_path}/scored/data").select("event_id", "suspect")) == rows(streams.scored(b, frozen).select("event_id", "suspect"))
    streams.run(streams.pairs(s(), s()), f"{tmp_path}/pairs")
    assert rows(spark.read.parquet(f"{tmp_path}/pairs/data")) == rows(streams.pairs(b, b))


def test_state_and_upserts(spark, folder, tmp_path):
    b = streams.batch(spark, folder)
    want = {r.user_id: r["count"] for r in b.groupBy("user_id").count().collect()}
    for kind in ("processor", "group"):
        q = streams.profiles(streams.source(spark, folder), kind).writeStream.format("memory").queryName(f"p_{kind}").outputMode("update").trigger(availableNow=True).start()
        q.awaitTermination()
        assert {r.user_id: r.n for r in last(spark.table(f"p_{kind}")).collect()} == want
    if spark.sparkContext._jsc.sc().getCheckpointDir().isEmpty():
        spark.sparkContext.setCheckpointDir(str(tmp_path / "ck"))
    q = streams.upsert(streams.source(spark, folder), f"{tmp_path}/table", f"{tmp_path}/table-ck")
    assert streams.late_rows(q) == 0
    got = spark.read.parquet(f"{tmp_path}/table")
    assert got.agg(F.sum("n")).first()[0] == b.count()
    assert got.count() == b.select(F.date_format("ts", "yyyy-MM-dd"), "event_type").distinct().count()


def test_sources(spark, sf, tmp_path):
    spark.dataSource.register(tables.BibliographyDump)
    path = tmp_path / "dump.tsv"
    path.write_text("1\tA. Bee;C. Dee\tOn banks\tSums\n2\tE. Eff\tOn sums\tBanks\n")
    got = spark.read.format("bibliography").load(str(path)).collect()
    assert len(got) == 2 and got[0].authors == ["A. Bee", "C. Dee"]
    tables.save(tables.load(spark, sf, "customer"), f"{tmp_path}/laid", ["c_mktsegment"], ["c_custkey"])
    assert spark.read.parquet(f"{tmp_path}/laid").count() == 150
    os.makedirs(tmp_path / "x", exist_ok=True)


def test_planner_and_threshold(spark, sf):
    c = catalog.split_case(spark, sf, "cs")
    vx, vy = split.name_vectors(c.x, c.y)
    need = textjoin.plan_sample_size(vx, textjoin.token_mass(vy))
    assert need.filter("s <= 0").isEmpty()
    b = views.planted_bib(spark, sf, "med")
    works, authors = mixed.weights(b)
    assert mixed.label(works, authors).count() > 0
    with pytest.raises(ValueError):
        mixed.label(works, authors, "auto")
