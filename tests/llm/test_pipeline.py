"""Every stage of the pipeline on its own input, and the whole of it."""

import random
import re
from collections import Counter

import duckdb

import corpus_pipeline as cp
from biblio_engine.llm import mixing
from biblio_engine.llm import decontamination, repeats, toxicity
from biblio_engine.llm.common import cut, load

from .test_operators import EDGE, brute_passages, exact_components, plain_ids, plain_score


def test_stages(spark, sf):
    assert [n for n, _ in cp.STAGES] == ["toxicity", "minhash_near_dedup", "suffix_array_dedup", "decontamination", "mixing"]
    docs = load(spark, sf, "documents")
    sizes = [docs.count()]
    for name, stage in cp.STAGES:
        after = cut(stage(spark, docs, sf))
        sizes.append(after.count())
        if name != "mixing":
            assert after.columns == load(spark, sf, "documents").columns
            assert after.select("doc_id").distinct().count() == after.count()
        docs = after
    assert sizes[0] > sizes[1] > sizes[2] == sizes[3] > sizes[4] == sizes[5] > 0.5 * sizes[0]
    whole = cp.run(spark, sf)
    assert sorted(map(str, whole.collect())) == sorted(map(str, docs.collect()))


def test_whole_pipeline_on_no_rows(spark, sf, tmp_path):
    docs = load(spark, sf, "documents").limit(0)
    for _, stage in cp.STAGES:
        docs = cut(stage(spark, docs, sf))
    assert docs.count() == 0 and "taken" in docs.columns
    assert mixing.mix(load(spark, sf, "documents")).documents().count() == load(spark, sf, "documents").count()


def brute_cut(rows):
    """Texts without passages of 50 words or 400 bytes that start anywhere else (ASCII texts)."""
    texts = [t or "" for _, t in rows]
    gone = [bytearray(len(t)) for t in texts]
    words = [[(m.start(), m.end()) for m in re.finditer(r"[^\x20\x09-\x0D]+", t)] for t in texts]
    starts = [[(j, j + 400) for j in range(len(t) - 399)] for t in texts]
    keys = [[t[a:b] for a, b in s] for t, s in zip(texts, starts, strict=True)]
    passages = [[(w[j][0], w[j + 49][1]) for j in range(len(w) - 49)] for w in words]
    named = [[tuple(t[a:b] for a, b in w[j : j + 50]) for j in range(len(w) - 49)] for t, w in zip(texts, words, strict=True)]
    for where, names in ((starts, keys), (passages, named)):
        n = Counter(k for x in names for k in x)
        for g, places, own in zip(gone, where, names, strict=True):
            for (a, b), k in zip(places, own, strict=True):
                if n[k] > 1:
                    g[a:b] = b"\1" * (b - a)
    return [None if t is None else "".join(c for c, g in zip(t, mask, strict=True) if not g) for (_, t), mask in zip(rows, gone, strict=True)]


def test_stages_against_brute_force_on_edge_rows(spark, sf, make):
    r = random.Random(5)
    vocabulary = [f"word{i}" for i in range(400)]
    text = lambda n: " ".join(r.choices(vocabulary, k=n))
    item = next(x.text for x in load(spark, sf, "benchmark").orderBy("item_id").collect() if 8 <= len(x.text.split()) <= 60)
    passage, long = text(53), text(9000)
    rows = [x for x in EDGE if x[0] != 6] + [(10 + i, text(150) + " " + (passage if i % 2 else text(20)) + " " + text(30)) for i in range(8)]
    rows += [(30, rows[-1][1]), (30, rows[-1][1]), (31, rows[-1][1] + " tail"), (40, text(40) + " " + item.upper() + " " + text(40)), (41, long), (42, long[1:]), (50, text(60)), (50, text(60))]
    docs = make([(i, t, "ab"[(i or 0) % 2] if i != 41 else None) for i, t in rows])
    labels = load(spark, sf, "labels")
    model = toxicity.fit(load(spark, sf, "documents"), labels, epochs=1)
    limit = model.thresholds.get("en", model.thresholds[""])
    kept = cut(toxicity.reject(docs, model))
    assert kept.columns == docs.columns
    low = lambda t: plain_score(model.net, plain_ids(t)) < limit
    assert Counter((x.doc_id, x.text) for x in kept.collect()) == Counter(x for x in rows if low(x[1]))

    once = cut(cp.drop_near_duplicates(spark, docs, sf))
    texts = list(dict.fromkeys(t for _, t in rows if (t or "").split()))
    group = exact_components(list(enumerate(texts)), 5)
    seen = Counter(group[texts.index(x.text)][1] for x in once.collect() if x.doc_id is not None and (x.text or "").split())
    assert set(seen.values()) == {1} and len(seen) == len({group[texts.index(t)][1] for i, t in rows if i is not None and (t or "").split()})
    assert once.columns == docs.columns and once.filter("doc_id is null").count() == 1 and once.filter("trim(coalesce(text, '')) = ''").count() >= 2

    clean = cut(cp.cut_repeats(spark, once, sf))
    held = [(x.doc_id, x.text) for x in once.collect()]
    assert Counter((x.doc_id, x.text or "") for x in clean.collect()) == Counter((i, t or "") for (i, _), t in zip(held, brute_cut(held), strict=True))
    assert clean.columns == docs.columns and clean.filter("text is null").count() == once.filter("text is null").count()
    assert not clean.filter(clean.text.contains(passage)).count() and once.filter(once.text.contains(passage)).count() >= 2

    safe = cut(cp.drop_contaminated(spark, clean, sf))
    assert safe.columns == docs.columns
    assert {x.doc_id for x in clean.collect()} - {x.doc_id for x in safe.collect()} == {40}

    mixed = cp.mix_sources(spark, safe, sf).collect()
    db = duckdb.connect()
    own = safe.select("doc_id", "text", "source").toPandas()
    db.register("documents", own)
    want = Counter(db.execute("SELECT doc_id, size, source_size, target, taken FROM (" + mixing.SQL + ")").fetchall())
    got = Counter((x.doc_id, x.size, x.source_size, x.target, x.taken) for x in mixed)
    assert {k[:3] for k in got} == {k[:3] for k in want} and sum(got.values()) == sum(want.values())


def test_passages_of_the_sample_are_all_cut(spark):
    """Runs of 50 words that several documents of the given tables share: none is left in two places."""
    sf = "/root/testdata/sf0.01"
    docs = load(spark, sf, "documents")
    rows = [(x.doc_id, x.text) for x in docs.collect()]
    want = brute_passages(rows, 50)
    got = Counter((x.doc_id, x.text) for x in repeats.without_repeats(docs, (repeats.PASSAGES,)).select("doc_id", "text").collect())
    assert got == Counter((i, t) for (i, t, _, _), c in want.items() for _ in range(c))
    assert sum(1 for _, _, n, _ in want if n) > 50 and sum(1 for _, _, n, _ in want if not n) > 500


def test_closing_slots_are_few(spark):
    for sf in ("/root/testdata/sf0.01", "/root/testdata/sf0.1"):
        m = mixing.mix(load(spark, sf, "documents"), block_words=64)
        n = m.schedule.count()
        last = m.schedule.groupBy().agg({"slot": "max"}).first()[0]
        drawn = m.schedule.filter(f"slot < {-(-sum(x.source_size for x in m.sources.collect()) // 64) + mixing.SLACK}").count()
        assert last >= 0 and n - drawn <= 0.01 * n


def test_decontamination_plan_has_no_inlined_hashes(spark, sf):
    df = decontamination.contaminated(load(spark, sf, "documents"), load(spark, sf, "benchmark"))
    text = df._jdf.queryExecution().toString()
    assert "INSET" not in text.upper() and "CartesianProduct" not in text and "Python" not in text
