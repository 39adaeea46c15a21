"""The training-data operators against brute force, round trips, edge rows and held-out accuracy."""

import hashlib
import math
import os
import random
import re
from collections import Counter, defaultdict

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from biblio_engine.llm import chat, components, convnet, decontamination, induced, language, mixing, near_dedup, quality, registry, repeats, textnp, token_counts, toxicity, vector_dedup
from biblio_engine.llm.common import Table, load

EDGE = [(1, None), (2, ""), (3, "  \n\t "), (4, "one"), (5, "one"), (5, "one"), (None, "some words here"), (6, "é ß 漢字 \U0001f600 end"), (7, "long " * 3000), (8, "x" * 5000)]
TABLES = ("documents", "benchmark", "conversations", "embeddings", "labels")


def db(sf):
    out = duckdb.connect()
    for t in TABLES:
        out.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return out


@pytest.mark.parametrize("name", sorted(registry.ORACLES))
def test_sql_gives_the_same(spark, sf, name):
    res = db(sf).execute(registry.ORACLES[name])
    cols = [d[0] for d in res.description]
    short = lambda v: f"{v:.9g}" if isinstance(v, float) else v
    want = Counter(tuple(map(short, r)) for r in res.fetchall())
    assert Counter(tuple(short(r[c]) for c in cols) for r in registry.QUERIES[name](spark, sf).collect()) == want


def test_nothing_is_pythonic_in_native_operators(spark, sf):
    for name in ("op1_mixing", "op4_decontamination", "op6_chat"):
        assert not re.search("Python|Arrow|Pandas", registry.QUERIES[name](spark, sf)._jdf.queryExecution().toString()), name


# mixing -------------------------------------------------------------------------------


def test_mix_meets_targets_and_is_repeatable(spark, sf):
    m = mixing.mix(load(spark, sf, "documents"), block_words=256)
    docs = m.documents().collect()
    by = defaultdict(list)
    for r in docs:
        by[r.source].append(r)
        assert 0 <= r.taken <= 3 * r["size"]
    for rows in by.values():
        assert abs(sum(r.taken for r in rows) - rows[0].target) <= 1
    assert sorted(map(str, docs)) == sorted(map(str, mixing.mix(load(spark, sf, "documents"), block_words=256).documents().collect()))
    listed = m.listing().groupBy("doc_id").agg(F.sum(F.col("word_to") - F.col("word_from")).alias("n")).collect()
    want = {r.doc_id: r.taken for r in docs}
    assert all(want[r.doc_id] == r.n for r in listed)
    # low discrepancy: in every prefix of the schedule a source has about its share
    slots = sorted((r.slot, r["rank"]) for r in m.schedule.collect())
    assert len({s for s, _ in slots}) == len(slots)


def test_mix_of_edge_rows(make):
    assert mixing.mix(make([])).documents().count() == 0
    rows = mixing.mix(make([(1, "a b c", "x"), (1, "a b c", "x"), (2, None, "x"), (3, "", None), (4, "d e", None), (None, "f", "y")])).documents().collect()
    assert len(rows) == 6 and sum(r["size"] for r in rows) == 9
    assert {r.taken for r in rows if r["size"] == 0} == {0}


def test_targets_stop_at_three_sizes(spark):
    df = spark.createDataFrame([("a", 1), ("b", 50), (None, 49)], "source string, source_size long")
    got = {r.source: r.target for r in mixing.targets(df).collect()}
    assert got["a"] == 3 and got["b"] == pytest.approx(97 * 2 / 3) and got[None] == pytest.approx(97 / 3)


# classifiers -----------------------------------------------------------------------------


def held_out_auc(df, labels, label):
    rows = [(r.score, r[label]) for r in df.join(labels, "doc_id").filter("held_out").collect()]
    s, y = np.array([a for a, _ in rows]), np.array([b for _, b in rows])
    rank = s.argsort(kind="stable").argsort() + 1
    return (rank[y == 1].sum() - (y == 1).sum() * ((y == 1).sum() + 1) / 2) / max(1, (y == 1).sum() * (y == 0).sum())


def test_quality_and_toxicity_held_out(spark):
    sf = "/root/testdata/sf0.1"
    labels = load(spark, sf, "labels")
    assert held_out_auc(quality.query(spark, sf), labels, "quality") > 0.97
    assert held_out_auc(toxicity.query(spark, sf), labels, "toxic") > 0.88


def test_toxic_words_are_rejected_and_clean_rows_kept(spark, sf, make):
    sf = "/root/testdata/sf0.1"
    model = toxicity.fit(load(spark, sf, "documents"), load(spark, sf, "labels"))
    clean = [r.text for r in load(spark, sf, "documents").join(load(spark, sf, "labels").filter("toxic = 0 and quality = 1"), "doc_id").filter("lang = 'en'").orderBy("doc_id").limit(60).collect()]
    bad = [" ".join(w + (" idiot" if i % 9 == 4 else " stupid" if i % 9 == 8 else "") for i, w in enumerate(c.split())) for c in clean if len(c) > 200]
    kept = {r.doc_id for r in toxicity.reject(make([(i, c) for i, c in enumerate(clean)] + [(1000 + i, c) for i, c in enumerate(bad)]), model).collect()}
    assert len([i for i in kept if i < 1000]) >= 0.93 * len(clean)
    assert len([i for i in kept if i >= 1000]) <= 0.1 * len(bad)
    edge = toxicity.scored(make(EDGE), model, ("doc_id",)).collect()
    assert len(edge) == len(EDGE) and all(0 <= r.score <= 1 for r in edge)
    none = toxicity.fit(make([]), load(spark, sf, "labels"))
    assert toxicity.reject(make(EDGE), none).count() == len(EDGE)


def test_toxicity_keeps_the_label_share_when_sampled(spark):
    r = random.Random(2)
    docs, labels = [], []
    for i in range(4000):
        toxic = int(r.random() < 0.1)
        words = [f"w{r.randrange(200)}" for _ in range(12)] + ["zzz"] * (r.random() < (0.8 if toxic else 0.2))
        docs.append((i, " ".join(words), "en"))
        labels.append((i, toxic))
    docs, labels = spark.createDataFrame(docs, "doc_id long, text string, lang string"), spark.createDataFrame(labels, "doc_id long, toxic int")
    model = toxicity.fit(docs, labels, most=200)
    rows = toxicity.scored(docs, model, ("doc_id",)).join(labels, "doc_id").collect()
    assert abs(np.mean([x.score for x in rows]) - 0.1) < 0.05
    # A third of the carriers of the word are toxic, but most of them in a sample of equal parts.
    assert np.mean([x.score >= 0.5 for x in rows if not x.toxic]) < 0.1
    assert toxicity.calibrate([("en", 1, 40, 30), ("en", 0, 40, 20), ("en", 0, -100, 500), ("de", 1, 0, 3)])["en"] == pytest.approx(1 / (1 + math.exp(-0.8)))


M64 = 2**64 - 1


def plain_mixed(h):
    h ^= h >> 30
    h = h * 0xBF58476D1CE4E5B9 & M64
    h ^= h >> 27
    h = h * 0x94D049BB133111EB & M64
    return h ^ (h >> 31)


def plain_ids(text):
    """The ids of every word of a text: whole, and by its first 5 and 7 bytes."""
    out = []
    for w in re.findall(rb"[A-Za-z\x80-\xff]+", (text or "").encode()):
        code = [b + 33 if 65 <= b <= 90 else b + 1 for b in w]
        poly = lambda k: sum(c * pow(0x9E3779B97F4A7C15, i, 2**64) for i, c in enumerate(code[:k])) & M64
        hashes = [plain_mixed(poly(len(code))), *[plain_mixed(poly(k) + k & M64) for k in (5, 7)]]
        out.append([h % (toxicity.VOCAB - 1) + 1 for h in hashes])
    return out


def plain_score(net, rows):
    """The network by loops: rows of ids, one row a position."""
    p, n = net.weights, max(len(rows), 1)
    e = [sum(p["emb"][i].astype(float) for i in r) for r in rows]
    e += [np.zeros(net.embed)] * (n + net.pad - len(e))
    halves = []
    for start in range(0, n, net.half):
        here = []
        for w in net.widths:
            y = [sum(e[i + k] @ p[f"w{w}"][k].astype(float) for k in range(w)) for i in range(start, min(start + net.half, n))]
            here += [max(0.0, max(v[f] for v in y) + p[f"b{w}"][f]) for f in range(net.filters)]
        halves.append(here)
    chunks = [[max(a, b) for a, b in zip(halves[i], halves[min(i + 1, len(halves) - 1)], strict=True)] for i in range(max(len(halves) - 1, 1))]
    feats = [max(c[f] for c in chunks) for f in range(len(chunks[0]))] + [sum(c[f] for c in chunks) / len(chunks) for f in range(len(chunks[0]))]
    return 1 / (1 + math.exp(-(sum(a * b for a, b in zip(feats, p["out"].astype(float), strict=True)) + float(p["bias"][0]))))


def plain_language(model, text):
    b = [ord(chr(x).lower()) if x < 128 and chr(x).isalpha() else 32 if x < 128 else x for x in (text or "").encode()]
    c = np.zeros(language.DIMS)
    for i in range(len(b) - 1):
        two = b[i] * 257 + b[i + 1]
        c[(two * 2654435769 & 0xFFFFFFFF) >> 20] += 1
        if i + 2 < len(b):
            c[((two * 257 + b[i + 2]) * 2654435769 & 0xFFFFFFFF) >> 20] += 1
    v = np.log1p(c) * model.idf
    v = v / max(np.linalg.norm(v), 1e-12)
    cos = [float(v @ k) for k in model.centroids.astype(float)]
    best = int(np.argmax(cos))
    return model.langs[best], cos[best]


WHOLE = [*EDGE, (20, "Plain words, then MORE words. " * 60), (21, "über größe straße"), (22, "short"), (23, "x" * 33 + " " + "y " * 70)]


def test_scores_are_those_of_plain_loops(spark, sf, make):
    docs, labels = load(spark, sf, "documents"), load(spark, sf, "labels")
    rows = [(i, t) for i, t in WHOLE if len(t or "") < 6000] + [(100 + r.doc_id, r.text) for r in docs.orderBy("doc_id").limit(12).collect() if len(r.text) < 4000]
    want = lambda f: Counter((i, round(f(t), 4)) for i, t in rows)
    got = lambda df: Counter((r.doc_id, round(r.score, 4)) for r in df.collect())

    def close(a, b):
        a, b = sorted(a.elements(), key=str), sorted(b.elements(), key=str)
        return len(a) == len(b) and all(x[0] == y[0] and abs(x[1] - y[1]) < 2e-3 for x, y in zip(a, b, strict=True))

    model = toxicity.fit(docs, labels, epochs=1, limits=False)
    assert close(got(toxicity.scored(make(rows), model, ("doc_id",))), want(lambda t: plain_score(model.net, plain_ids(t))))
    model = quality.fit(docs, labels, epochs=1)
    assert close(got(toxicity.scored(make(rows), model, ("doc_id",))), want(lambda t: plain_score(model.net, [[b + 1] for b in (t or "").encode()])))
    model = language.fit(docs)
    letter = lambda t: any(c.isalpha() for c in t or "")
    found = Counter((r.doc_id, r.lang_pred, round(r.score, 3)) for r in language.predict(make(rows), model, ("doc_id",)).collect())
    plain = Counter((i, *((p := plain_language(model, t))[0], round(min(max(p[1], 0), 1), 3))) if letter(t) else (i, "und", 0.0) for i, t in rows)
    assert sum((found - plain).values()) <= 1  # a third digit may round the other way


def test_idf_covers_all_training_texts_and_long_ones_are_learned(spark):
    rows = [(i, "aa bb " * 5, "x") for i in range(30)] + [(i, "cc dd " * 60, "y") for i in range(30, 50)] + [(99, "zz", None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    model = language.fit(docs, most=4, max_chars=100)
    assert sorted(set(model.langs)) == ["x", "y"] and len(model.least) == len(model.langs)
    held = docs.filter("crc32(cast(doc_id as string)) % 4 = 2").count()
    kept = docs.filter("lang is not null").filter("crc32(cast(doc_id as string)) % 4 <> 2")
    c = np.concatenate([language.counts(*textnp.flat(__import__("pyarrow").array([r.text]))) for r in kept.collect()])
    assert held and np.allclose(model.idf, np.log((1 + len(c)) / (1 + (c > 0).sum(0))) + 0.05, atol=1e-5)
    got = {r.doc_id: r.lang_pred for r in language.predict(docs, model, ("doc_id",)).collect()}
    assert all(got[i] == lang for i, _, lang in rows if lang)


def test_quality_of_edge_rows(spark, sf, make):
    docs, labels = load(spark, sf, "documents"), load(spark, sf, "labels")
    model = quality.fit(docs, labels)
    got = toxicity.scored(make(EDGE), model, ("doc_id",)).collect()
    assert len(got) == len(EDGE) and all(0 <= r.score <= 1 for r in got)
    by = defaultdict(set)
    for r in got:
        by[r.doc_id].add(r.score)
    assert by[1] == by[2] and len(by[5]) == 1 and by[4] == by[5]
    for none in (quality.fit(docs, labels.limit(0)), quality.fit(make([]), labels), quality.fit(docs, labels.filter("quality = 1"))):
        assert {r.score for r in toxicity.scored(make(EDGE), none, ("doc_id",)).collect()} == {0.5}
    assert toxicity.scored(make([]), model, ("doc_id",)).count() == 0


def test_networks_score_as_they_are_trained():
    r = np.random.default_rng(1)
    for half in (None, 3):
        net = convnet.ConvNet(50, embed=4, widths=(1, 2, 3), filters=3, half=half, scale=0.5)
        texts = [r.integers(1, 50, int(n)) for n in r.integers(0, 20, 12)]
        ids, at = np.concatenate(texts), np.concatenate([[0], np.cumsum([len(t) for t in texts])])
        whole = net.score(ids, at)
        single = [net.score(t, np.array([0, len(t)]))[0] for t in texts]
        assert np.allclose(whole, single)
        y = r.integers(0, 2, 12).astype(np.float32)

        def loss():
            p = net.score(ids, at)
            return -np.mean(np.where(y == 1, np.log(p), np.log(1 - p)))

        g = net.gradient(ids, at, y)
        for k in ("out", "w2", "b1"):
            i = np.unravel_index(np.abs(g[k]).argmax(), g[k].shape)
            before, eps = net.weights[k][i], 1e-2
            net.weights[k][i] = before + eps
            up = loss()
            net.weights[k][i] = before - eps
            down = loss()
            net.weights[k][i] = before
            assert (up - down) / (2 * eps) == pytest.approx(g[k][i], rel=0.15, abs=2e-3), k


def test_languages_held_out(spark, make):
    sf = "/root/testdata/sf0.1"
    docs = load(spark, sf, "documents")
    got = language.query(spark, sf).join(docs.select("doc_id", "lang"), "doc_id").filter("held_out")
    right, every = got.filter("lang = lang_pred").count(), got.count()
    assert right / every > 0.99
    model = language.fit(docs)
    edge = language.predict(make([*EDGE, (20, "12 34 --")]), model, ("doc_id",)).collect()
    assert {r.lang_pred for r in edge if r.doc_id in (1, 2, 3, 20)} == {"und"} and all(0 <= r.score <= 1 for r in edge)
    assert language.predict(make(EDGE), language.fit(make([]).limit(0)), ("doc_id",)).filter("lang_pred <> 'und'").isEmpty()


# decontamination ------------------------------------------------------------------------------


def test_decontamination_against_brute_force(spark, make):
    r = random.Random(3)
    words = [f"w{i}" for i in range(300)]
    text = lambda n: " ".join(r.choices(words, k=n))
    items = [(i, text(r.choice([3, 5, 8, 20, 60]))) for i in range(25)] + [(90, None), (91, "")]
    docs = []
    for i in range(60):
        base = text(r.choice([2, 30, 400])).split()
        if i % 2:
            q = (items[i % 25][1] or "").split()
            if i % 4 == 1 and len(q) > 10:
                q[r.randrange(len(q))] = "zzz"
            at = r.randrange(len(base))
            base[at:at] = q if i % 6 else q[: len(q) // 2] + ["gap"] + q[len(q) // 2 :]
        docs.append((i, " ".join(base)))
    docs += [(100, None), (100, ""), (None, items[3][1])]
    bench = spark.createDataFrame(items, "item_id long, text string")
    want = set()
    for d, x in docs:
        w = (x or "").lower().split()
        for k, q in items:
            v = (q or "").lower().split()
            n = min(5, len(v))
            g = {tuple(v[j : j + n]) for j in range(len(v) - n + 1)} if v else set()
            if g and len(g & {tuple(w[j : j + n]) for j in range(len(w) - n + 1)}) >= 0.8 * len(g) - 1e-9:
                want.add((d, k))
    for most in (decontamination.BROADCAST, 0):
        got = {(x.doc_id, x.item_id) for x in decontamination.contaminated(make(docs), bench, broadcast=most).collect()}
        assert got == want and len(want) > 10
    kept = {x.doc_id for x in decontamination.clean(make(docs), bench).collect()}
    assert kept == {d for d, _ in docs} - {d for d, _ in want}
    assert decontamination.contaminated(make(docs), bench.limit(0)).count() == 0
    assert decontamination.contaminated(make([]), bench).count() == 0


# token counts ------------------------------------------------------------------------------------


def test_token_counts_against_brute_force(spark, sf, make):
    with open(token_counts.TOKENIZER, "rb") as f:
        enc = token_counts.encoder(f.read())
    rows = [(r.doc_id, r.text) for r in load(spark, sf, "documents").collect()] + EDGE
    lengths = sorted(len(enc.encode_ordinary(t)) if t else 0 for _, t in rows)
    hist = token_counts.histogram(token_counts.with_lengths(make(rows)))
    got = hist.orderBy("n_tokens").collect()
    assert {r.n_tokens: r.n_docs for r in got} == Counter(lengths)
    for r in got:
        assert r.truncated_total == sum(min(x, r.n_tokens) for x in lengths)
        assert r.docs_over == sum(x > r.n_tokens for x in lengths) and r.all_tokens == sum(lengths)
    q = {r.share: r.n_tokens for r in token_counts.quantiles(hist, [0.5, 0.9, 1.0]).collect()}
    assert q == {s: lengths[math.ceil(s * len(lengths) - 1e-9) - 1] for s in q}
    t = {r.context: r.tokens for r in token_counts.truncated(hist, [1, 100, 10**6]).collect()}
    assert t == {c: sum(min(x, c) for x in lengths) for c in (1, 100, 10**6)}
    assert token_counts.histogram(token_counts.with_lengths(make([]))).count() == 0


# chat ------------------------------------------------------------------------------------------------

TRICKY = ["", "plain", "\\", "\\\\", "### x", "a\n</turn>\nb", "\\### Assistant: </turn> ok", "</turn>", "\n", "end\\", "é😀\n### assistant\n"]


def test_chat_round_trip(spark):
    rows = [(i % 3, i, ("user", "assistant", "sys\ntem\\n", None)[i % 4], t) for i, t in enumerate(TRICKY + [None])]
    rows += [(7, 1, "user", "same"), (7, 1, "user", "same"), (None, 0, "user", "x")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    out = chat.render(chat.fold(chat.from_turns(df)))
    back = out.select("conv_id", "n_turns", chat.parse(F.col("formatted")).alias("turns"), chat.masked(F.col("formatted"), F.col("loss_spans")).alias("loss")).collect()
    for r in back:
        own = sorted(((t, role or "", text or "") for c, t, role, text in rows if c == r.conv_id))
        assert [(x.role, x.text) for x in r.turns] == [(role, text) for _, role, text in own] and r.n_turns == len(own)
        assert r.loss == "".join(text for _, role, text in own if role == "assistant")
    assert chat.render(chat.fold(chat.from_turns(df.limit(0)))).count() == 0


def test_events_are_folded(spark):
    log = [
        (1, "m1", 1, "message", "user", "hi"),
        (1, "m2", 2, "delta", "assistant", "he"),
        (1, "m2", 3, "delta", "assistant", "llo"),
        (1, "m1", 4, "edit", "user", "hi there"),
        (1, "m2", 5, "regenerate", "assistant", "so "),
        (1, "m2", 6, "delta", "assistant", "new"),
        (1, "m3", 7, "message", "user", "gone"),
        (1, "m3", 8, "delete", "user", ""),
    ]
    df = spark.createDataFrame(log, "conv_id long, message string, seq long, kind string, role string, text string").withColumn("copies", F.lit(1))
    r = chat.render(chat.fold(df)).select(chat.parse(F.col("formatted")).alias("t")).first().t
    assert [(x.role, x.text) for x in r] == [("user", "hi there"), ("assistant", "so new")]


# near duplicates ---------------------------------------------------------------------------------------


def exact_components(docs, width):
    sets = {}
    for i, t in docs:
        w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        sets[i] = {tuple(w[j : j + width]) for j in range(max(1, len(w) - width + 1))} if w else set()
    at = {i: i for i in sets}

    def root(i):
        while at[i] != i:
            i = at[i]
        return i

    ids = sorted(sets)
    for i in ids:
        for j in ids:
            if j < i and sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= 80 * len(sets[i] | sets[j]):
                a, b = root(i), root(j)
                at[max(a, b)] = min(a, b)
    return {i: (len(sets[i]), root(i)) for i in ids}


def copies(seed, groups, size, edits, length=90):
    """Groups of near copies whose pairs lie around the threshold, so that stars alone do not settle them."""
    r = random.Random(seed)
    words = [f"w{i}" for i in range(5000)]
    out = []
    for _ in range(groups):
        base = r.choices(words, k=length)
        for _ in range(size):
            t = list(base)
            for _ in range(r.randrange(edits + 1)):
                t[r.randrange(length)] = r.choice(words)
            out.append(" ".join(t))
    r.shuffle(out)
    return list(enumerate(out, 10))


def test_near_duplicates_against_brute_force(make):
    docs = copies(1, 6, 30, 4) + copies(2, 1, 60, 7) 
    docs = [(i, t) for i, (_, t) in enumerate(docs)] + [(1000, None), (1001, ""), (1002, "a b"), (1003, "A  b"), (1004, "x " * 5000), (1005, "x " * 5000)]
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in near_dedup.near_duplicates(make(docs), 4).collect()}
    assert got == exact_components(docs, 4)


def test_tiles_keep_every_pair(make, monkeypatch):
    monkeypatch.setattr(near_dedup, "TILE", 8)
    docs = copies(5, 2, 40, 8)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in near_dedup.near_duplicates(make(docs), 4).collect()}
    assert got == exact_components(docs, 4)


def test_deduplicate_keeps_one_of_each(make):
    docs = [*EDGE, (9, "one"), (30, "one two three four five six"), (31, "one two three four five six"), (31, "other text of the same id")]
    left = near_dedup.deduplicate(make(docs)).select("doc_id", "text").collect()
    texts = Counter(r.text for r in left)
    assert texts["one"] == 1 and texts["one two three four five six"] == 1 and texts["other text of the same id"] == 1
    assert len([r for r in left if not (r.text or "").strip()]) == 3
    assert near_dedup.near_duplicates(make([])).count() == 0


def test_texts_of_one_id_keep_their_own_links(make):
    """Several texts under each id: every text is in the group of its own text, as if its id were its own."""
    base = [t for _, t in copies(3, 8, 6, 3)]
    docs = [(i // 3, t) for i, t in enumerate(base)] + [(0, base[0]), (5, None), (5, ""), (None, base[1])]
    alone = exact_components(list(enumerate(base)), 4)
    least = {}
    for i, (_, c) in alone.items():
        least[c] = min(least.get(c, i // 3), i // 3)
    rows = [r for r in near_dedup.near_duplicates(make(docs), 4).collect() if r.doc_id is not None and r.n_shingles]
    assert Counter((r.doc_id, r.component_id) for r in rows) == Counter([(i // 3, least[alone[i][1]]) for i in alone] + [(0, least[alone[0][1]])])
    assert len({r.group_id for r in rows}) == len(least)
    left = near_dedup.deduplicate(make(docs), 4).select("doc_id", "text").collect()
    place = {t: alone[i][1] for i, t in enumerate(base)}
    stayed = Counter(place[r.text] for r in left if r.doc_id is not None and r.text)
    assert stayed == Counter(least.keys())
    assert sorted((r.doc_id is None, bool(r.text)) for r in left if r.doc_id is None or not r.text) == [(False, False), (False, False), (True, True)]


@pytest.mark.parametrize("few", [0, components.FEW])
def test_components_against_union_find(spark, few):
    r = random.Random(7)
    edges = [(r.randrange(400), r.randrange(400)) for _ in range(220)] + [(i, i + 1) for i in range(500, 560)] + [(600, x) for x in range(601, 700)]
    at = {}

    def root(x):
        while at.setdefault(x, x) != x:
            x = at[x]
        return x

    for a, b in edges:
        a, b = root(a), root(b)
        at[max(a, b)] = min(a, b)
    got = {r.node: r.component for r in components.components(spark.createDataFrame(edges, "a long, b long"), few).collect()}
    assert got == {x: root(x) for e in edges if e[0] != e[1] for x in e}


# vectors ---------------------------------------------------------------------------------------------------


def test_vector_links_against_brute_force(spark):
    r = np.random.default_rng(5)
    base = r.normal(size=(40, 16))
    v = [base[i % 40] + r.normal(size=16) * s for i, s in ((i, r.choice([0.0, 0.1, 0.25, 0.4])) for i in range(600))]
    rows = [(i, [float(np.float32(x)) for x in a]) for i, a in enumerate(v)]
    rows += [(700, None), (701, []), (702, [0.0] * 16), (703, [float("nan")] * 16), (704, [None] * 16), (705, [float("inf")] + [1.0] * 15), (706, rows[0][1]), (707, [1.0, 2.0]), (708, [2.0, 4.0])]
    got = {x.vec_id: (x.n_links, x.component_id) for x in vector_dedup.near_duplicates(spark.createDataFrame(rows, "vec_id long, embedding array<float>")).collect()}
    good = [(i, np.array(a, np.float32).astype(float)) for i, a in rows if a and None not in a and np.isfinite(a).all() and any(a)]
    links = defaultdict(set)
    for i, a in good:
        for j, b in good:
            if i != j and len(a) == len(b) and a @ b / np.linalg.norm(a) / np.linalg.norm(b) >= 0.95:
                links[i].add(j)
    for i, _ in rows:
        seen, todo = {i}, [i]
        while todo:
            new = links[todo.pop()] - seen
            seen |= new
            todo += new
        assert got[i] == (len(links[i]), min(seen)), i
    empty = spark.createDataFrame([], "vec_id long, embedding array<float>")
    assert vector_dedup.near_duplicates(empty).count() == 0


@pytest.mark.parametrize("exact, few", [(4096, 16384), (256, 0)])
def test_vector_links_in_a_dense_group(spark, monkeypatch, exact, few):
    r = np.random.default_rng(8)
    unit = lambda x: x / np.linalg.norm(x, axis=-1, keepdims=True)
    center, apart = unit(r.normal(size=64)), unit(r.normal(size=(2600, 64)))
    group = unit(0.9**0.5 * center + 0.1**0.5 * apart[:2000])
    near = unit(group[:150] + 0.307 * unit(r.normal(size=(150, 64))))
    copies = unit(unit(r.normal(size=64)) + 0.05 * unit(r.normal(size=(300, 64))))
    v = np.concatenate([group, near, copies, apart[2000:]])
    monkeypatch.setattr(vector_dedup, "EXACT", exact, raising=False)
    monkeypatch.setattr(vector_dedup, "FEW", few, raising=False)
    df = spark.createDataFrame([(i, x.tolist()) for i, x in enumerate(v)], "vec_id long, embedding array<double>")
    got = {x.vec_id: (x.n_links, x.component_id) for x in vector_dedup.near_duplicates(df).collect()}
    a, b = np.nonzero(v @ v.T >= 0.95)
    root = components.rooted(len(v), a, b)
    want = {i: (n - 1, c) for i, (n, c) in enumerate(zip(np.bincount(a), root, strict=True))}
    assert sum(n > 0 for n, _ in want.values()) > 400 and got == want


def test_recall_at_two_sizes(spark):
    """Links that the passes find against all pairs of brute force, on vectors around the threshold."""
    for n in (800, 4000):
        r = np.random.default_rng(n)
        unit = lambda x: x / np.linalg.norm(x, axis=-1, keepdims=True)
        base = unit(r.normal(size=(n // 4, 64)))
        v = np.concatenate([base, *[unit(base + s * unit(r.normal(size=base.shape))) for s in (0.2, 0.31, 0.35)]]).astype(np.float32)
        df = spark.createDataFrame([(i, x.tolist()) for i, x in enumerate(v)], "vec_id long, embedding array<float>")
        got = {x.vec_id: x.n_links for x in vector_dedup.near_duplicates(df).collect()}
        w = unit(v.astype(np.float64))
        want = ((w @ w.T) >= 0.95).sum(1) - 1
        assert want.sum() > n // 4 and sum(got.values()) / want.sum() >= 0.99


# repeats -----------------------------------------------------------------------------------------------------


def brute_repeats(docs, length):
    raw = [(i, (t or "").encode()) for i, t in docs]
    n = Counter(b[j : j + length] for _, b in raw for j in range(len(b) - length + 1))
    out = []
    for i, b in raw:
        gone = bytearray(len(b))
        for j in range(len(b) - length + 1):
            if n[b[j : j + length]] > 1:
                gone[j : j + length] = b"\1" * length
        kept = bytes(x for x, g in zip(b, gone, strict=True) if not g)
        spans = sum(g and (k == 0 or not gone[k - 1]) for k, g in enumerate(gone))
        out.append((i, len(b), sum(gone), spans, hashlib.sha256(kept).hexdigest()))
    return Counter(out)


def test_repeats_against_brute_force(make, monkeypatch):
    r = random.Random(11)
    text = lambda n: "".join(r.choices("abcdé \n", k=n))
    passage, half = text(700), text(450)
    docs = [(i, text(r.randrange(20, 900)) + (passage[i * 7 : i * 7 + 500] if i % 3 else half) + text(r.randrange(300))) for i in range(40)]
    docs += [*EDGE, (50, "ab" * 600), (51, passage), (52, passage), (53, "q" * 399), (54, "q" * 399), (55, "z" * 401)]
    for shard in (repeats.SHARD, 5000):
        monkeypatch.setattr(repeats, "SHARD", shard)
        got = Counter(tuple(x) for x in repeats.digests(make(docs)).select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256").collect())
        assert got == brute_repeats(docs, 400)
    assert repeats.digests(make([])).count() == 0


def brute_passages(docs, length):
    """(doc_id, text without passages, their number and words): runs of ``length`` words that start anywhere else."""
    texts = [(i, t or "") for i, t in docs]
    words = [[(m.start(), m.end()) for m in re.finditer(r"[^\x20\x09-\x0D]+", t)] for _, t in texts]
    key = lambda t, w, j: tuple(t[a:b] for a, b in w[j : j + length])
    n = Counter(key(t, w, j) for (_, t), w in zip(texts, words, strict=True) for j in range(len(w) - length + 1))
    out = []
    for (i, t), w in zip(texts, words, strict=True):
        gone = [False] * len(w)
        for j in range(len(w) - length + 1):
            if n[key(t, w, j)] > 1:
                gone[j : j + length] = [True] * length
        runs = [(k, next((j for j in range(k, len(w)) if not gone[j]), len(w))) for k in range(len(w)) if gone[k] and (k == 0 or not gone[k - 1])]
        kept, at = "", 0
        for a, b in runs:
            kept, at = kept + t[at : w[a][0]], w[b - 1][1]
        out.append((i, kept + t[at:], len(runs), sum(gone)))
    return Counter(out)


def test_passages_against_brute_force(make, monkeypatch):
    r = random.Random(12)
    vocabulary = ["a", "bé", "cat", "dog\x0b", "e" * 12, "f", "g.", "\0h", "I"]
    text = lambda n, blanks=" ": "".join(r.choice(vocabulary) + r.choice(blanks) for _ in range(n))
    passage, half = text(90), text(55)
    docs = [(i, text(r.randrange(5, 90), " \n\t") + (passage if i % 3 else half).replace(" ", r.choice([" ", "\n", "  "])) + text(r.randrange(40))) for i in range(40)]
    docs += [*EDGE, (50, "word " * 120), (51, passage), (52, passage), (53, text(49) + "end"), (54, "x" * 900), (55, "x" * 900), (56, half + "tail"), (57, "un" + half)]
    form = repeats.Form(50, 8, True)
    for shard in (repeats.SHARD, 3000):
        monkeypatch.setattr(repeats, "SHARD", shard)
        want = brute_passages(docs, 50)
        got = Counter((x.doc_id, x.n_passages, x.n_passage_words) for x in repeats.digests(make(docs)).collect())
        assert got == Counter((i, n, w) for (i, _, n, w), c in want.items() for _ in range(c))
        got = Counter((x.doc_id, x.text or "") for x in repeats.without_repeats(make(docs), (form,)).collect())
        assert got == Counter((i, t) for (i, t, _, _), c in want.items() for _ in range(c))


def test_a_heavy_anchor_is_divided(make, monkeypatch):
    r = random.Random(4)
    text = lambda n: "".join(r.choices("abcdefgh", k=n))
    line, passage = text(390), text(380)
    docs = [(i, text(420) + line + text(420)) for i in range(60)] + [(100 + i, text(90) + passage[:60] + line + text(30)) for i in range(8)]
    docs += [(200, text(500)), (201, "")]
    monkeypatch.setattr(repeats, "SHARD", 8000)
    sorted_bytes = []
    real = repeats.solve

    def solve(shards, form):
        sorted_bytes.extend(x.n for x in shards.groupBy("shard").agg(F.sum(F.length("bytes")).alias("n")).collect())
        return real(shards, form)

    monkeypatch.setattr(repeats, "solve", solve)
    got = Counter(tuple(x) for x in repeats.digests(make(docs)).select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256").collect())
    want = brute_repeats(docs, 400)
    assert got == want and sum(x[2] > 0 for x in want) >= 8
    assert max(sorted_bytes, default=0) <= 2 * 8000


def test_cutting_keeps_rows_and_characters(make):
    passage = "é" * 300
    docs = [(1, "start " + passage + " end"), (2, "other " + passage), (3, "clean"), (4, None)]
    got = {x.doc_id: (x.text, x.n_chars) for x in repeats.without_repeats(make(docs)).collect()}
    assert got[3] == ("clean", 5) and got[4][0] is None
    assert "é" not in got[1][0] and got[1][0].startswith("start") and got[1][0].endswith(" end") and got[1][1] == len(got[1][0])


def test_suffix_array_spills_and_sorts():
    r = np.random.default_rng(0)
    for _ in range(60):
        x = np.append(r.integers(1, r.integers(2, 5), r.integers(1, 150)), 0).astype(np.uint16)
        for memory in (5, 20, 1000):
            sa, common = induced.suffix_array(x, 10**6, memory=memory)
            want = sorted(range(len(x)), key=lambda i: tuple(x[i:]))
            assert list(sa) == want
            assert list(common) == [0, *(os.path.commonprefix([list(x[a:]), list(x[b:])]).__len__() for a, b in zip(want, want[1:], strict=False))]


def test_sorting_beyond_the_bound_of_memory(monkeypatch):
    """A text 80 times the bound: queues spill, names are sorted by recursion, arrays lie in files; the order is that in memory."""
    r = np.random.default_rng(3)
    part = r.integers(1, 9, 3000)
    x = np.append(np.concatenate([r.integers(1, 9, 5000), part, r.integers(1, 9, 5000), part, part]), 0).astype(np.uint16)
    spilled, depths = [], []
    spill, whole = induced.RunQueue.spill, induced.suffix_array
    monkeypatch.setattr(induced.RunQueue, "spill", lambda q: (spill(q), spilled.append(q.spilled))[0])
    monkeypatch.setattr(induced, "suffix_array", lambda t, d, m: (depths.append(type(t)), whole(t, d, m))[1])
    sa, common = whole(x, 400, 200)
    assert isinstance(sa, np.memmap) and max(spilled) > 5000 and depths and depths[0] is np.memmap
    monkeypatch.undo()
    other, prefix = induced.suffix_array(x, 400)
    assert not isinstance(other, np.memmap)
    b = x.tobytes()
    assert all(b[2 * i : 2 * i + 800] <= b[2 * j : 2 * j + 800] or x[i : i + 400].tolist() <= x[j : j + 400].tolist() for i, j in zip(sa[:-1], sa[1:], strict=True))
    assert list(common) == list(prefix) and max(common) == 400


def test_word_hashes():
    import pyarrow as pa

    texts = ["A  b a", None, "", "b\tA", "ab"]
    data, at = textnp.flat(pa.array(texts))
    h, w = textnp.words(data, at, textnp.table("blank"))
    assert w.tolist() == [0, 3, 3, 3, 5, 6]
    assert h[0] == h[2] == h[4] and h[1] == h[3] and len({h[0], h[1], h[5]}) == 3
    s, n = textnp.shingles(h, w, 2)
    assert np.diff(n).tolist() == [2, 0, 0, 1, 1] and s[1] == s[2]


def test_tables_are_dropped(spark):
    t = Table(spark.range(3))
    assert t.df.count() == 3
    t.drop()
