"""MinHash near-dedup of documents by word shingles.

1. Every whole text becomes its set of shingle hashes; of each set are kept its
   size, a 128-bit digest and ``bands * rows`` minima under universal hashes.
2. Documents of one digest have one set: the least id stands for them.
3. Banding: representatives that share a band's minima are candidates.  In every
   bucket all are compared with the least one (a star, linear in the bucket), first
   by signature, then exactly on full sets made anew from the texts.
4. Components of the links by large-star and small-star rounds.
5. Clusters of connected buckets that still hold several components are the rest:
   there, all pairs of different components that share a band are compared, in
   square tiles of bounded size that hold the texts, so that no link is lost and
   only a spanning set of links leaves a tile.  Then components again.

With 20 bands of 3 rows a pair of similarity 0.8 meets in no band with chance
(1 - 0.8^3)^20, below one in a million.

Defined results: texts without words have size 0 and are linked with nothing; a
null id is in no component (null) and is kept; rows of one id and different texts
are separate, each in the group of its own text (``group_id``), though groups whose
least id is the same show the same component_id; repeated rows share their component;
empty tables give no rows.  Where ids repeat, numbers above the largest id stand for
their other texts, so that 2^62 bounds such ids.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Table, load, release
from .components import components, rooted
from .textnp import distinct, mixed, pieces, shingles, small_batches, table, words

BANDS, ROWS = 20, 3
PERCENT = 80
#: A pair of similarity 0.8 has a signature below this with chance 5e-8 (below 0.55: 3e-6, and one was met).
SIGNATURE = 0.5
#: Texts, and bytes of texts, that a side of a tile is planned for.
TILE, TILE_BYTES = 512, 4 << 20
CODES = table("blank")


def hash_family(n: int, seed: int = 11) -> tuple[np.ndarray, np.ndarray]:
    """Odd multipliers and offsets of the universal family x -> high bits of a * x + b."""
    r = np.random.default_rng(seed)
    return r.integers(0, 2**63, n, dtype=np.uint64) * np.uint64(2) + np.uint64(1), r.integers(0, 2**63, n, dtype=np.uint64)


def sets_of(data: np.ndarray, offsets: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    return distinct(*shingles(*words(data, offsets, CODES), width))


def sketches(docs: DataFrame, width: int) -> DataFrame:
    """doc_id, text_key, n_shingles, d1, d2 (digest), minima (empty without words)."""
    small_batches(docs.sparkSession)
    a, b = hash_family(BANDS * ROWS)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sizes, d1, d2, minima, counts = [], [], [], [], []
            for _, _, data, offsets in pieces(batch.column(2)):
                h, at = sets_of(data, offsets, width)
                n = np.diff(at)
                full = n > 0
                starts = at[:-1][full]
                one, two = np.zeros(len(n), np.uint64), np.zeros(len(n), np.uint64)
                sig = np.zeros((len(starts), len(a)), np.uint32)
                if len(starts):
                    one[full] = np.add.reduceat(h, starts)
                    two[full] = np.add.reduceat(mixed(h ^ np.uint64(0x5851F42D4C957F2D)), starts)
                    for i in range(len(a)):
                        sig[:, i] = np.minimum.reduceat((h * a[i] + b[i]) >> np.uint64(32), starts)
                sizes.append(n)
                d1.append(one.view(np.int64))
                d2.append(two.view(np.int64))
                minima.append(sig.view(np.int32).ravel())
                counts.append(full * len(a))
            lists = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(np.concatenate(counts or [[]]))]), pa.int32()), pa.array(np.concatenate(minima or [[]]), pa.int32()))
            join = lambda x: pa.array(np.concatenate(x or [[]]), pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), join(sizes), join(d1), join(d2), lists], ["doc_id", "text_key", "n_shingles", "d1", "d2", "minima"])

    slim = docs.select("doc_id", F.xxhash64("text").alias("text_key"), "text")
    return slim.mapInArrow(run, "doc_id long, text_key long, n_shingles long, d1 long, d2 long, minima array<int>")


def buckets(reps: DataFrame) -> DataFrame:
    """One row a representative and band: rep, key (64-bit hash of band number and minima)."""
    keys = F.array(*[F.xxhash64(F.lit(i), *[F.get("minima", F.lit(i * ROWS + j)) for j in range(ROWS)]) for i in range(BANDS)])
    return reps.select("rep", F.explode(keys).alias("key"))


def alike(pairs: DataFrame, reps: DataFrame) -> DataFrame:
    """Pairs (a, b) whose signatures agree in at least the share SIGNATURE."""
    sig = lambda c: reps.select(F.col("rep").alias(c), F.col("minima").alias(f"s{c}"))
    same = F.size(F.filter(F.zip_with("sa", "sb", lambda x, y: x == y), lambda z: z))
    return pairs.join(sig("a"), "a").join(sig("b"), "b").filter(same >= SIGNATURE * BANDS * ROWS).select("a", "b")


def texts_of(nodes: DataFrame, docs: DataFrame, reps: DataFrame) -> Table:
    """rep, minima, text of the given representatives: the one time that texts are shuffled."""
    wanted = Table(reps.join(nodes, "rep", "left_semi").select("rep", "doc_id", "text_key", "minima"))
    slim = docs.select("doc_id", F.xxhash64("text").alias("text_key"), "text")
    # Repeated rows are dropped by the keys of the join, where the texts already lie.
    both = slim.join(wanted.df, ["doc_id", "text_key"])
    out = Table(both.dropDuplicates(["doc_id", "text_key"]).select("rep", "minima", "text"))
    wanted.drop()
    return out


def told_apart(reps: DataFrame) -> tuple[DataFrame, bool]:
    """Representatives with a number ``rep`` of their own, and whether it differs from their doc_id anywhere.

    Of several texts that one id stands for, the one of the least digest keeps the id as its number.
    """
    if reps.groupBy("doc_id").count().filter("count > 1").isEmpty():
        return reps.withColumn("rep", F.col("doc_id")), False
    first = reps.groupBy("doc_id").agg(F.min(F.struct("d1", "d2")).alias("first"))
    above = reps.agg(F.max("doc_id").alias("above"))  # one row
    own = F.when(F.struct("d1", "d2") == F.col("first"), F.col("doc_id")).otherwise(F.col("above") + 1 + F.monotonically_increasing_id())
    return Table(reps.join(first, "doc_id").crossJoin(F.broadcast(above)).withColumn("rep", own).drop("first", "above")).df, True


def confirmed(pairs: DataFrame, texts: Table, width: int) -> DataFrame:
    """The pairs whose full sets have 100 * intersection >= PERCENT * union."""
    side = lambda c: texts.df.select(F.col("rep").alias(c), F.col("text").alias(f"t{c}"))
    both = pairs.join(side("a"), "a").select("a", "b", "ta").join(side("b"), "b").select("a", "b", "ta", "tb")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def every(texts: pa.Array) -> list[np.ndarray]:
            """The set of each text; equal texts are worked on once."""
            d = texts.dictionary_encode()
            out = []
            for _, _, data, offsets in pieces(d.dictionary):
                h, at = sets_of(data, offsets, width)
                out += [h[i:j] for i, j in zip(at[:-1], at[1:], strict=True)]
            return [out[i] for i in d.indices.to_pylist()]

        for whole in batches:
            for at in range(0, whole.num_rows, 64):
                batch = whole.slice(at, 64)
                hit = []
                for x, y in zip(every(batch.column(2)), every(batch.column(3)), strict=True):
                    both = len(np.intersect1d(x, y, assume_unique=True))
                    hit.append(100 * both >= PERCENT * (len(x) + len(y) - both))
                keep = pc.filter(pa.StructArray.from_arrays([batch.column(0), batch.column(1)], ["a", "b"]), pa.array(hit, pa.bool_()))
                yield pa.RecordBatch.from_arrays([keep.field(0), keep.field(1)], ["a", "b"])

    return Table(both.mapInArrow(run, "a long, b long")).df


def tiles(rows: DataFrame, sizes: DataFrame, key: str, tile: int) -> DataFrame:
    """Rows of large groups repeated for every pair of chunks they belong to: columns ci <= cj.

    A chunk has about ``tile`` of the units in which ``size`` counts a group.
    """
    cut = rows.join(sizes.select(key, F.greatest(F.ceil(F.col("size") / tile), F.lit(1)).alias("g")), key)
    cut = cut.withColumn("c", F.pmod(F.xxhash64("rep", F.lit("chunk")), F.col("g")))
    cut = cut.withColumn("j", F.explode(F.sequence(F.lit(0).cast("long"), F.col("g") - 1)))
    return cut.withColumn("ci", F.least("c", "j")).withColumn("cj", F.greatest("c", "j")).drop("j", "g")


def common(h: np.ndarray, at: np.ndarray, some: np.ndarray) -> np.ndarray:
    """Intersection sizes of all pairs of the chosen sets, by products of slices of their 0/1 matrix."""
    n = len(some)
    of = np.repeat(np.arange(n), (at[1:] - at[:-1])[some])
    mine = np.concatenate([h[at[i] : at[i + 1]] for i in some])
    _, place, times = np.unique(mine, return_inverse=True, return_counts=True)
    keep = times[place] > 1
    of, place = of[keep], (np.cumsum(times > 1) - 1)[place[keep]]
    out = np.zeros((n, n), np.float32)
    order = np.argsort(place, kind="stable")
    of, place = of[order], place[order]
    for first in range(0, int(place[-1]) + 1 if len(place) else 0, 4096):
        i, j = np.searchsorted(place, [first, first + 4096])
        part = np.zeros((n, 4096), np.float32)
        part[of[i:j], place[i:j] - first] = 1
        out += part @ part.T
    return out.round().astype(np.int64)


def leftover(comp: DataFrame, texts: Table, clusters: DataFrame, width: int) -> DataFrame:
    """Links (a, b) between different components inside clusters that hold several: a spanning set for each tile.

    A cluster is what buckets connect, so that a text is shipped to the tiles of one
    cluster and not to those of every bucket.  A tile has the texts of its members and
    confirms on full sets itself, so that pairs never leave it.
    """
    placed = clusters.select(F.col("node").alias("rep"), F.col("component").alias("cluster")).join(comp.withColumnRenamed("node", "rep"), "rep", "left").withColumn("component", F.coalesce("component", "rep"))
    placed = Table(placed)
    open_ = placed.df.groupBy("cluster").agg(F.min("component").alias("lo"), F.max("component").alias("hi"), F.count("*").alias("n")).filter("lo <> hi")
    # Chunks are cut by number and by bytes: the size is in texts, of TILE_BYTES / TILE bytes each at least.
    heavy = placed.df.join(open_.select("cluster"), "cluster", "left_semi").join(texts.df.select("rep", F.length("text").alias("bytes")), "rep").groupBy("cluster").agg(F.sum("bytes").alias("bytes"))
    sizes = Table(open_.join(heavy, "cluster").select("cluster", F.greatest("n", F.ceil(F.col("bytes") * TILE / TILE_BYTES)).alias("size")))
    rows = Table(placed.df.join(sizes.df.select("cluster"), "cluster", "left_semi"))
    laid = tiles(rows.df, sizes.df, "cluster", TILE).join(texts.df, "rep")

    def run(key, t):  # without type hints, or Spark tries to read the form from their text
        ci, cj = key[1].as_py(), key[2].as_py()
        rep, comp, c = (t[x].to_numpy() for x in ("rep", "component", "c"))
        n = len(rep)
        sig = t["minima"].combine_chunks().flatten().to_numpy().reshape(n, BANDS, ROWS)
        left, right = np.flatnonzero(c == ci), np.flatnonzero(c == cj)
        hit = np.zeros((n, n), bool)
        for i in left:
            other = right[comp[right] != comp[i]]
            other = other[other > i] if ci == cj else other
            same = sig[other] == sig[i]
            hit[i, other[same.all(2).any(1) & (same.mean((1, 2)) >= SIGNATURE)]] = True
        some = np.flatnonzero(hit.any(0) | hit.any(1))
        if not len(some):
            return pa.table({"a": pa.array([], pa.int64()), "b": pa.array([], pa.int64())})
        hs, sizes = [], []
        for _, _, data, offsets in pieces(t["text"].combine_chunks()):
            h, at = sets_of(data, offsets, width)
            hs.append(h)
            sizes.append(np.diff(at))
        h, size = np.concatenate(hs), np.concatenate(sizes)
        both = common(h, np.concatenate([[0], np.cumsum(size)]), some)
        s = size[some]
        linked = hit[np.ix_(some, some)] & (100 * both >= PERCENT * (s[:, None] + s[None, :] - both))
        root = rooted(len(some), *np.nonzero(linked))
        moved = np.flatnonzero(root != np.arange(len(some)))
        return pa.table({"a": rep[some[moved]].astype(np.int64), "b": rep[some[root[moved]]].astype(np.int64)})

    out = Table(laid.groupBy("cluster", "ci", "cj").applyInArrow(run, "a long, b long").distinct())
    for x in (placed, sizes, rows):
        x.drop()
    return out.df


def near_duplicates(docs: DataFrame, width: int = 5) -> DataFrame:
    """One row a document: doc_id, text_key, n_shingles, component_id, kept, group_id (null without words or id)."""
    every = Table(sketches(docs, width))
    least = F.min(F.struct("doc_id", "text_key", "minima"))
    reps = Table(every.df.filter("n_shingles > 0 and doc_id is not null").groupBy("d1", "d2").agg(least.alias("least")).select("d1", "d2", "least.doc_id", "least.text_key", "least.minima")).df
    reps, repeated = told_apart(reps)
    slim = Table(every.df.drop("minima")).df
    every.drop()
    keyed = buckets(reps)
    centers = Table(keyed.groupBy("key").agg(F.min("rep").alias("center"), F.count("*").alias("n")).filter("n > 1").select("key", "center"))
    stars = Table(keyed.join(centers.df, "key").filter("rep <> center").select(F.col("rep").alias("a"), F.col("center").alias("b")).distinct())
    centers.drop()
    pairs = Table(alike(stars.df, reps))
    texts = texts_of(stars.df.select(F.col("a").alias("rep")).union(stars.df.select("b")).distinct(), docs, reps)
    links = confirmed(pairs.df, texts, width)
    pairs.drop()
    release(docs.sparkSession)
    comp = Table(components(links))
    more = leftover(comp.df, texts, components(stars.df), width)
    stars.drop()
    texts.drop()
    if not more.isEmpty():
        found = comp.df.select(F.col("node").alias("a"), F.col("component").alias("b"))
        comp = Table(components(found.unionByName(more)))
    owner = reps.select("d1", "d2", "doc_id", "rep").join(comp.df, F.col("rep") == F.col("node"), "left")
    owner = Table(owner.select("d1", "d2", "doc_id", F.coalesce("component", "rep").alias("group_id"))).df
    if repeated:  # the least id is not the least number
        owner = Table(owner.join(owner.groupBy("group_id").agg(F.min("doc_id").alias("component_id")), "group_id")).df
    else:
        owner = owner.withColumn("component_id", F.col("group_id"))
    columns = ["doc_id", "text_key", "n_shingles", "component_id", "group_id"]
    full = slim.filter("n_shingles > 0 and doc_id is not null").join(owner.drop("doc_id"), ["d1", "d2"])
    bare = slim.filter("n_shingles = 0 or doc_id is null").withColumns({"component_id": F.col("doc_id"), "group_id": F.lit(None).cast("long")})
    out = full.select(*columns).unionByName(bare.select(*columns))
    return out.withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))


def deduplicate(docs: DataFrame, width: int = 5) -> DataFrame:
    """The documents with one row of each group, all columns kept; of a group whose least id repeats, the text of the least key."""
    found = Table(near_duplicates(docs, width)).df
    gone = found.filter("not kept").select("doc_id", "text_key").distinct()
    key = F.xxhash64(docs["text"])
    left = docs.join(gone, (docs["doc_id"] == gone["doc_id"]) & (key == gone["text_key"]), "left_anti")
    stay = found.filter("kept and doc_id is not null")
    again = Table(stay.groupBy("doc_id").count().filter("count > 1").select("doc_id")).df
    if again.isEmpty():
        return left
    # Texts without words are in no group: there each text is one of its own.
    wordless = F.when(F.col("group_id").isNull(), F.col("text_key"))
    one = stay.join(again, "doc_id", "left_semi").groupBy("doc_id", "group_id", wordless.alias("wordless")).agg(F.min("text_key").alias("text_key"))
    one = Table(one.select("doc_id", "text_key")).df
    hit = (left["doc_id"] == one["doc_id"]) & (F.xxhash64(left["text"]) == one["text_key"])
    once = left.join(one, hit, "left_semi").dropDuplicates(["doc_id", "text"])
    return left.join(again, left["doc_id"].eqNullSafe(again["doc_id"]), "left_anti").unionByName(once)


def query(spark, sf_dir: str) -> DataFrame:
    out = near_duplicates(load(spark, sf_dir, "documents"), 4)
    return out.select("doc_id", "n_shingles", "component_id", "kept")


SQL = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w
  FROM documents
), g AS (
  SELECT DISTINCT doc_id, array_to_string(w[i : i + 3], ' ') AS g
  FROM (SELECT doc_id, w, unnest(generate_series(1, greatest(len(w) - 3, 1))) AS i FROM w WHERE len(w) > 0)
), n AS (SELECT doc_id, count(*) AS n FROM g GROUP BY doc_id),
e AS (
  SELECT a.doc_id AS a, b.doc_id AS b FROM g a JOIN g b ON a.g = b.g AND a.doc_id <> b.doc_id
  JOIN n na ON na.doc_id = a.doc_id JOIN n nb ON nb.doc_id = b.doc_id
  GROUP BY a.doc_id, b.doc_id, na.n, nb.n HAVING 100 * count(*) >= 80 * (na.n + nb.n - count(*))
), r AS (
  SELECT doc_id AS node, doc_id AS seen FROM documents
  UNION SELECT r.node, e.b FROM r JOIN e ON r.seen = e.a
)
SELECT d.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, c.component_id, d.doc_id = c.component_id AS kept
FROM documents d LEFT JOIN n USING (doc_id) JOIN (SELECT node, min(seen) AS component_id FROM r GROUP BY node) c ON c.node = d.doc_id
"""
