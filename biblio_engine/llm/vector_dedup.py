"""Embedding near-dedup by sorted projection passes.

Every pass hashes each vector to the concatenated signs of random projections,
orders all vectors lexicographically by that hash and compares each with its
neighbours in a window.  The order is a global rank, made from a range sort whose
partitions are counted, and is cut into blocks of fixed size that overlap by one
window: no block grows with a group of copies, and no neighbour is missed at a
border.  A block verifies cosines in double precision and returns a spanning set
of its links; the passes' links are united and their components taken.  Within a
component, links are then counted exactly: members within half the link angle of
its least member link with each other by the triangle inequality of angles, and
only the others are compared, in square tiles of bounded size.

The first passes follow from the number of vectors n, the window w and the wanted
recall r of a pair at the threshold angle t, as if bits split the vectors evenly: a
pass keeps a pair together with chance p = (1 - t / pi) ^ log2(n / w), so
(1 - p) ^ passes <= 1 - r.  Every pass also measures, for each vector, after how many
bits the neighbours outside its window have parted from it; with that number for the
exponent, a vector is open while its own (1 - p)'s multiply to more than 1 - r.  A
pair can be missed only if both are open.  Open vectors get further passes among
themselves while those close them; the rest, as in a dense group whose members
mostly do not link, is compared exactly in tiles, without the pairs inside one
large component found so far.  That rest costs the square of its size.

Equal vectors are one class with a multiplicity.  Defined results: vectors that
are null, empty, zero, or hold null or non-finite components link with nothing;
vectors of different lengths never link; a null id is left out of links; repeated
rows link with each other; an empty table gives no rows.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Table, load
from .components import components, rooted
from .near_dedup import tiles

COSINE = 0.95
WINDOW, BLOCK, TILE = 128, 2048, 1024
BITS, AT_ONCE = 96, 4
RECALL = 0.9995
#: Open vectors of a chunk that are compared at once, and up to how many no further pass is tried.
EXACT, FEW = 4096, 16384


def usable(v):
    finite = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    return F.coalesce((F.size(v) > 0) & finite & F.exists(v, lambda x: x != 0), F.lit(False))


def passes_for(n: int, window: int = WINDOW, cosine: float = COSINE, recall: float = RECALL) -> int:
    p = (1 - math.acos(cosine) / math.pi) ** max(0.0, math.log2(max(n, 1) / window))
    return 2 if p >= 1 else max(2, math.ceil(math.log(1 - recall) / math.log(1 - p)))


def planes(p: int, dims: int) -> np.ndarray:
    return np.random.default_rng((p, dims)).normal(size=(dims, BITS))


def matrix(column: pa.ChunkedArray | pa.Array) -> np.ndarray:
    """Vectors of one length as unit rows in double precision."""
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    x = column.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(len(column), -1)
    return x / np.linalg.norm(x, axis=1, keepdims=True)


def hashed(reps: DataFrame, numbers: list[int]) -> DataFrame:
    """Every vector once for each pass: pass, dims, key (bytes of the concatenated hashes)."""

    def run(batches):
        for batch in batches:
            sizes = np.diff(batch.column(1).offsets.to_numpy())
            for dims in np.unique(sizes):
                some = batch.filter(pa.array(sizes == dims))
                x = matrix(some.column(1))
                for p in numbers:
                    bits = np.packbits(x @ planes(p, int(dims)) > 0, axis=1)
                    keys = pa.array([row.tobytes() for row in bits], pa.binary())
                    n = some.num_rows
                    yield pa.RecordBatch.from_arrays([*some.columns, pa.array(np.full(n, p), pa.int32()), pa.array(np.full(n, dims), pa.int32()), keys], ["rep", "v", "pass", "dims", "key"])

    kind = reps.schema["v"].dataType.simpleString()
    return reps.select("rep", "v").mapInArrow(run, f"rep long, v {kind}, pass int, dims int, key binary")


def parted(keys: np.ndarray, window: int) -> np.ndarray:
    """Of sorted keys (rows of bytes): the most leading bits that each shares with a key ``window`` places away, -1 without one."""
    out = np.full(len(keys), -1)
    if len(keys) > window:
        bits = np.unpackbits(keys[window:] ^ keys[:-window], axis=1)
        same = np.where(bits.any(1), bits.argmax(1), bits.shape[1])
        out[:-window] = same
        out[window:] = np.maximum(out[window:], same)
    return out


def neighbours(ordered: DataFrame, cosine: float) -> tuple[DataFrame, DataFrame]:
    """Links (a, b) among neighbours of the total order (pass, dims, key, rep), a spanning set a block; (rep, miss): the
    logarithm of the chance that all these passes miss a pair of the vector at the threshold."""
    spark = ordered.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    order = ["pass", "dims", "key", "rep"]
    placed = Table(ordered.repartitionByRange(parts, *order).sortWithinPartitions(*order).withColumn("place", F.monotonically_increasing_id()))
    # One count a partition: bounded by the number of partitions, whatever the data.
    counts = sorted(placed.df.groupBy(F.shiftright("place", 33).alias("part")).count().collect())
    starts, total = [], 0
    for part, n in counts:
        starts.append((part, total))
        total += n
    if not starts:
        return spark.createDataFrame([], "a long, b long"), spark.createDataFrame([], "rep long, miss double")
    offsets = F.broadcast(spark.createDataFrame(starts, "part long, start long"))
    ranked = placed.df.withColumn("part", F.shiftright("place", 33)).join(offsets, "part")
    rank = F.col("start") + F.col("place").bitwiseAND(F.lit((1 << 33) - 1))
    ranked = ranked.select("rep", "v", "pass", "dims", "key", rank.alias("rank"))
    block = F.floor(F.col("rank") / BLOCK)
    late = (F.col("rank") % BLOCK >= BLOCK - WINDOW) & (block < (total - 1) // BLOCK)
    ranked = ranked.withColumn("block", F.explode(F.when(late, F.array(block, block + 1)).otherwise(F.array(block))))

    def compare(t):
        t = t.sort_by("rank")
        rep, ps, dims = (t[c].to_numpy() for c in ("rep", "pass", "dims"))
        cuts = np.flatnonzero((ps[1:] != ps[:-1]) | (dims[1:] != dims[:-1])) + 1
        a, b, bits = [], [], []
        keys = np.frombuffer(b"".join(t["key"].to_pylist()), np.uint8).reshape(len(rep), -1)
        for i, j in zip([0, *cuts], [*cuts, len(rep)], strict=True):
            x = matrix(t["v"].slice(i, j - i))
            bits.append(parted(keys[i:j], WINDOW))
            for k in range(0, len(x), WINDOW):
                s = x[k : k + WINDOW] @ x[k : k + 2 * WINDOW].T
                r, c = np.nonzero(s >= cosine)
                ok = (c > r) & (c - r <= WINDOW)
                a.append(i + k + r[ok])
                b.append(i + k + c[ok])
        root = rooted(len(rep), np.concatenate(a), np.concatenate(b))
        linked = np.flatnonzero(root != np.arange(len(rep)))
        none = np.full(len(linked), -1)
        return pa.table({"a": np.append(rep[linked], rep).astype(np.int64), "b": np.append(rep[root[linked]], rep).astype(np.int64), "pass": np.append(none, ps).astype(np.int32), "bits": np.append(none, np.concatenate(bits)).astype(np.int32)})

    raw = Table(ranked.groupBy("block").applyInArrow(compare, "a long, b long, pass int, bits int"))
    placed.drop()
    links = Table(raw.df.filter("pass < 0").select("a", "b").distinct())
    same = 1 - math.acos(cosine) / math.pi
    # A vector near a block's border is in two blocks; each side of its window is whole in one of them.
    bits = raw.df.filter("pass >= 0").groupBy(F.col("a").alias("rep"), "pass").agg(F.max("bits").alias("bits"))
    miss = F.log(F.greatest(1 - F.pow(F.lit(same), F.col("bits") + 1), F.lit(1e-12)))
    misses = Table(bits.groupBy("rep").agg(F.sum(miss).alias("miss")))
    raw.drop()
    return links.df, misses.df


def exact_links(rows: DataFrame, comp: DataFrame | None, cosine: float) -> DataFrame:
    """Links (a, b) of all pairs of rows (rep, v), a spanning set a tile; pairs inside a large component of ``comp`` are left out."""
    rows = rows.select("rep", "v", F.size("v").alias("dims"))
    rows = rows.join(comp.withColumnRenamed("node", "rep"), "rep", "left") if comp is not None else rows.withColumn("component", F.lit(None).cast("long"))
    big = rows.groupBy("component").count().filter(F.col("component").isNotNull() & (F.col("count") > EXACT // 4)).select("component", F.col("component").alias("owner"))
    rows = Table(rows.join(F.broadcast(big), "component", "left").select("rep", "v", "dims", "owner"))
    # One row for each large component, one for all others: fewer than 1 + 4 / EXACT of the rows.
    first, counts = {}, []
    for dims, owner, n in rows.df.groupBy("dims", "owner").count().collect():
        g = -(-n // EXACT)
        counts.append((dims, owner, g, first.get(dims, 0)))
        first[dims] = first.get(dims, 0) + g
    chunks = rows.df.sparkSession.createDataFrame([(*c, first[c[0]]) for c in counts], "dims int, owner long, g long, first long, total long")
    laid = rows.df.alias("r").join(F.broadcast(chunks).alias("c"), (F.col("r.dims") == F.col("c.dims")) & F.col("r.owner").eqNullSafe(F.col("c.owner"))).select("rep", "v", "r.dims", "r.owner", "g", "first", "total")
    laid = laid.withColumn("c", F.col("first") + F.pmod(F.xxhash64("rep", F.lit("exact")), F.col("g")))
    laid = laid.withColumn("j", F.explode(F.sequence(F.lit(0).cast("long"), F.col("total") - 1)))
    laid = laid.filter("owner is null or j < first or j >= first + g")
    laid = laid.select("rep", "v", "dims", "c", F.least("c", "j").alias("ci"), F.greatest("c", "j").alias("cj"))

    def compare(key, t):
        rep, c, x = t["rep"].to_numpy(), t["c"].to_numpy(), matrix(t["v"])
        left, right = np.flatnonzero(c == key[1].as_py()), np.flatnonzero(c == key[2].as_py())
        a, b = np.zeros(0, np.int64), np.zeros(0, np.int64)
        for k in range(0, len(left), 128):
            i = left[k : k + 128]
            r, s = np.nonzero(x[i] @ x[right].T >= cosine)
            a, b = np.append(a, i[r]), np.append(b, right[s])
            if len(a) > 1 << 18 or k + 128 >= len(left):
                root = rooted(len(rep), a, b)
                a = np.flatnonzero(root != np.arange(len(rep)))
                b = root[a]
        return pa.table({"a": rep[a].astype(np.int64), "b": rep[b].astype(np.int64)})

    return Table(laid.groupBy("dims", "ci", "cj").applyInArrow(compare, "a long, b long").distinct()).df


def links(reps: DataFrame, cosine: float, recall: float) -> DataFrame:
    """Links (a, b) whose components are those of all links: passes while they close vectors, then tiles."""
    n, edges, left, done = reps.count(), None, reps.select("rep", "v", F.lit(0.0).alias("miss")), 0
    base = more = passes_for(n, cosine=cosine, recall=recall)
    while True:
        every, got = list(range(done, done + more)), left
        for i in range(0, len(every), AT_ONCE):
            found, missed = neighbours(hashed(left, every[i : i + AT_ONCE]), cosine)
            edges = found if edges is None else edges.unionByName(found)
            got = got.join(missed.withColumnRenamed("miss", "_miss"), "rep").withColumn("miss", F.col("miss") + F.col("_miss")).drop("_miss")
        done += more
        left = Table(got.filter(F.col("miss") > math.log(1 - recall))).df
        n, easy = left.agg(F.count("*"), F.percentile_approx("miss", 0.25)).first()
        # Passes that the easiest quarter of the open vectors still needs.
        more = math.ceil(done * (math.log(1 - recall) / easy - 1)) if n and easy < 0 else base + 1
        if n <= FEW or more > base:
            break
    if not n:
        return edges
    return edges.unionByName(exact_links(left, components(edges) if n > FEW else None, cosine))


def link_counts(reps: DataFrame, comp: DataFrame, cosine: float) -> DataFrame:
    """(rep, others): vectors of other classes that link with each class, exactly, inside components."""
    core = math.cos(math.acos(cosine) / 2) + 1e-9
    members = Table(reps.join(comp.withColumnRenamed("node", "rep"), "rep"))
    heads = Table(members.df.filter("rep = component").select("component", F.col("v").alias("head")))
    wide = lambda x: x.cast("double")
    dot = F.aggregate(F.zip_with("v", "head", lambda x, y: wide(x) * wide(y)), F.lit(0.0), lambda s, x: s + x)
    norm = lambda c: F.sqrt(F.aggregate(c, F.lit(0.0), lambda s, x: s + wide(x) * wide(x)))
    near = members.df.join(heads.df, "component").withColumn("core", dot / norm("v") / norm("head") >= core).drop("head")
    near = Table(near)
    sums = Table(near.df.groupBy("component").agg(F.sum(F.when(F.col("core"), F.col("n")).otherwise(0)).alias("w"), F.count(F.when(~F.col("core"), 1)).alias("shell"), F.count("*").alias("size")))
    inner = near.df.filter("core").join(sums.df, "component").select("rep", (F.col("w") - F.col("n")).alias("others"))
    rows = near.df.join(sums.df.filter("shell > 0").select("component"), "component", "left_semi")
    laid = tiles(rows, sums.df.filter("shell > 0"), "component", TILE)

    def count(key, t):
        ci, cj = key[1].as_py(), key[2].as_py()
        rep, n, c, is_core = (t[x].to_numpy() for x in ("rep", "n", "c", "core"))
        x = matrix(t["v"])
        out = np.zeros(len(rep), np.int64)
        left, right = np.flatnonzero(c == ci), np.flatnonzero(c == cj)
        for k in range(0, len(left), 128):
            i = left[k : k + 128]
            s = (x[i] @ x[right].T >= cosine) & ~(is_core[i][:, None] & is_core[right][None, :]) & (i[:, None] != right[None, :])
            out[i] += s @ n[right]
            if ci != cj:
                out[right] += n[i] @ s
        return pa.table({"rep": rep.astype(np.int64), "others": out})

    outer = laid.groupBy("component", "ci", "cj").applyInArrow(count, "rep long, others long")
    return inner.unionByName(outer).groupBy("rep").agg(F.sum("others").alias("others"))


def near_duplicates(vectors: DataFrame, cosine: float = COSINE, recall: float = RECALL) -> DataFrame:
    """One row a vector: vec_id, n_links, component_id, kept."""
    ok = usable(F.col("embedding")) & F.col("vec_id").isNotNull()
    # Single-precision vectors are shipped as they are; every cosine is computed in double precision.
    single = vectors.schema["embedding"].dataType.simpleString() == "array<float>"
    rows = vectors.select("vec_id", F.when(ok, F.col("embedding").cast("array<float>" if single else "array<double>")).alias("v"))
    d1, d2 = F.xxhash64("v").alias("d1"), F.xxhash64(F.lit(1), "v").alias("d2")
    least = F.min(F.struct(F.col("vec_id").alias("rep"), "v"))
    classes = rows.filter("v is not null").select("vec_id", "v", d1, d2).groupBy("d1", "d2").agg(least.alias("least"), F.count("*").alias("n"))
    reps = Table(classes.select("d1", "d2", "least.rep", "least.v", "n")).df
    comp = Table(components(links(reps, cosine, recall))).df
    others = link_counts(reps.select("rep", "v", "n"), comp, cosine)
    owner = reps.select("d1", "d2", "rep", "n").join(comp, F.col("rep") == F.col("node"), "left").join(others, "rep", "left")
    owner = Table(owner.select("d1", "d2", (F.coalesce("others", F.lit(0)) + F.col("n") - 1).alias("n_links"), F.coalesce("component", "rep").alias("component_id"))).df
    full = rows.filter("v is not null").select("vec_id", d1, d2).join(owner, ["d1", "d2"]).select("vec_id", "n_links", "component_id")
    bare = rows.filter("v is null").select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"))
    return full.unionByName(bare).withColumn("kept", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(True)))


def query(spark, sf_dir: str) -> DataFrame:
    return near_duplicates(load(spark, sf_dir, "embeddings"))


SQL = r"""
WITH RECURSIVE v AS (
  SELECT vec_id, list_transform(embedding, lambda x: x::DOUBLE) AS v FROM embeddings
), e AS (
  SELECT a.vec_id AS a, b.vec_id AS b FROM v a JOIN v b ON a.vec_id <> b.vec_id AND list_cosine_similarity(a.v, b.v) >= 0.95
), r AS (
  SELECT vec_id AS node, vec_id AS seen FROM v UNION SELECT r.node, e.b FROM r JOIN e ON r.seen = e.a
)
SELECT v.vec_id, coalesce(n.n, 0)::BIGINT AS n_links, c.component_id, v.vec_id = c.component_id AS kept
FROM v LEFT JOIN (SELECT a, count(*) AS n FROM e GROUP BY a) n ON n.a = v.vec_id
JOIN (SELECT node, min(seen) AS component_id FROM r GROUP BY node) c ON c.node = v.vec_id
"""
