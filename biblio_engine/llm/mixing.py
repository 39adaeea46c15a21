"""Mixing sources to target weights with a low-discrepancy schedule [native].

Each source's documents are shuffled by a hash and laid end to end into a stream
of words, which is cut into blocks of ``block_words`` words.  Slot ``j`` of the
schedule is the golden-ratio point ``frac(j * phi)``; the interval of the
cumulative target shares that holds the point names the source of the slot.  The
r-th slot of a source takes its block ``r`` (modulo the number of blocks, so that
repeats are spread evenly), and the last slot takes only what is missing.

Defined results: null text has size 0 and takes 0; a null source is a source of
its own, last in order; repeated rows are separate documents; an empty table
gives an empty mix; extra columns are ignored.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import cut, load, running_before, word_count

#: A multiplier near 2**31 / golden ratio, odd, so that it runs through all residues.
GOLDEN, MODULUS = 1327217885, 2**31
BINS, SLOTS_A_BUCKET, SLACK = 1024, 4096, 1024


def targets(per_source: DataFrame, weights: tuple[int, ...] = (5, 2, 1), most: int = 3) -> DataFrame:
    """Target words of each source (source, source_size): shares by cycling weights, at most ``most`` sizes.

    The excess of capped sources is shared anew by weight.  The fixed point is
    min(cap, level * weight); it is found in one pass over the sources in order
    of cap / weight, for which the capped ones come first.
    """
    by_name = Window.partitionBy(F.lit(0)).orderBy(F.col("source").asc_nulls_last())
    kinds = F.array(*[F.lit(w) for w in weights])
    out = per_source.withColumn("rank", F.row_number().over(by_name) - 1)
    out = out.withColumn("weight", F.get(kinds, F.col("rank") % len(weights)).cast("long"))
    out = out.withColumn("cap", F.col("source_size") * most)
    every = Window.partitionBy(F.lit(0))
    ratio = every.orderBy(F.col("cap") / F.col("weight"), "rank")
    before = ratio.rowsBetween(Window.unboundedPreceding, -1)
    out = out.withColumn("total", F.sum("source_size").over(every))
    out = out.withColumn("left", F.col("total") - F.coalesce(F.sum("cap").over(before), F.lit(0)))
    out = out.withColumn("sharing", F.sum("weight").over(every) - F.coalesce(F.sum("weight").over(before), F.lit(0)))
    fits = F.col("left") * F.col("weight") <= F.col("cap") * F.col("sharing")
    first = F.min(F.when(fits, F.struct(F.col("cap") / F.col("weight"), "rank", "left", "sharing"))).over(every)
    out = out.withColumn("level", first)
    level = F.col("level.left").cast("double") * F.col("weight") / F.col("level.sharing")
    out = out.withColumn("target", F.least(F.col("cap").cast("double"), F.coalesce(level, F.lit(0.0))))
    return out.select("source", "rank", "source_size", "total", "weight", "target")


@dataclass
class Mix:
    sources: DataFrame  #: source, rank, source_size, target, limit, shares [lo, hi)
    stream: DataFrame  #: one row a document: row columns, rank, start, end of its words in its source's stream
    schedule: DataFrame  #: slot, rank, nth, block, from_word, n_words: what each slot takes
    block_words: int

    def pieces(self) -> DataFrame:
        """Documents cut at block borders: rank, block, start, piece_from, piece_to."""
        b = self.block_words
        cut_up = self.stream.filter("size > 0").withColumn("block", F.explode(F.expr(f"sequence(start div {b}, (end - 1) div {b})")))
        return cut_up.withColumn("piece_from", F.greatest("start", F.col("block") * b)).withColumn("piece_to", F.least("end", (F.col("block") + 1) * b))

    def listing(self) -> DataFrame:
        """The mix itself: for every slot the document pieces it takes, as word ranges inside the document."""
        taken = self.pieces().join(self.schedule, ["rank", "block"]).withColumn("upto", F.least("piece_to", F.col("from_word") + F.col("n_words")))
        return taken.filter("upto > piece_from").select("slot", "doc_id", (F.col("piece_from") - F.col("start")).alias("word_from"), (F.col("upto") - F.col("start")).alias("word_to"))

    def documents(self) -> DataFrame:
        """One row a document with the words that the mix takes of it, repeats counted."""
        whole = F.col("n_words") == F.col("block_size")
        uses = self.schedule.groupBy("rank", "block").agg(F.sum(F.when(whole, 1).otherwise(0)).alias("n_whole"), F.max(F.when(~whole, F.col("from_word") + F.col("n_words"))).alias("part_to"))
        p = self.pieces().join(uses, ["rank", "block"], "left")
        got = F.coalesce("n_whole", F.lit(0)) * (F.col("piece_to") - F.col("piece_from")) + F.greatest(F.least(F.col("piece_to"), F.coalesce("part_to", "piece_from")) - F.col("piece_from"), F.lit(0))
        took = p.groupBy("rank", "start", "doc_id", "size").agg(F.sum(got).alias("taken"))
        none = self.stream.filter("size = 0").select("rank", "start", "doc_id", "size", F.lit(0).cast("long").alias("taken"))
        out = took.unionByName(none).join(self.sources.select("rank", "source", "source_size", "target"), "rank")
        return out.select("doc_id", "size", "source", "source_size", "target", F.col("taken").cast("long"))


def mix(docs: DataFrame, weights: tuple[int, ...] = (5, 2, 1), most: int = 3, block_words: int = 8192, seed: str = "mix") -> Mix:
    spark = docs.sparkSession
    sized = cut(docs.select("doc_id", "source", word_count(F.col("text")).alias("size")))
    # Enough leading hex digits that a bucket of a source stays in the thousands.
    digits = max(2, (max(1, sized.count() // 4096)).bit_length() // 4 + 1)
    sources = targets(sized.groupBy("source").agg(F.sum("size").alias("source_size")), weights, most)
    b = block_words
    sources = sources.withColumn("limit", F.floor(F.col("target") + 0.5)).withColumn("n_blocks", F.ceil(F.col("source_size") / b))
    sources = sources.withColumn("rounds", F.coalesce(F.expr("try_divide(limit, source_size)").cast("long"), F.lit(0)))
    sources = sources.withColumn("rest", F.col("limit") - F.col("rounds") * F.col("source_size"))
    sources = sources.withColumn("n_slots", F.col("rounds") * F.col("n_blocks") + F.ceil(F.col("rest") / b))
    upto = F.sum("target").over(Window.partitionBy(F.lit(0)).orderBy("rank").rowsBetween(Window.unboundedPreceding, 0))
    sources = sources.withColumn("hi", F.when(F.col("total") > 0, upto / F.col("total")).otherwise(0.0))
    sources = cut(sources.withColumn("lo", F.when(F.col("total") > 0, (upto - F.col("target")) / F.col("total")).otherwise(0.0)).repartition(1))

    key = F.md5(F.concat(F.lit(f"{seed}|"), F.coalesce(F.col("doc_id").cast("string"), F.lit(""))))
    named = sized.join(sources.select("source", "rank"), sized["source"].eqNullSafe(sources["source"])).drop(sources["source"])
    named = named.withColumn("key", key).withColumn("bucket", F.substring("key", 1, digits))
    stream = running_before(named, ["rank"], "bucket", ["key", "doc_id", "size"], {"size": "start"})
    stream = stream.select("doc_id", "size", "rank", "start", (F.col("start") + F.col("size")).alias("end"))

    total = sources.agg(F.max("total")).first()[0] or 0
    n = -(-total // b) + SLACK if total else 0
    point = (F.col("id") % MODULUS * GOLDEN % MODULUS) / float(MODULUS)
    slots = spark.range(n).withColumn("u", point).withColumn("bin", F.floor(F.col("u") * BINS))
    shares = sources.filter("hi > lo").withColumn("bin", F.explode(F.sequence(F.floor(F.col("lo") * BINS), F.floor(F.col("hi") * BINS))))
    inside = (F.col("u") >= F.col("lo")) & (F.col("u") < F.col("hi"))
    drawn = slots.join(shares.select("rank", "n_slots", "lo", "hi", "bin"), "bin").filter(inside)
    drawn = drawn.select("rank", "n_slots", F.col("id").alias("slot"), F.lit(1).alias("one"), F.floor(F.col("id") / SLOTS_A_BUCKET).alias("run"))
    nth = cut(running_before(drawn, ["rank"], "run", ["slot"], {"one": "nth"}).filter("nth < n_slots").select("rank", "slot", "nth"))
    had = nth.groupBy("rank").agg(F.count("*").alias("had"))
    closing = sources.join(had, "rank", "left").filter("n_slots > coalesce(had, 0)")
    closing = closing.select("rank", F.explode(F.expr("sequence(coalesce(had, 0), n_slots - 1)")).alias("nth"))
    closing = closing.select("rank", (F.lit(n) + F.col("nth")).alias("slot"), "nth")
    schedule = nth.unionByName(closing).join(sources.select("rank", "n_blocks", "n_slots", "rest", "source_size"), "rank")
    schedule = schedule.withColumn("block", F.col("nth") % F.col("n_blocks")).withColumn("from_word", F.col("block") * b)
    schedule = schedule.withColumn("block_size", F.least(F.lit(b), F.col("source_size") - F.col("from_word")))
    last = (F.col("nth") == F.col("n_slots") - 1) & (F.col("rest") > 0)
    schedule = schedule.withColumn("n_words", F.when(last, F.col("rest") - F.col("from_word")).otherwise(F.col("block_size")))
    return Mix(sources, stream, schedule.select("slot", "rank", "nth", "block", "from_word", "block_size", "n_words"), b)


def query(spark, sf_dir: str) -> DataFrame:
    return mix(load(spark, sf_dir, "documents")).documents().select("doc_id", "size", "source_size", "target", "taken")


#: Independent of schedule and blocks: what a cyclic walk along each source's stream takes of a document.
SQL = r"""
WITH sized AS (
  SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size FROM documents
), src AS (
  SELECT source, sum(size)::BIGINT AS source_size FROM sized GROUP BY source
), numbered AS (
  SELECT *, row_number() OVER (ORDER BY source NULLS LAST) - 1 AS rank FROM src
), weighted AS (
  SELECT *, CASE rank % 3 WHEN 0 THEN 5 WHEN 1 THEN 2 ELSE 1 END AS weight, 3 * source_size AS cap,
         (SELECT sum(source_size) FROM src)::BIGINT AS total FROM numbered
), levels AS (
  SELECT a.rank, a.cap, a.weight, a.total - coalesce(sum(b.cap), 0)::BIGINT AS remaining,
         (SELECT sum(weight) FROM weighted)::BIGINT - coalesce(sum(b.weight), 0)::BIGINT AS sharing
  FROM weighted a LEFT JOIN weighted b
    ON (b.cap::DOUBLE / b.weight, b.rank) < (a.cap::DOUBLE / a.weight, a.rank)
  GROUP BY a.rank, a.cap, a.weight, a.total
), level AS (
  SELECT remaining, sharing FROM levels WHERE remaining * weight <= cap * sharing
  ORDER BY cap::DOUBLE / weight, rank LIMIT 1
), target AS (
  SELECT w.source, w.source_size,
         least(w.cap::DOUBLE, coalesce((SELECT remaining::DOUBLE * w.weight / sharing FROM level), 0.0::DOUBLE)) AS target
  FROM weighted w
), placed AS (
  SELECT d.doc_id, d.size, t.source_size, t.target, floor(t.target + 0.5)::BIGINT AS lim,
         coalesce(sum(d.size) OVER (PARTITION BY d.source ORDER BY md5('mix|' || coalesce(d.doc_id::VARCHAR, '')), d.doc_id, d.size
           ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS start
  FROM sized d JOIN target t ON d.source IS NOT DISTINCT FROM t.source
)
SELECT doc_id, size, source_size, target,
       CASE WHEN size = 0 THEN 0 ELSE (lim // source_size) * size
         + greatest(least(start + size, lim % source_size) - start, 0) END::BIGINT AS taken
FROM placed
"""
