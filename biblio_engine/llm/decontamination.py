r"""Benchmark decontamination: size-partitioned MinHash containment search [native].

Items are partitioned by shingle width and size class (powers of two of their number of
shingles).  The signature of an item is its bottom-k MinHash sketch: a document that
holds at least ``threshold`` of q shingles misses at most ``floor((1 - threshold) * q)``
of them, so with one more minimum than that it must hold one of the sketch, however
long it is.  For each partition a document's signature is all of its minima up to the
largest hash of that partition's sketches, and it has none if it has fewer shingles than
the partition's least item needs: large items, whose minima are low, are searched with few
hashes of long documents only.  Candidates meet in an equi-join on partition and hash;
each is verified by exact shingle containment on the texts.

Documents are read and tokenised once for all partitions.  Of the partitions the driver
sees one row each (width, class, bound, least need, size): at most ``shingle`` widths times
the logarithm of the longest item.

An item of fewer words than a shingle is one shingle of its own width.  Defined
results: items without words are in no document; null and empty texts hold no
item; repeated rows are found each; a null id is kept as it is; empty tables give
no pairs; extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import cut, load, words_of

SHINGLE, THRESHOLD = 5, 0.8
#: Sketches of so many rows in all (some 40 bytes each) are broadcast; more go through a shuffle.
BROADCAST = 500_000


def hashes(words: Column, width: int) -> Column:
    """64-bit hashes of all word n-grams of one width, in order, repeats kept."""
    grams = F.transform(F.sequence(F.lit(0), F.size(words) - width), lambda i: F.xxhash64(*[F.get(words, i + k) for k in range(width)]))
    return F.when(F.size(words) >= width, grams).otherwise(F.array().cast("array<bigint>"))


def grams(words: Column, width: Column) -> Column:
    """Distinct word n-grams as strings."""
    every = F.transform(F.sequence(F.lit(1), F.size(words) - width + 1), lambda i: F.array_join(F.slice(words, i, width), " "))
    return F.array_distinct(F.when(F.size(words) >= width, every).otherwise(F.array().cast("array<string>")))


def items_of(items: DataFrame, shingle: int, threshold: float) -> DataFrame:
    """item_id, width, grams, n_item, need (shingles that a document must hold), size_class."""
    out = items.select("item_id", words_of(F.col("text")).alias("words")).filter("size(words) > 0")
    out = out.withColumn("width", F.least(F.size("words"), F.lit(shingle))).withColumn("grams", grams(F.col("words"), F.col("width")))
    out = out.withColumn("n_item", F.size("grams")).withColumn("need", F.ceil(F.col("n_item") * threshold - 1e-9).cast("int"))
    return out.withColumn("size_class", F.ceil(F.log2(F.col("n_item").cast("double"))).cast("int"))


def sketches(items: DataFrame, shingle: int) -> DataFrame:
    """The bottom-k minima of each item: item_id, width, size_class, need, hash."""
    own = F.coalesce(*[F.when(F.col("width") == w, hashes(F.col("words"), w)) for w in range(1, shingle + 1)])
    minima = F.slice(F.array_sort(F.array_distinct(own)), F.lit(1), F.col("n_item") - F.col("need") + 1)
    return items.select("item_id", "width", "size_class", "need", F.explode(minima).alias("hash"))


def candidates(slim: DataFrame, sketch: DataFrame, broadcast: int) -> DataFrame | None:
    """(doc_id, text_key, item_id): documents that hold a sketch hash of an item and enough shingles; None without items."""
    per = sketch.groupBy("width", "size_class").agg(F.max("hash").alias("bound"), F.min("need").alias("least"), F.count("*").alias("n"))
    parts = sorted(per.collect(), key=lambda r: (r.width, r.size_class))
    if not parts:
        return None
    widths = sorted({r.width for r in parts})
    words = slim.select("doc_id", "text_key", words_of(F.col("text")).alias("words"))
    grown = words.select("doc_id", "text_key", F.size("words").alias("n_words"), *[hashes(F.col("words"), w).alias(f"h{w}") for w in widths])

    def minima(r) -> Column:
        low = F.transform(F.array_distinct(F.filter(f"h{r.width}", lambda h: h <= r.bound)), lambda h: F.struct(F.lit(r.width).alias("width"), F.lit(r.size_class).alias("size_class"), h.alias("hash")))
        return F.when(F.col("n_words") - (r.width - 1) >= r.least, low).otherwise(F.slice(low, 1, 0))

    rows = grown.select("doc_id", "text_key", "n_words", F.explode(F.concat(*[minima(r) for r in parts])).alias("m")).select("doc_id", "text_key", "n_words", "m.*")
    small = F.broadcast(sketch) if sum(r.n for r in parts) <= broadcast else sketch
    pairs = rows.join(small, ["width", "size_class", "hash"]).filter(F.col("n_words") - F.col("width") + 1 >= F.col("need"))
    return pairs.select("doc_id", "text_key", "item_id").distinct()


def contaminated(docs: DataFrame, items: DataFrame, shingle: int = SHINGLE, threshold: float = THRESHOLD, broadcast: int = BROADCAST) -> DataFrame:
    """Pairs (doc_id, text_key, item_id, n_item, n_shared, containment) with containment >= threshold.

    ``text_key`` (a hash of the text) tells rows of one id but different texts apart.
    """
    spark = docs.sparkSession
    tests = cut(items_of(items, shingle, threshold))
    key = F.xxhash64("text").alias("text_key")
    slim = docs.select("doc_id", "text", key)
    found = candidates(slim, cut(sketches(tests, shingle)), broadcast)
    if found is None:
        return spark.createDataFrame([], docs.select("doc_id", key).join(tests.select("item_id", "n_item"), F.lit(False)).withColumn("n_shared", F.lit(0)).withColumn("containment", F.lit(0.0)).schema)
    found = cut(found)
    ids = found.select("doc_id", "text_key").distinct()
    same = slim["doc_id"].eqNullSafe(ids["doc_id"]) & slim["text_key"].eqNullSafe(ids["text_key"])
    texts = slim.join(ids, same, "left_semi").withColumn("words", words_of(F.col("text"))).drop("text")
    pairs = texts.join(found, texts["doc_id"].eqNullSafe(found["doc_id"]) & (texts["text_key"] == found["text_key"]))
    pairs = pairs.select(texts["doc_id"], texts["text_key"], "words", "item_id")
    pairs = pairs.join(tests.select("item_id", "grams", "n_item", "need", "width"), "item_id")
    held = F.size(F.array_intersect("grams", grams(F.col("words"), F.col("width"))))
    out = pairs.select("doc_id", "text_key", "item_id", "n_item", held.alias("n_shared"), "need").filter("n_shared >= need")
    return out.select("doc_id", "text_key", "item_id", "n_item", "n_shared", (F.col("n_shared") / F.col("n_item")).alias("containment"))


def clean(docs: DataFrame, items: DataFrame, shingle: int = SHINGLE, threshold: float = THRESHOLD) -> DataFrame:
    """The documents that hold no item."""
    bad = contaminated(docs, items, shingle, threshold).select("doc_id", "text_key").distinct()
    hit = docs["doc_id"].eqNullSafe(bad["doc_id"]) & F.xxhash64(docs["text"]).eqNullSafe(bad["text_key"])
    return docs.join(bad, hit, "left_anti")


def query(spark, sf_dir: str) -> DataFrame:
    out = contaminated(load(spark, sf_dir, "documents"), load(spark, sf_dir, "benchmark"))
    return out.select("doc_id", "item_id", F.col("n_item").cast("long"), F.col("n_shared").cast("long"), F.round("containment", 9).alias("containment"))


SQL = r"""
WITH dw AS (
  SELECT doc_id, list_filter(regexp_split_to_array(lower(text), '[\x20\x09-\x0D]+'), lambda w: w <> '') AS w FROM documents
), iw AS (
  SELECT item_id, list_filter(regexp_split_to_array(lower(text), '[\x20\x09-\x0D]+'), lambda w: w <> '') AS w FROM benchmark
), it AS (
  SELECT DISTINCT item_id, least(len(w), 5) AS n, array_to_string(w[i : i + least(len(w), 5) - 1], ' ') AS g
  FROM (SELECT item_id, w, unnest(generate_series(1, len(w) - least(len(w), 5) + 1)) AS i FROM iw WHERE len(w) > 0)
), dg AS (
  SELECT DISTINCT doc_id, n, array_to_string(w[i : i + n - 1], ' ') AS g
  FROM (SELECT doc_id, w, n, unnest(generate_series(1, len(w) - n + 1)) AS i FROM dw, (SELECT DISTINCT n FROM it) WHERE len(w) >= n)
), q AS (SELECT item_id, count(*) AS n_item FROM it GROUP BY item_id)
SELECT doc_id, item_id, n_item::BIGINT AS n_item, count(*)::BIGINT AS n_shared, round(count(*)::DOUBLE / n_item, 9) AS containment
FROM it JOIN dg USING (n, g) JOIN q USING (item_id)
GROUP BY doc_id, item_id, n_item HAVING count(*) * 10 >= n_item * 8
"""
