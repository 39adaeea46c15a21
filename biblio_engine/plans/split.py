"""Split collections: find the variants of a name, with one step or two."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import metrics
from ..functions.text import counted, idf, tfidf, tokenized, words
from ..model import Bibliography
from . import textjoin
from .components import components
from .mixed import strip_owner


def name_vectors(x: DataFrame, y: DataFrame, tokenizer: str = "word") -> tuple[DataFrame, DataFrame]:
    """Unit TF-IDF vectors of names (query, token, w) and (id, token, w); IDF over the searched list."""
    ty = counted(tokenized(y, "id", "name", tokenizer), "id")
    idfs = idf(ty, "id")
    tx = counted(tokenized(x, "query", "name", tokenizer), "query")
    return tfidf(tx, idfs, "query"), tfidf(ty, idfs, "id")


def blocks(x: DataFrame, y: DataFrame, s: int = textjoin.S, theta: float = textjoin.THETA, tokenizer: str = "word", exact: bool = False) -> DataFrame:
    """(query, id): the sampled (or exact) candidates of each name, itself left out."""
    vx, vy = name_vectors(x, y, tokenizer)
    found = textjoin.exact(vx, vy, theta) if exact else textjoin.candidates(vx, vy, s, theta)
    return found.filter("query <> id").select("query", "id")


def held_by(b: Bibliography, ids: DataFrame | None = None) -> DataFrame:
    """(citation_id, id, venue): what is filed under each name, of all or of the given ids only."""
    held = b.citations.select("citation_id", F.col("collection_id").alias("id"), "venue")
    return held if ids is None else held.join(ids.select("id"), "id", "left_semi")


def ids_of(pairs: DataFrame) -> DataFrame:
    """(id): the names that pairs (x, y) are about."""
    return pairs.select(F.explode(F.array("x", "y")).alias("id")).distinct()


def coauthor_profile(b: Bibliography, shape: str = "bag", ids: DataFrame | None = None) -> DataFrame:
    """(id, token, tf): coauthors of all works filed under a name, one token a coauthor.

    shape 'set' counts a coauthor once, 'bag' once a work, 'words' splits the coauthors' names into words.
    With ``ids`` only the profiles of these names are made.
    """
    held = held_by(b, ids).drop("venue")
    if ids is None:
        who = strip_owner(b).join(held, "citation_id")
    else:  # a few names' works: their authors are looked up, not all authors' works
        who = b.authorship.filter("position > 0").join(held, "citation_id").filter("author_id <> id").select("citation_id", "author_id", "id")
    if shape == "words":
        named = who.select("id", "author_id").distinct().join(b.authors, "author_id")
        return counted(words(named, "id", "name"), "id")
    tokens = who.select("id", F.concat(F.lit("a"), F.col("author_id").cast("string")).alias("token"))
    return counted(tokens, "id", shape)


def part_profile(b: Bibliography, part: str, ids: DataFrame | None = None) -> DataFrame:
    """(id, token, tf): title words or venues of all works filed under a name."""
    held = held_by(b, ids)
    if part == "title":
        return b.titles.join(held, "citation_id").groupBy("id", "token").agg(F.sum("tf").alias("tf"))
    return held.filter("venue is not null").groupBy("id", F.col("venue").alias("token")).agg(F.count("*").alias("tf"))


def measure(pairs: DataFrame, tokens: DataFrame, metric: str, idfs: DataFrame | None = None) -> DataFrame:
    """Scores (x, y, score) of pairs of profiles (id, token, tf) by one of the five measures without training.

    ``idfs`` (token, idf) are those of all profiles, where ``tokens`` are of the pairs' names only.
    """
    if metric == "jaccard":
        return metrics.jaccard(pairs, tokens)
    if metric == "cosine":
        return metrics.cosine(pairs, tokens)
    if metric == "tfidf":
        # The corpus of the weights is all profiles, only the pairs' vectors are shipped.
        return metrics.tfidf(pairs, tfidf(tokens, idf(tokens, "id") if idfs is None else idfs, "id", scheme="log"))
    return metrics.string_measure(pairs, metrics.as_strings(tokens), None, metric)


def measure_names(pairs: DataFrame, x: DataFrame, y: DataFrame, metric: str) -> DataFrame:
    """The same measures on the name strings themselves."""
    if metric in ("jaro", "jaro_winkler", "levenshtein"):
        low = lambda df, k: df.select(F.col(k).alias("id"), F.lower("name").alias("s"))
        return metrics.string_measure(pairs, low(x, "query"), low(y, "id"), metric)
    tx = counted(words(x, "query", "name"), "query").withColumnRenamed("query", "id")
    ty = counted(words(y, "id", "name"), "id")
    if metric == "jaccard":
        return metrics.jaccard(pairs, tx, ty)
    if metric == "cosine":
        return metrics.cosine(pairs, tx, ty)
    idfs = idf(ty, "id")
    return metrics.tfidf(pairs, tfidf(tx, idfs, "id", scheme="log"), tfidf(ty, idfs, "id", scheme="log"))


#: Pairs that a task of the naive way makes.
TASK_PAIRS = 2_000_000


def naive(x: DataFrame, y: DataFrame, metric: str = "jaccard") -> DataFrame:
    """Every name of the short list x against every name of y: (x, y, score).

    The list is broadcast with its tokens or weights and every pair is scored in its row: the
    work is linear in y, nothing is exchanged by pair, and products of any size are made.
    """
    low = lambda df: F.lower(df["name"])
    n_x, n_y = x.count(), y.count()
    if metric in ("jaro", "jaro_winkler", "levenshtein"):
        left, right = x.select(F.col("query").alias("x"), low(x).alias("sx")), y.select(F.col("id").alias("y"), low(y).alias("sy"))
    elif metric == "jaccard":
        tokens = lambda df: F.array_distinct(F.filter(F.split(low(df), r"[^\p{L}\p{N}]+"), lambda t: t != ""))
        left, right = x.select(F.col("query").alias("x"), tokens(x).alias("sx")), y.select(F.col("id").alias("y"), tokens(y).alias("sy"))
    else:
        tx, ty = counted(words(x, "query", "name"), "query"), counted(words(y, "id", "name"), "id")
        if metric == "tfidf":
            idfs = idf(ty, "id")
            wx, wy = (tfidf(t, idfs, k, scheme="log") for t, k in ((tx, "query"), (ty, "id")))
        else:  # cosine of counts: unit vectors of them
            unit = lambda t, k: t.join(t.groupBy(k).agg(F.sqrt(F.sum(F.col("tf") * F.col("tf"))).alias("n")), k).select(k, "token", (F.col("tf") / F.col("n")).alias("w"))
            wx, wy = unit(tx, "query"), unit(ty, "id")
        packed = lambda t, df, k, to, v: df.select(k).join(t.groupBy(k).agg(F.map_from_entries(F.collect_list(F.struct("token", "w"))).alias(v)), k, "left").withColumnRenamed(k, to)
        left, right = packed(wx, x, "query", "x", "sx"), packed(wy, y, "id", "y", "sy")
    pairs = right.repartition(-(-n_x * n_y // TASK_PAIRS)).crossJoin(F.broadcast(left)).filter("x <> y")
    if metric == "jaccard":
        s = F.size(F.array_intersect("sx", "sy"))
        score = F.try_divide(s, F.size("sx") + F.size("sy") - s)
    elif metric in ("tfidf", "cosine"):
        score = F.aggregate(F.map_entries("sx"), F.lit(0.0), lambda a, e: a + e["value"] * F.coalesce(F.try_element_at("sy", e["key"]), F.lit(0.0)))
    elif metric == "levenshtein":
        score = 1 - F.levenshtein("sx", "sy") / F.greatest(F.length("sx"), F.length("sy"), F.lit(1))
    else:
        pairs = pairs.withColumn("j", metrics.jaro_udf("sx", "sy"))
        score = F.col("j") if metric == "jaro" else metrics.boosted(F.col("j"), F.col("sx"), F.col("sy"))
    return pairs.select("x", "y", F.coalesce(score, F.lit(0.0)).alias("score"))


def two_step(x: DataFrame, y: DataFrame, b: Bibliography, step2: str = "coauthor", metric: str = "jaccard", s: int = textjoin.S, theta: float = textjoin.THETA, tokenizer: str = "word", w_name: float = 0.25, w_coauthor: float = 0.75, found: DataFrame | None = None, idfs: DataFrame | None = None) -> DataFrame:
    """(x, y, score) of the names in each block, by name, coauthors, both, title, venue or all three parts.

    ``found``: blocks (query, id) that are known already, at best as a written table; ``idfs``:
    (token, idf) of all coauthor profiles.  Step 2 makes the profiles of names in blocks only.
    """
    pairs = (blocks(x, y, s, theta, tokenizer) if found is None else found).select(F.col("query").alias("x"), F.col("id").alias("y"))
    if step2 == "name":
        ids = pairs.select(F.col("y").alias("id")).distinct()
        if metric == "tfidf":  # the weights' corpus is all names
            return measure_names(pairs, x, y, metric)
        return measure_names(pairs, x, y.join(ids, "id", "left_semi"), metric)
    ids = ids_of(pairs)
    by_part = lambda part: measure(pairs, part_profile(b, part, ids), metric, idf(part_profile(b, part), "id") if metric == "tfidf" else None)
    if step2 in ("title", "venue"):
        return by_part(step2)
    shape = "words" if metric in ("jaro", "jaro_winkler") else "bag"
    if metric == "tfidf" and idfs is None:
        idfs = idf(coauthor_profile(b, shape), "id")
    by_coauthor = measure(pairs, coauthor_profile(b, shape, ids), metric, idfs)
    if step2 == "coauthor":
        return by_coauthor
    if step2 == "hybrid":
        return metrics.blend([(measure_names(pairs, x, y, metric), w_name), (by_coauthor, w_coauthor)])
    return metrics.blend([(by_coauthor, 0.5), (by_part("title"), 0.3), (by_part("venue"), 0.2)])


def top_k(scores: DataFrame, k: int = 5) -> DataFrame:
    """(x, y, score, rnk): the k best of each name, ties by id."""
    rnk = F.row_number().over(Window.partitionBy("x").orderBy(F.round("score", 9).desc(), "y"))
    return scores.withColumn("rnk", rnk).filter(F.col("rnk") <= k).select("x", "y", F.round("score", 6).alias("score"), "rnk")


def beyond(scores: DataFrame, phi: float) -> DataFrame:
    """Variants by threshold."""
    return scores.filter(F.round("score", 9) >= phi)


def consolidate(pairs: DataFrame) -> DataFrame:
    """(id, canonical): names linked as variants share their least id."""
    return components(pairs.select(F.col("x").alias("a"), F.col("y").alias("b"))).select(F.col("node").alias("id"), F.col("component").alias("canonical"))
