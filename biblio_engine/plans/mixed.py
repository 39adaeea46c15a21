"""Mixed collections: guess back the author of each work, or rank a collection's works by fit."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..model import FIELDS, Bibliography
from . import textjoin
from .choose import guarded_cross
from .components import components as star_components
from .stored import in_slices, write, write_slices

ALPHA, BETA, GAMMA = 0.5, 0.3, 0.2
#: Entries of works that are labelled in slices.
LARGE = 4_000_000


def strip_owner(b: Bibliography, keep_owner: bool = False) -> DataFrame:
    """(citation_id, author_id): coauthors of each work, without the name that the collection is filed under.

    Of a work's own author only the byline position 0 is dropped with it when the
    collection is the author's; a false work keeps nothing of its real owner either,
    since both share the spelling.
    """
    if keep_owner:
        return b.authorship.select("citation_id", "author_id")
    held = b.citations.select("citation_id", "collection_id")
    return b.authorship.filter("position > 0").join(held, "citation_id").filter("author_id <> collection_id").select("citation_id", "author_id")


def citation_vectors(b: Bibliography, multiplicity: str = "bag", keep_owner: bool = False) -> DataFrame:
    """(citation_id, field, token, tf): the three parts of every work."""
    co = strip_owner(b, keep_owner).select("citation_id", F.lit("coauthor").alias("field"), F.concat(F.lit("a"), F.col("author_id").cast("string")).alias("token"), F.lit(1).cast("long").alias("tf"))
    ti = b.titles.select("citation_id", F.lit("title").alias("field"), "token", F.lit(1).cast("long").alias("tf") if multiplicity == "set" else F.col("tf"))
    ve = b.citations.filter("venue is not null").select("citation_id", F.lit("venue").alias("field"), F.col("venue").alias("token"), F.lit(1).cast("long").alias("tf"))
    return co.distinct().unionByName(ti).unionByName(ve)


def author_profiles(b: Bibliography, vectors: DataFrame, multiplicity: str = "bag") -> DataFrame:
    """(author_id, field, token, tf, m): tokens over all works of each collection; m works hold the token."""
    held = b.citations.select("citation_id", F.col("collection_id").alias("author_id"))
    out = vectors.join(held, "citation_id").groupBy("author_id", "field", "token").agg(F.sum("tf").alias("tf"), F.count("*").alias("m"))
    return out.withColumn("tf", F.lit(1).cast("long")) if multiplicity == "set" else out


def weights(b: Bibliography, multiplicity: str = "bag", alpha: float = ALPHA, beta: float = BETA, gamma: float = GAMMA, fields: tuple[str, ...] = tuple(FIELDS)) -> tuple[DataFrame, DataFrame]:
    """Fused unit vectors of works (query) and authors (id): their dot product is the three-part similarity."""
    vectors = citation_vectors(b, multiplicity)
    return fused_vectors(vectors, author_profiles(b, vectors, multiplicity), alpha, beta, gamma, fields)


def fused_vectors(vectors: DataFrame, profiles: DataFrame, alpha: float = ALPHA, beta: float = BETA, gamma: float = GAMMA, fields: tuple[str, ...] = tuple(FIELDS)) -> tuple[DataFrame, DataFrame]:
    """The same from vectors of works and profiles: one pass over each, weights and norms keyed by field."""
    share = {"coauthor": alpha, "title": beta, "venue": gamma}
    some = F.col("field").isin(*fields)
    idfs = field_idf(profiles.filter(some))
    pick = lambda values: F.coalesce(*[F.when(F.col("field") == f, F.lit(v)) for f, v in values.items()])

    def unit(rows: DataFrame, key: str, to: str) -> DataFrame:
        out = rows.filter(some).join(idfs, ["field", "token"]).select(key, "field", "token", (F.col("tf") * F.col("idf")).alias("w"))
        norms = out.groupBy(key, "field").agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("norm"))
        tagged = F.concat(pick(FIELDS), F.lit(":"), "token").alias("token")
        return out.join(norms, [key, "field"]).select(F.col(key).alias(to), tagged, (F.col("w") / F.col("norm") * pick({f: share[f] ** 0.5 for f in fields})).alias("w"))

    return unit(vectors, "citation_id", "query"), unit(profiles, "author_id", "id")


def field_idf(profiles: DataFrame) -> DataFrame:
    """(field, token, idf) over the profiles of each field; tokens of idf 0 are left out.  The sizes are one row a field."""
    sizes = profiles.groupBy("field").agg(F.count_distinct("author_id").alias("n"))
    per = profiles.groupBy("field", "token").agg(F.count("*").alias("df")).join(F.broadcast(sizes), "field")
    return per.select("field", "token", F.log(F.col("n") / F.col("df")).alias("idf")).filter("idf > 0")


def grid(b: Bibliography, s: int = textjoin.S, theta: float = textjoin.THETA) -> dict[tuple[str, str], DataFrame]:
    """Labels of all works by the four configurations: (set or bag, naive or sampled)."""
    out = {}
    for m in ("set", "bag"):
        works, authors = weights(b, m)
        out[m, "naive"], out[m, "sampled"] = label_naive(works, authors), label_sampled(works, authors, s, theta)
    return out


def best(scores: DataFrame) -> DataFrame:
    """(query, label, score): the author of most similarity, ties by id."""
    order = F.struct(F.round("score", 9), -F.col("id"))
    return scores.groupBy("query").agg(F.max_by("id", order).alias("label"), F.max(F.round("score", 9)).alias("score"))


def label_naive(works: DataFrame, authors: DataFrame, form: str = "tokens", held: DataFrame | None = None) -> DataFrame:
    """Every work against every author.

    'cross' makes the literal pairs; 'tokens' leaves out pairs that cannot be the best: those
    below the similarity to the collection of ``held`` (query, id), or, without it, to the
    authors of the work's rarest token.  It gives the same labels.
    """
    if form == "tokens":

        def part(k: int, of: int) -> DataFrame:
            """The labels of a slice of the works: pairs of some works only are on disk at a time."""
            mine = lambda df: df.filter(F.pmod(F.xxhash64("query"), F.lit(of)) == k) if of > 1 else df
            some = mine(works)
            seeds = textjoin.rarest(some, authors) if held is None else mine(held)
            low = write(textjoin.highest(textjoin.verify(seeds, some, authors)))
            return best(textjoin.fitting(some, authors, low))

        return write_slices(works.sparkSession, part, in_slices(works.count(), LARGE))
    pairs = guarded_cross(works.select("query").distinct(), authors.select("id").distinct())
    scored = pairs.join(textjoin.exact(works, authors, 0.0), ["query", "id"], "left").fillna(0.0, ["score"])
    return best(scored).filter("score > 0")


def label_sampled(works: DataFrame, authors: DataFrame, s: int = textjoin.S, theta: float = textjoin.THETA, score: str = "verify", index: tuple[DataFrame, DataFrame] | None = None, held: DataFrame | None = None) -> DataFrame:
    """Only sampled candidates are examined; 'estimate' labels by the sampled similarity itself.

    With ``held`` (query, id), where the sample holds a work's own collection, the sampled
    candidates that cannot fit better than it are not verified; the labels are the same.
    """
    if held is None or score != "verify":
        found = textjoin.candidates(works, authors, s, theta, index=index)
        return best(textjoin.verify(found, works, authors) if score == "verify" else found.withColumnRenamed("est", "score"))
    mass, sample = textjoin.sample_index(authors, s) if index is None else index
    own = textjoin.estimate_of(held, works, sample, mass, s, theta)
    low = write(textjoin.highest(textjoin.verify(own, works, authors)))
    closed = write(textjoin.fitting(works.join(low.select("query"), "query", "left_semi"), authors, low))
    closed = closed.join(textjoin.estimate_of(closed, works, sample, mass, s, theta), ["query", "id"], "left_semi")
    other = works.join(low.select("query"), "query", "left_anti")
    return best(closed.unionByName(textjoin.verify(textjoin.estimate(other, sample, mass, s, theta), other, authors)))


def held_by(b: Bibliography) -> DataFrame:
    """(query, id): every work and the collection that it is filed under."""
    return b.citations.select(F.col("citation_id").alias("query"), F.col("collection_id").alias("id"))


def label(works: DataFrame, authors: DataFrame, strategy: str = "sampled", s: int = textjoin.S) -> DataFrame:
    """Labels by the named strategy, 'naive' or 'sampled': never chosen by size, since the two may differ."""
    if strategy not in ("naive", "sampled"):
        raise ValueError(f"unknown strategy {strategy}")
    return label_sampled(works, authors, s) if strategy == "sampled" else label_naive(works, authors)


def detect(b: Bibliography, labels: DataFrame) -> DataFrame:
    """(citation_id, owner, guess, is_false): works labelled with another author than their collection's."""
    held = b.citations.select("citation_id", F.col("collection_id").alias("owner"))
    return held.join(labels.select(F.col("query").alias("citation_id"), F.col("label").alias("guess")), "citation_id", "left").withColumn("is_false", F.coalesce(F.col("guess") != F.col("owner"), F.lit(False)))


def detect_threshold(b: Bibliography, scores: DataFrame, tau: float) -> DataFrame:
    """(citation_id, owner, guess, score): works that fit another author beyond a cut-off, with the best such author."""
    held = b.citations.select(F.col("citation_id").alias("query"), F.col("collection_id").alias("owner"))
    other = scores.join(held, "query").filter((F.col("id") != F.col("owner")) & (F.round("score", 9) >= tau))
    order = F.struct(F.round("score", 9), -F.col("id"))
    return other.groupBy(F.col("query").alias("citation_id"), "owner").agg(F.max_by("id", order).alias("guess"), F.max_by("score", order).alias("score"))


def clean(b: Bibliography, flags: DataFrame) -> Bibliography:
    """The bibliography without works flagged as false."""
    return b.with_(citations=b.citations.join(flags.filter("is_false").select("citation_id"), "citation_id", "left_anti"))


def own_scores(b: Bibliography, works: DataFrame, authors: DataFrame) -> DataFrame:
    """(citation_id, collection_id, sim): each work with its own collection's profile only; 0 without shared tokens."""
    held = b.citations.select(F.col("citation_id").alias("query"), F.col("collection_id").alias("id"))
    got = textjoin.verify(held, works, authors)
    out = held.join(got, ["query", "id"], "left")
    return out.select(F.col("query").alias("citation_id"), F.col("id").alias("collection_id"), F.coalesce("score", F.lit(0.0)).alias("sim"))


def own_scores_loo(b: Bibliography, multiplicity: str = "bag", alpha: float = ALPHA, beta: float = BETA, gamma: float = GAMMA, parts: tuple[DataFrame, DataFrame] | None = None) -> DataFrame:
    """As ``own_scores``, but each work is taken out of the profile that it is compared with.

    The profile's weights and norm are corrected by the work's own tokens, in the
    join; no profile is copied for a work.  ``parts``: vectors and profiles that are known already.
    """
    vectors = citation_vectors(b, multiplicity) if parts is None else parts[0]
    profiles = author_profiles(b, vectors, multiplicity) if parts is None else parts[1]
    idfs = field_idf(profiles)
    prof = profiles.join(idfs, ["field", "token"]).withColumn("before", F.col("tf") * F.col("idf"))
    norms = prof.groupBy("author_id", "field").agg(F.sum(F.col("before") * F.col("before")).alias("all2"))
    held = b.citations.select("citation_id", F.col("collection_id").alias("author_id"))
    both = vectors.withColumnRenamed("tf", "ctf").join(held, "citation_id").join(prof, ["author_id", "field", "token"])
    left = F.when(F.col("m") > 1, F.lit(1)).otherwise(0) if multiplicity == "set" else F.col("tf") - F.col("ctf")
    both = both.withColumn("after", left * F.col("idf")).withColumn("wc", F.col("ctf") * F.col("idf"))
    per = both.groupBy("citation_id", "author_id", "field").agg(F.sum(F.col("wc") * F.col("after")).alias("dot"), F.sum(F.col("wc") * F.col("wc")).alias("c2"), F.sum(F.col("before") * F.col("before") - F.col("after") * F.col("after")).alias("cut"))
    per = per.join(norms, ["author_id", "field"]).withColumn("rest", F.round(F.col("all2") - F.col("cut"), 9))
    share = F.when(F.col("field") == "coauthor", alpha).when(F.col("field") == "title", beta).otherwise(gamma)
    cos = F.when((F.col("rest") > 0) & (F.col("c2") > 0), F.col("dot") / F.sqrt("c2") / F.sqrt("rest")).otherwise(0.0)
    got = per.groupBy("citation_id").agg(F.sum(share * cos).alias("sim"))
    return held.join(got, "citation_id", "left").select("citation_id", F.col("author_id").alias("collection_id"), F.coalesce("sim", F.lit(0.0)).alias("sim"))


def own_scores_sampled(b: Bibliography, works: DataFrame, authors: DataFrame, s: int = textjoin.S, theta: float = textjoin.THETA, index: tuple[DataFrame, DataFrame] | None = None) -> DataFrame:
    """As ``own_scores``, but a collection that the sample does not hold for a work counts as similarity 0."""
    mass, sample = textjoin.sample_index(authors, s) if index is None else index
    held = b.citations.select(F.col("citation_id").alias("query"), F.col("collection_id").alias("id"))
    probe = works.join(mass, "token").withColumn("weight", F.col("w") * F.col("mass") / float(s)).join(held, "query")
    est = probe.join(sample, ["id", "token"]).groupBy("query", "id").agg(F.sum(F.col("weight") * F.col("c")).alias("est")).filter(F.round("est", 9) >= theta)
    return own_scores(b, works, authors).join(est.select(F.col("query").alias("citation_id"), "est"), "citation_id", "left").select("citation_id", "collection_id", F.when(F.col("est").isNull(), 0.0).otherwise(F.col("sim")).alias("sim"))


def rank_collection(scores: DataFrame) -> DataFrame:
    """(collection_id, citation_id, sim, pct_rank): works of each collection, worst fit first; ties by id."""
    group = Window.partitionBy("collection_id")
    nth = F.row_number().over(group.orderBy(F.round("sim", 9), "citation_id"))
    return scores.select("collection_id", "citation_id", F.round("sim", 6).alias("sim"), F.round(nth / F.count("*").over(group), 6).alias("pct_rank"))


def components(b: Bibliography) -> DataFrame:
    """(collection_id, citation_id, component): works of a collection that hang together by shared coauthors.

    The remedy for collections of several people: each component is one person's candidate.
    A work points at the least work that shares a coauthor in its collection, so that a
    coauthor of very many works gives one edge a work, and the stars are contracted.
    """
    held = b.citations.select("citation_id", "collection_id")
    co = strip_owner(b).join(held, "citation_id")
    least = co.groupBy("collection_id", "author_id").agg(F.min("citation_id").alias("least"))
    edges = co.join(least, ["collection_id", "author_id"]).select(F.col("citation_id").alias("a"), F.col("least").alias("b"))
    found = star_components(edges).withColumnRenamed("node", "citation_id")
    return held.join(found, "citation_id", "left").select("collection_id", "citation_id", F.coalesce("component", "citation_id").alias("component"))
