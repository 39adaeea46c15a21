"""Fixtures with a known answer, and protocols that divide works."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.text import error_kind, uniform, variant
from ..model import Bibliography

VARIANT, INJECTED = 10_000_000, 100_000_000


def works(b: Bibliography) -> DataFrame:
    """(author_id, citation_id): what is filed under each collection."""
    return b.citations.select(F.col("collection_id").alias("author_id"), "citation_id")


def pick_heavy(b: Bibliography, n: int = 100) -> DataFrame:
    """(x_id, n_works): the n authors of most works, ties by id."""
    out = works(b).groupBy(F.col("author_id").alias("x_id")).agg(F.count("*").alias("n_works"))
    return out.orderBy(F.desc("n_works"), "x_id").limit(n)


def variants(b: Bibliography, x: DataFrame, mix: str = "mix2") -> DataFrame:
    """(x_id, variant_id, kind, name): an artificial variant of each x's name."""
    named = x.join(b.authors, F.col("x_id") == F.col("author_id")).withColumn("kind", error_kind(F.col("x_id").cast("string"), mix))
    return named.select("x_id", (F.col("x_id") + VARIANT).alias("variant_id"), "kind", variant(F.col("name"), F.col("kind")).alias("name"))


def in_halves(rows: DataFrame, by: str) -> DataFrame:
    """``part`` 0 for the first half (rounded down) of each group's works in the order of a hash, 1 for the rest."""
    group = Window.partitionBy(by)
    order = group.orderBy(F.md5(F.col("citation_id").cast("string")), "citation_id")
    nth, n = F.row_number().over(order), F.count("*").over(group)
    return rows.withColumn("part", F.when(nth <= F.floor(n / 2), 0).otherwise(1))


def halve(b: Bibliography, x: DataFrame) -> DataFrame:
    """(citation_id, author_id): the new holder of every work of the xs, the first half going to the variant."""
    own = works(b).join(F.broadcast(x.select(F.col("x_id").alias("author_id"))), "author_id")  # x is a short list
    return in_halves(own, "author_id").select("citation_id", F.when(F.col("part") == 0, F.col("author_id") + VARIANT).otherwise(F.col("author_id")).alias("author_id"))


@dataclass(frozen=True)
class Split:
    """A split-collection case: x (query, name), y (id, name), truth (query, id), the divided bibliography."""

    x: DataFrame
    y: DataFrame
    truth: DataFrame
    bib: Bibliography


def split_case(b: Bibliography, mix: str = "mix2", n: int = 100) -> Split:
    x = pick_heavy(b, n)
    v = variants(b, x, mix)
    moved = halve(b, x).withColumnRenamed("author_id", "new_id")
    cits = b.citations.join(moved, "citation_id", "left").withColumn("collection_id", F.coalesce("new_id", "collection_id")).drop("new_id")
    names = b.authors.select(F.col("author_id").alias("id"), "name").unionByName(v.select(F.col("variant_id").alias("id"), "name"))
    queries = x.join(b.authors, F.col("x_id") == F.col("author_id")).select(F.col("x_id").alias("query"), "name")
    return Split(queries, names, v.select(F.col("x_id").alias("query"), F.col("variant_id").alias("id")), b.with_(citations=cits))


def inject_false(b: Bibliography) -> Bibliography:
    """One false work in every collection: a copy of the first work of the author half a list away."""
    n = F.broadcast(b.authors.agg(F.count("*").alias("n")))
    first = b.citations.groupBy("owner_id").agg(F.min("citation_id").alias("citation_id"))
    copies = first.join(b.citations.drop("owner_id", "collection_id"), "citation_id").join(n)
    copies = copies.select((F.col("citation_id") + INJECTED).alias("citation_id"), ((F.col("owner_id") + F.floor(F.col("n") / 2)) % F.col("n")).alias("collection_id"), "owner_id", "venue", "year")
    old = first.select("citation_id")
    shift = lambda df: df.join(old, "citation_id", "left_semi").withColumn("citation_id", F.col("citation_id") + INJECTED)
    return b.with_(citations=b.citations.unionByName(copies), authorship=b.authorship.unionByName(shift(b.authorship)), titles=b.titles.unionByName(shift(b.titles)))


def full():
    """The key of people who share given name and surname, whatever their middle initials."""
    part = lambda i: F.element_at(F.split(F.lower("name"), " "), i)
    return F.concat_ws(" ", part(1), part(-1))


def homonyms(authors: DataFrame, key=None) -> DataFrame:
    """(key, size, author_id, nth): authors whose name (or coarser key) is shared, in order of id."""
    key = full() if key is None else key
    keyed = authors.withColumn("key", key)
    many = keyed.groupBy("key").agg(F.count("*").alias("size")).filter("size > 1")
    nth = F.row_number().over(Window.partitionBy("key").orderBy("author_id"))
    return keyed.join(many, "key").select("key", "size", "author_id", nth.alias("nth"))


#: The coarser key of mixtures of three and more people: first syllable of the given name, surname.
def coarse():
    return F.concat_ws(" ", F.regexp_extract("name", r"^([^aeiou]*[aeiou])", 1), F.element_at(F.split("name", " "), -1))


def merge_homonyms(b: Bibliography, least: int, most: int, key=None) -> Bibliography:
    """Collections of all authors of one key, filed under the least id; only keys of least..most people are kept."""
    groups = homonyms(b.authors, key).filter(F.col("size").between(least, most))
    head = groups.filter("nth = 1").select("key", F.col("author_id").alias("head"))
    moved = groups.join(head, "key").select(F.col("author_id").alias("owner_id"), "head")
    cits = b.citations.join(moved, "owner_id").withColumn("collection_id", F.col("head")).select(*b.citations.columns)
    keep = cits.select("citation_id")
    return b.with_(citations=cits, authorship=b.authorship.join(keep, "citation_id", "left_semi"), titles=b.titles.join(keep, "citation_id", "left_semi"))


def minority(b: Bibliography) -> DataFrame:
    """(citation_id): works whose owner is not the owner of most works of the collection (ties by id): the false ones."""
    n = b.citations.groupBy("collection_id", "owner_id").agg(F.count("*").alias("n"))
    main = n.groupBy("collection_id").agg(F.max_by("owner_id", F.struct("n", -F.col("owner_id"))).alias("main"))
    return b.citations.join(main, "collection_id").filter("owner_id <> main").select("citation_id", "collection_id")


def train_test(b: Bibliography, ids: DataFrame | None = None) -> DataFrame:
    """(author_id, citation_id, part): half of each collection's works to train (0), half to test (1); of the given (id) only."""
    own = works(b)
    return in_halves(own if ids is None else own.join(ids.select(F.col("id").alias("author_id")), "author_id", "left_semi"), "author_id")


def ladder(b: Bibliography, fraction: float) -> Bibliography:
    """The collections whose hash lies below a fraction: nested subsets of growing size."""
    kept = b.citations.filter(uniform(F.lit("ladder"), F.col("collection_id").cast("string")) < fraction)
    ids = kept.select("citation_id")
    return b.with_(citations=kept, authorship=b.authorship.join(ids, "citation_id", "left_semi"), titles=b.titles.join(ids, "citation_id", "left_semi"))
