"""The given tables seen as bibliographies."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.text import planted_name, words
from ..model import AUTHORS, AUTHORSHIP, CITATIONS, TITLES, Bibliography, checked
from .tables import load, segment_pages


@dataclass(frozen=True)
class Planted:
    """How coauthors are planted: neighbourhood width, what counts as a clean line, what is left out."""

    width: int
    clean: str
    initials: bool = False
    earliest: int | None = None  #: works kept of each owner
    lines: int | None = None  #: lines kept of each work


#: Stand-ins for the four domains: computing, physics, medicine, economics.
SETS = {
    "cs": Planted(8, "l_suppkey % 2 = 0"),
    "phys": Planted(24, "l_suppkey % 4 <> 0", initials=True),
    "med": Planted(8, "l_suppkey % 4 <> 0", earliest=2),
    "econ": Planted(8, "l_suppkey % 4 <> 0", lines=2),
}


def planted_bib(spark: SparkSession, sf_dir: str, kind: str = "cs") -> Bibliography:
    p = SETS[kind]
    orders = load(spark, sf_dir, "orders", ["o_orderkey", "o_custkey", "o_orderdate"])
    customers = load(spark, sf_dir, "customer", ["c_custkey"])
    if p.earliest:
        first = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
        orders = orders.withColumn("nth", F.row_number().over(first)).filter(F.col("nth") <= p.earliest).drop("nth")
    n = F.broadcast(customers.agg(F.count("*").alias("n")))  # one row
    lines = load(spark, sf_dir, "lineitem", ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber"])
    lines = lines.filter(F.col("l_linenumber") <= p.lines) if p.lines else lines
    lines = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(n)
    near = (F.col("o_custkey") + 1 + F.col("l_partkey") % p.width) % F.col("n")
    far = (F.col("l_partkey") * 7919 + F.col("l_suppkey") * 104729) % F.col("n")
    coauthor = F.when(F.expr(p.clean), near).otherwise(far)
    authorship = lines.select(F.col("o_orderkey").alias("citation_id"), "o_custkey", coauthor.alias("author_id"), "l_linenumber").filter("author_id <> o_custkey")
    authorship = authorship.groupBy("citation_id", "author_id").agg(F.min("l_linenumber").alias("position"))
    owners = orders.select(F.col("o_orderkey").alias("citation_id"), F.col("o_custkey").alias("author_id"), F.lit(0).alias("position"))
    topic = (F.floor(F.col("o_custkey") / 5) + F.col("l_partkey") % 20) % F.floor(F.col("n") / 3)
    titles = lines.groupBy(F.col("o_orderkey").alias("citation_id"), F.concat(F.lit("w"), topic.cast("string")).alias("token")).agg(F.count("*").alias("tf"))
    venue = F.col("o_custkey") % 13 + (F.col("o_custkey") + F.col("o_orderkey")) % 25 % 12
    citations = orders.select(F.col("o_orderkey").alias("citation_id"), F.col("o_custkey").alias("collection_id"), F.col("o_custkey").alias("owner_id"), F.concat(F.lit("v"), venue.cast("string")).alias("venue"), F.year("o_orderdate").alias("year"))
    authors = customers.select(F.col("c_custkey").alias("author_id"), planted_name(F.col("c_custkey"), p.initials).alias("name"))
    return Bibliography(checked(citations, CITATIONS), checked(authorship.unionByName(owners), AUTHORSHIP), checked(titles, TITLES), checked(authors, AUTHORS))


def order_bib(spark: SparkSession, sf_dir: str) -> Bibliography:
    """Orders as works, customers as owners, suppliers (ids beyond customers') as coauthors, part names as titles."""
    orders = load(spark, sf_dir, "orders", ["o_orderkey", "o_custkey", "o_orderdate", "o_orderpriority"])
    lines = load(spark, sf_dir, "lineitem", ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber"])
    far = 1_000_000_000
    who = lines.groupBy(F.col("l_orderkey").alias("citation_id"), (F.col("l_suppkey") + far).alias("author_id")).agg(F.min("l_linenumber").alias("position"))
    owners = orders.select(F.col("o_orderkey").alias("citation_id"), F.col("o_custkey").alias("author_id"), F.lit(0).alias("position"))
    named = lines.join(load(spark, sf_dir, "part", ["p_partkey", "p_name"]), F.col("l_partkey") == F.col("p_partkey"))
    titles = words(named, "l_orderkey", "p_name").groupBy(F.col("l_orderkey").alias("citation_id"), "token").agg(F.count("*").alias("tf"))
    citations = orders.select(F.col("o_orderkey").alias("citation_id"), F.col("o_custkey").alias("collection_id"), F.col("o_custkey").alias("owner_id"), F.col("o_orderpriority").alias("venue"), F.year("o_orderdate").alias("year"))
    names = load(spark, sf_dir, "customer", ["c_custkey", "c_name"]).select(F.col("c_custkey").alias("author_id"), F.col("c_name").alias("name"))
    names = names.unionByName(load(spark, sf_dir, "supplier", ["s_suppkey", "s_name"]).select((F.col("s_suppkey") + far).alias("author_id"), F.col("s_name").alias("name")))
    return Bibliography(checked(citations, CITATIONS), checked(who.unionByName(owners), AUTHORSHIP), checked(titles, TITLES), checked(names, AUTHORS))


def supplier_bib(spark: SparkSession, sf_dir: str) -> Bibliography:
    """A work for every supplier of an order; the order's other suppliers are its coauthors: heavy profiles."""
    lines = load(spark, sf_dir, "lineitem", ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber"])
    own = lines.groupBy("l_orderkey", "l_suppkey").agg(F.min("l_linenumber").alias("position"))
    key = lambda o, s: o * 100_000 + s
    citation = key(F.col("a.l_orderkey"), F.col("a.l_suppkey")).alias("citation_id")
    pairs = own.alias("a").join(own.alias("b"), "l_orderkey").filter("a.l_suppkey <> b.l_suppkey").select(key(F.col("l_orderkey"), F.col("a.l_suppkey")).alias("citation_id"), F.col("b.l_suppkey").alias("author_id"), F.col("b.position").alias("position"))
    selves = own.alias("a").select(citation, F.col("a.l_suppkey").alias("author_id"), F.lit(0).alias("position"))
    parts = load(spark, sf_dir, "part", ["p_partkey", "p_name", "p_type", "p_brand"])
    named = lines.join(parts, F.col("l_partkey") == F.col("p_partkey")).withColumn("citation_id", key(F.col("l_orderkey"), F.col("l_suppkey"))).withColumn("title", F.concat_ws(" ", "p_name", "p_type"))
    titles = words(named, "citation_id", "title").groupBy("citation_id", "token").agg(F.count("*").alias("tf"))
    venue = named.groupBy("citation_id", F.col("l_suppkey").alias("collection_id")).agg(F.min("p_brand").alias("venue"))
    citations = venue.select("citation_id", "collection_id", F.col("collection_id").alias("owner_id"), "venue", F.lit(None).cast("int").alias("year"))
    names = load(spark, sf_dir, "supplier", ["s_suppkey", "s_name"]).select(F.col("s_suppkey").alias("author_id"), F.col("s_name").alias("name"))
    return Bibliography(checked(citations, CITATIONS), checked(pairs.unionByName(selves), AUTHORSHIP), checked(titles, TITLES), checked(names, AUTHORS))


def _numbered(rows: DataFrame, label: str) -> DataFrame:
    """author_id from a text label, by hash."""
    return rows.withColumn("author_id", F.xxhash64(F.coalesce(F.col(label), F.lit(""))))


def _labelled(rows: DataFrame, key: str, label: Column, text: Column, venue: Column, coauthors: Column | DataFrame) -> Bibliography:
    """A bibliography from rows that carry a label (the collection), a text (the title) and partners: a list, or a table (citation_id, at, partner)."""
    listed = isinstance(coauthors, Column)
    base = rows.select(F.col(key).cast("long").alias("citation_id"), label.alias("label"), text.alias("text"), venue.alias("venue"), *([coauthors.alias("partners")] if listed else []))
    base = _numbered(base, "label")
    partners = base.select("citation_id", F.posexplode("partners").alias("at", "partner")) if listed else coauthors
    citations = base.select("citation_id", F.col("author_id").alias("collection_id"), F.col("author_id").alias("owner_id"), "venue", F.lit(None).cast("int").alias("year"))
    others = _numbered(partners, "partner").groupBy("citation_id", "author_id").agg((F.min("at") + 1).alias("position"))
    titles = words(base, "citation_id", "text").groupBy("citation_id", "token").agg(F.count("*").alias("tf"))
    names = base.select("author_id", F.col("label").alias("name")).unionByName(_numbered(partners.select(F.col("partner").alias("name")), "name").select("author_id", "name")).distinct()
    owners = base.select("citation_id", "author_id", F.lit(0).alias("position"))
    return Bibliography(checked(citations, CITATIONS), checked(others.unionByName(owners), AUTHORSHIP), checked(titles, TITLES), checked(names, AUTHORS))


def document_bib(spark: SparkSession, sf_dir: str, cap: int = 20) -> Bibliography:
    """Documents filed under source and language; words of the whole text that at most ``cap`` documents hold stand for partners, the first line for the title."""
    docs = load(spark, sf_dir, "documents", ["doc_id", "text", "lang", "source"])
    held = words(docs, "doc_id", "text").distinct()
    rare = held.join(held.groupBy("token").agg(F.count("*").alias("df")).filter(F.col("df") <= cap), "token")
    partners = rare.select(F.col("doc_id").alias("citation_id"), F.lit(0).alias("at"), F.col("token").alias("partner"))
    return _labelled(docs, "doc_id", F.concat_ws("/", "source", "lang"), F.substring_index("text", "\n", 1), F.col("lang"), partners)


def page_bib(spark: SparkSession, sf_dir: str) -> Bibliography:
    """Pages filed under their host, link targets as partners."""
    pages = segment_pages(load(spark, sf_dir, "pages"))
    return _labelled(pages, "page_id", F.col("host"), F.col("title"), F.col("path"), F.array_distinct("links"))


def conversation_bib(spark: SparkSession, sf_dir: str) -> Bibliography:
    """Turns filed under their conversation: many small collections."""
    turns = load(spark, sf_dir, "conversations").withColumn("key", F.col("conv_id") * 1000 + F.col("turn"))
    own = F.array_distinct(F.filter(F.split(F.lower("text"), r"[^\p{L}\p{N}]+"), lambda w: w != ""))
    return _labelled(turns, "key", F.col("conv_id").cast("string"), F.substring_index("text", " ", 8), F.col("role"), own)


def event_bib(spark: SparkSession, sf_dir: str) -> Bibliography:
    """Events filed under their user; the JSON property is the partner."""
    events = load(spark, sf_dir, "events")
    return _labelled(events, "event_id", F.col("user_id").cast("string"), F.col("event_type"), F.date_format("ts", "yyyy-MM-dd"), F.array(F.get_json_object("props", "$.k")))
