"""Inputs that methods and workloads share, derived from the given tables and written once.

The bibliographies, split cases, name vectors, token masses, samples, blocks, weights of
profiles and fused vectors are what an installation would keep: they are built at first use
(``stored.once``) and read as tables by every plan after that.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.text import counted, idf, tfidf, words
from ..model import Bibliography
from ..sources import views
from ..sources.tables import load
from . import fixtures, mixed, split, textjoin, tiles
from .stored import in_slices, once, release

#: Ways to file the works of a planted bibliography, for mixed collections.
FILED = {
    "own": lambda b: b,
    "false": fixtures.inject_false,
    "mix2": lambda b: fixtures.merge_homonyms(b, 2, 2),
    "mix3": lambda b: fixtures.merge_homonyms(b, 3, 99, fixtures.coarse()),
}


@dataclass(frozen=True)
class Prepared:
    spark: SparkSession
    sf_dir: str

    def table(self, name: str, build) -> DataFrame:
        return once(self.spark, self.sf_dir, name, build)

    def _bib(self, name: str, build) -> Bibliography:
        made: list[Bibliography] = []

        def part(p: str) -> DataFrame:
            if not made:
                made.append(build())
            return getattr(made[0], p)

        return Bibliography(*[self.table(f"{name}/{p}", lambda p=p: part(p)) for p in ("citations", "authorship", "titles", "authors")])

    def bib(self, kind: str = "cs", filed: str = "own") -> Bibliography:
        """The planted bibliography, its works filed in one of the ways of FILED."""
        own = self._bib(f"bib/{kind}", lambda: views.planted_bib(self.spark, self.sf_dir, kind))
        return own if filed == "own" else self._bib(f"bib/{kind}/{filed}", lambda: FILED[filed](own))

    def split(self, kind: str = "cs", mix: str = "mix2") -> fixtures.Split:
        """The split case: half of the works of 100 names moved to variants."""
        b, at = self.bib(kind), f"split/{kind}/{mix}"
        made: list[fixtures.Split] = []

        def case() -> fixtures.Split:
            if not made:
                made.append(fixtures.split_case(b, mix))
            return made[0]

        cits = self.table(f"split/{kind}/citations", lambda: case().bib.citations)  # the same for all mixes
        x, y, truth = (self.table(f"{at}/{p}", lambda p=p: getattr(case(), p)) for p in ("x", "y", "truth"))
        return fixtures.Split(x, y, truth, b.with_(citations=cits))

    def names(self, kind: str = "cs", mix: str = "mix2", tokenizer: str = "word") -> tuple[DataFrame, DataFrame]:
        """Vectors of the query names and of the searched names."""
        c, at = self.split(kind, mix), f"names/{kind}/{mix}/{tokenizer}"
        made: list = []

        def side(i: int) -> DataFrame:
            if not made:
                made.extend(split.name_vectors(c.x, c.y, tokenizer))
            return made[i]

        return self.table(f"{at}/x", lambda: side(0)), self.table(f"{at}/y", lambda: side(1))

    def _index(self, at: str, right: DataFrame, s: int = textjoin.S) -> tuple[DataFrame, DataFrame]:
        mass = self.table(f"{at}/mass", lambda: textjoin.token_mass(right))
        return mass, self.table(f"{at}/sample{s}", lambda: textjoin.sample_once(right, mass, s))

    def name_index(self, kind: str = "cs", mix: str = "mix2", tokenizer: str = "word", s: int = textjoin.S) -> tuple[DataFrame, DataFrame]:
        """(mass, sample) of the searched names."""
        return self._index(f"names/{kind}/{mix}/{tokenizer}", self.names(kind, mix, tokenizer)[1], s)

    def candidates(self, kind: str = "cs", mix: str = "mix2", tokenizer: str = "word", s: int = textjoin.S, theta: float = textjoin.THETA) -> DataFrame:
        """(query, id, est): what the sample finds for the query names."""
        vx, vy = self.names(kind, mix, tokenizer)
        return textjoin.candidates(vx, vy, s, theta, index=self.name_index(kind, mix, tokenizer, s))

    def blocks(self, kind: str = "cs", mix: str = "mix2", tokenizer: str = "word") -> DataFrame:
        """(query, id): the sampled blocks, the name itself left out."""
        return self.table(f"blocks/{kind}/{mix}/{tokenizer}", lambda: self.candidates(kind, mix, tokenizer).filter("query <> id").select("query", "id"))

    def pairs(self, kind: str = "cs", mix: str = "mix2") -> DataFrame:
        return self.blocks(kind, mix).select(F.col("query").alias("x"), F.col("id").alias("y"))

    def profile_idf(self, kind: str = "cs") -> DataFrame:
        """(token, df, idf) over the coauthor profiles of all names of a split case."""
        return self.table(f"split/{kind}/idf", lambda: idf(split.coauthor_profile(self.split(kind).bib), "id"))

    def two_step(self, step2: str = "coauthor", metric: str = "jaccard", kind: str = "cs", mix: str = "mix2") -> DataFrame:
        c = self.split(kind, mix)
        idfs = self.profile_idf(kind) if metric == "tfidf" and step2 in ("coauthor", "hybrid") else None
        return split.two_step(c.x, c.y, c.bib, step2, metric, found=self.blocks(kind, mix), idfs=idfs)

    def parts(self, kind: str, filed: str, m: str) -> tuple[DataFrame, DataFrame]:
        """Token vectors of works and profiles of collections by field."""
        b, at = self.bib(kind, filed), f"mixed/{kind}/{filed}/{m}"
        vectors = self.table(f"{at}/vectors", lambda: mixed.citation_vectors(b, m))
        return vectors, self.table(f"{at}/profiles", lambda: mixed.author_profiles(b, vectors, m))

    def fused(self, kind: str, filed: str = "own", m: str = "bag") -> tuple[DataFrame, DataFrame]:
        """Fused unit vectors of works and collections."""
        at, made = f"mixed/{kind}/{filed}/{m}", []

        def side(i: int) -> DataFrame:
            if not made:
                made.extend(mixed.fused_vectors(*self.parts(kind, filed, m)))
            return made[i]

        return self.table(f"{at}/works", lambda: side(0)), self.table(f"{at}/authors", lambda: side(1))

    def fused_index(self, kind: str, filed: str = "own", m: str = "bag") -> tuple[DataFrame, DataFrame]:
        """(mass, sample) of the collections."""
        return self._index(f"mixed/{kind}/{filed}/{m}", self.fused(kind, filed, m)[1])

    def scores(self, model: str, kind: str, filed: str, m: str, share: tuple[float, float, float] | None = None) -> DataFrame:
        """Fit of each work to its own collection: 'naive', 'sampled' or 'loo' (the work left out of the profile)."""
        b = self.bib(kind, filed)
        if model == "loo":
            return mixed.own_scores_loo(b, m, *(share or ()), parts=self.parts(kind, filed, m))
        works, authors = self.fused(kind, filed, m)
        if model == "naive":
            return mixed.own_scores(b, works, authors)
        return mixed.own_scores_sampled(b, works, authors, index=self.fused_index(kind, filed, m))

    def passages(self) -> tuple[DataFrame, DataFrame]:
        """Unit vectors of the benchmark's items (query) and of the documents (id), weighed over the documents."""
        at = F.col("doc_id").alias("id")

        def count() -> DataFrame:
            # A document's words are counted where its text is: texts are dealt out by id, and not rows of words.
            return counted(words(load(self.spark, self.sf_dir, "documents", ["doc_id", "text"]).repartition("doc_id"), "doc_id", "text"), "doc_id")

        def idfs() -> DataFrame:
            counts = self.table("passages/counts", count)
            n = counts.agg(F.count_distinct("doc_id").alias("n"))
            return counts.groupBy("token").agg(F.count("doc_id").alias("df")).join(F.broadcast(n)).select("token", "df", F.log(F.col("n") / F.col("df")).alias("idf"))

        def weighed(k: int, of: int) -> DataFrame:
            counts = self.table("passages/counts", count)
            chosen = counts.filter(F.pmod(F.xxhash64("doc_id"), F.lit(of)) == k) if of > 1 else counts
            rows = chosen.join(self.table("passages/idf", idfs).filter("idf > 0").hint("shuffle_hash"), "token").withColumn("raw", F.col("tf").cast("double") * F.col("idf"))
            return rows.select(at, "token", "tf", "idf", F.sqrt(F.sum(F.col("raw") * F.col("raw")).over(Window.partitionBy("doc_id"))).alias("norm"))

        def items() -> DataFrame:
            tf = counted(words(load(self.spark, self.sf_dir, "benchmark"), "item_id", "text"), "item_id")
            return tfidf(tf, self.table("passages/idf", idfs), "item_id").withColumnRenamed("item_id", "query")

        rows = self.table("passages/counts", count).count()
        release(self.spark)
        # Kept as counts, idf and norms, of which few differ; their quotient would take eight bytes an entry.
        parts = once(self.spark, self.sf_dir, "passages/y", weighed, in_slices(rows, tiles.LARGE))
        return self.table("passages/x", items), parts.select("id", "token", (F.col("tf").cast("double") * F.col("idf") / F.col("norm")).alias("w"))

    def passage_index(self) -> tuple[DataFrame, DataFrame]:
        """(mass, sample) of the documents."""
        return self._index("passages", self.passages()[1])
