"""Reading and writing: pruned Parquet scans, other formats, SQL views, laid-out sinks, segmenters."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def load(spark: SparkSession, sf_dir: str, table: str, columns: Sequence[str] | None = None) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{table}.parquet")
    return df.select(*columns) if columns else df


def register(spark: SparkSession, sf_dir: str, tables: Sequence[str] = TABLES) -> None:
    for t in tables:
        load(spark, sf_dir, t).createOrReplaceTempView(t)


def read_any(spark: SparkSession, fmt: str, path: str, schema: T.StructType | str) -> DataFrame:
    """CSV (with header), JSON lines, ORC, Parquet or text with a given schema: nothing is inferred."""
    reader = spark.read.schema(schema)
    return (reader.option("header", True) if fmt == "csv" else reader).format(fmt).load(path)


def save(df: DataFrame, path: str, partition_by: Sequence[str] = (), sort_by: Sequence[str] = (), fmt: str = "parquet") -> None:
    """Writes a table laid out for later joins: dealt out by the partition columns, sorted inside files."""
    out = df.repartition(*partition_by) if partition_by else df
    out = out.sortWithinPartitions(*partition_by, *sort_by) if sort_by else out
    out.write.mode("overwrite").format(fmt).partitionBy(*partition_by).save(path)


def save_bucketed(df: DataFrame, name: str, buckets: int, by: Sequence[str]) -> None:
    """A table bucketed and sorted by its join key, so that later joins on it need no exchange."""
    df.write.mode("overwrite").bucketBy(buckets, *by).sortBy(*by).saveAsTable(name)


def segment_pages(pages: DataFrame) -> DataFrame:
    """page_id, host, path, title, links, n_links, text of raw HTML pages."""
    html = F.coalesce("html", F.lit(""))
    bare = F.regexp_replace(F.regexp_replace(html, r"(?is)<(script|style)[^>]*>.*?</\1>", " "), r"<[^>]*>", " ")
    return pages.select(
        "page_id",
        F.regexp_extract("url", r"^[a-z]+://([^/]+)", 1).alias("host"),
        F.regexp_extract("url", r"^[a-z]+://[^/]+/([^/?]*)", 1).alias("path"),
        F.trim(F.regexp_extract(html, r"(?is)<title>(.*?)</title>", 1)).alias("title"),
        F.regexp_extract_all(html, F.lit(r'href="([^"]*)"'), F.lit(1)).alias("links"),
        F.trim(F.regexp_replace(bare, r"\s+", " ")).alias("text"),
    ).withColumn("n_links", F.size("links"))


def segment_citation(text: Column) -> Column:
    """'A, B and C: Title. Venue (1999)' as struct(authors, title, venue, year)."""
    body = F.regexp_extract(text, r"^([^:]*):\s*(.*)$", 2)
    authors = F.filter(F.split(F.regexp_extract(text, r"^([^:]*):", 1), r"\s*(?:,|\band\b)\s*"), lambda a: a != "")
    rest = F.regexp_extract(body, r"^(.*?)\.\s+(.*)$", 2)
    return F.struct(
        authors.alias("authors"),
        F.regexp_extract(body, r"^(.*?)\.\s", 1).alias("title"),
        F.trim(F.regexp_replace(rest, r"[\s,(]*\d{4}\)?\.?\s*$", "")).alias("venue"),
        F.nullif(F.regexp_extract(rest, r"(\d{4})\)?\.?\s*$", 1), F.lit("")).cast("int").alias("year"),
    )


class _Part(InputPartition):
    def __init__(self, path: str):
        super().__init__(path)
        self.path = path


class _Reader(DataSourceReader):
    def __init__(self, paths: list[str]):
        self.paths = paths

    def partitions(self) -> Sequence[InputPartition]:
        return [_Part(p) for p in self.paths]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        with open(partition.path, encoding="utf-8") as f:
            for line in f:
                fields = line.rstrip("\n").split("\t")
                if len(fields) == 4:
                    yield int(fields[0]), fields[1].split(";"), fields[2], fields[3]


class BibliographyDump(DataSource):
    """Format ``bibliography``: tab-separated dumps (id, authors with ';', title, venue), one partition a file."""

    @classmethod
    def name(cls) -> str:
        return "bibliography"

    def schema(self) -> str:
        return "citation_id long, authors array<string>, title string, venue string"

    def reader(self, schema: T.StructType) -> DataSourceReader:
        return _Reader([p for p in self.options["path"].split(",") if p])
