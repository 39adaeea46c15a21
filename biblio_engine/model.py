"""The bibliography that every method consumes, in long form."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import types as T

CITATIONS = T.StructType([T.StructField("citation_id", T.LongType()), T.StructField("collection_id", T.LongType()), T.StructField("owner_id", T.LongType()), T.StructField("venue", T.StringType()), T.StructField("year", T.IntegerType())])
AUTHORSHIP = T.StructType([T.StructField("citation_id", T.LongType()), T.StructField("author_id", T.LongType()), T.StructField("position", T.IntegerType())])
TITLES = T.StructType([T.StructField("citation_id", T.LongType()), T.StructField("token", T.StringType()), T.StructField("tf", T.LongType())])
AUTHORS = T.StructType([T.StructField("author_id", T.LongType()), T.StructField("name", T.StringType())])

#: The three parts of a citation and their tags in fused token tables.
FIELDS = {"coauthor": "c", "title": "t", "venue": "v"}


@dataclass(frozen=True)
class Bibliography:
    """citations: one row a work, with the collection it is filed under and (for truth only) its real owner;
    authorship: one row a work and coauthor; titles: words of a work; authors: names."""

    citations: DataFrame
    authorship: DataFrame
    titles: DataFrame
    authors: DataFrame

    def with_(self, **parts: DataFrame) -> Bibliography:
        return replace(self, **parts)


def checked(df: DataFrame, schema: T.StructType) -> DataFrame:
    """The columns of a schema, cast; a missing one is an error of analysis."""
    return df.select(*[df[f.name].cast(f.dataType) for f in schema.fields])
