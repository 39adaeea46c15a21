"""Token tables, weights and names."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Common words of four languages, dropped from titles.
STOPWORDS = ("a", "an", "and", "as", "at", "by", "de", "der", "des", "die", "for", "from", "in", "la", "le", "les", "of", "on", "the", "to", "und", "with", "y")
#: Syllables of planted names.
SYLLABLES = ("ba", "che", "do", "fi", "gu", "ha", "ji", "ko", "lu", "me", "ni", "po", "ra", "se", "ti", "wo")
#: The two mixes of error kinds, in per cent.
ERROR_MIXES = {
    "mix6": (("abbreviation", 30), ("alternation", 30), ("typo_given", 12), ("typo_last", 12), ("contraction", 2), ("omission", 4), ("combination", 10)),
    "mix2": (("abbreviation", 85), ("typo_last", 15)),
}


def uniform(*parts: Column | str) -> Column:
    """A number in [0, 1) that any engine with md5 can repeat, from '|'-joined parts."""
    text = F.concat_ws("|", *[F.col(p) if isinstance(p, str) else p for p in parts])
    return F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long") / 4294967296.0


def words(df: DataFrame, key: str, text: str, lower: bool = True) -> DataFrame:
    """(key, token): runs of letters and digits."""
    col = F.lower(text) if lower else F.col(text)
    return df.select(key, F.explode(F.split(col, r"[^\p{L}\p{N}]+")).alias("token")).filter("token <> ''")


def qgrams(df: DataFrame, key: str, text: str, q: int = 3) -> DataFrame:
    """(key, token): q-grams of the lower-cased text, padded with q - 1 marks at both ends."""
    padded = F.concat(F.lit("#" * (q - 1)), F.lower(text), F.lit("$" * (q - 1)))
    rows = df.select(key, padded.alias("p")).filter("p is not null")
    grams = F.transform(F.sequence(F.lit(1), F.length("p") - q + 1), lambda i: F.substring(F.col("p"), i, F.lit(q)))
    return rows.select(key, F.explode(grams).alias("token"))


def tokenized(df: DataFrame, key: str, text: str, tokenizer: str = "word") -> DataFrame:
    return words(df, key, text) if tokenizer == "word" else qgrams(df, key, text)


def drop_stopwords(tokens: DataFrame, stop: Sequence[str] = STOPWORDS) -> DataFrame:
    return tokens.filter(~F.col("token").isin(*stop))


def counted(tokens: DataFrame, key: str, multiplicity: str = "bag") -> DataFrame:
    """(key, token, tf): tf is 1 in the set model, the number of occurrences in the bag model."""
    if multiplicity == "set":
        return tokens.select(key, "token").distinct().withColumn("tf", F.lit(1).cast("long"))
    return tokens.groupBy(key, "token").agg(F.count("*").alias("tf"))


def idf(tf: DataFrame, key: str) -> DataFrame:
    """(token, df, idf) with idf = ln(n / df) over the entities of a table; n is a one-row aggregate."""
    n = tf.agg(F.count_distinct(key).alias("n"))
    per = tf.groupBy("token").agg(F.count_distinct(key).alias("df"))
    return per.join(F.broadcast(n)).select("token", "df", F.log(F.col("n") / F.col("df")).alias("idf"))


def tfidf(tf: DataFrame, idfs: DataFrame, key: str, scheme: str = "raw", norm: str | None = "l2") -> DataFrame:
    """(key, token, w); tokens of idf 0 vanish.

    scheme 'raw': tf * idf, 'log': ln(tf + 1) * idf.  norm 'l2': unit vectors;
    'printed': the root of the plain sum of weights; None: as they are.
    """
    local = F.log(F.col("tf") + 1) if scheme == "log" else F.col("tf").cast("double")
    out = tf.join(idfs.filter("idf > 0"), "token").select(key, "token", (local * F.col("idf")).alias("w"))
    if norm is None:
        return out
    size = F.sum(F.col("w") * F.col("w")) if norm == "l2" else F.sum("w")
    sizes = out.groupBy(key).agg(F.sqrt(size).alias("norm"))
    return out.join(sizes, key).select(key, "token", (F.col("w") / F.col("norm")).alias("w"))


def fused(parts: dict[str, tuple[DataFrame, float]], key: str) -> DataFrame:
    """One vector from several unit vectors: tagged tokens times the root of the part's weight."""
    out = None
    for tag, (vector, weight) in parts.items():
        one = vector.select(key, F.concat(F.lit(f"{tag}:"), "token").alias("token"), (F.col("w") * F.lit(weight**0.5)).alias("w"))
        out = one if out is None else out.unionByName(one)
    return out


# --- names ---------------------------------------------------------------------


def _syllable(i: Column) -> Column:
    return F.get(F.array(*[F.lit(s) for s in SYLLABLES]), i.cast("int") % 16)


def planted_name(k: Column, initials: bool = False) -> Column:
    """given + middle initial + surname of a key; surnames are skewed by construction."""
    g, m = (k * 7919 + 13) % 128, (k * 31 + 5) % 26
    s = F.floor((((k * 104729 + 7) % 509) * ((k * 15485863 + 3) % 509)) / 509)
    given = F.concat(_syllable(g % 16), _syllable(F.floor(g / 16)), _syllable(g * 5))
    surname = F.concat(_syllable(s % 16), _syllable(F.floor(s / 16)), _syllable(s * 7))
    return F.concat_ws(" ", F.substring(given, 1, 1) if initials else given, F.char(F.lit(97) + m), surname)


def initials(name: Column) -> Column:
    return F.array_join(F.transform(F.split(F.trim(name), r"\s+"), lambda p: F.substring(p, 1, 1)), "")


def normalized(name: Column) -> Column:
    """Lower case, folded accents, 'Last, First' turned round, dots and doubled blanks removed."""
    folded = F.translate(F.lower(name), "áàâäãéèêëíìîïóòôöõúùûüñç", "aaaaaeeeeiiiiooooouuuunc")
    turned = F.when(folded.contains(","), F.concat(F.trim(F.element_at(F.split(folded, ","), 2)), F.lit(" "), F.trim(F.element_at(F.split(folded, ","), 1)))).otherwise(folded)
    return F.trim(F.regexp_replace(F.regexp_replace(turned, r"[.\-]", " "), r"\s+", " "))


def _typo(word: Column, seed: Column) -> Column:
    """One character, at a hashed place, is replaced by its successor in a rotated alphabet."""
    at = (F.floor(uniform(F.lit("typo"), seed) * F.length(word)) + 1).cast("int")
    old = F.substring(word, at, F.lit(1))
    new = F.translate(old, "abcdefghijklmnopqrstuvwxyz", "bcdefghijklmnopqrstuvwxyza")
    return F.concat(F.substring(word, F.lit(1), at - 1), new, F.substring(word, at + 1, F.length(word)))


def variant(name: Column, kind: Column) -> Column:
    """A name 'given m surname' with one kind of error."""
    part = lambda i: F.element_at(F.split(name, " "), i)
    given, middle, last = part(1), part(2), part(3)
    short = F.substring(given, 1, 1)
    typed = _typo(last, name)
    return (
        F.when(kind == "abbreviation", F.concat_ws(" ", short, middle, last))
        .when(kind == "alternation", F.concat(last, F.lit(", "), given, F.lit(" "), middle))
        .when(kind == "typo_given", F.concat_ws(" ", _typo(given, name), middle, last))
        .when(kind == "typo_last", F.concat_ws(" ", given, middle, typed))
        .when(kind == "contraction", F.concat_ws(" ", F.concat(given, middle), last))
        .when(kind == "omission", F.concat_ws(" ", given, last))
        .when(kind == "combination", F.concat_ws(" ", short, middle, typed))
        .otherwise(name)
    )


def error_kind(key: Column, mix: str) -> Column:
    """The kind of error of a key: hashed buckets 0..99 in the mix's shares."""
    bucket = F.floor(uniform(F.lit("kind"), key) * 100)
    out, upto = None, 0
    for kind, share in ERROR_MIXES[mix]:
        upto += share
        out = F.when(bucket < upto, kind) if out is None else out.when(bucket < upto, kind)
    return out
