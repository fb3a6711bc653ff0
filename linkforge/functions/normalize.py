"""Cleaning strings and cutting record sets out of the given tables (native functions only)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

ALPHABETS = {"AZ": "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "AZ_": "ABCDEFGHIJKLMNOPQRSTUVWXYZ_", "AZ_09": "ABCDEFGHIJKLMNOPQRSTUVWXYZ_0123456789"}
FIELDS = ("f0", "f1", "f2", "f3")
#: profile: (words a record, words of the long field, its most characters)
PROFILES = {"voter": (8, 4, 25), "bib": (20, 18, 118)}


#: Records a text may have: a record's id is doc_id * STRIDE + its number.
STRIDE = 100_000


def clean(col: Column | str, alphabet: str = "AZ") -> Column:
    """Upper-case text over the alphabet: what isn't of it becomes a space (AZ) or _; stripped before upper-casing, so that no letter outside ASCII can turn into one of it."""
    kept = "A-Za-z0-9" if alphabet == "AZ_09" else "A-Za-z"
    return F.upper(F.trim(F.regexp_replace(col, f"[^{kept}]+", " "))) if alphabet == "AZ" else F.translate(F.upper(F.trim(F.regexp_replace(col, f"[^{kept}]+", " "))), " ", "_")


def long_words(col: Column | str) -> Column:
    """Words of five letters or more, in order."""
    return F.filter(F.split(clean(col), " "), lambda w: F.length(w) >= 5)


def shingle(docs: DataFrame, profile: str = "voter", id_col: str = "doc_id") -> DataFrame:
    """(id, f0..f3, doc_id): a record per run of consecutive long words; id is doc_id * STRIDE + its number. A text of more records,
    whose ids would run into the next text's, stops the query."""
    step, span, most = PROFILES[profile]
    words = docs.select(F.col(id_col).alias("doc_id"), long_words("text").alias("ws")).filter(F.size("ws") >= step)
    numbered = words.select("doc_id", "ws", F.explode(F.sequence(F.lit(0), F.floor(F.size("ws") / step).cast("int") - 1)).alias("i"))
    at = F.col("i") * step
    f2 = F.substring(F.array_join(F.slice("ws", at + 3, span), "_"), 1, most)
    f3 = F.get("ws", at + 6) if profile == "voter" else (1950 + (F.col("doc_id") * 7 + F.col("i") * 13) % 75).cast("string")
    id_ = F.when(F.col("i") < STRIDE, F.col("doc_id") * STRIDE + F.col("i")).otherwise(F.raise_error(F.lit("a text has more records than STRIDE")).cast("long"))
    return numbered.select(id_.alias("id"), F.get("ws", at).alias("f0"), F.get("ws", at + 1).alias("f1"), f2.alias("f2"), f3.alias("f3"), "doc_id")


def distinct_records(records: DataFrame) -> DataFrame:
    """(id, f0..f3): the smallest id of each distinct tuple, which makes a set free of duplicates."""
    return records.groupBy(*FIELDS).agg(F.min("id").alias("id")).select("id", *FIELDS)


def page_titles(pages: DataFrame) -> DataFrame:
    return pages.select("page_id", "url", F.regexp_extract("html", "<title>(.*?)</title>", 1).alias("title"))


def valid_records(records: DataFrame, shortest: int = 2, alphabet: str = "AZ_") -> DataFrame:
    """Records all of whose fields are there, long enough, and over the alphabet."""
    good = F.lit(True)
    for f in FIELDS[:3]:
        good &= F.col(f).isNotNull() & F.length(f).between(shortest, 200) & F.col(f).rlike(f"^[{ALPHABETS[alphabet]}]+$")
    return records.filter(good)
