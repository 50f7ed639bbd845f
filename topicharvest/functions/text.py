"""Term extraction and portable identifiers, all as Catalyst expressions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def portable_id(value: Column | str) -> Column:
    """60 bits of MD5 as a long: the same number in any engine that has MD5."""
    value = F.col(value) if isinstance(value, str) else value
    return F.conv(F.substring(F.md5(value.cast("binary")), 1, 15), 16, 10).cast("long")


def native_id(value: Column | str) -> Column:
    return F.xxhash64(value)


HASHES = {"portable": portable_id, "native": native_id}


def terms(text: Column | str) -> Column:
    """Lower-case runs of letters, in order."""
    text = F.col(text) if isinstance(text, str) else text
    return F.regexp_extract_all(F.lower(text), F.lit(r"(\p{L}+)"), F.lit(1))


def doc_terms(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", hash_mode: str = "portable") -> DataFrame:
    """did, tid, freq: how often each term occurs in each document.

    Terms are counted by their text within a map-side partial aggregate before they are hashed, so the shuffle
    carries one row for each term of a document.
    """
    words = docs.select(F.col(id_col).alias("did"), F.explode(terms(text_col)).alias("term"))
    counted = words.groupBy("did", "term").agg(F.count("*").alias("freq"))
    return counted.select("did", HASHES[hash_mode]("term").alias("tid"), "freq")


def packed_terms(doc_terms: DataFrame) -> DataFrame:
    """did, terms MAP<tid, freq>."""
    entries = F.map_from_entries(F.array_sort(F.collect_list(F.struct("tid", "freq"))))
    return doc_terms.groupBy("did").agg(entries.alias("terms"))


def log_sum_exp(values: Column) -> Column:
    """ln of the sum of exponentials of an array, shifted by its maximum."""
    top = F.array_max(values)
    return top + F.ln(F.aggregate(values, F.lit(0.0), lambda a, x: a + F.exp(x - top)))
