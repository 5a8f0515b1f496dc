"""Shingle rows of documents: all or sampled, with counts and document frequencies."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.text import bound, sentences, shingle_array, shingle_key

MIN_CHARS = 450
MIN_SHINGLES = 3


def with_sentences(docs: DataFrame) -> DataFrame:
    return docs.withColumn("sents", sentences("text"))


def eligible(docs: DataFrame, min_chars: int = MIN_CHARS, min_shingles: int = MIN_SHINGLES) -> DataFrame:
    """Documents of more than min_chars characters and at least min_shingles overlapping shingles, with `sents`. The
    character filter reaches the scan; the shingle filter is a size, before anything is exploded."""
    return with_sentences(docs.where(F.col("n_chars") > min_chars)).where(F.size("sents") - 2 >= min_shingles)


def shingle_lists(docs: DataFrame, mode: str = "disjoint", tail: str = "drop") -> DataFrame:
    """docs (with sents) and their shingles as one array column."""
    return docs.withColumn("shingles", shingle_array("sents", mode, tail=tail))


def shingles(docs: DataFrame, mode: str = "overlap", tail: str = "drop", key: str = "text", keep: tuple[str, ...] = ()) -> DataFrame:
    """One row a shingle: the kept columns, doc_id, pos (from 0), shingle."""
    rows = shingle_lists(docs, mode, tail).select(*keep, "doc_id", F.posexplode("shingles").alias("pos", "text_"))
    return rows.select(*keep, "doc_id", "pos", shingle_key("text_", key).alias("shingle"))


def sampled(rows: DataFrame, fraction_16: int = 4) -> DataFrame:
    """Shingles whose md5 starts with one of the first `fraction_16` hex digits: the usual sample, by value."""
    return rows.where(F.conv(F.substring(F.md5(F.col("shingle").cast("binary")), 1, 1), 16, 10).cast("int") < fraction_16)


def least_hashes(lists: DataFrame, k: int = 8) -> DataFrame:
    """The k least shingle hashes of every document, the other way to sample."""
    return lists.withColumn("least", F.slice(F.array_sort(F.array_distinct(F.transform("shingles", lambda s: F.md5(s.cast("binary"))))), 1, k))


def counts(lists: DataFrame) -> DataFrame:
    """doc_id and number of shingles, from the array: no exchange."""
    return lists.select("doc_id", F.size("shingles").cast("long").alias("n_shingles"))


def bag_rows(lists: DataFrame, *keep: str) -> DataFrame:
    """One row a shingle occurrence with its ordinal among equal ones of the document, built inside the array."""
    number = lambda all_: F.transform(all_, lambda s, i: F.struct(s.alias("shingle"), F.size(F.filter(F.slice(all_, F.lit(1), i + 1), lambda x: x == s)).alias("occ")))
    numbered = bound(F.col("shingles"), number)
    return lists.select(*keep, "doc_id", F.explode(numbered).alias("s")).select(*keep, "doc_id", "s.shingle", "s.occ")


def bag_rows_window(rows: DataFrame) -> DataFrame:
    """The same from exploded rows, for documents with very many sentences."""
    return rows.withColumn("occ", F.row_number().over(Window.partitionBy("doc_id", "shingle").orderBy("pos")))


def document_frequency(rows: DataFrame) -> DataFrame:
    return rows.groupBy("shingle").agg(F.countDistinct("doc_id").alias("df"))


def has_repeat(lists: Column | str = "shingles") -> Column:
    return F.size(lists) > F.size(F.array_distinct(lists))
