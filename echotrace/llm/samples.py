"""Bounded, repeatable samples of labelled rows for training."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import crc_mod, only


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, modulus: int, held_out: int, most: int, balanced: bool = False) -> DataFrame:
    """(doc_id, text, label) of at most `most` labelled rows outside the held-out fold, in hash order of doc_id.

    The ids are at most `most`, a parameter, so broadcasting them is bounded. A document labelled twice counts once
    with its larger label; repeated rows of a document all enter. `balanced` takes half of the bound from each label.
    """
    known = only(labels, "doc_id", label).where(F.col(label).isNotNull() & F.col("doc_id").isNotNull() & (crc_mod("doc_id", modulus) != held_out))
    known = known.groupBy("doc_id").agg(F.max(label).cast("int").alias("label"))
    first = lambda df, n: df.orderBy(F.xxhash64("doc_id"), "doc_id").limit(n)
    picked = first(known.where("label = 1"), most // 2).unionByName(first(known.where("label = 0"), most - most // 2)) if balanced else first(known, most)
    return only(docs, "doc_id", "text").join(F.broadcast(picked), "doc_id")
