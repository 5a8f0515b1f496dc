"""Duplicate clusters: by definition, by the batched containment rule, and the rule's false matches."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.text import signature
from ..plans.tables import stored
from .components import connected
from .shingles import has_repeat


def exact_clusters(lists: DataFrame, match: str = "bag", keep: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, cluster_id (least member), cluster_size of every document, within the kept columns. One exchange of
    signatures; pairs are never made, so a cluster of n costs n rows."""
    signed = lists.select(*keep, "doc_id", signature("shingles", match).alias("sig"))
    groups = signed.groupBy(*keep, "sig").agg(F.min("doc_id").alias("cluster_id"), F.count(F.lit(1)).alias("cluster_size"))
    return signed.join(groups, [*keep, "sig"]).select(*keep, "doc_id", "cluster_id", "cluster_size")


def cluster_sizes(lists: DataFrame, match: str = "bag", keep: tuple[str, ...] = ()) -> DataFrame:
    """One row a cluster (singletons included): the only exchange that the duplicate counts need."""
    return lists.select(*keep, "doc_id", signature("shingles", match).alias("sig")).groupBy(*keep, "sig").agg(F.min("doc_id").alias("cluster_id"), F.count(F.lit(1)).alias("cluster_size"))


def classify(clusters: DataFrame) -> DataFrame:
    """unique, clustered and duplicate flags; the least member stands for the original."""
    return clusters.withColumns({"is_unique": F.col("cluster_size") == 1, "is_clustered": F.col("cluster_size") > 1, "is_duplicate": (F.col("cluster_size") > 1) & (F.col("doc_id") != F.col("cluster_id"))})


def cluster_lists(clusters: DataFrame, span: int = 10_000) -> DataFrame:
    """cluster_id, members: the sorted members of every cluster of two or more, joined by commas, however many there are.

    Members meet first by ranges of `span` ids, so only the joined pieces of a large cluster come together in one row.
    """
    many = clusters.where("cluster_size > 1").withColumn("part", F.floor(F.col("doc_id") / F.lit(span)))
    named = F.array_join(F.transform(F.array_sort(F.collect_list("doc_id")), lambda x: x.cast("string")), ",")
    pieces = many.groupBy("cluster_id", "part").agg(named.alias("piece"))
    ordered = F.array_sort(F.collect_list(F.struct("part", "piece")))
    return pieces.groupBy("cluster_id").agg(F.array_join(F.transform(ordered, lambda x: x["piece"]), ",").alias("members"))


def batch_of(doc_id: Column, low: int, high: int, m: int) -> Column:
    """Subcollection of a document: contiguous id ranges, by arithmetic."""
    return F.floor((doc_id - F.lit(low)) * F.lit(m) / F.lit(high - low + 1)).cast("int")


def contained_pairs(lists: DataFrame, m: int = 10) -> DataFrame:
    """build_doc, probe_doc, batch: documents accepted by the batched rule, that is every shingle of the probe occurs
    in the build document and both have as many shingles, the probe being of the same or a later batch.

    A probe without repeated shingles that passes has the same bag, so those come from the signature groups as star
    pairs (each member with the group's first document of its batch order); only probes with a repeat take the shingle join, keyed by their rarest
    shingle and the count.
    """
    ends = lists.agg(F.min("doc_id").alias("lo"), F.max("doc_id").alias("hi")).first()
    lo, hi = ends["lo"] or 0, ends["hi"] or 0
    sets = stored(lists.select("doc_id", F.size("shingles").alias("n"), F.transform(F.array_sort(F.array_distinct("shingles")), lambda s: F.md5(s.cast("binary"))).alias("u"), has_repeat().alias("again")), "rule-sets")
    sets = sets.withColumn("batch", batch_of(F.col("doc_id"), lo, hi, m))
    every = sets.select(F.col("doc_id").alias("build_doc"), "n", F.col("u").alias("build_u"), "batch", F.explode("u").alias("shingle"))
    again = sets.where("again").select(F.col("doc_id").alias("probe_doc"), "n", F.col("u").alias("probe_u"), F.col("batch").alias("probe_batch"))
    frequency = every.groupBy("shingle", "n").agg(F.count(F.lit(1)).alias("df"))
    rarest = again.select("probe_doc", "n", F.explode("probe_u").alias("shingle")).join(frequency, ["shingle", "n"]).groupBy("probe_doc").agg(F.min_by("shingle", F.struct("df", "shingle")).alias("shingle"))
    probe, build = again.join(rarest, "probe_doc"), every
    loose = build.join(probe, ["shingle", "n"]).where("build_doc <> probe_doc and probe_batch >= batch and size(array_except(probe_u, build_u)) = 0").select("build_doc", "probe_doc", "batch")
    plain = sets.where("not again").select("doc_id", "batch", F.md5(F.array_join(F.array_sort("u"), "").cast("binary")).alias("sig"))
    first = plain.groupBy("sig").agg(F.min("doc_id").alias("build_doc"))
    tight = plain.join(first, "sig").where("doc_id <> build_doc").select("build_doc", F.col("doc_id").alias("probe_doc"), batch_of(F.col("build_doc"), lo, hi, m).alias("batch"))
    return tight.unionByName(loose)


def contained_clusters(lists: DataFrame, m: int = 10) -> DataFrame:
    """Clusters of the rule: components of its pairs."""
    return connected(contained_pairs(lists, m), "build_doc", "probe_doc").select(F.col("node").alias("doc_id"), F.col("label").alias("cluster_id"))


def false_matches(lists: DataFrame, m: int = 10) -> DataFrame:
    """Pairs that the rule accepts although their bags differ."""
    bags = lists.select("doc_id", signature("shingles", "bag").alias("sig"))
    a, b = bags.select(F.col("doc_id").alias("build_doc"), F.col("sig").alias("sa")), bags.select(F.col("doc_id").alias("probe_doc"), F.col("sig").alias("sb"))
    return contained_pairs(lists, m).join(a, "build_doc").join(b, "probe_doc").where("sa <> sb").select("build_doc", "probe_doc", "batch")


def detection_cost(lists: DataFrame, m: int) -> DataFrame:
    """inserts, probes, rounds and largest table of the batched hash-table loop, counted without running it."""
    ends = lists.agg(F.min("doc_id").alias("lo"), F.max("doc_id").alias("hi")).first()
    sized = lists.select(batch_of(F.col("doc_id"), ends["lo"] or 0, ends["hi"] or 0, m).alias("batch"), F.size("shingles").cast("long").alias("n"))
    by_batch = sized.groupBy("batch").agg(F.sum("n").alias("rows"))
    return by_batch.agg(F.lit(m).alias("m"), F.sum("rows").alias("inserts"), F.sum(F.col("rows") * (F.col("batch") + 1)).alias("probes"), F.count(F.lit(1)).alias("rounds"), F.max("rows").alias("peak_rows"))
