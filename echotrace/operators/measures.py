"""Cost and accuracy measures; every function returns a DataFrame."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def percent(part: Column | str, whole: Column | str, digits: int = 4) -> Column:
    col = lambda c: F.col(c) if isinstance(c, str) else c
    return F.round(F.try_divide(100.0 * col(part), col(whole)), digits)


def eligibility_stats(docs: DataFrame, fit: DataFrame, *keys: str) -> DataFrame:
    """crawled, considered and the kept share."""
    crawled = docs.groupBy(*keys).agg(F.count(F.lit(1)).alias("crawled"), F.sum("n_chars").alias("chars"))
    considered = fit.groupBy(*keys).agg(F.count(F.lit(1)).alias("considered"))
    joined = crawled.join(considered, list(keys)) if keys else crawled.crossJoin(considered)  # single rows
    return joined.withColumn("kept_pct", percent("considered", "crawled"))


def duplicate_stats(sizes: DataFrame, *keys: str) -> DataFrame:
    """docs, clusters, duplicates, clustered and their percentages from one row a signature group."""
    many = F.col("cluster_size") > 1
    out = sizes.groupBy(*keys).agg(F.sum("cluster_size").alias("docs"), F.count_if(many).alias("clusters"), F.sum(F.col("cluster_size") - 1).alias("duplicates"))
    return out.withColumn("dup_pct", percent("duplicates", "docs")).withColumn("unique_pct", percent(F.col("docs") - F.col("clusters") - F.col("duplicates"), "docs"))


def component_table(lists: DataFrame, components: DataFrame, *keys: str) -> DataFrame:
    """part complete | reachable | unreachable: docs, duplicates (recounted inside the part), dup_pct. Signatures are
    exchanged once; the complete counts come from the same groups."""
    from ..functions.text import signature

    signed = lists.select(*keys, "doc_id", signature("shingles").alias("sig")).join(components.select("doc_id", "reachable"), "doc_id")
    both = signed.groupBy(*keys, "sig").agg(F.count(F.lit(1)).alias("n"), F.count_if("reachable").alias("r"))
    inside = lambda c: F.greatest(c - 1, F.lit(0))
    u = F.col("n") - F.col("r")
    wide = both.groupBy(*keys).agg(
        F.sum("n").alias("docs_complete"), F.sum(inside(F.col("n"))).alias("dup_complete"), F.sum("r").alias("docs_reachable"),
        F.sum(inside(F.col("r"))).alias("dup_reachable"), F.sum(u).alias("docs_unreachable"), F.sum(inside(u)).alias("dup_unreachable"),
    )
    parts = F.explode(F.array(*[F.struct(F.lit(p).alias("part"), F.col(f"docs_{p}").alias("docs"), F.col(f"dup_{p}").alias("duplicates")) for p in ("complete", "reachable", "unreachable")])).alias("p")
    return wide.select(*keys, parts).select(*keys, "p.*").withColumn("dup_pct", percent("duplicates", "docs"))


def lifts(table: DataFrame, *keys: str) -> DataFrame:
    """Per key: percentage ratios minus one of complete and of unreachable over reachable, and the absolute ratio."""
    value = lambda part, c: F.max(F.when(F.col("part") == part, F.col(c)))
    wide = table.groupBy(*keys).agg(*[value(p, c).alias(f"{c}_{p}") for p in ("complete", "reachable", "unreachable") for c in ("dup_pct", "duplicates")])
    lift = lambda p: F.round(100 * (F.try_divide(f"dup_pct_{p}", "dup_pct_reachable") - 1), 4)
    return wide.select(*keys, lift("complete").alias("lift_complete"), lift("unreachable").alias("lift_unreachable"), F.round(F.try_divide("duplicates_complete", "duplicates_reachable"), 4).alias("absolute_ratio"))


def duplicate_rates(sizes: DataFrame, key: str) -> DataFrame:
    """Per key: the percentage of documents that repeat another one of the same key."""
    return sizes.groupBy(key).agg(percent(F.sum(F.col("cluster_size") - 1), F.sum("cluster_size")).alias("pct"))


def mean_lifts(table: DataFrame, key: str) -> DataFrame:
    """Unweighted means over the keys of the percentage ratios minus one."""
    pct = lambda part: F.max(F.when(F.col("part") == part, F.col("dup_pct"))).alias(part)
    wide = table.groupBy(key).agg(*map(pct, ("complete", "reachable", "unreachable")))
    mean = lambda part: F.round(F.avg(100 * (F.try_divide(part, "reachable") - 1)), 2).alias(f"mean_lift_{part}")
    return wide.agg(mean("complete"), mean("unreachable"))


def size_histogram(sizes: DataFrame) -> DataFrame:
    return sizes.groupBy("cluster_size").agg(F.count(F.lit(1)).alias("clusters"))


def large_clusters(sizes: DataFrame, min_size: int) -> DataFrame:
    """Clusters above a size and their duplicates as a share of the collection."""
    big = F.col("cluster_size") > min_size
    out = sizes.agg(F.count_if(big).alias("clusters"), F.coalesce(F.sum(F.when(big, F.col("cluster_size") - 1)), F.lit(0)).alias("duplicates"), F.sum("cluster_size").alias("docs"))
    return out.select(F.lit(min_size).alias("min_size"), "clusters", "duplicates", percent("duplicates", "docs").alias("pct_of_docs"))


def small_cluster_share(sizes: DataFrame, max_size: int, *keys: str) -> DataFrame:
    """Clusters of two to max_size documents: their number and their shares of clusters, clustered documents, duplicates,
    within the keys."""
    many = sizes.where("cluster_size > 1")
    low = F.col("cluster_size") <= max_size
    part = lambda v: F.coalesce(F.sum(F.when(low, v)), F.lit(0))
    out = many.groupBy(*keys).agg(F.count_if(low).alias("clusters"), F.count(F.lit(1)).alias("all_clusters"), part(F.col("cluster_size")).alias("docs"), F.sum("cluster_size").alias("all_docs"), part(F.col("cluster_size") - 1).alias("dups"), F.sum(F.col("cluster_size") - 1).alias("all_dups"))
    return out.select(*keys, F.lit(max_size).alias("max_size"), "clusters", percent("clusters", "all_clusters").alias("pct_clusters"), percent("docs", "all_docs").alias("pct_docs"), percent("dups", "all_dups").alias("pct_dups"))


def running_share(sizes: DataFrame) -> DataFrame:
    """Share of duplicates in clusters up to each size; the window runs over one row a size."""
    hist = sizes.where("cluster_size > 1").groupBy("cluster_size").agg(F.sum(F.col("cluster_size") - 1).alias("dups"))
    order = Window.orderBy("cluster_size").rowsBetween(Window.unboundedPreceding, 0)
    return hist.withColumn("upto", F.sum("dups").over(order)).withColumn("total", F.sum("dups").over(Window.partitionBy())).select("cluster_size", "dups", percent("upto", "total").alias("pct_upto"))


def log_advantage(curve: DataFrame, true: int, key: str = "log_id") -> DataFrame:
    """Returned documents of the true log over the best of the others, per minimum."""
    mine = F.max(F.when(F.col(key) == true, F.col("returned")))
    other = F.max(F.when(F.col(key) != true, F.col("returned")))
    return curve.groupBy("m").agg(F.coalesce(mine, F.lit(0)).alias("true_log"), F.coalesce(other, F.lit(0)).alias("best_other")).withColumn("advantage", F.round(F.try_divide("true_log", "best_other"), 4))


def lineage_ratios(counts: DataFrame) -> DataFrame:
    """Children per parent and the change of children and equivalents against the horizon before."""
    order = Window.partitionBy("old_snapshot").orderBy("new_snapshot")
    change = lambda c: F.round(100 * (F.try_divide(F.col(c), F.lag(c).over(order)) - 1), 4)
    return counts.select("old_snapshot", "new_snapshot", F.round(F.try_divide("children", "parents"), 4).alias("children_per_parent"), change("children").alias("children_change"), change("equivalents").alias("equivalents_change"))


def crawl_intervals(dates: DataFrame) -> DataFrame:
    order = Window.orderBy("snapshot")
    return dates.withColumn("next", F.lead("crawl_date").over(order)).where("next is not null").select("snapshot", F.round(F.months_between("next", "crawl_date")).cast("int").alias("months"))


def false_match_rate(accepted: DataFrame, false: DataFrame) -> DataFrame:
    a, f = accepted.agg(F.count(F.lit(1)).alias("accepted")), false.agg(F.count(F.lit(1)).alias("false_pairs"))
    return a.crossJoin(f).withColumn("rate", F.coalesce(F.round(F.try_divide("false_pairs", "accepted"), 6), F.lit(0.0)))


def precision_recall(found: DataFrame, truth: DataFrame, keys: list[str]) -> DataFrame:
    f, t = found.select(*keys).distinct().withColumn("f", F.lit(1)), truth.select(*keys).distinct().withColumn("t", F.lit(1))
    both = f.join(t, keys, "full").agg(F.count("f").alias("found"), F.count("t").alias("truth"), F.count_if(F.col("f").isNotNull() & F.col("t").isNotNull()).alias("hits"))
    return both.withColumn("precision", F.round(F.try_divide("hits", "found"), 6)).withColumn("recall", F.round(F.try_divide("hits", "truth"), 6))


def crawl_tradeoff(lists: DataFrame, components: DataFrame) -> DataFrame:
    """What a crawl of the reachable part keeps: documents, distinct contents, duplicates, as percentages."""
    from ..functions.text import signature

    signed = lists.select("doc_id", signature("shingles").alias("sig")).join(components.select("doc_id", "reachable"), "doc_id")
    groups = signed.groupBy("sig").agg(F.count(F.lit(1)).alias("n"), F.count_if("reachable").alias("r"))
    return groups.agg(percent(F.sum("r"), F.sum("n")).alias("docs_pct"), percent(F.count_if(F.col("r") > 0), F.count(F.lit(1))).alias("contents_pct"), percent(F.sum(F.greatest(F.col("r") - 1, F.lit(0))), F.sum(F.col("n") - 1)).alias("duplicates_pct"))
