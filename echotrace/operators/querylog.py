"""Query logs: frequencies, cuts, periods with margins, slices, overlap, coverage."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

SKIP, TAKE, TAKE_SHORT = 6, 60, 20


def query_freq(log: DataFrame, *keys: str) -> DataFrame:
    return log.groupBy(*keys, "query_id").agg(F.count(F.lit(1)).alias("freq"))


def top_queries(freq: DataFrame, *keys: str, skip: int = SKIP, take: int = TAKE) -> DataFrame:
    """Queries ranked skip + 1 to skip + take by frequency, ties by id, within the keys."""
    order = Window.partitionBy(*keys).orderBy(F.desc("freq"), "query_id") if keys else Window.orderBy(F.desc("freq"), "query_id")
    return freq.withColumn("pos", F.row_number().over(order)).where((F.col("pos") > skip) & (F.col("pos") <= skip + take))


def log_period(start: Column, end: Column, margin_start: int = 1, margin_end: int = 1) -> tuple[Column, Column]:
    """First and last day of a log between two crawls, `margin` months away from each."""
    return F.add_months(start, margin_start), F.add_months(end, -margin_end)


def log_stats(freq: DataFrame, kept: DataFrame, *keys: str) -> DataFrame:
    """Most and least frequency of the kept queries and the share of requests they cover."""
    whole = freq.groupBy(*keys).agg(F.sum("freq").alias("all_requests"))
    cut = kept.groupBy(*keys).agg(F.max("freq").alias("most"), F.min("freq").alias("least"), F.sum("freq").alias("kept_requests"), F.count(F.lit(1)).alias("kept_queries"))
    return cut.join(whole, list(keys)).withColumn("covered", F.round(F.col("kept_requests") / F.col("all_requests"), 6))


def slice_log(log: DataFrame, days: int = 6, n: int = 5) -> DataFrame:
    """Whole slices of equal width; an incomplete last one is dropped."""
    return log.withColumn("slice_id", F.floor((F.col("day") - 1) / days).cast("int")).where((F.col("slice_id") >= 0) & (F.col("slice_id") < n))


def log_overlap(kept: DataFrame, a: int, b: int, key: str = "log_id") -> DataFrame:
    """Shared queries of two cuts and their Jaccard index."""
    first, second = (kept.where(F.col(key) == x).select("query_id") for x in (a, b))
    both = first.intersect(second).agg(F.count(F.lit(1)).alias("shared"))
    either = first.union(second).distinct().agg(F.count(F.lit(1)).alias("either"))
    return both.crossJoin(either).withColumn("jaccard", F.round(F.col("shared") / F.col("either"), 6))
