"""Lineage of documents across snapshots: survivors, parents, children, generations, lifespans."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.text import shingle_key
from ..plans.tables import stored
from .duplicates import exact_clusters
from .shingles import eligible, shingle_lists

MIN_IDENTICAL = 10
PAIR = ["old_snapshot", "new_snapshot"]


def sample_old(docs: DataFrame, fraction: float | None = None, n: int | None = None, seed: int = 0) -> DataFrame:
    """A repeatable random sample: by a hash threshold on the id (no exchange), or exactly n by hash order."""
    h = F.conv(F.substring(F.md5(F.concat_ws(":", F.lit(seed), "doc_id").cast("binary")), 1, 8), 16, 10).cast("long")
    if n is not None:
        return docs.orderBy(h, "doc_id").limit(n)
    return docs.where(h < int((fraction or 1.0) * 2**32))


def similar_docs(old: DataFrame, new: DataFrame, keys: tuple[str, ...] = ()) -> DataFrame:
    """keys, new_id, old_id, shared (occurrences in the new document), shared_distinct: documents with a common shingle.
    old and new are shingle rows (keys, doc_id, shingle)."""
    left = old.select(*keys, F.col("doc_id").alias("old_id"), "shingle").distinct()
    joined = new.select(*keys, F.col("doc_id").alias("new_id"), "shingle").join(left, [*keys, "shingle"])
    return joined.groupBy(*keys, "new_id", "old_id").agg(F.count(F.lit(1)).alias("shared"), F.countDistinct("shingle").alias("shared_distinct"))


def similar_docs_over(old: DataFrame, new: DataFrame, least: int, keys: tuple[str, ...] = ()) -> DataFrame:
    """The pairs of similar_docs with `least` or more shared occurrences, without pairing documents on common shingles.

    Of a new document's occurrences that any old document has, a similar pair shares one at least outside the least - 1
    commonest; only these meet the old shingles, and the pairs found are then counted in full.
    """
    left = old.select(*keys, F.col("doc_id").alias("old_id"), "shingle").distinct()
    bags = new.groupBy(*keys, F.col("doc_id").alias("new_id"), "shingle").agg(F.count(F.lit(1)).alias("times"))
    known = bags.join(left.groupBy(*keys, "shingle").agg(F.count(F.lit(1)).alias("df")), [*keys, "shingle"])
    upto = Window.partitionBy(*keys, "new_id").orderBy(F.desc("df"), "shingle").rowsBetween(Window.unboundedPreceding, 0)
    rare = known.withColumn("upto", F.sum("times").over(upto)).where(F.col("upto") >= least).select(*keys, "new_id", "shingle")
    pairs = rare.join(left, [*keys, "shingle"]).select(*keys, "new_id", "old_id").distinct()
    counted = pairs.join(bags, [*keys, "new_id"]).join(left, [*keys, "old_id", "shingle"])
    out = counted.groupBy(*keys, "new_id", "old_id").agg(F.sum("times").alias("shared"), F.count(F.lit(1)).alias("shared_distinct"))
    return out.where(F.col("shared") >= least)


def lineage_pairs(snaps: DataFrame, pairs: list[tuple[int, int]], fraction: float | None = None, min_identical: int = MIN_IDENTICAL, strict: bool = True) -> DataFrame:
    """old_snapshot, new_snapshot, old_id, new_id, shared, own (the new document has the old one's url), survives (the
    old url is in the new snapshot) of all pairs over the minimum. All horizons run in one plan: documents are cut into
    shingles once, and the pair of snapshots is part of the key. Exact copies within a side are compared once, and their
    pairs come back by membership."""
    fit = stored(shingle_lists(eligible(snaps), "overlap").select("snapshot", "doc_id", "url", F.transform("shingles", lambda s: shingle_key(s, "xx128")).alias("shingles")), "lineage-docs")
    horizons = F.array(*[F.struct(F.lit(a).alias("old_snapshot"), F.lit(b).alias("new_snapshot")) for a, b in pairs])

    def side(name: str, own: str) -> tuple[DataFrame, DataFrame]:
        """(keys, rep, id and url of each member), (keys, doc_id of the representative, shingle)."""
        docs = sample_old(fit, fraction) if fraction is not None and own == "old" else fit
        docs = docs.withColumn("bag", F.xxhash64(F.array_sort("shingles"))).withColumn("bag2", F.xxhash64(F.lit(1), F.array_sort("shingles")))
        reps = docs.groupBy("snapshot", "bag", "bag2").agg(F.min("doc_id").alias("rep"), F.first("shingles").alias("shingles"))
        named = docs.join(reps.select("snapshot", "bag", "bag2", "rep"), ["snapshot", "bag", "bag2"]).select("snapshot", "rep", F.col("doc_id").alias(f"{own}_id"), F.col("url").alias(f"{own}_url"))
        keyed = lambda df, *c: df.withColumn("p", F.explode(horizons)).where(F.col(f"p.{name}") == F.col("snapshot")).select("p.old_snapshot", "p.new_snapshot", *c)
        rows = keyed(reps, F.col("rep").alias("doc_id"), "shingles").select(*PAIR, "doc_id", F.explode("shingles").alias("shingle"))
        return keyed(named, F.col("rep").alias(f"{own}_rep"), f"{own}_id", f"{own}_url"), rows

    old, old_rows = side("old_snapshot", "old")
    new, new_rows = side("new_snapshot", "new")
    found = similar_docs_over(old_rows, new_rows, min_identical + 1 if strict else min_identical, tuple(PAIR))
    found = found.select(*PAIR, F.col("old_id").alias("old_rep"), F.col("new_id").alias("new_rep"), "shared")
    every = found.join(old, [*PAIR, "old_rep"]).join(new, [*PAIR, "new_rep"])
    urls = snaps.select(F.col("snapshot").alias("new_snapshot"), F.col("url").alias("old_url")).distinct().withColumn("survives", F.lit(True))
    out = every.join(urls, ["new_snapshot", "old_url"], "left")
    return out.select(*PAIR, "old_id", "new_id", "shared", F.col("old_url").eqNullSafe(F.col("new_url")).alias("own"), F.coalesce("survives", F.lit(False)).alias("survives"))


def new_clusters(snaps: DataFrame) -> DataFrame:
    """new_snapshot, new_id, cluster: duplicate clusters of every snapshot by disjoint shingles."""
    lists = shingle_lists(eligible(snaps), "disjoint")
    return exact_clusters(lists, keep=("snapshot",)).select(F.col("snapshot").alias("new_snapshot"), F.col("doc_id").alias("new_id"), F.col("cluster_id").alias("cluster"))


def classify_pairs(pairs: DataFrame, clusters: DataFrame, mode: str = "figure", dedup_new: bool = True, scan: str = "own_first") -> DataFrame:
    """pairs with role equivalent | child | other and is_claim (the pair that makes its old document a parent).

    figure: an old document's first pair makes it an equivalent if its url survives, every other pair is tested as a
    child; definition: any pair of a surviving url is an equivalence and pairs of different urls are tested;
    exclusive: pairs of survivors are never tested. A pair is a child if it is the first of its new document's cluster.
    """
    by_old = Window.partitionBy(*PAIR, "old_id").orderBy(*([F.desc("own")] if scan == "own_first" else []), "new_id")
    ranked = pairs.join(clusters, ["new_snapshot", "new_id"], "left").withColumn("group", F.coalesce("cluster", "new_id") if dedup_new else F.col("new_id")).withColumn("nth", F.row_number().over(by_old))
    if mode == "figure":
        equivalent, tested = (F.col("nth") == 1) & F.col("survives"), ~((F.col("nth") == 1) & F.col("survives"))
    elif mode == "definition":
        equivalent, tested = F.col("survives") & (F.col("nth") == 1), ~F.col("own")
    elif mode == "exclusive":
        equivalent, tested = F.col("survives") & (F.col("nth") == 1), ~F.col("survives")
    else:
        raise ValueError("mode: figure, definition or exclusive")
    ranked = ranked.withColumn("is_equivalent", equivalent).withColumn("tested", tested)
    by_new = Window.partitionBy(*PAIR, "tested", "group").orderBy("new_id", "old_id")
    ranked = ranked.withColumn("is_child", F.col("tested") & (F.row_number().over(by_new) == 1))
    return ranked.select(*PAIR, "old_id", "new_id", "shared", "is_equivalent", "is_child")


def lineage_counts(roles: DataFrame) -> DataFrame:
    """parents, children, equivalents of each pair of snapshots."""
    return roles.groupBy(*PAIR).agg(
        F.countDistinct(F.when(F.col("is_child"), F.col("old_id"))).alias("parents"), F.count_if("is_child").alias("children"), F.countDistinct(F.when(F.col("is_equivalent"), F.col("old_id"))).alias("equivalents")
    )


def relationships(roles: DataFrame) -> DataFrame:
    """Parent and child rows with their generation (1: next snapshot, 2: the one after ...)."""
    return roles.where("is_child").select(*PAIR, F.col("old_id").alias("parent"), F.col("new_id").alias("child"), (F.col("new_snapshot") - F.col("old_snapshot")).alias("generation"), "shared")


def chained(roles: DataFrame, base: int, depth: int = 3) -> DataFrame:
    """ancestor, descendant, generation by following child edges between adjacent snapshots."""
    edges = roles.where("is_child and new_snapshot = old_snapshot + 1").select("old_snapshot", "old_id", "new_id")
    now = edges.where(F.col("old_snapshot") == base).select(F.col("old_id").alias("ancestor"), F.col("new_id").alias("descendant"))
    out = now.withColumn("generation", F.lit(1))
    for g in range(2, depth + 1):
        step = edges.where(F.col("old_snapshot") == base + g - 1).select(F.col("old_id").alias("descendant"), F.col("new_id").alias("next"))
        now = now.join(step, "descendant").select("ancestor", F.col("next").alias("descendant")).distinct()
        out = out.unionByName(now.withColumn("generation", F.lit(g)))
    return out


def equivalents(snaps: DataFrame, old: int, new: int) -> DataFrame:
    """Documents of the old snapshot whose url is in the new one."""
    return snaps.where(F.col("snapshot") == old).join(snaps.where(F.col("snapshot") == new).select("url"), "url", "left_semi").select("doc_id", "url")


def orphans(snaps: DataFrame, pairs: DataFrame, old: int, new: int) -> DataFrame:
    """New documents without any similar old document under another url and without an own old copy."""
    mine = pairs.where((F.col("old_snapshot") == old) & (F.col("new_snapshot") == new))
    return snaps.where(F.col("snapshot") == new).select("doc_id").join(mine.select(F.col("new_id").alias("doc_id")), "doc_id", "left_anti")


def childless(snaps: DataFrame, roles: DataFrame, old: int, new: int) -> DataFrame:
    mine = roles.where((F.col("old_snapshot") == old) & (F.col("new_snapshot") == new) & F.col("is_child"))
    return snaps.where(F.col("snapshot") == old).select("doc_id").join(mine.select(F.col("old_id").alias("doc_id")), "doc_id", "left_anti")


def copied_again(snaps: DataFrame, roles: DataFrame, t: int = 0) -> DataFrame:
    """Of documents of snapshot t with a child in t + 1: the share with a child in t + 2, beside the share over all."""
    parents = lambda h: roles.where((F.col("old_snapshot") == t) & (F.col("new_snapshot") == t + h) & F.col("is_child")).select(F.col("old_id").alias("doc_id")).distinct()
    everyone = eligible(snaps.where(F.col("snapshot") == t)).select("doc_id")
    flagged = everyone.join(parents(1).withColumn("first", F.lit(1)), "doc_id", "left").join(parents(2).withColumn("second", F.lit(1)), "doc_id", "left")
    return flagged.agg(
        F.count(F.lit(1)).alias("docs"), F.count("first").alias("copied"), F.count("second").alias("copied_later"), F.count_if(F.col("first").isNotNull() & F.col("second").isNotNull()).alias("copied_again"),
    ).withColumn("rate_all", F.round(F.try_divide("copied_later", "docs"), 6)).withColumn("rate_copied", F.round(F.try_divide("copied_again", "copied"), 6))


def lifespans(snaps: DataFrame, dates: DataFrame) -> DataFrame:
    """url, days between the first and the last snapshot that hold it, censored (seen in the last one)."""
    dated = snaps.join(F.broadcast(dates), "snapshot")  # one row a snapshot
    ends = dated.groupBy("url").agg(F.min("crawl_date").alias("born"), F.max("crawl_date").alias("seen"))
    last = dates.agg(F.max("crawl_date").alias("end"))
    return ends.crossJoin(F.broadcast(last)).select("url", F.datediff("seen", "born").alias("days"), (F.col("seen") == F.col("end")).alias("censored"))
