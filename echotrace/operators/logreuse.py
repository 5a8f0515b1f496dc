"""Log-driven reuse: new documents composed of pieces of co-returned old ones, six filters, curves by log."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.tables import small, stored
from ..sources.standins import NEW_ID, query_log, snapshots
from ..sources.standins import queries as query_table
from ..sources.tables import read_table
from .duplicates import exact_clusters
from .querylog import TAKE, query_freq, top_queries
from .ranking import rank_answers
from .shingles import eligible, shingle_lists, shingles

MINIMA = (5, 10, 15, 20, 25, 30)


def mosaics(queries: DataFrame, answers: DataFrame, old: DataFrame) -> DataFrame:
    """Planted truth: for every query whose two best answers differ, the first half of one and the last half of the
    other, under a fresh url."""
    pick = lambda r: answers.where(F.col("rank") == r).join(old.select("doc_id", "sents"), "doc_id").select("query_id", F.col("doc_id").alias(f"old_{r}"), F.col("sents").alias(f"s{r}"))
    both = queries.select("query_id").distinct().join(pick(1), "query_id").join(pick(2), "query_id").where("s1 <> s2")
    half = lambda c: F.ceil(F.size(c) / 2).cast("int")
    text = F.array_join(F.concat(F.slice("s1", F.lit(1), half("s1")), F.slice("s2", F.size("s2") - half("s2") + 1, half("s2"))), " ")
    made = both.select((F.col("query_id") + NEW_ID).cast("long").alias("doc_id"), text.alias("text"), "query_id", "old_1", "old_2")
    return made.withColumn("url", F.concat(F.lit("http://new.example/d/"), F.col("doc_id").cast("string"))).withColumn("n_chars", F.length("text").cast("long"))


def reuse_candidates(answers: DataFrame, old_rows: DataFrame, new_rows: DataFrame, *keys: str) -> DataFrame:
    """keys, query_id, new_id, old_id, shared (occurrences in the new document), pieces (sorted distinct shingle
    hashes). Only answers are shingled on the old side; queries are attached after pairs are counted, so a document
    that many queries return is compared once."""
    wanted = answers.select("doc_id").distinct()
    left = old_rows.join(wanted, "doc_id", "left_semi").select(F.col("doc_id").alias("old_id"), "shingle").distinct()
    joined = new_rows.select(F.col("doc_id").alias("new_id"), "shingle").join(left, "shingle")
    pairs = joined.groupBy("new_id", "old_id").agg(F.count(F.lit(1)).alias("shared"), F.array_sort(F.collect_set("shingle")).alias("pieces"))
    return pairs.join(answers.select(*keys, "query_id", F.col("doc_id").alias("old_id")), "old_id").select(*keys, "query_id", "new_id", "old_id", "shared", "pieces")


def coreturned(candidates: DataFrame, *keys: str, unit: str = "query_id") -> DataFrame:
    """keys, unit, new_id, old_a < old_b and their counts and pieces: condition 2. Bounded by the answers of a query."""
    a = candidates.select(*keys, unit, "new_id", F.col("old_id").alias("old_a"), F.col("shared").alias("shared_a"), F.col("pieces").alias("pieces_a"))
    b = candidates.select(*keys, unit, "new_id", F.col("old_id").alias("old_b"), F.col("shared").alias("shared_b"), F.col("pieces").alias("pieces_b"))
    return a.join(b, [*keys, unit, "new_id"]).where("old_a < old_b")


def minimum_met(triples: DataFrame, scope: str = "per_old", minima: tuple[int, ...] = MINIMA) -> DataFrame:
    """Condition 1 for all minima at once: one row per minimum that the triple meets (column m)."""
    count = F.least("shared_a", "shared_b") if scope == "per_old" else F.size(F.array_union("pieces_a", "pieces_b"))
    return triples.withColumn("m", F.explode(F.array(*[F.lit(m) for m in minima]))).where(count >= F.col("m"))


def distinct_pieces(triples: DataFrame, exclusive: bool = True, least: int = 2) -> DataFrame:
    """Condition 3: at least two distinct shingles from each old document, not found in the other one."""
    if exclusive:
        return triples.where((F.size(F.array_except("pieces_a", "pieces_b")) >= least) & (F.size(F.array_except("pieces_b", "pieces_a")) >= least))
    return triples.where((F.size("pieces_a") >= least) & (F.size("pieces_b") >= least))


def new_url(triples: DataFrame, new: DataFrame, old_urls: DataFrame) -> DataFrame:
    """Condition 4: the new document's url is nowhere in the old crawl."""
    fresh = new.select("doc_id", "url").join(old_urls.select("url"), "url", "left_anti").select(F.col("doc_id").alias("new_id"))
    return triples.join(fresh, "new_id", "left_semi")


def one_per_new_cluster(triples: DataFrame, clusters: DataFrame, *keys: str) -> DataFrame:
    """Condition 5: of the new documents of one duplicate cluster, only the least stays."""
    named = triples.join(clusters.select(F.col("doc_id").alias("new_id"), F.col("cluster_id").alias("new_cluster")), "new_id", "left").withColumn("new_cluster", F.coalesce("new_cluster", "new_id"))
    first = Window.partitionBy(*keys, "new_cluster")
    return named.withColumn("least_id", F.min("new_id").over(first)).where("new_id = least_id").drop("least_id", "new_cluster")


def canonical_old(triples: DataFrame, clusters: DataFrame, *keys: str, unit: str = "query_id") -> DataFrame:
    """Condition 6: of every old duplicate cluster only the member that is used first, in the order of (new document,
    query, old pair), may be used."""
    member = clusters.select(F.col("doc_id").alias("old_id"), F.col("cluster_id").alias("old_cluster"))
    used = triples.select(*keys, "new_id", unit, "old_a", "old_b", F.explode(F.array("old_a", "old_b")).alias("old_id")).join(member, "old_id")
    canon = used.groupBy(*keys, "old_cluster").agg(F.min_by("old_id", F.struct("new_id", unit, "old_a", "old_b", "old_id")).alias("canonical"))
    bad = used.join(canon, [*keys, "old_cluster"]).where("old_id <> canonical").select(*keys, "new_id", unit, "old_a", "old_b").distinct()
    return triples.join(bad, [*keys, "new_id", unit, "old_a", "old_b"], "left_anti")


def first_cluster_pair(triples: DataFrame, clusters: DataFrame, *keys: str) -> DataFrame:
    """Condition 6 by pairs: of every unordered pair of old clusters only the least new document stays."""
    named = triples
    for side in ("a", "b"):
        named = named.join(clusters.select(F.col("doc_id").alias(f"old_{side}"), F.col("cluster_id").alias(f"c_{side}")), f"old_{side}")
    pair = Window.partitionBy(*keys, F.least("c_a", "c_b"), F.greatest("c_a", "c_b"))
    return named.withColumn("least_id", F.min("new_id").over(pair)).where("new_id = least_id").drop("least_id", "c_a", "c_b")


def filter_log_reuse(candidates: DataFrame, new: DataFrame, old_urls: DataFrame, new_clusters: DataFrame, old_clusters: DataFrame, *keys: str, conditions: tuple[int, ...] = (1, 2, 3, 4, 5, 6), unit: str = "query_id", minima: tuple[int, ...] = MINIMA, scope: str = "per_old", old_rule: str = "canonical_member", exclusive: bool = True) -> DataFrame:
    """Triples (keys, m, unit, new_id, old_a, old_b) after the given conditions. 1 to 4 are filters and commute; 5 and 6
    choose, so they come last and are taken per minimum. Without condition 1 the minimum is 1."""
    triples = coreturned(candidates, *keys, unit=unit)
    if 3 in conditions:
        triples = distinct_pieces(triples, exclusive)
    if 4 in conditions:
        triples = new_url(triples, new, old_urls)
    triples = minimum_met(triples, scope, minima if 1 in conditions else (1,))
    triples = triples.select(*keys, "m", unit, "new_id", "old_a", "old_b")
    if 5 in conditions:
        triples = one_per_new_cluster(triples, new_clusters, *keys, "m")
    if 6 in conditions and old_rule == "cluster_pair":
        triples = first_cluster_pair(triples, old_clusters, *keys, "m")
    elif 6 in conditions:
        triples = canonical_old(triples, old_clusters, *keys, "m", unit=unit)
    return triples.select(*keys, "m", unit, "new_id", "old_a", "old_b")


def returned_curve(triples: DataFrame, *keys: str) -> DataFrame:
    return triples.groupBy(*keys, "m").agg(F.countDistinct("new_id").alias("returned"), F.count(F.lit(1)).alias("triples"))


class Study:
    """One old and new collection with planted mosaics, and the candidates of every log in one shingle join."""

    def __init__(self, spark, sf_dir: str, old: int = 1, new: int = 2, group: str = "log_id", true_group: int = 1, take: int = TAKE, unit: str = "query_id", version: int | None = None):
        docs = read_table(spark, sf_dir, "documents")
        log = query_log(spark, sf_dir)
        if version is not None:
            log = log.withColumn("version", F.pmod("user_id", F.lit(2)).cast("int"))
        keys = [group] if version is None else ["version", group]
        self.keys, self.unit = keys, unit
        self.kept = top_queries(query_freq(log, *keys), *keys, take=take)
        self.old_urls = snapshots(docs, old)
        self.old = stored(eligible(self.old_urls), "study-old")
        self.answers = stored(rank_answers(query_table(spark, sf_dir), self.old), "study-answers")
        self.old_clusters = stored(exact_clusters(shingle_lists(self.old)), "study-clusters")
        true = self.kept.where(F.col(group) == true_group) if version is None else self.kept.where((F.col("version") == version) & (F.col(group) == true_group))
        if unit == "session_id":
            session = F.session_window("ts", "30 minutes")
            mine = query_log(spark, sf_dir).join(small(self.kept.select("query_id").distinct()), "query_id", "left_semi")
            visits = mine.groupBy("user_id", session.alias("w")).agg(F.collect_set("query_id").alias("qs")).where(F.size("qs") > 1)
            visits = visits.select(F.concat_ws(":", "user_id", F.unix_timestamp("w.start")).alias("query_id"), F.explode("qs").alias("q"))
            asked = visits.join(self.answers.withColumnRenamed("query_id", "q"), "q").select("query_id", "doc_id").distinct()
            self.keys = keys = []
        else:
            asked = self.kept.select(*keys, "query_id").join(self.answers.select("query_id", "doc_id"), "query_id")
        self.asked = stored(asked, "study-asked")
        self.replant(spark, sf_dir, old, new, true)

    def replant(self, spark, sf_dir: str, old: int, new: int, true: DataFrame) -> None:
        """Plant mosaics for the given kept queries and compare the new side."""
        self.planted = stored(mosaics(true, self.answers, self.old), "study-planted")
        docs = snapshots(read_table(spark, sf_dir, "documents"), new).select("doc_id", "url", "text", "n_chars")
        self.new = stored(eligible(docs.unionByName(self.planted.select("doc_id", "url", "text", "n_chars"))), "study-new")
        self.candidates = stored(reuse_candidates(self.asked, shingles(self.old, key="md5"), shingles(self.new, key="md5"), *self.keys), "study-candidates")
        self.new_clusters = stored(exact_clusters(shingle_lists(self.new)), "study-clusters")

    def triples(self, conditions: tuple[int, ...] = (1, 2, 3, 4, 5, 6), minima: tuple[int, ...] = MINIMA, **variant: str) -> DataFrame:
        return filter_log_reuse(self.candidates, self.new, self.old_urls, self.new_clusters, self.old_clusters, *self.keys, conditions=conditions, minima=minima, **variant)
