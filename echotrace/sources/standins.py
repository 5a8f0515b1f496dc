"""Deterministic stand-ins for dated crawls, links and query logs, as functions of ids; no randomness.

The rates they give are ours: only identities and orderings are comparable with published ones.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .tables import events, read_table

#: Crawl dates of the four snapshots.
CRAWLS = [(0, "2002-07-01"), (1, "2003-08-01"), (2, "2004-01-01"), (3, "2005-02-01")]
SOURCES = 20
RING = 13
NEW_ID = 1_000_000


def crawls(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(CRAWLS, "snapshot int, crawl_date string").withColumn("crawl_date", F.to_date("crawl_date"))


def order_crawls(spark: SparkSession, sf_dir: str) -> DataFrame:
    """snapshot, crawl_date of the yearly collections of orders: the year and the day of its first order."""
    day = F.to_date("o_orderdate")
    return read_table(spark, sf_dir, "orders").where("o_orderdate is not null").groupBy(F.year(day).alias("snapshot")).agg(F.min(day).alias("crawl_date"))


def lives(docs: DataFrame) -> DataFrame:
    """docs with born and dies (first and last snapshot) and a stable url."""
    block = F.floor(F.col("doc_id") / SOURCES)
    x = F.pmod(F.col("doc_id") * 7 + block * 3, F.lit(20))
    born = F.when(x < 8, 0).when(x < 12, 1).when(x < 16, 2).otherwise(3)
    span = F.pmod(F.col("doc_id") * 11 + block, F.lit(5))
    return docs.withColumn("born", born.cast("int")).withColumn("dies", (born + span).cast("int")).withColumn("url", F.concat(F.lit("http://"), F.col("source"), F.lit(".example/d/"), F.col("doc_id").cast("string")))


def snapshots(docs: DataFrame, at: int | None = None) -> DataFrame:
    """snapshot, doc_id, url, text, n_chars, lang, source: every document in every snapshot of its life, or one snapshot."""
    alive = lives(docs).withColumn("snapshot", F.explode(F.array(*[F.lit(t) for t, _ in CRAWLS])) if at is None else F.lit(at))
    return alive.where((F.col("snapshot") >= F.col("born")) & (F.col("snapshot") <= F.col("dies"))).select("snapshot", "doc_id", "url", "text", "n_chars", "lang", "source")


def links(docs: DataFrame) -> DataFrame:
    """src, dst, kind. Listed documents of a source form a binary tree with links back to its home; unlisted ones link
    to the home; homes form a ring with spurs. Ranks are arithmetic on ids, so no window is needed."""
    block = F.floor(F.col("doc_id") / SOURCES)
    home = F.pmod("doc_id", F.lit(SOURCES))
    nodes = docs.select("doc_id", block.alias("block"), home.alias("home"))
    listed = F.pmod("block", F.lit(5)) != 4
    rank = F.col("block") - F.floor(F.col("block") / 5) + 1
    node = lambda r: F.col("home") + SOURCES * ((r - 1) + F.floor((r - 1) / 4))  # noqa: E731  the listed document of rank r
    tree = nodes.where(listed).select("home", F.col("doc_id").alias("src"), rank.alias("r"))
    down = tree.select("src", F.explode(F.array(node(2 * F.col("r")), node(2 * F.col("r") + 1))).alias("dst"))
    down = down.join(docs.select(F.col("doc_id").alias("dst")), "dst", "left_semi").select("src", "dst", F.lit("navigational").alias("kind"))
    back = tree.where("r > 1").select("src", F.col("home").alias("dst"), F.lit("navigational").alias("kind"))
    into = nodes.where(~listed).select(F.col("doc_id").alias("src"), F.col("home").alias("dst"), F.lit("navigational").alias("kind"))
    homes = nodes.where("doc_id < 20").select(F.col("doc_id").alias("src"), F.when(F.col("doc_id") < RING, F.pmod(F.col("doc_id") + 1, F.lit(RING))).otherwise(F.pmod("doc_id", F.lit(RING))).alias("dst"), F.lit("external").alias("kind"))
    parts = [p.select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst"), "kind") for p in (down, back, into, homes)]
    return parts[0].unionByName(parts[1]).unionByName(parts[2]).unionByName(parts[3])


def query_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    """event_id, ts, user_id, query_id, day (from 1), log_id (ten-day thirds), slice_id (six-day fifths)."""
    day = F.datediff(F.to_date("ts"), F.to_date(F.lit("2024-01-01"))) + 1
    log = events(spark, sf_dir).withColumn("day", day).withColumn("query_id", F.get_json_object("props", "$.k").cast("int"))
    return log.select("event_id", "ts", "user_id", "query_id", "day", F.floor((F.col("day") - 1) / 10).cast("int").alias("log_id"), F.floor((F.col("day") - 1) / 6).cast("int").alias("slice_id"))


def queries(spark: SparkSession, sf_dir: str, count: int | None = None) -> DataFrame:
    """query_id, terms: query q is the user turn numbered q mod turns; its terms are the first three long words. There are
    as many queries as the log's ids ask for, unless `count` says otherwise."""
    from pyspark.sql import Window

    turns = read_table(spark, sf_dir, "conversations").where("role = 'user'")
    if count is None:
        count = (query_log(spark, sf_dir).agg(F.max("query_id").alias("most")).first()["most"] or 0) + 1
    # the wanted turns are the first `count`; only they are numbered, so the window holds a row a query
    first = turns.orderBy("conv_id", "turn").limit(count)
    numbered = first.withColumn("n", F.row_number().over(Window.orderBy("conv_id", "turn")) - 1)
    total = F.lit(min(turns.count(), count) or 1)
    words = F.filter(F.regexp_extract_all(F.lower("text"), F.lit("[a-zà-ÿ]+"), F.lit(0)), lambda w: F.length(w) >= 5)
    ids = spark.range(count).select(F.col("id").cast("int").alias("query_id"), (F.col("id") % total).cast("int").alias("n"))
    return ids.join(numbered.select("n", F.slice(words, 1, 3).alias("terms")), "n").select("query_id", "terms")
