"""Small cases with known answers: the two-query example, urls and ids, pruned pairs, late events, batch against stream."""

import os

import numpy as np
import pytest
from pyspark.sql import functions as F

from echotrace import queries as registered
from echotrace.functions.text import shingle_key
from echotrace.operators import evolution, graph, logreuse, neardup
from echotrace.operators.shingles import eligible, shingle_lists, shingles
from echotrace.sources.standins import queries
from echotrace.streaming import streams
from tests.conftest import SF

registered.load()


def said(tag, n):
    """n sentences that only `tag` has, long enough to be eligible."""
    return [f"{tag} says sentence number {i} in words of its own and then some more to fill the line." for i in range(n)]


def test_two_query_example(spark):
    """Query 1 returns documents 3 and 7, query 2 returns 13 and 17. New document 1 has pieces of all four, 2 of one, 20 of none."""
    old = {i: said(f"old{i}", 12) for i in (3, 7, 13, 17)}
    new = {1: sum((old[i][:6] for i in (3, 7, 13, 17)), []), 2: said("two", 8) + old[7][2:8], 20: said("twenty", 12)}
    frame = lambda texts, host: eligible(spark.createDataFrame([(i, f"http://{host}/{i}", " ".join(t)) for i, t in texts.items()], "doc_id long, url string, text string").withColumn("n_chars", F.length("text")))
    answers = spark.createDataFrame([(1, 3), (1, 7), (2, 13), (2, 17)], "query_id int, doc_id long")
    found = logreuse.reuse_candidates(answers, shingles(frame(old, "old")), shingles(frame(new, "new")))
    assert sorted((r["new_id"], r["old_id"], r["query_id"], r["shared"]) for r in found.collect()) == [(1, 3, 1, 4), (1, 7, 1, 4), (1, 13, 2, 4), (1, 17, 2, 4), (2, 7, 1, 4)]
    pairs = logreuse.coreturned(found).collect()
    assert sorted((r["query_id"], r["new_id"], r["old_a"], r["old_b"]) for r in pairs) == [(1, 1, 3, 7), (2, 1, 13, 17)]


def crawls_of(spark, rows):
    return spark.createDataFrame([(t, i, u, " ".join(x)) for t, i, u, x in rows], "snapshot int, doc_id long, url string, text string").withColumn("n_chars", F.length("text"))


def test_a_url_is_what_survives(spark):
    """Document 1 comes back as document 9 under its old url: that is its equivalent, not its child. Document 5 has its
    copy under another url, which is a child."""
    a, b = said("a", 20), said("b", 20)
    snaps = crawls_of(spark, [(0, 1, "http://h/one", a), (0, 5, "http://h/five", b), (1, 9, "http://h/one", a), (1, 5, "http://h/other", b)])
    pairs = evolution.lineage_pairs(snaps, [(0, 1)])
    assert sorted((r["old_id"], r["new_id"], r["own"], r["survives"]) for r in pairs.collect()) == [(1, 9, True, True), (5, 5, False, False)]
    roles = evolution.classify_pairs(pairs, evolution.new_clusters(snaps), "figure")
    assert tuple(evolution.lineage_counts(roles).first())[2:] == (1, 1, 1)
    dates = spark.createDataFrame([(0, "2020-01-01"), (1, "2020-03-01")], "snapshot int, d string").select("snapshot", F.to_date("d").alias("crawl_date"))
    spans = {r["url"]: (r["days"], r["censored"]) for r in evolution.lifespans(snaps, dates).collect()}
    assert spans == {"http://h/one": (60, True), "http://h/five": (0, False), "http://h/other": (0, True)}


def test_copies_come_back_by_membership(spark):
    rows = [(0, i, f"http://h/{i}", said("same", 16)) for i in range(4)] + [(1, 100 + i, f"http://n/{i}", said("same", 16)) for i in range(3)]
    got = evolution.lineage_pairs(crawls_of(spark, rows), [(0, 1)])
    assert sorted((r["old_id"], r["new_id"], r["shared"]) for r in got.collect()) == [(i, 100 + j, 14) for i in range(4) for j in range(3)]


def test_pruned_pairs_are_all_pairs(spark):
    rng = np.random.default_rng(2)
    make = lambda side, n: [(side, i, str(s)) for i in range(n) for s in rng.zipf(1.4, int(rng.integers(1, 40))) % 60]
    old, new = (spark.createDataFrame(make(s, 30), "k int, doc_id long, shingle string").select("doc_id", "shingle") for s in (0, 1))
    for least in (1, 3, 11):
        plain = evolution.similar_docs(old, new).where(F.col("shared") >= least)
        pruned = evolution.similar_docs_over(old, new, least)
        assert sorted(map(tuple, plain.select("new_id", "old_id", "shared", "shared_distinct").collect())) == sorted(map(tuple, pruned.select("new_id", "old_id", "shared", "shared_distinct").collect()))


def test_near_table_is_the_single_thresholds(spark):
    lists = shingle_lists(eligible(spark.read.parquet(f"{SF}/documents.parquet")), "disjoint").select("doc_id", "shingles")
    for measure in ("min",):
        table = {r["percent"]: tuple(r) for r in neardup.near_table(lists, measure=measure).collect()}
        assert table == {p: tuple(neardup.near_stats(lists, p, measure).first()) for p in (50, 70, 90)}


def test_starts_are_tried_beyond_one_pass(spark):
    """Most documents are alone: starts are tried, two in a pass, until one of the hub's neighbours comes."""
    docs = spark.range(60).select(F.col("id").alias("doc_id"))
    links = spark.createDataFrame([(50, i) for i in range(51, 60)] + [(i, 50) for i in range(51, 60)], "src long, dst long")
    order = [r["doc_id"] for r in docs.orderBy(F.md5(F.concat_ws(":", F.lit(0), "doc_id").cast("binary")), "doc_id").collect()]
    want = next(i for i, d in enumerate(order) if d >= 50)
    assert want >= 2
    row = graph.pick_component(links, docs, min_share=0.1, together=2).first()
    assert (row["start"], row["try_no"], row["reached"], row["min_share_met"]) == (order[want], want + 1, 10, True)


def test_queries_follow_the_log(spark):
    most = max(r["query_id"] for r in streams_log(spark).collect())
    assert queries(spark, SF).agg(F.max("query_id")).first()[0] == most


def streams_log(spark):
    from echotrace.sources.standins import query_log

    return query_log(spark, SF).select("query_id").distinct()


@pytest.mark.parametrize("key", ["text", "md5", "xx128"])
def test_shingle_keys_agree(spark, key):
    rows = spark.createDataFrame([("a",), ("b",), ("a",)], "s string").select(shingle_key("s", key).alias("k"))
    assert rows.distinct().count() == 2


def test_late_events_are_dropped_and_counted(spark, tmp_path):
    """The third file holds an event weeks behind the watermark that the first one set."""
    schema = "event_id long, ts timestamp, user_id long, query_id int"
    for i, days in enumerate((["2024-01-20"], ["2024-01-21"], ["2024-01-01", "2024-01-21"], ["2024-02-20"])):
        spark.createDataFrame([(i * 10 + j, f"{d} 12:00:00", 1, 5) for j, d in enumerate(days)], "event_id long, ts string, user_id long, query_id int").withColumn("ts", F.to_timestamp("ts")).coalesce(1).write.parquet(str(tmp_path / "in" / f"f{i}"))
        for file in (tmp_path / "in" / f"f{i}").glob("*.parquet"):
            os.utime(file, (1_700_000_000 + 60 * i,) * 2)  # files are read in this order
    source = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in" / "*"))
    query = streams.query_counts(source, watermark="2 days").writeStream.outputMode("append").format("memory").queryName("late").option("checkpointLocation", str(tmp_path / "state")).start()
    query.processAllAvailable()
    query.stop()
    assert streams.late_report(query) == {"dropped": 1}
    assert sum(r["n"] for r in spark.table("late").collect()) == 3  # the last event's window is still open


def test_stream_is_batch(spark):
    events = spark.read.parquet(f"{SF}/events.parquet").select(F.col("ts").cast("timestamp").alias("ts"), "user_id", F.get_json_object("props", "$.k").cast("int").alias("query_id"))
    for kind in ("tumbling", "sliding", "session"):
        streams.assert_same(streams.query_counts(events, kind), streams.run_once(streams.query_counts(streams.event_stream(spark, SF), kind)))
    with pytest.raises(AssertionError):
        streams.assert_same(streams.query_counts(events), streams.query_counts(events.limit(5)))
