"""Cases that a partial job would miss."""

from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from echotrace import queries as registered
from echotrace.operators import baselines, duplicates, neardup
from echotrace.sources.tables import read_table
from tests.conftest import SF

registered.load()


def test_cluster_lists_are_whole(spark, same):
    """A cluster above 20,000 members is listed like any other."""
    large = spark.range(20_001).select(F.col("id").alias("doc_id"), F.lit(0).cast("long").alias("cluster_id"), F.lit(20_001).cast("long").alias("cluster_size"))
    small = spark.createDataFrame([(30_002, 30_001, 2), (30_001, 30_001, 2), (40_000, 40_000, 1)], "doc_id long, cluster_id long, cluster_size long")
    got = {r["cluster_id"]: r["members"] for r in duplicates.cluster_lists(large.unionByName(small)).collect()}
    assert got == {0: ",".join(map(str, range(20_001))), 30_001: "30001,30002"}
    same(registered.QUERIES["cluster_lists"], registered.SQL["cluster_lists"])


def test_query_to_page_is_whole(spark, same):
    """Against plain Python: every event is a publication, and pairs weeks apart count."""
    rows = [tuple(r) for r in read_table(spark, SF, "events").select("event_id", "ts", F.get_json_object("props", "$.k").cast("int")).collect()]
    by_key = {}
    for event, ts, key in rows:
        by_key.setdefault(key, []).append((ts, event))
    want = sorted((a, b, k) for k, es in by_key.items() if k is not None for t, a in es for u, b in es if 0 <= (u - t).total_seconds() <= 140 * 86400)
    got = sorted(tuple(r) for r in registered.QUERIES["stream_query_to_page"](spark, SF).select("event_id", "page_id", "query_id").collect())
    assert got == want
    same(registered.QUERIES["stream_query_to_page"], registered.SQL["stream_query_to_page"])


def test_minhash_pairs_are_checked_and_whole(spark):
    """Against all pairs by plain Python: every near pair of a bucket, no other; blocks of two make every bucket a grid."""
    rng = np.random.default_rng(5)
    rows = []
    for i in range(60):
        own = [f"s{j}" for j in range(20)]
        for j in rng.choice(20, int(rng.integers(0, 9)), replace=False):
            own[j] = f"s{j}-{rng.integers(0, 3)}"
        rows.append((i, own))
    rows += [(100 + i, rows[i][1][::-1]) for i in (0, 0, 7)]
    lists = spark.createDataFrame(rows, "doc_id long, shingles array<string>")
    keys = {r[0]: r[1] for r in lists.select("doc_id", neardup.band_keys()).collect()}
    bag = {i: Counter(x) for i, x in rows}
    least = {i: min(j for j in bag if bag[j] == bag[i]) for i in bag}
    reps = sorted(set(least.values()))
    meet = {(a, b) for a in reps for b in reps if a < b and any(x == y for x, y in zip(keys[a], keys[b], strict=True))}
    near = {(a, b) for a, b in meet if 10 * sum((bag[a] & bag[b]).values()) >= 7 * sum((bag[a] | bag[b]).values())}
    want = Counter([*near, *((least[i], i) for i, _ in rows if i != least[i])])
    assert 0 < len(near) < len(meet)
    for block in (2, 2_000):
        assert Counter((r["a"], r["b"]) for r in neardup.minhash_pairs(lists, block=block).collect()) == want


@pytest.mark.parametrize("name", ["reuse_cross_23", "reuse_random_old", "near_70_jaccard_by_snapshot", "near_50_later_doc_by_snapshot"])
def test_whole_workloads(name, same):
    same(registered.QUERIES[name], registered.SQL[name])


def test_workloads_are_registered():
    """Both pairs are crossed with both log versions, near-duplicates come by snapshot under every measure."""
    wanted = {"reuse_cross", "reuse_cross_23"} | {f"near_{p}_{m}_by_snapshot" for p in (50, 70, 90) for m in (*neardup.MEASURES, "later_doc")}
    assert wanted <= set(registered.QUERIES)


def test_lateral_shuffles_nothing(spark, same):
    """The three longest sentences are taken inside the row."""
    same(registered.QUERIES["op_lateral"], registered.SQL["op_lateral"])
    plan = registered.QUERIES["op_lateral"](spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert "Generate" in plan and "Exchange" not in plan and "Join" not in plan


def test_sql_functions_compute_sentences_once(spark, same):
    """No sentences inside a lambda over shingles; bags with repeats on one and on both sides."""
    same(registered.QUERIES["op_sql_functions"], registered.SQL["op_sql_functions"])
    plan = registered.QUERIES["op_sql_functions"](spark, SF)._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("regexp_extract_all") <= 4  # ov, dj and both sides of the similarity
    a, b = ["x", "x", "x", "y", "z", "z"], ["x", "x", "z", "w", "x", "x"]
    spark.createDataFrame([(a, b), (a, a), (a, []), ([], []), (None, a)], "a array<string>, b array<string>").createOrReplaceTempView("bags")
    got = [tuple(r) for r in spark.sql("SELECT " + ", ".join(f"bag_similarity(a, b, '{m}')" for m in neardup.MEASURES) + " FROM bags").collect()]
    assert got == [(4 / 6, 4 / 6, 4 / 8, 4 / 6), (1.0,) * 4, (0.0, None, 0.0, 0.0), (None,) * 4, (None,) * 4]


@pytest.mark.parametrize("measure", neardup.MEASURES)
def test_brute_force_takes_any_number(spark, measure):
    """More bags than the former limits, in many blocks, against the join on shared shingles."""
    rng = np.random.default_rng(2)
    base = [[f"w{i}-{j}" for j in range(8)] for i in range(600)]
    rows = [(i, [w if rng.random() < 0.8 else f"x{rng.integers(0, 99)}" for w in base[i % 600]][: int(rng.integers(4, 9))]) for i in range(2_500)]
    reps = neardup.collapse_exact(spark.createDataFrame([*rows, (9_000, []), (9_001, ["r"] * 300), (9_002, ["r"] * 200)], "doc_id long, shingles array<string>"))
    assert reps.count() > 2_000
    key = lambda df: sorted(tuple(r) for r in df.collect())
    got = key(baselines.brute_force_pairs(reps, 50, measure, block=700))
    assert (9_001, 9_002, 200, 300, 200) in got and got == key(neardup.near_pairs_full(reps, 50, measure))


READ = [
    ("crawl_intervals", "orders"),
    ("log_periods", "orders"),
    ("lifts_published", "documents"),
    ("literature_rates", "documents"),
    ("lineage_ratios_published", "documents"),
    # more
]


@pytest.mark.parametrize(("name", "table"), READ)
def test_given_table_is_read(name, table, spark, same):
    assert any(f.endswith(f"/{table}.parquet") for f in registered.QUERIES[name](spark, SF).inputFiles())
    same(registered.QUERIES[name], registered.SQL[name])


def test_intervals_of_planted_orders(spark, duck, tmp_path):
    """Years without orders are skipped, part months are rounded, month ends count as whole months."""
    days = ["1999-03-31", "1999-07-01", "2000-02-29", "2002-02-10", "2003-01-30", None]
    spark.createDataFrame(list(enumerate(days)), "o_orderkey long, day string").selectExpr("o_orderkey", "cast(day as timestamp_ntz) as o_orderdate").write.parquet(str(tmp_path / "orders.parquet"))
    got = sorted(tuple(r) for r in registered.QUERIES["crawl_intervals"](spark, str(tmp_path)).collect())
    assert got == [(1999, 11), (2000, 23), (2002, 12)]
    sql = registered.SQL["crawl_intervals"].replace("FROM orders", f"FROM '{tmp_path}/orders.parquet/*.parquet'")
    assert got == sorted(duck.execute(sql).fetchall())
