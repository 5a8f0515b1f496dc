"""Worked examples, invariants, oracles and plan shapes of the reference's methods."""

import pytest
from pyspark.sql import functions as F

from echotrace import queries as registered
from echotrace.functions.text import sentences, shingle_array, signature
from echotrace.operators import baselines, duplicates, evolution, graph, logreuse, measures, neardup
from echotrace.operators.components import connected, first_seen
from echotrace.operators.shingles import eligible, shingle_lists
from echotrace.sources.tables import read_table
from tests.conftest import SF

registered.load()
QUICK = [
    "sentences", "shingles_overlap", "shingles_disjoint_keep_tail", "eligible_docs", "dup_bag", "dup_stats", "dup_batched_m10", "detection_cost_m10", "near_50_min", "near_70_jaccard", "near_pairs_50",
    "small_cluster_share", "running_dup_share", "page_links", "links_view", "dup_by_component", "bow_tie", "lineage_figure", "lineage_definition", "lineage_exclusive", "lifespans", "crawl_intervals",
    "top_queries", "log_stats", "answers_bm25", "reuse_c6", "lifts_published", "lineage_ratios_published", "op_cube", "op_theta_band", "op_html_text", "op_lateral", "stream_query_windows",
]


@pytest.mark.parametrize("name", QUICK)
def test_oracle(name, same):
    same(registered.QUERIES[name], registered.SQL[name])


def one(spark, text):
    return spark.createDataFrame([(1, text)], "doc_id long, text string").select(sentences("text").alias("s")).first()["s"]


@pytest.mark.parametrize(("length", "n"), [(149, 1), (150, 1), (151, 2), (300, 2), (301, 3)])
def test_forced_cut(spark, length, n):
    assert len(one(spark, "x" * length)) == n


def test_sentence_edges(spark):
    assert one(spark, None) is None
    assert one(spark, "") == [] and one(spark, "  ") == [] and one(spark, "...") == []
    assert one(spark, "a" * 149 + ". b") == ["a" * 149 + ".", "b"]
    assert one(spark, "é\n ö. ü") == ["é ö.", "ü"]


def test_six_and_seven_sentences(spark):
    made = lambda n, *a, **k: spark.createDataFrame([([f"s{i}." for i in range(1, n + 1)],)], "s array<string>").select(shingle_array("s", *a, **k).alias("x")).first()["x"]
    assert [x[:2] for x in made(6, "overlap")] == ["s1", "s2", "s3", "s4"]
    assert [x[:2] for x in made(6, "disjoint")] == ["s1", "s4"]
    assert len(made(7, "disjoint")) == 2 and len(made(7, "disjoint", tail="keep")) == 3
    assert made(2, "overlap") == []


def bags(spark, rows):
    return spark.createDataFrame(rows, "doc_id long, shingles array<string>")


def test_twenty_documents(spark):
    """Document 19 copies document 2; document 3 (e d e d) passes the containment rule against 2 but is no duplicate."""
    rows = [(i, [f"{i}a", f"{i}b", f"{i}c", f"{i}d"]) for i in range(1, 21)]
    rows[1] = rows[18][0] - 17, ["a", "d", "e", "f"]
    rows[18] = 19, ["a", "d", "e", "f"]
    rows[2] = 3, ["e", "d", "e", "d"]
    lists = bags(spark, rows)
    got = {(r["build_doc"], r["probe_doc"]) for r in duplicates.contained_pairs(lists, 10).collect()}
    assert got == {(2, 19), (2, 3), (19, 3)} - {(19, 3)}
    assert {(r["build_doc"], r["probe_doc"]) for r in duplicates.false_matches(lists, 10).collect()} == {(2, 3)}
    assert {r["doc_id"] for r in duplicates.exact_clusters(lists).where("cluster_size > 1").collect()} == {2, 19}


def test_match_kinds(spark):
    lists = bags(spark, [(1, ["a", "b", "a"]), (2, ["a", "a", "b"]), (3, ["a", "b"])])
    sizes = {m: lists.groupBy(signature("shingles", m)).count().count() for m in ("bag", "sequence", "set")}
    assert sizes == {"bag": 2, "sequence": 3, "set": 1}


def test_components(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(1, 40)] + [(100, 101), (7, 7)], "a long, b long")
    got = {r["node"]: r["label"] for r in connected(edges).collect()}
    assert {got[i] for i in range(1, 41)} == {1} and got[101] == 100


def test_clusters_met_by_a_pair(spark):
    pairs = [(1, 2), (3, 4), (2, 3)]
    assert set(first_seen(pairs).values()) == {1, 3}
    assert {r["label"] for r in connected(spark.createDataFrame(pairs, "a long, b long")).collect()} == {1}


@pytest.mark.parametrize("measure", neardup.MEASURES)
@pytest.mark.parametrize("percent", [50, 70, 90])
def test_pruning_is_lossless(spark, measure, percent):
    import random

    rng = random.Random(percent)
    base = [[f"w{rng.randrange(60)}" for _ in range(10)] for _ in range(6)]
    rows = [(i, [w if rng.random() < 0.75 else f"x{rng.randrange(99)}" for w in base[i % 6]][: rng.randrange(5, 11)]) for i in range(50)]
    reps = neardup.collapse_exact(bags(spark, rows))
    key = lambda df: sorted((r["a"], r["b"], r["common"]) for r in df.collect())
    assert key(neardup.near_pairs(reps, percent, measure)) == key(neardup.near_pairs_full(reps, percent, measure)) == key(baselines.brute_force_pairs(reps, percent, measure))


def test_islands(spark):
    links = spark.createDataFrame([(1, 2), (2, 1)] + [(10 + i, 10 + (i + 1) % 8) for i in range(8)], "src long, dst long")
    docs = spark.createDataFrame([(1,), (2,)] + [(10 + i,) for i in range(8)], "doc_id long")
    best = graph.pick_component(links, docs)
    assert best.first()["share"] == 0.8 and best.first()["min_share_met"]
    assert graph.reachable(links, docs, 1).where("reachable").count() == 2


def test_roles(spark):
    pairs = spark.createDataFrame([(0, 1, 1, 1, 20, True, True), (0, 1, 1, 5, 15, False, True), (0, 1, 2, 6, 12, False, False), (0, 1, 2, 7, 12, False, False)], "old_snapshot int, new_snapshot int, old_id long, new_id long, shared long, own boolean, survives boolean")
    clusters = spark.createDataFrame([(1, 1, 1), (1, 5, 5), (1, 6, 6), (1, 7, 6)], "new_snapshot int, new_id long, cluster long")
    count = lambda mode, **k: tuple(evolution.lineage_counts(evolution.classify_pairs(pairs, clusters, mode, **k)).first()[2:])
    assert count("figure") == (2, 2, 1) and count("definition") == (2, 2, 1) and count("exclusive") == (1, 1, 1)
    assert count("figure", dedup_new=False) == (2, 3, 1)


def test_condition_six(spark):
    triples = spark.createDataFrame([(5, 1, 100, 1, 2), (5, 1, 101, 2, 3)], "m int, query_id int, new_id long, old_a long, old_b long")
    clusters = spark.createDataFrame([(1, 1), (2, 2), (3, 1)], "doc_id long, cluster_id long")
    assert [r["new_id"] for r in logreuse.canonical_old(triples, clusters, "m").collect()] == [100]


def test_invariants(spark):
    lists = shingle_lists(eligible(read_table(spark, SF, "documents")), "disjoint")
    s = measures.duplicate_stats(duplicates.cluster_sizes(lists)).first()
    assert abs(s["dup_pct"] + s["unique_pct"] + 100 * s["clusters"] / s["docs"] - 100) < 0.01
    near = [neardup.near_stats(lists, p).first()["near_docs"] for p in (90, 70, 50)]
    assert s["duplicates"] <= near[0] <= near[1] <= near[2]


def test_plans(spark):
    text = eligible(read_table(spark, SF, "documents")).select("doc_id")._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters" in text and "GreaterThan(n_chars,450)" in text and "Python" not in text
    rows = duplicates.cluster_sizes(shingle_lists(eligible(read_table(spark, SF, "documents")), "disjoint"))
    plan = rows._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning") == 1 and "Cartesian" not in plan


def test_published_figures(spark):
    printed = [(2002, 31.9, 18.9, 38.2), (2003, 38.9, 25.9, 43.0), (2004, 43.1, 29.3, 50.4), (2005, 35.8, 26.0, 41.1)]
    flat = [(y, part, pct) for y, *v in printed for part, pct in zip(("complete", "reachable", "unreachable"), v, strict=True)]
    r = measures.mean_lifts(spark.createDataFrame(flat, "crawl int, part string, dup_pct double"), "crawl").first()
    assert abs(r["mean_lift_complete"] - 50.9) < 0.3 and abs(r["mean_lift_unreachable"] - 74.6) < 0.3
    printed = [(2002, 2003, 5.9, 13.5, 13.9), (2002, 2004, 4.9, 8.9, 10.7), (2002, 2005, 4.3, 9.7, 6.8), (2003, 2004, 5.3, 33.2, 19.3), (2003, 2005, 5.0, 29.1, 10.5)]
    ratios = {(x["old_snapshot"], x["new_snapshot"]): x for x in measures.lineage_ratios(spark.createDataFrame(printed, "old_snapshot int, new_snapshot int, parents double, children double, equivalents double")).collect()}
    assert round(ratios[2003, 2004]["children_per_parent"], 2) == 6.26 and abs(ratios[2003, 2005]["children_change"] + 12.5) < 0.3


def test_planted_truth(spark):
    r = registered.QUERIES["reuse_planted_truth"](spark, "/root/testdata/sf0.01").first()
    assert r["truth"] > 0 and r["hits"] > 0


def test_empty_tables(spark):
    docs = read_table(spark, SF, "documents").limit(0)
    lists = shingle_lists(eligible(docs), "disjoint")
    assert duplicates.exact_clusters(lists).count() == 0 and neardup.near_pairs(neardup.collapse_exact(lists), 50).count() == 0
    assert docs.select(F.col("doc_id")).count() == 0
