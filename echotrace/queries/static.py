"""Shingling, duplicates, near-duplicates and cluster sizes."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.text import html_text, sentences, shingle_array
from ..operators import baselines, duplicates, measures, neardup
from ..operators.components import connected
from ..operators.evolution import similar_docs
from ..operators.shingles import bag_rows, counts, document_frequency, eligible, least_hashes, sampled, shingle_lists, shingles, with_sentences

from ..sources.standins import CRAWLS, crawls, snapshots
from ..sources.tables import read_table
from . import query
from .fragments import DATES, DJ, DJ_KEEP, DOC, EL, ES, OV, SIG, SNAP, html_text as html_sql, sents


def docs(spark: SparkSession, d: str) -> DataFrame:
    return read_table(spark, d, "documents")


def fit(spark: SparkSession, d: str) -> DataFrame:
    return eligible(docs(spark, d))


def lists(spark: SparkSession, d: str) -> DataFrame:
    return shingle_lists(fit(spark, d), "disjoint").select("doc_id", "shingles")


md5 = lambda c: F.md5(F.col(c).cast("binary")).alias(c)


@query("sentences", f"WITH {DOC} SELECT doc_id, (i - 1)::INTEGER AS pos, md5(s[i]) AS sentence FROM (SELECT doc_id, s, unnest(range(1, len(s) + 1)) AS i FROM doc)")
def _(spark, d):
    return with_sentences(docs(spark, d)).select("doc_id", F.posexplode("sents").alias("pos", "sentence")).select("doc_id", "pos", md5("sentence"))


def _rows_sql(expr: str) -> str:
    return f"WITH {DOC}, l AS (SELECT doc_id, {expr} AS sh FROM doc) SELECT doc_id, (i - 1)::INTEGER AS pos, md5(sh[i]) AS shingle FROM (SELECT doc_id, sh, unnest(range(1, len(sh) + 1)) AS i FROM l)"


for _name, _mode, _tail, _expr in (("shingles_overlap", "overlap", "drop", OV), ("shingles_disjoint", "disjoint", "drop", DJ), ("shingles_disjoint_keep_tail", "disjoint", "keep", DJ_KEEP)):

    @query(_name, _rows_sql(_expr))
    def _(spark, d, mode=_mode, tail=_tail):
        return shingles(with_sentences(docs(spark, d)), mode, tail, key="md5")


@query("eligible_docs", f"WITH {EL} SELECT doc_id, n_chars, len(s)::BIGINT AS n_sentences FROM el")
def _(spark, d):
    return fit(spark, d).select("doc_id", "n_chars", F.size("sents").cast("long").alias("n_sentences"))


@query("eligibility_stats", f"WITH {EL} SELECT (SELECT count(*) FROM documents) AS crawled, (SELECT sum(n_chars)::BIGINT FROM documents) AS chars, count(*) AS considered, round(100.0 * count(*) / (SELECT count(*) FROM documents), 4) AS kept_pct FROM el")
def _(spark, d):
    return measures.eligibility_stats(docs(spark, d), fit(spark, d))


@query("eligibility_by_snapshot", f"WITH {ES}, all_ AS (SELECT t::INTEGER AS snapshot, count(*) AS crawled, sum(n_chars)::BIGINT AS chars FROM documents JOIN life USING (doc_id), range(4) r(t) WHERE t BETWEEN born AND dies GROUP BY t), c AS (SELECT snapshot, count(*) AS considered FROM es GROUP BY snapshot) SELECT *, round(100.0 * considered / crawled, 4) AS kept_pct FROM all_ JOIN c USING (snapshot)")
def _(spark, d):
    snaps = snapshots(docs(spark, d))
    return measures.eligibility_stats(snaps, eligible(snaps), "snapshot")


@query("collection_stats", f"WITH {SNAP}, {DATES} SELECT snapshot, strftime(crawl_date, '%Y-%m') AS crawl_month, count(*) AS docs, sum(n_chars)::BIGINT AS chars FROM snap JOIN dates USING (snapshot) GROUP BY ALL")
def _(spark, d):
    return snapshots(docs(spark, d)).join(F.broadcast(crawls(spark)), "snapshot").groupBy("snapshot", F.date_format("crawl_date", "yyyy-MM").alias("crawl_month")).agg(F.count(F.lit(1)).alias("docs"), F.sum("n_chars").alias("chars"))


@query("shingle_counts", f"WITH {EL} SELECT doc_id, len(dj)::BIGINT AS n_shingles FROM el")
def _(spark, d):
    return counts(lists(spark, d))


@query("shingle_doc_freq", f"WITH {EL}, r AS (SELECT doc_id, unnest(ov) AS sh FROM el) SELECT md5(sh) AS shingle, count(DISTINCT doc_id) AS df FROM r GROUP BY sh")
def _(spark, d):
    return document_frequency(shingles(fit(spark, d), "overlap", key="md5"))


@query("shingles_sampled", f"WITH {EL}, r AS (SELECT doc_id, unnest(ov) AS sh FROM el) SELECT doc_id, md5(sh) AS shingle, count(*) AS n FROM r WHERE substr(md5(md5(sh)), 1, 1) IN ('0', '1', '2', '3') GROUP BY ALL")
def _(spark, d):
    return sampled(shingles(fit(spark, d), "overlap", key="md5")).groupBy("doc_id", "shingle").agg(F.count(F.lit(1)).alias("n"))


@query("shingles_least_hashes", f"WITH {EL} SELECT doc_id, array_to_string(list_sort(list_distinct(list_transform(dj, lambda x: md5(x))))[1:8], ',') AS least FROM el")
def _(spark, d):
    return least_hashes(lists(spark, d)).select("doc_id", F.array_join("least", ",").alias("least"))


@query("bag_ordinals", f"WITH {EL}, r AS (SELECT doc_id, dj, unnest(range(1, len(dj) + 1)) AS i FROM el) SELECT doc_id, md5(dj[i]) AS shingle, len(list_filter(dj[1:i], lambda x: x = dj[i]))::INTEGER AS occ FROM r")
def _(spark, d):
    return bag_rows(lists(spark, d)).select("doc_id", md5("shingle"), "occ")


def _clusters_sql(match: str) -> str:
    return f"WITH {EL}, g AS (SELECT doc_id, {SIG[match].format('dj')} AS sig FROM el) SELECT doc_id, min(doc_id) OVER (PARTITION BY sig) AS cluster_id, count(*) OVER (PARTITION BY sig) AS cluster_size FROM g"


for _match in ("bag", "sequence", "set"):

    @query(f"dup_{_match}", _clusters_sql(_match))
    def _(spark, d, match=_match):
        return duplicates.exact_clusters(lists(spark, d), match)


CL = f"{EL}, g AS (SELECT doc_id, {SIG['bag'].format('dj')} AS sig FROM el), cl AS (SELECT doc_id, min(doc_id) OVER (PARTITION BY sig) AS cluster_id, count(*) OVER (PARTITION BY sig) AS cluster_size FROM g), sz AS (SELECT cluster_id, any_value(cluster_size) AS cluster_size FROM cl GROUP BY cluster_id)"


@query("dup_classes", f"WITH {CL} SELECT doc_id, cluster_id, cluster_size, cluster_size = 1 AS is_unique, cluster_size > 1 AS is_clustered, cluster_size > 1 AND doc_id <> cluster_id AS is_duplicate FROM cl")
def _(spark, d):
    return duplicates.classify(duplicates.exact_clusters(lists(spark, d)))


@query("cluster_lists", f"WITH {CL} SELECT cluster_id, string_agg(doc_id::VARCHAR, ',' ORDER BY doc_id) AS members FROM cl WHERE cluster_size > 1 GROUP BY cluster_id")
def _(spark, d):
    return duplicates.cluster_lists(duplicates.exact_clusters(lists(spark, d)))


STATS = "count(*) FILTER (WHERE cluster_size > 1) AS clusters, sum(cluster_size - 1)::BIGINT AS duplicates"
PCT = "round(100.0 * duplicates / docs, 4) AS dup_pct, round(100.0 * (docs - clusters - duplicates) / docs, 4) AS unique_pct"


@query("dup_stats", f"WITH {CL}, t AS (SELECT sum(cluster_size)::BIGINT AS docs, {STATS} FROM sz) SELECT *, {PCT} FROM t")
def _(spark, d):
    return measures.duplicate_stats(duplicates.cluster_sizes(lists(spark, d)))


SNAP_SZ = f"{ES}, sz AS (SELECT snapshot, count(*) AS cluster_size FROM es GROUP BY snapshot, {SIG['bag'].format('dj')})"


@query("dup_stats_by_snapshot", f"WITH {SNAP_SZ}, t AS (SELECT snapshot, sum(cluster_size)::BIGINT AS docs, {STATS} FROM sz GROUP BY snapshot) SELECT *, {PCT} FROM t")
def _(spark, d):
    rows = shingle_lists(eligible(snapshots(docs(spark, d))), "disjoint")
    return measures.duplicate_stats(duplicates.cluster_sizes(rows, keep=("snapshot",)), "snapshot")


@query("dup_pages", f"WITH p AS (SELECT page_id AS doc_id, {html_sql('html')} AS text FROM pages), doc AS (SELECT *, length(text) AS n_chars, {sents('text')} AS s FROM p), el AS (SELECT *, {DJ} AS dj FROM doc WHERE n_chars > 450 AND len(s) - 2 >= 3), sz AS (SELECT count(*) AS cluster_size FROM el GROUP BY {SIG['bag'].format('dj')}), t AS (SELECT sum(cluster_size)::BIGINT AS docs, {STATS} FROM sz) SELECT *, {PCT} FROM t")
def _(spark, d):
    pages = read_table(spark, d, "pages").select(F.col("page_id").alias("doc_id"), html_text("html").alias("text")).withColumn("n_chars", F.length("text").cast("long"))
    return measures.duplicate_stats(duplicates.cluster_sizes(shingle_lists(eligible(pages), "disjoint")))


def _batch(m: int) -> str:
    return f"floor((doc_id - (SELECT min(doc_id) FROM el)) * {m} / (SELECT max(doc_id) - min(doc_id) + 1 FROM el)::DOUBLE)::INTEGER"


def _rule_sql(m: int) -> str:
    """Every pair that the rule accepts, then the star form that the query returns."""
    return f"""{EL}, u AS (SELECT doc_id, len(dj) AS n, list_sort(list_distinct(dj)) AS u, len(list_distinct(dj)) < len(dj) AS again, {_batch(m)} AS batch FROM el),
b AS (SELECT *, unnest(u) AS sh FROM u), p AS (SELECT *, u[1] AS sh FROM u WHERE again),
loose AS (SELECT b.doc_id AS build_doc, p.doc_id AS probe_doc, b.batch FROM b JOIN p ON b.sh = p.sh AND b.n = p.n AND b.doc_id <> p.doc_id AND p.batch >= b.batch WHERE list_has_all(b.u, p.u)),
plain AS (SELECT *, min(doc_id) OVER (PARTITION BY u) AS build_doc FROM u WHERE NOT again),
rule AS (SELECT q.build_doc, q.doc_id AS probe_doc, x.batch FROM plain q JOIN u x ON x.doc_id = q.build_doc WHERE q.doc_id <> q.build_doc UNION ALL SELECT * FROM loose)"""


for _m in (1, 10):

    @query(f"dup_batched_m{_m}", f"WITH {_rule_sql(_m)} SELECT * FROM rule")
    def _(spark, d, m=_m):
        return duplicates.contained_pairs(lists(spark, d), m)

    @query(f"detection_cost_m{_m}", f"WITH {EL}, b AS (SELECT {_batch(_m)} AS batch, sum(len(dj))::BIGINT AS rows FROM el GROUP BY 1) SELECT {_m} AS m, sum(rows)::BIGINT AS inserts, sum(rows * (batch + 1))::BIGINT AS probes, count(*) AS rounds, max(rows) AS peak_rows FROM b")
    def _(spark, d, m=_m):
        return duplicates.detection_cost(lists(spark, d), m)


@query("dup_batched_each", f"WITH {_rule_sql('(SELECT max(doc_id) - min(doc_id) + 1 FROM el)')} SELECT * FROM rule")
def _(spark, d):
    """A round for every document id: the finest cut."""
    rows = lists(spark, d)
    ends = rows.agg(F.min("doc_id").alias("lo"), F.max("doc_id").alias("hi")).first()
    return duplicates.contained_pairs(rows, (ends["hi"] or 0) - (ends["lo"] or 0) + 1)


@query("dup_contained_clusters", f"WITH {CL} SELECT doc_id, cluster_id FROM cl WHERE cluster_size > 1")
def _(spark, d):
    """Components of the rule's pairs; equal to the bag clusters where the rule makes no false match, as here."""
    return duplicates.contained_clusters(lists(spark, d), 10)


FALSE = f"{_rule_sql(10)}, sg AS (SELECT doc_id, {SIG['bag'].format('dj')} AS sig FROM el), fm AS (SELECT build_doc, probe_doc, batch FROM rule JOIN sg a ON a.doc_id = build_doc JOIN sg c ON c.doc_id = probe_doc WHERE a.sig <> c.sig)"


@query("false_matches", f"WITH {FALSE} SELECT * FROM fm")
def _(spark, d):
    return duplicates.false_matches(lists(spark, d))


@query("false_match_rate", f"WITH {FALSE} SELECT (SELECT count(*) FROM rule) AS accepted, (SELECT count(*) FROM fm) AS false_pairs, coalesce(round((SELECT count(*) FROM fm)::DOUBLE / nullif((SELECT count(*) FROM rule), 0), 6), 0.0) AS rate")
def _(spark, d):
    return measures.false_match_rate(duplicates.contained_pairs(lists(spark, d)), duplicates.false_matches(lists(spark, d)))


NEAR = f"""{EL}, r AS (SELECT doc_id, len(dj) AS n, dj, unnest(range(1, len(dj) + 1)) AS i FROM el), o AS (SELECT doc_id, n, dj[i] AS sh, len(list_filter(dj[1:i], lambda x: x = dj[i])) AS occ FROM r),
pr AS (SELECT a.doc_id AS a, b.doc_id AS b, a.n AS n_a, b.n AS n_b, count(*) AS common FROM o a JOIN o b ON a.sh = b.sh AND a.occ = b.occ AND a.doc_id < b.doc_id GROUP BY ALL)"""
DEN = {"max": "2 * greatest(n_a, n_b)", "min": "2 * least(n_a, n_b)", "jaccard": "2 * (n_a + n_b - common)", "dice": "(n_a + n_b)"}
RECURSIVE_LABELS = "ed AS (SELECT a, b FROM np UNION SELECT b, a FROM np), lb(node, label) AS (SELECT a, a FROM ed UNION SELECT ed.b, lb.label FROM lb JOIN ed ON ed.a = lb.node), cc AS (SELECT node, min(label) AS label FROM lb GROUP BY node)"


def _near_sql(percent: int, measure: str, accounting: str = "components") -> str:
    near = "(SELECT count(*) - count(DISTINCT label) FROM cc)" if accounting == "components" else "(SELECT count(DISTINCT b) FROM np)"
    return f"""WITH RECURSIVE {NEAR}, np AS (SELECT * FROM pr WHERE 200 * common >= {percent} * {DEN[measure]}), {RECURSIVE_LABELS},
dz AS (SELECT count(*) AS c FROM el GROUP BY {SIG['bag'].format('dj')}), t AS (SELECT {percent} AS percent, (SELECT count(*) FROM np) AS pairs, {near}::BIGINT AS near_docs, sum(c - 1)::BIGINT AS duplicates, sum(c)::BIGINT AS docs FROM dz)
SELECT percent, pairs, near_docs, duplicates, near_docs - duplicates AS near_only, docs FROM t"""


for _p in (50, 70, 90):
    for _me in neardup.MEASURES:

        @query(f"near_{_p}_{_me}", _near_sql(_p, _me))
        def _(spark, d, p=_p, me=_me):
            return neardup.near_stats(lists(spark, d), p, me)

    @query(f"near_{_p}_later_doc", _near_sql(_p, "max", "later_doc"))
    def _(spark, d, p=_p):
        return neardup.near_stats(lists(spark, d), p, "max", "later_doc")


def _near_snapshot_sql(percent: int, measure: str, accounting: str = "components") -> str:
    """The same within every snapshot."""
    near = "SELECT snapshot, count(*) - count(DISTINCT label) AS near FROM cc GROUP BY snapshot" if accounting == "components" else "SELECT snapshot, count(DISTINCT b) AS near FROM np GROUP BY snapshot"
    return f"""WITH RECURSIVE {ES}, r AS (SELECT snapshot, doc_id, len(dj) AS n, dj, unnest(range(1, len(dj) + 1)) AS i FROM es), o AS (SELECT snapshot, doc_id, n, dj[i] AS sh, len(list_filter(dj[1:i], lambda x: x = dj[i])) AS occ FROM r),
pr AS (SELECT a.snapshot, a.doc_id AS a, b.doc_id AS b, a.n AS n_a, b.n AS n_b, count(*) AS common FROM o a JOIN o b ON a.snapshot = b.snapshot AND a.sh = b.sh AND a.occ = b.occ AND a.doc_id < b.doc_id GROUP BY ALL),
np AS (SELECT * FROM pr WHERE 200 * common >= {percent} * {DEN[measure]}), ed AS (SELECT snapshot, a, b FROM np UNION SELECT snapshot, b, a FROM np),
lb(snapshot, node, label) AS (SELECT snapshot, a, a FROM ed UNION SELECT ed.snapshot, ed.b, lb.label FROM lb JOIN ed ON ed.snapshot = lb.snapshot AND ed.a = lb.node), cc AS (SELECT snapshot, node, min(label) AS label FROM lb GROUP BY snapshot, node),
dz AS (SELECT snapshot, count(*) AS c FROM es GROUP BY snapshot, {SIG['bag'].format('dj')}), nr AS ({near}), ps AS (SELECT snapshot, count(*) AS pairs FROM np GROUP BY snapshot),
t AS (SELECT snapshot, sum(c - 1)::BIGINT AS duplicates, sum(c)::BIGINT AS docs FROM dz GROUP BY snapshot)
SELECT snapshot, {percent} AS percent, coalesce(pairs, 0) AS pairs, coalesce(near, 0)::BIGINT AS near_docs, duplicates, coalesce(near, 0)::BIGINT - duplicates AS near_only, docs FROM t LEFT JOIN nr USING (snapshot) LEFT JOIN ps USING (snapshot)"""


def _near_by_snapshot(spark: SparkSession, d: str, *args) -> DataFrame:
    out = None
    for t, _ in CRAWLS:
        rows = shingle_lists(eligible(snapshots(docs(spark, d), t)), "disjoint").select("doc_id", "shingles")
        one = neardup.near_stats(rows, *args).where("docs is not null").select(F.lit(t).alias("snapshot"), "*")
        out = one if out is None else out.unionByName(one)
    return out


for _p in (50, 70, 90):
    for _name, _args in (*((_me, (_p, _me)) for _me in neardup.MEASURES), ("later_doc", (_p, "max", "later_doc"))):

        @query(f"near_{_p}_{_name}_by_snapshot", _near_snapshot_sql(*_args))
        def _(spark, d, args=_args):
            return _near_by_snapshot(spark, d, *args)


def _union(parts: list[str], columns: str = "*") -> str:
    return " UNION ALL ".join(f"SELECT {columns} FROM ({p})" for p in parts)


@query("near_table", _union([_near_sql(p, "max") for p in (50, 70, 90)]))
def _(spark, d):
    """The table of all thresholds, from one join."""
    return neardup.near_table(lists(spark, d))


@query("near_table_by_snapshot", _union([_near_snapshot_sql(p, "max") for p in (50, 70, 90)]))
def _(spark, d):
    """The same for every snapshot."""
    out = None
    for t, _ in CRAWLS:
        rows = shingle_lists(eligible(snapshots(docs(spark, d), t)), "disjoint").select("doc_id", "shingles")
        one = neardup.near_table(rows).where("docs is not null").select(F.lit(t).alias("snapshot"), "*")
        out = one if out is None else out.unionByName(one)
    return out


@query("near_unpruned_50", _near_sql(50, "max"))
def _(spark, d):
    return neardup.near_stats(lists(spark, d), 50, "max", prune=False)


REPS = f"reps AS (SELECT min(doc_id) AS doc_id FROM el GROUP BY {SIG['bag'].format('dj')})"


@query("near_pairs_50", f"WITH {NEAR}, {REPS} SELECT a, b, common, n_a, n_b FROM pr WHERE 200 * common >= 50 * {DEN['max']} AND a IN (FROM reps) AND b IN (FROM reps)")
def _(spark, d):
    return neardup.near_pairs(neardup.collapse_exact(lists(spark, d)), 50)


@query("near_only_pairs_70", f"WITH {NEAR}, {REPS} SELECT a, b FROM pr WHERE 200 * common >= 70 * {DEN['max']} AND 2 * common < {DEN['max']} AND a IN (FROM reps) AND b IN (FROM reps)")
def _(spark, d):
    return neardup.near_pairs(neardup.collapse_exact(lists(spark, d)), 70).where("common < greatest(n_a, n_b)").select("a", "b")


@query("near_brute_force_50", f"WITH {NEAR}, {REPS} SELECT a, b, common, n_a, n_b FROM pr WHERE 200 * common >= 50 * {DEN['max']} AND a IN (FROM reps) AND b IN (FROM reps)")
def _(spark, d):
    """The baseline that compares every pair."""
    return baselines.brute_force_pairs(neardup.collapse_exact(lists(spark, d)), 50)


@query("near_components_50", f"WITH RECURSIVE {NEAR}, np AS (SELECT * FROM pr WHERE 200 * common >= 50 * {DEN['max']}), {RECURSIVE_LABELS}, {REPS} SELECT node, label FROM cc WHERE node IN (SELECT a FROM np WHERE a IN (FROM reps) AND b IN (FROM reps) UNION SELECT b FROM np WHERE a IN (FROM reps) AND b IN (FROM reps))")
def _(spark, d):
    return connected(neardup.near_pairs(neardup.collapse_exact(lists(spark, d)), 50))


@query("minhash_pairs")
def _(spark, d):
    return neardup.minhash_pairs(lists(spark, d))


@query("minhash_recall")
def _(spark, d):
    """Recall of the sampled approximation against exact pairs of 70 % (distinct bags), pair by pair."""
    reps = neardup.collapse_exact(lists(spark, d))
    truth = neardup.near_pairs(reps, 70, "jaccard").select("a", "b")
    found = neardup.minhash_pairs(reps, 70).withColumn("hit", F.lit(True))
    return truth.join(found, ["a", "b"], "left").agg(F.count(F.lit(1)).alias("pairs"), F.count("hit").alias("found"))


@query("cluster_size_hist", f"WITH {CL} SELECT cluster_size, count(*) AS clusters FROM sz GROUP BY cluster_size")
def _(spark, d):
    return measures.size_histogram(duplicates.cluster_sizes(lists(spark, d)))


def _small_sql(k: int) -> str:
    return f"""WITH {CL}, t AS (SELECT count(*) FILTER (WHERE cluster_size <= {k}) AS clusters, count(*) AS ac, coalesce(sum(cluster_size) FILTER (WHERE cluster_size <= {k}), 0) AS dc, sum(cluster_size) AS ad, coalesce(sum(cluster_size - 1) FILTER (WHERE cluster_size <= {k}), 0) AS du, sum(cluster_size - 1) AS au FROM sz WHERE cluster_size > 1)
SELECT {k} AS max_size, clusters, round(100.0 * clusters / ac, 4) AS pct_clusters, round(100.0 * dc / ad, 4) AS pct_docs, round(100.0 * du / au, 4) AS pct_dups FROM t"""


for _name, _k in (("small_cluster_share", 10), ("two_doc_clusters", 2)):

    @query(_name, _small_sql(_k))
    def _(spark, d, k=_k):
        return measures.small_cluster_share(duplicates.cluster_sizes(lists(spark, d)), k)


    @query(f"{_name}_by_snapshot", f"""WITH {SNAP_SZ}, t AS (SELECT snapshot, count(*) FILTER (WHERE cluster_size <= {_k}) AS clusters, count(*) AS ac, coalesce(sum(cluster_size) FILTER (WHERE cluster_size <= {_k}), 0) AS dc, sum(cluster_size) AS ad, coalesce(sum(cluster_size - 1) FILTER (WHERE cluster_size <= {_k}), 0) AS du, sum(cluster_size - 1) AS au FROM sz WHERE cluster_size > 1 GROUP BY snapshot)
SELECT snapshot, {_k} AS max_size, clusters, round(100.0 * clusters / ac, 4) AS pct_clusters, round(100.0 * dc / ad, 4) AS pct_docs, round(100.0 * du / au, 4) AS pct_dups FROM t""")
    def _(spark, d, k=_k):
        rows = shingle_lists(eligible(snapshots(docs(spark, d))), "disjoint")
        return measures.small_cluster_share(duplicates.cluster_sizes(rows, keep=("snapshot",)), k, "snapshot")


for _k in (2, 10, 20):

    @query(f"large_clusters_{_k}", f"WITH {CL}, t AS (SELECT count(*) FILTER (WHERE cluster_size > {_k}) AS clusters, coalesce(sum(cluster_size - 1) FILTER (WHERE cluster_size > {_k}), 0)::BIGINT AS duplicates, sum(cluster_size) AS docs FROM sz) SELECT {_k} AS min_size, clusters, duplicates, round(100.0 * duplicates / docs, 4) AS pct_of_docs FROM t")
    def _(spark, d, k=_k):
        return measures.large_clusters(duplicates.cluster_sizes(lists(spark, d)), k)


@query("largest_clusters", f"WITH {CL} SELECT cluster_id, cluster_size FROM sz ORDER BY cluster_size DESC, cluster_id LIMIT 10")
def _(spark, d):
    return duplicates.cluster_sizes(lists(spark, d)).orderBy(F.desc("cluster_size"), "cluster_id").limit(10).select("cluster_id", "cluster_size")


@query("running_dup_share", f"WITH {CL}, h AS (SELECT cluster_size, sum(cluster_size - 1)::BIGINT AS dups FROM sz WHERE cluster_size > 1 GROUP BY cluster_size) SELECT cluster_size, dups, round(100.0 * sum(dups) OVER (ORDER BY cluster_size) / sum(dups) OVER (), 4) AS pct_upto FROM h")
def _(spark, d):
    return measures.running_share(duplicates.cluster_sizes(lists(spark, d)))


@query("literature_rates", f"WITH {EL}, sz AS (SELECT source, count(*) AS cluster_size FROM el GROUP BY source, {SIG['bag'].format('dj')}) SELECT source AS study, round(100.0 * sum(cluster_size - 1) / sum(cluster_size), 4) AS pct FROM sz GROUP BY source")
def _(spark, d):
    """Duplicate rates of separate collections, as studies report them: here each source of the documents is one."""
    sizes = duplicates.cluster_sizes(shingle_lists(fit(spark, d), "disjoint"), keep=("source",))
    return measures.duplicate_rates(sizes, "source").select(F.col("source").alias("study"), "pct")


@query("literature_delta", f"WITH {CL}, t AS (SELECT round(100.0 * sum(cluster_size - 1) / sum(cluster_size), 4) AS dup_pct FROM sz) SELECT study, pct, dup_pct, round(dup_pct - pct, 4) AS excess FROM t, (VALUES ('earlier study, first', 27.0::DOUBLE), ('earlier study, second', 22.0), ('crawl of 1999 by links alone', 24.9)) v(study, pct)")
def _(spark, d):
    return baselines.literature_delta(measures.duplicate_stats(duplicates.cluster_sizes(lists(spark, d))), spark)


@query("labels_by_cluster", f"WITH {CL} SELECT cluster_size > 1 AS is_clustered, count(*) AS docs, sum(quality)::BIGINT AS good, sum(toxic)::BIGINT AS toxic FROM cl JOIN labels USING (doc_id) GROUP BY 1")
def _(spark, d):
    flagged = duplicates.classify(duplicates.exact_clusters(lists(spark, d)))
    return flagged.join(spark.read.parquet(f"{d}/labels.parquet"), "doc_id").groupBy("is_clustered").agg(F.count(F.lit(1)).alias("docs"), F.sum("quality").cast("long").alias("good"), F.sum("toxic").cast("long").alias("toxic"))


@query("benchmark_in_docs", f"WITH {DOC}, b AS (SELECT item_id, unnest({sents('text')}) AS sen FROM benchmark), x AS (SELECT DISTINCT doc_id, unnest(s) AS sen FROM doc) SELECT doc_id, item_id, count(*) AS shared FROM x JOIN b USING (sen) WHERE length(sen) >= 40 GROUP BY ALL")
def _(spark, d):
    """Benchmark items whose sentences of 40 or more characters occur in documents: the shingle join on other tables."""
    long = lambda df, key: df.select(key, F.explode(sentences("text")).alias("sen")).where(F.length("sen") >= 40)
    item = long(spark.read.parquet(f"{d}/benchmark.parquet"), "item_id")
    return long(docs(spark, d), "doc_id").distinct().join(item, "sen").groupBy("doc_id", "item_id").agg(F.count(F.lit(1)).alias("shared"))


@query("repeated_turns", f"WITH c AS (SELECT conv_id * 1000 + turn AS id, {sents('text')} AS s FROM conversations WHERE role = 'assistant'), r AS (SELECT DISTINCT id, unnest({OV}) AS sh FROM c) SELECT a.id AS a, b.id AS b, count(*) AS shared FROM r a JOIN r b ON a.sh = b.sh AND a.id < b.id GROUP BY ALL")
def _(spark, d):
    turns = read_table(spark, d, "conversations").where("role = 'assistant'").select((F.col("conv_id") * 1000 + F.col("turn")).alias("doc_id"), F.explode(F.array_distinct(shingle_array(sentences("text")))).alias("shingle"))
    b = turns.select(F.col("doc_id").alias("b"), "shingle")
    return turns.withColumnRenamed("doc_id", "a").join(b, "shingle").where("a < b").groupBy("a", "b").agg(F.count(F.lit(1)).alias("shared"))


@query("similar_within", f"WITH {EL}, r AS (SELECT doc_id, unnest(ov) AS sh FROM el), o AS (SELECT DISTINCT doc_id, sh FROM r) SELECT r.doc_id AS new_id, o.doc_id AS old_id, count(*) AS shared, count(DISTINCT r.sh) AS shared_distinct FROM r JOIN o ON r.sh = o.sh AND r.doc_id <> o.doc_id GROUP BY ALL HAVING count(*) > 10")
def _(spark, d):
    rows = shingles(fit(spark, d), "overlap", key="md5")
    return similar_docs(rows, rows).where("new_id <> old_id and shared > 10").select("new_id", "old_id", "shared", "shared_distinct")


