"""Query logs, answers, log-driven reuse."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators import baselines, logreuse, measures, querylog, ranking
from ..operators.evolution import similar_docs
from ..operators.shingles import eligible, shingles
from ..sources.standins import NEW_ID, crawls, order_crawls, queries, query_log, snapshots
from . import query
from .fragments import DATES, DJ, ES, LOG, ORDER_DATES, OV, QUERIES, SIG, answers, kept
from .static import docs

MINIMA = ", ".join(f"({m})" for m in logreuse.MINIMA)


@query("query_freq", f"WITH {LOG} SELECT log_id, query_id, count(*) AS freq FROM log GROUP BY ALL")
def _(spark, d):
    return querylog.query_freq(query_log(spark, d), "log_id")


@query("top_queries", f"WITH {LOG}, {kept('log_id', 60)} SELECT log_id, query_id, freq, pos::INTEGER AS pos FROM kept")
def _(spark, d):
    return querylog.top_queries(querylog.query_freq(query_log(spark, d), "log_id"), "log_id")


def _stats_sql(key: str, take: int) -> str:
    return f"""WITH {LOG}, {kept(key, take)}, w AS (SELECT {key}, sum(freq)::BIGINT AS all_requests FROM freq_kept GROUP BY {key}),
c AS (SELECT {key}, max(freq) AS most, min(freq) AS least, sum(freq)::BIGINT AS kept_requests, count(*) AS kept_queries FROM kept GROUP BY {key}) SELECT c.*, all_requests, round(kept_requests::DOUBLE / all_requests, 6) AS covered FROM c JOIN w USING ({key})"""


for _name, _key, _take in (("log_stats", "log_id", querylog.TAKE), ("slice_stats", "slice_id", querylog.TAKE_SHORT)):

    @query(_name, _stats_sql(_key, _take))
    def _(spark, d, key=_key, take=_take):
        log = query_log(spark, d)
        freq = querylog.query_freq(querylog.slice_log(log) if key == "slice_id" else log, key)
        return querylog.log_stats(freq, querylog.top_queries(freq, key, take=take), key)


for _name, _a, _b in (("log_overlap", 0, 1), ("log_overlap_12", 1, 2), ("log_overlap_02", 0, 2)):

    @query(_name, f"WITH {LOG}, {kept('log_id', 60)}, t AS (SELECT (SELECT count(*) FROM (SELECT query_id FROM kept WHERE log_id = {_a} INTERSECT SELECT query_id FROM kept WHERE log_id = {_b})) AS shared, (SELECT count(*) FROM (SELECT query_id FROM kept WHERE log_id = {_a} UNION SELECT query_id FROM kept WHERE log_id = {_b})) AS either) SELECT shared, either, round(shared::DOUBLE / either, 6) AS jaccard FROM t")
    def _(spark, d, a=_a, b=_b):
        freq = querylog.query_freq(query_log(spark, d), "log_id")
        return querylog.log_overlap(querylog.top_queries(freq, "log_id"), a, b)


@query("log_periods", f"WITH {ORDER_DATES}, n AS (SELECT snapshot, crawl_date, lead(crawl_date) OVER (ORDER BY snapshot) AS nx FROM order_dates) SELECT snapshot, (crawl_date + INTERVAL 1 MONTH)::DATE AS first_day, (nx - INTERVAL 1 MONTH)::DATE AS last_day FROM n WHERE nx IS NOT NULL")
def _(spark, d):
    from pyspark.sql import Window

    dated = order_crawls(spark, d).withColumn("nx", F.lead("crawl_date").over(Window.orderBy("snapshot"))).where("nx is not null")
    first, last = querylog.log_period(F.col("crawl_date"), F.col("nx"))
    return dated.select("snapshot", first.alias("first_day"), last.alias("last_day"))


@query("asof_crawl", f"WITH {DATES}, e AS (SELECT event_id, (DATE '2002-06-01' + (event_id % 1000)::INTEGER) AS day FROM events) SELECT event_id, max(snapshot)::INTEGER AS snapshot FROM e LEFT JOIN dates ON crawl_date <= day GROUP BY event_id")
def _(spark, d):
    """The crawl in service on each (mapped) request day: an as-of join against a four-row dimension."""
    e = spark.read.parquet(f"{d}/events.parquet").select("event_id", F.date_add(F.lit("2002-06-01").cast("date"), F.pmod("event_id", F.lit(1000)).cast("int")).alias("day"))
    dates = F.broadcast(crawls(spark))
    return e.join(dates, F.col("crawl_date") <= F.col("day"), "left").groupBy("event_id").agg(F.max("snapshot").alias("snapshot"))


def _old(spark, d, at: int = 1):
    return eligible(snapshots(docs(spark, d), at))


def olds(at: int) -> str:
    return f"{ES}, olds AS (SELECT * FROM es WHERE snapshot = {at}), {QUERIES}"


for _scorer in ("bm25", "tfidf", "overlap"):

    @query(f"answers_{_scorer}", f"WITH {olds(1)}, {answers('olds', _scorer)} SELECT query_id, doc_id, rank, score FROM ans")
    def _(spark, d, scorer=_scorer):
        return ranking.rank_answers(queries(spark, d), _old(spark, d), scorer=scorer)


@query("total_answer_set", f"WITH {olds(1)}, {answers('olds')} SELECT DISTINCT doc_id FROM ans")
def _(spark, d):
    return ranking.total_answer_set(ranking.rank_answers(queries(spark, d), _old(spark, d)))


def study_sql(old: int = 1, new: int = 2, key: str = "log_id", true: str = "log_id = 1", take: int = 60, source: str = "log") -> str:
    """cand: the candidates of every group of logs with planted mosaics; ncl, ocl: new and old duplicate clusters."""
    keys = key
    return f"""{olds(old)}, {answers('olds')}, {LOG}, verl AS (SELECT *, (user_id % 2)::INTEGER AS version FROM log), {kept(keys, take, source='verl')},
mz AS (SELECT (q.query_id + {NEW_ID})::BIGINT AS doc_id, 'http://new.example/d/' || (q.query_id + {NEW_ID}) AS url,
  array_to_string(list_concat(a.s[1 : (len(a.s) + 1) // 2], b.s[len(b.s) - (len(b.s) + 1) // 2 + 1 : len(b.s)]), ' ') AS text
  FROM (SELECT DISTINCT query_id FROM kept WHERE {true}) q JOIN ans x ON x.query_id = q.query_id AND x.rank = 1 JOIN olds a ON a.doc_id = x.doc_id JOIN ans y ON y.query_id = q.query_id AND y.rank = 2 JOIN olds b ON b.doc_id = y.doc_id WHERE a.s <> b.s),
nd0 AS (SELECT doc_id, url, text FROM es WHERE snapshot = {new} UNION ALL SELECT doc_id, url, text FROM mz),
nd1 AS (SELECT *, length(text) AS n_chars, list_filter(list_transform(regexp_extract_all(trim(regexp_replace(text, '[ \\t\\r\\n\\f]+', ' ', 'g')), '[^.]{{0,149}}\\.|[^.]{{1,150}}'), lambda x: trim(x)), lambda x: x <> '' AND x <> '.') AS s FROM nd0),
nd AS (SELECT *, {OV} AS ov, {DJ} AS dj FROM nd1 WHERE n_chars > 450 AND len(s) - 2 >= 3),
tset AS (SELECT DISTINCT doc_id FROM ans), osh AS (SELECT DISTINCT doc_id, unnest(ov) AS sh FROM olds WHERE doc_id IN (FROM tset)), nsh AS (SELECT doc_id, unnest(ov) AS sh FROM nd),
pr AS (SELECT n.doc_id AS new_id, o.doc_id AS old_id, count(*) AS shared, list_sort(list(DISTINCT md5(n.sh))) AS pieces FROM nsh n JOIN osh o USING (sh) GROUP BY ALL),
cand AS (SELECT {keys}, k.query_id, new_id, old_id, shared, pieces FROM pr JOIN ans ON ans.doc_id = old_id JOIN kept k ON k.query_id = ans.query_id),
ncl AS (SELECT doc_id, min(doc_id) OVER (PARTITION BY {SIG['bag'].format('dj')}) AS cluster_id FROM nd), ocl AS (SELECT doc_id, min(doc_id) OVER (PARTITION BY {SIG['bag'].format('dj')}) AS cluster_id FROM olds)"""


def filters_sql(old: int, keys: str = "log_id", conditions: tuple[int, ...] = (1, 2, 3, 4, 5, 6), minima: str = MINIMA, scope: str = "per_old", old_rule: str = "canonical_member", exclusive: bool = True) -> str:
    """out: triples after the conditions, per minimum."""
    except_ = lambda x, y: f"len(list_filter({x}.pieces, lambda p: NOT list_contains({y}.pieces, p)))"
    c3 = (f"AND {except_('a', 'b')} >= 2 AND {except_('b', 'a')} >= 2" if exclusive else "AND len(a.pieces) >= 2 AND len(b.pieces) >= 2") if 3 in conditions else ""
    c4 = f"AND (a.new_id >= {NEW_ID} OR a.new_id NOT IN (SELECT doc_id FROM life WHERE {old} BETWEEN born AND dies))" if 4 in conditions else ""
    ks = [k.strip() for k in keys.split(",")]
    on = " AND ".join(f"a.{k} = b.{k}" for k in ks)
    pick = ", ".join(f"a.{k}" for k in ks)
    c5 = f"SELECT {keys}, m, query_id, new_id, old_a, old_b FROM (SELECT t1.*, min(new_id) OVER (PARTITION BY {keys}, m, coalesce(cluster_id, new_id)) AS lid FROM t1 LEFT JOIN ncl ON ncl.doc_id = new_id) WHERE new_id = lid" if 5 in conditions else "SELECT * FROM t1"
    order = "ROW(new_id, query_id, old_a, old_b, old_id)"
    us = ", ".join(f"used.{k}" for k in ks)
    same = " AND ".join(f"used.{k} IS NOT DISTINCT FROM canon.{k}" for k in ks)
    back = " AND ".join(f"bad.{k} = t2.{k}" for k in ks)
    c6 = f""", used AS (SELECT t2.*, unnest([old_a, old_b]) AS old_id FROM t2), um AS (SELECT used.*, cluster_id FROM used JOIN ocl ON ocl.doc_id = old_id),
canon AS (SELECT {keys}, m, cluster_id, arg_min(old_id, {order}) AS canonical FROM um GROUP BY ALL),
bad AS (SELECT DISTINCT {us.replace('used', 'um')}, um.m, um.query_id, um.new_id, um.old_a, um.old_b FROM um JOIN canon ON {same.replace('used', 'um')} AND um.m = canon.m AND um.cluster_id = canon.cluster_id WHERE old_id <> canonical),
out AS (SELECT * FROM t2 WHERE NOT EXISTS (SELECT 1 FROM bad WHERE {back} AND bad.m = t2.m AND bad.query_id = t2.query_id AND bad.new_id = t2.new_id AND bad.old_a = t2.old_a AND bad.old_b = t2.old_b))""" if 6 in conditions else ", out AS (SELECT * FROM t2)"
    if old_rule == "cluster_pair":
        c6 = f", out AS (SELECT {keys}, m, query_id, new_id, old_a, old_b FROM (SELECT t2.*, min(new_id) OVER (PARTITION BY {keys}, m, least(x.cluster_id, y.cluster_id), greatest(x.cluster_id, y.cluster_id)) AS lid FROM t2 JOIN ocl x ON x.doc_id = old_a JOIN ocl y ON y.doc_id = old_b) WHERE new_id = lid)"
    count = "least(a.shared, b.shared)" if scope == "per_old" else "len(list_distinct(list_concat(a.pieces, b.pieces)))"
    return f"""t1 AS (SELECT {pick}, mm.m::INTEGER AS m, a.query_id, a.new_id, a.old_id AS old_a, b.old_id AS old_b FROM cand a JOIN cand b ON {on} AND a.query_id = b.query_id AND a.new_id = b.new_id AND a.old_id < b.old_id, (VALUES {minima}) mm(m)
  WHERE {count} >= mm.m {c3} {c4}), t2 AS ({c5}){c6}"""


@query("mosaics", f"WITH {study_sql()} SELECT doc_id, url, md5(text) AS text_md5 FROM mz")
def _(spark, d):
    return logreuse.Study(spark, d).planted.select("doc_id", "url", F.md5(F.col("text").cast("binary")).alias("text_md5"))


@query("reuse_candidates", f"WITH {study_sql()} SELECT log_id, query_id, new_id, old_id, shared, len(pieces)::BIGINT AS shared_distinct FROM cand")
def _(spark, d):
    return logreuse.Study(spark, d).candidates.select("log_id", "query_id", "new_id", "old_id", "shared", F.size("pieces").cast("long").alias("shared_distinct"))


STEPS = {"c1": (1, 2), "c3": (1, 2, 3), "c4": (1, 2, 3, 4), "c5": (1, 2, 3, 4, 5), "c6": (1, 2, 3, 4, 5, 6)}
for _name, _conditions in STEPS.items():

    @query(f"reuse_{_name}", f"WITH {study_sql()}, {filters_sql(1, conditions=_conditions, minima='(5)')} SELECT * FROM out")
    def _(spark, d, conditions=_conditions):
        return logreuse.Study(spark, d).triples(conditions, minima=(5,))


@query("reuse_c2", f"WITH {study_sql()}, {filters_sql(1, conditions=(2,), minima='(1)')} SELECT * FROM out")
def _(spark, d):
    return logreuse.Study(spark, d).triples((2,))


for _drop in (3, 4, 5, 6):
    _rest = tuple(c for c in range(1, 7) if c != _drop)

    @query(f"reuse_without_c{_drop}", f"WITH {study_sql()}, {filters_sql(1, conditions=_rest, minima='(5)')} SELECT log_id, count(DISTINCT new_id) AS returned, count(*) AS triples FROM out GROUP BY log_id")
    def _(spark, d, rest=_rest):
        """Ablation of one condition."""
        return logreuse.Study(spark, d).triples(rest, minima=(5,)).groupBy("log_id").agg(F.countDistinct("new_id").alias("returned"), F.count(F.lit(1)).alias("triples"))


for _name, _variant in (("reuse_union_scope", {"scope": "union"}), ("reuse_cluster_pair", {"old_rule": "cluster_pair"}), ("reuse_shared_pieces", {"exclusive": False})):

    @query(_name, f"WITH {study_sql()}, {filters_sql(1, minima='(5)', **_variant)} SELECT * FROM out")
    def _(spark, d, variant=_variant):
        return logreuse.Study(spark, d).triples(minima=(5,), **variant)


def _curve(keys: str) -> str:
    return f"SELECT {keys}, m, count(DISTINCT new_id) AS returned, count(*) AS triples FROM out GROUP BY ALL"


@query("reuse_curve_logs", f"WITH {study_sql()}, {filters_sql(1)} {_curve('log_id')}")
def _(spark, d):
    return logreuse.returned_curve(logreuse.Study(spark, d).triples(), "log_id")


@query("log_advantage", f"WITH {study_sql()}, {filters_sql(1)}, cv AS ({_curve('log_id')}), t AS (SELECT m, coalesce(max(returned) FILTER (WHERE log_id = 1), 0) AS true_log, coalesce(max(returned) FILTER (WHERE log_id <> 1), 0) AS best_other FROM cv GROUP BY m) SELECT *, round(true_log::DOUBLE / nullif(best_other, 0), 4) AS advantage FROM t")
def _(spark, d):
    return measures.log_advantage(logreuse.returned_curve(logreuse.Study(spark, d).triples(), "log_id"), 1)


@query("reuse_planted_truth", f"WITH {study_sql()}, {filters_sql(1, minima='(5)')}, f AS (SELECT DISTINCT new_id FROM out WHERE log_id = 1), t AS (SELECT doc_id FROM mz), x AS (SELECT (SELECT count(*) FROM f) AS found, (SELECT count(*) FROM t) AS truth, (SELECT count(*) FROM f JOIN t ON new_id = doc_id) AS hits) SELECT *, round(hits::DOUBLE / nullif(found, 0), 6) AS precision, round(hits::DOUBLE / nullif(truth, 0), 6) AS recall FROM x")
def _(spark, d):
    s = logreuse.Study(spark, d)
    return measures.precision_recall(s.triples(minima=(5,)).where("log_id = 1"), s.planted.select(F.col("doc_id").alias("new_id")), ["new_id"])


for _old_, _new_ in ((0, 1), (2, 3)):

    @query(f"reuse_curve_slices_{_old_}{_new_}", f"WITH {study_sql(_old_, _new_, 'slice_id', 'slice_id >= 3', 20)}, {filters_sql(_old_, 'slice_id')} {_curve('slice_id')}")
    def _(spark, d, old=_old_, new=_new_):
        """Five slices of the log; the surviving mosaics come from the two recent ones."""
        s = _RecentSlices(spark, d, old, new)
        return logreuse.returned_curve(s.triples(), "slice_id")


class _RecentSlices(logreuse.Study):
    def __init__(self, spark, d, old, new):
        super().__init__(spark, d, old, new, "slice_id", 4, querylog.TAKE_SHORT)
        self.replant(spark, d, old, new, self.kept.where("slice_id >= 3"))


for _name, _old_, _new_, _version in (("reuse_cross", 0, 1, 0), ("reuse_cross_23", 2, 3, 1)):

    @query(_name, f"WITH {study_sql(_old_, _new_, 'version, slice_id', f'version = {_version} AND slice_id >= 3', 20)}, {filters_sql(_old_, 'version, slice_id')} SELECT * FROM ({_curve('version, slice_id')}) WHERE slice_id >= 3")
    def _(spark, d, old=_old_, new=_new_, version=_version):
        """Recent slices of both versions of the log on one pair; the mosaics are planted by the pair's own version."""
        s = logreuse.Study(spark, d, old, new, "slice_id", 4, querylog.TAKE_SHORT, version=version)
        s.replant(spark, d, old, new, s.kept.where(f"version = {version} and slice_id >= 3"))
        return logreuse.returned_curve(s.triples(), "version", "slice_id").where("slice_id >= 3")


def _session_sql() -> str:
    """The study with sessions in place of queries: their requests of kept queries, cut where 30 minutes pass without one."""
    base = study_sql()
    start, end = base.index("cand AS ("), base.index("ncl AS (")
    visits = """vg AS (SELECT *, CASE WHEN ts - lag(ts) OVER w < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM log WHERE query_id IN (SELECT query_id FROM kept) WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
vs AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS sid FROM vg),
vi AS (SELECT user_id || ':' || floor(epoch(min(ts)))::BIGINT AS query_id, list(DISTINCT query_id) AS qs FROM vs GROUP BY user_id, sid HAVING count(DISTINCT query_id) > 1),
asked AS (SELECT DISTINCT v.query_id, doc_id FROM (SELECT query_id, unnest(qs) AS q FROM vi) v JOIN ans ON ans.query_id = q),
cand AS (SELECT 0 AS one, a.query_id, new_id, old_id, shared, pieces FROM pr JOIN asked a ON a.doc_id = old_id),
"""
    return f"WITH {base[:start]}{visits}{base[end:]}, {filters_sql(1, 'one', minima='(5)')} SELECT m, query_id AS session_id, new_id, old_a, old_b FROM out"


@query("reuse_session", _session_sql())
def _(spark, d):
    """Old documents returned by different queries of one session count as co-returned."""
    s = logreuse.Study(spark, d, unit="session_id")
    return s.triples(minima=(5,)).select("m", F.col("query_id").alias("session_id"), "new_id", "old_a", "old_b")


@query("reuse_single_source", f"WITH {study_sql()} SELECT log_id, count(DISTINCT new_id) AS new_docs, count(*) AS pairs FROM cand WHERE shared >= 5 GROUP BY log_id")
def _(spark, d):
    """The blind spot: documents with content of only one answer."""
    return logreuse.Study(spark, d).candidates.where("shared >= 5").groupBy("log_id").agg(F.countDistinct("new_id").alias("new_docs"), F.count(F.lit(1)).alias("pairs"))


@query("reuse_random_old", f"WITH {olds(1)}, {answers('olds')}, o AS (SELECT doc_id, ov FROM es WHERE snapshot = 1 ORDER BY ('0x' || substr(md5('7:' || doc_id), 1, 8))::BIGINT, doc_id LIMIT (SELECT count(DISTINCT doc_id) FROM ans)), os AS (SELECT DISTINCT doc_id, unnest(ov) AS sh FROM o), ns AS (SELECT doc_id, unnest(ov) AS sh FROM es WHERE snapshot = 2) SELECT n.doc_id AS new_id, o.doc_id AS old_id, count(*) AS shared, count(DISTINCT sh) AS shared_distinct FROM ns n JOIN os o USING (sh) WHERE n.doc_id <> o.doc_id GROUP BY ALL")
def _(spark, d):
    """Control: random old documents in place of answers, as many as the total answer set has."""
    old = _old(spark, d)
    picked = baselines.random_old(old, ranking.total_answer_set(ranking.rank_answers(queries(spark, d), old)).count())
    return similar_docs(shingles(picked), shingles(_old(spark, d, 2))).where("new_id <> old_id")


@query("reuse_sampled_shingles", f"WITH {ES}, os AS (SELECT DISTINCT doc_id, unnest(ov) AS sh FROM es WHERE snapshot = 1), ns AS (SELECT doc_id, unnest(ov) AS sh FROM es WHERE snapshot = 2) SELECT n.doc_id AS new_id, o.doc_id AS old_id, count(*) AS shared, count(DISTINCT sh) AS shared_distinct FROM ns n JOIN os o USING (sh) WHERE substr(md5(sh), 1, 1) IN ('0', '1', '2', '3') GROUP BY ALL")
def _(spark, d):
    """Baseline: pairs found by sampled shingles."""
    return baselines.sampled_pairs(shingles(_old(spark, d)), shingles(_old(spark, d, 2)))


