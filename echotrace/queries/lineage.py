"""Lineage across snapshots."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import evolution, measures
from ..operators.shingles import eligible
from ..sources.standins import crawls, order_crawls, snapshots
from . import query
from .fragments import DATES, ES, LIFE, ORDER_DATES, SIG, SNAP
from .static import docs

ALL = [(a, b) for a in range(4) for b in range(a + 1, 4)]
#: Urls of each snapshot, of all its documents.
URLS = "urls AS (SELECT t::INTEGER AS snapshot, url FROM life, range(4) r(t) WHERE t BETWEEN born AND dies)"
#: Copies of each planted document in the older and in the newer snapshot, and their first id.
COPIES, COPY_ID = 30, 2_000_000


def _values(pairs: list[tuple[int, int]]) -> str:
    return "hz AS (SELECT * FROM (VALUES " + ", ".join(f"({a}, {b})" for a, b in pairs) + ") v(old_snapshot, new_snapshot))"


def pairs_sql(pairs: list[tuple[int, int]], fraction: float | None = None, strict: str = ">", es: str = f"{ES}, {URLS}") -> str:
    cut = f"AND ('0x' || substr(md5('0:' || doc_id), 1, 8))::BIGINT < {int(fraction * 2**32)}" if fraction else ""
    return f"""{es}, {_values(pairs)}, rw AS (SELECT snapshot, doc_id, unnest(ov) AS sh FROM es),
od AS (SELECT DISTINCT snapshot, doc_id, sh FROM rw WHERE true {cut}),
pp AS (SELECT old_snapshot, new_snapshot, o.doc_id AS old_id, n.doc_id AS new_id, count(*) AS shared FROM hz JOIN od o ON o.snapshot = old_snapshot JOIN rw n ON n.snapshot = new_snapshot AND n.sh = o.sh GROUP BY ALL HAVING count(*) {strict} 10),
du AS (SELECT DISTINCT snapshot, doc_id, url FROM es),
pq AS (SELECT pp.*, a.url = b.url AS own, EXISTS (SELECT 1 FROM urls u WHERE u.snapshot = new_snapshot AND u.url = a.url) AS survives FROM pp JOIN du a ON a.snapshot = old_snapshot AND a.doc_id = old_id JOIN du b ON b.snapshot = new_snapshot AND b.doc_id = new_id)"""


def roles_sql(pairs: list[tuple[int, int]], mode: str = "figure", dedup: bool = True, scan: str = "own DESC, ", fraction: float | None = None, es: str = f"{ES}, {URLS}") -> str:
    group = "coalesce(cluster, new_id)" if dedup else "new_id"
    tested = {"figure": "NOT (nth = 1 AND survives)", "definition": "NOT own", "exclusive": "NOT survives"}[mode]
    return f"""{pairs_sql(pairs, fraction, es=es)}, nc AS (SELECT snapshot, doc_id, min(doc_id) OVER (PARTITION BY snapshot, {SIG['bag'].format('dj')}) AS cluster FROM es),
rk AS (SELECT pq.*, {group} AS grp, row_number() OVER (PARTITION BY old_snapshot, new_snapshot, old_id ORDER BY {scan}new_id) AS nth FROM pq LEFT JOIN nc ON nc.snapshot = new_snapshot AND nc.doc_id = new_id),
ts AS (SELECT *, nth = 1 AND survives AS is_equivalent, {tested} AS tested FROM rk),
ro AS (SELECT old_snapshot, new_snapshot, old_id, new_id, shared, is_equivalent, tested AND row_number() OVER (PARTITION BY old_snapshot, new_snapshot, tested, grp ORDER BY new_id, old_id) = 1 AS is_child FROM ts)"""


COUNTS = "SELECT old_snapshot, new_snapshot, count(DISTINCT CASE WHEN is_child THEN old_id END) AS parents, count(*) FILTER (WHERE is_child) AS children, count(DISTINCT CASE WHEN is_equivalent THEN old_id END) AS equivalents FROM ro GROUP BY ALL"


def snaps(spark: SparkSession, d: str) -> DataFrame:
    return snapshots(docs(spark, d))


def roles(spark: SparkSession, d: str, pairs=ALL, mode: str = "figure", **options) -> DataFrame:
    s = snaps(spark, d)
    fraction = options.pop("fraction", None)
    return evolution.classify_pairs(evolution.lineage_pairs(s, pairs, fraction), evolution.new_clusters(s), mode, **options)


@query("lineage_pairs", f"WITH {pairs_sql([(0, 1)])} SELECT * FROM pq")
def _(spark, d):
    return evolution.lineage_pairs(snaps(spark, d), [(0, 1)])


@query("lineage_pairs_at_least_10", f"WITH {pairs_sql([(0, 1)], strict='>=')} SELECT * FROM pq")
def _(spark, d):
    return evolution.lineage_pairs(snaps(spark, d), [(0, 1)], strict=False)


for _mode in ("figure", "definition", "exclusive"):

    @query(f"lineage_{_mode}", f"WITH {roles_sql(ALL, _mode)} {COUNTS}")
    def _(spark, d, mode=_mode):
        return evolution.lineage_counts(roles(spark, d, mode=mode))


@query("lineage_scan_by_id", f"WITH {roles_sql(ALL, 'figure', scan='')} {COUNTS}")
def _(spark, d):
    return evolution.lineage_counts(roles(spark, d, scan="id"))


@query("lineage_without_dedup", f"WITH {roles_sql(ALL, 'figure', dedup=False)} {COUNTS}")
def _(spark, d):
    """Ablation: copies in the new snapshot count as children of their own."""
    return evolution.lineage_counts(roles(spark, d, dedup_new=False))


FROM_0, FROM_1 = [(0, 1), (0, 2), (0, 3)], [(1, 2), (1, 3)]
for _name, _pairs, _share in (("lineage_from_0", FROM_0, 0.2), ("lineage_from_1", FROM_1, 0.06)):

    @query(_name, f"WITH {roles_sql(_pairs)} {COUNTS}")
    def _(spark, d, pairs=_pairs):
        return evolution.lineage_counts(roles(spark, d, pairs))

    @query(f"{_name}_sampled", f"WITH {roles_sql(_pairs, fraction=_share)} {COUNTS}")
    def _(spark, d, pairs=_pairs, share=_share):
        return evolution.lineage_counts(roles(spark, d, pairs, fraction=share))


@query("lineage_relationships", f"WITH {roles_sql(FROM_0)} SELECT old_snapshot, new_snapshot, old_id AS parent, new_id AS child, new_snapshot - old_snapshot AS generation, shared FROM ro WHERE is_child")
def _(spark, d):
    return evolution.relationships(roles(spark, d, FROM_0))


@query("lineage_chained", f"""WITH {roles_sql([(0, 1), (1, 2), (2, 3)])}, e AS (SELECT * FROM ro WHERE is_child), g1 AS (SELECT old_id AS ancestor, new_id AS descendant FROM e WHERE old_snapshot = 0),
g2 AS (SELECT DISTINCT ancestor, new_id AS descendant FROM g1 JOIN e ON old_snapshot = 1 AND old_id = descendant), g3 AS (SELECT DISTINCT ancestor, new_id AS descendant FROM g2 JOIN e ON old_snapshot = 2 AND old_id = descendant)
SELECT *, 1 AS generation FROM g1 UNION ALL SELECT *, 2 FROM g2 UNION ALL SELECT *, 3 FROM g3""")
def _(spark, d):
    return evolution.chained(roles(spark, d, [(0, 1), (1, 2), (2, 3)]), 0)


RATIOS = f"ct AS ({COUNTS}) SELECT old_snapshot, new_snapshot, round(children::DOUBLE / nullif(parents, 0), 4) AS children_per_parent, round(100 * (children::DOUBLE / nullif(lag(children) OVER w, 0) - 1), 4) AS children_change, round(100 * (equivalents::DOUBLE / nullif(lag(equivalents) OVER w, 0) - 1), 4) AS equivalents_change FROM ct WINDOW w AS (PARTITION BY old_snapshot ORDER BY new_snapshot)"


@query("lineage_ratios", f"WITH {roles_sql(FROM_0 + FROM_1)}, {RATIOS}")
def _(spark, d):
    return measures.lineage_ratios(evolution.lineage_counts(roles(spark, d, FROM_0 + FROM_1)))


@query("lineage_ratios_published", f"WITH {roles_sql(FROM_0 + FROM_1, 'definition')}, {RATIOS}")
def _(spark, d):
    """The published ratios, for roles by the definition (lineage_ratios takes those of the figure)."""
    return measures.lineage_ratios(evolution.lineage_counts(roles(spark, d, FROM_0 + FROM_1, "definition")))


@query("copied_again", f"""WITH {roles_sql([(0, 1), (0, 2)])}, f AS (SELECT DISTINCT old_id FROM ro WHERE is_child AND new_snapshot = 1), s AS (SELECT DISTINCT old_id FROM ro WHERE is_child AND new_snapshot = 2),
t AS (SELECT count(*) AS docs, count(f.old_id) AS copied, count(s.old_id) AS copied_later, count(*) FILTER (WHERE f.old_id IS NOT NULL AND s.old_id IS NOT NULL) AS copied_again FROM es LEFT JOIN f ON f.old_id = doc_id LEFT JOIN s ON s.old_id = doc_id WHERE snapshot = 0)
SELECT *, round(copied_later::DOUBLE / docs, 6) AS rate_all, round(copied_again::DOUBLE / nullif(copied, 0), 6) AS rate_copied FROM t""")
def _(spark, d):
    s = snaps(spark, d)
    return evolution.copied_again(s, roles(spark, d, [(0, 1), (0, 2)]))


@query("equivalents", f"WITH {LIFE} SELECT doc_id, url FROM life WHERE 0 BETWEEN born AND dies AND 1 BETWEEN born AND dies")
def _(spark, d):
    return evolution.equivalents(snaps(spark, d), 0, 1)


@query("orphans", f"WITH {pairs_sql([(0, 1)])} SELECT doc_id FROM es WHERE snapshot = 1 AND doc_id NOT IN (SELECT new_id FROM pq)")
def _(spark, d):
    s = eligible(snaps(spark, d))
    return evolution.orphans(s, evolution.lineage_pairs(snaps(spark, d), [(0, 1)]), 0, 1)


@query("childless", f"WITH {roles_sql([(0, 1)])} SELECT doc_id FROM es WHERE snapshot = 0 AND doc_id NOT IN (SELECT old_id FROM ro WHERE is_child)")
def _(spark, d):
    return evolution.childless(eligible(snaps(spark, d)), roles(spark, d, [(0, 1)]), 0, 1)


@query("lifespans", f"WITH {SNAP}, {DATES} SELECT url, date_diff('day', min(crawl_date), max(crawl_date))::INTEGER AS days, max(snapshot) = 3 AS censored FROM snap JOIN dates USING (snapshot) GROUP BY url")
def _(spark, d):
    return evolution.lifespans(snaps(spark, d), crawls(spark))


@query("lifespan_stats", f"WITH {SNAP}, {DATES}, l AS (SELECT url, date_diff('day', min(crawl_date), max(crawl_date)) AS days, max(snapshot) = 3 AS censored FROM snap JOIN dates USING (snapshot) GROUP BY url) SELECT censored, count(*) AS docs, round(avg(days), 4) AS mean_days, median(days) AS median_days FROM l GROUP BY censored")
def _(spark, d):
    return evolution.lifespans(snaps(spark, d), crawls(spark)).groupBy("censored").agg(F.count(F.lit(1)).alias("docs"), F.round(F.avg("days"), 4).alias("mean_days"), F.percentile("days", 0.5).alias("median_days"))


@query("crawl_intervals", f"""WITH {ORDER_DATES}, n AS (SELECT snapshot, crawl_date, lead(crawl_date) OVER (ORDER BY snapshot) AS nx FROM order_dates)
SELECT snapshot, round(date_diff('month', crawl_date, nx) + CASE WHEN crawl_date = last_day(crawl_date) AND nx = last_day(nx) THEN 0 ELSE (day(nx) - day(crawl_date)) / 31.0 END)::INTEGER AS months FROM n WHERE nx IS NOT NULL""")
def _(spark, d):
    return measures.crawl_intervals(order_crawls(spark, d))


@query("sample_old_exact", "SELECT doc_id FROM documents ORDER BY ('0x' || substr(md5('0:' || doc_id), 1, 8))::BIGINT, doc_id LIMIT 100")
def _(spark, d):
    return evolution.sample_old(docs(spark, d).select("doc_id"), n=100)


def heavy_copies(spark: SparkSession, d: str) -> DataFrame:
    """All snapshots with heavy groups: of the two first documents of snapshot 0 that are eligible and have more than ten
    shingles, COPIES more under urls of their own in snapshot 0 and, under others, in snapshot 1."""
    s = snaps(spark, d)
    first = eligible(s.where("snapshot = 0")).where(F.size("sents") - 2 > 10).orderBy("doc_id").limit(2).drop("sents")
    made = first.withColumn("n", F.explode(F.sequence(F.lit(1), F.lit(2 * COPIES)))).withColumn("doc_id", COPY_ID + F.col("doc_id") * 2 * COPIES + F.col("n"))
    made = made.withColumns({"snapshot": (F.col("n") > COPIES).cast("int"), "url": F.concat(F.lit("http://copy.example/d/"), F.col("doc_id").cast("string"))})
    return s.unionByName(made.select(*s.columns))


HEAVY = f"""{ES.replace('es AS (', 'es0 AS (')}, made AS (SELECT CASE WHEN n > {COPIES} THEN 1 ELSE 0 END::INTEGER AS snapshot, {COPY_ID} + doc_id * {2 * COPIES} + n AS doc_id, ov, dj
  FROM (SELECT * FROM es0 WHERE snapshot = 0 AND len(s) - 2 > 10 ORDER BY doc_id LIMIT 2), range(1, {2 * COPIES + 1}) r(n)),
es AS (SELECT snapshot, doc_id, url, ov, dj FROM es0 UNION ALL SELECT snapshot, doc_id, 'http://copy.example/d/' || doc_id, ov, dj FROM made),
{URLS.replace('FROM life', 'FROM life').replace('WHERE t BETWEEN born AND dies)', "WHERE t BETWEEN born AND dies UNION ALL SELECT snapshot, 'http://copy.example/d/' || doc_id FROM made)")}"""

for _name, _dedup in (("lineage_heavy_copies", True), ("lineage_heavy_copies_without_dedup", False)):

    @query(_name, f"WITH {roles_sql([(0, 1)], dedup=_dedup, es=HEAVY)}, ct AS ({COUNTS}) SELECT *, round(children::DOUBLE / nullif(parents, 0), 4) AS children_per_parent FROM ct")
    def _(spark, d, dedup=_dedup):
        """Groups of copies in both crawls: without the one-child-a-cluster rule, each copy of the new crawl is a child."""
        s = heavy_copies(spark, d)
        roles_ = evolution.classify_pairs(evolution.lineage_pairs(s, [(0, 1)]), evolution.new_clusters(s), "figure", dedup_new=dedup)
        return evolution.lineage_counts(roles_).withColumn("children_per_parent", F.round(F.try_divide("children", "parents"), 4))
