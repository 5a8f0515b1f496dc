"""Link graph: extraction, reachability, macro-structure, duplicates by component."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import baselines, duplicates, graph, measures
from ..operators.shingles import eligible, shingle_lists
from ..plans.tables import stored
from ..sources.standins import links, snapshots
from ..sources.tables import read_table
from . import query
from .fragments import EL, ES, LINKS, REACH, SIG
from .static import PCT, STATS, docs, lists

HOST = "regexp_extract(url, '^([a-z]+://)', 1) || regexp_extract(url, '^[a-z]+://([^/?#]+)', 1)"


@query("page_links", f"WITH h AS (SELECT page_id, {HOST} AS host, unnest(regexp_extract_all(html, '<a href=\"([^\"]*)\"', 1)) AS href FROM pages) SELECT page_id, href, CASE WHEN href LIKE '/%' THEN host || href ELSE href END AS target FROM h")
def _(spark, d):
    return graph.extract_links(read_table(spark, d, "pages"))


@query("host_pages", f"SELECT {HOST} AS host, count(*) AS pages FROM pages GROUP BY 1")
def _(spark, d):
    host = F.concat(F.regexp_extract("url", "^([a-z]+://)", 1), F.regexp_extract("url", "^[a-z]+://([^/?#]+)", 1))
    return read_table(spark, d, "pages").groupBy(host.alias("host")).agg(F.count(F.lit(1)).alias("pages"))


@query("links_view", f"WITH {LINKS} SELECT src, dst, kind FROM links")
def _(spark, d):
    return links(docs(spark, d))


def _reach(spark: SparkSession, d: str, start: int = 0) -> DataFrame:
    everything = docs(spark, d)
    return graph.reachable(links(everything), everything, start)


@query("reachable", f"WITH RECURSIVE {REACH} SELECT doc_id, hops IS NOT NULL AS reachable, hops::INTEGER AS hops FROM documents LEFT JOIN reach ON node = doc_id")
def _(spark, d):
    return _reach(spark, d)


@query("reachable_within_3", f"WITH RECURSIVE {REACH} SELECT doc_id, coalesce(hops <= 3, false) AS reachable, CASE WHEN hops <= 3 THEN hops END::INTEGER AS hops FROM documents LEFT JOIN reach ON node = doc_id")
def _(spark, d):
    """A crawl pruned by depth."""
    everything = docs(spark, d)
    return graph.reachable(links(everything), everything, 0, max_hops=3)


@query("reach_share", f"WITH RECURSIVE {REACH} SELECT count(*) AS docs, count(node) AS reached, max(hops)::INTEGER AS hops, round(100.0 * count(node) / count(*), 4) AS reached_pct FROM documents LEFT JOIN reach ON node = doc_id")
def _(spark, d):
    out = _reach(spark, d).agg(F.count(F.lit(1)).alias("docs"), F.count_if("reachable").alias("reached"), F.max("hops").alias("hops"))
    return out.withColumn("reached_pct", measures.percent("reached", "docs"))


STARTS = "st AS (SELECT doc_id AS start, row_number() OVER (ORDER BY md5('0:' || doc_id), doc_id)::INTEGER AS try_no FROM documents QUALIFY try_no <= 16)"


@query("pick_component", f"""WITH RECURSIVE {LINKS}, {STARTS}, w(start, try_no, node) AS (SELECT start, try_no, start FROM st UNION SELECT start, try_no, dst FROM w JOIN links ON src = node),
c AS (SELECT start, try_no, count(DISTINCT node) AS reached, count(DISTINCT node) / (SELECT count(*) FROM documents)::DOUBLE AS share FROM w GROUP BY ALL)
SELECT start, try_no, reached, share, share >= 0.5 AS min_share_met FROM c ORDER BY share >= 0.5 DESC, CASE WHEN share >= 0.5 THEN try_no END, reached DESC, try_no LIMIT 1""")
def _(spark, d):
    everything = docs(spark, d)
    return graph.pick_component(links(everything), everything)


@query("reach_masks", f"WITH RECURSIVE {LINKS}, w(start, node) AS (SELECT s, s FROM (VALUES (0::BIGINT), (15::BIGINT), (7::BIGINT)) v(s) UNION SELECT start, dst FROM w JOIN links ON src = node) SELECT node, sum(CASE start WHEN 0 THEN 1 WHEN 15 THEN 2 ELSE 4 END)::BIGINT AS mask FROM w GROUP BY node")
def _(spark, d):
    return graph.reach_masks(links(docs(spark, d)), [0, 15, 7])


@query("bow_tie", f"WITH RECURSIVE {LINKS}, f(node) AS (SELECT 0::BIGINT UNION SELECT dst FROM f JOIN links ON src = node), b(node) AS (SELECT 0::BIGINT UNION SELECT src FROM b JOIN links ON dst = node) SELECT doc_id, CASE WHEN f.node IS NOT NULL AND b.node IS NOT NULL THEN 'core' WHEN f.node IS NOT NULL THEN 'out' WHEN b.node IS NOT NULL THEN 'in' ELSE 'other' END AS part FROM documents LEFT JOIN f ON f.node = doc_id LEFT JOIN b ON b.node = doc_id")
def _(spark, d):
    everything = docs(spark, d)
    return graph.bow_tie(links(everything), everything, 0)


def _part_sql(keys: str = "", body: str = "") -> str:
    k = f"{keys}, " if keys else ""
    groups = f"gr AS (SELECT {k}{SIG['bag'].format('dj')} AS sig, count(*) AS n, count(reach.node) AS r FROM {body} LEFT JOIN reach ON reach.node = doc_id GROUP BY ALL)"
    part = lambda name, c: f"SELECT {k}'{name}' AS part, sum({c})::BIGINT AS docs, sum(greatest({c} - 1, 0))::BIGINT AS duplicates FROM gr {'GROUP BY ' + keys if keys else ''}"
    return f"{groups}, pt AS (SELECT *, round(100.0 * duplicates / docs, 4) AS dup_pct FROM ({part('complete', 'n')} UNION ALL {part('reachable', 'r')} UNION ALL {part('unreachable', 'n - r')}))"


@query("dup_by_component", f"WITH RECURSIVE {EL}, {REACH}, {_part_sql(body='el')} SELECT * FROM pt")
def _(spark, d):
    return measures.component_table(lists(spark, d), _reach(spark, d))


def _snap_parts(spark: SparkSession, d: str) -> DataFrame:
    rows = shingle_lists(eligible(snapshots(docs(spark, d))), "disjoint").select("snapshot", "doc_id", "shingles")
    return measures.component_table(rows, _reach(spark, d), "snapshot")


@query("dup_by_component_snapshot", f"WITH RECURSIVE {ES}, {REACH}, {_part_sql('snapshot', 'es')} SELECT * FROM pt")
def _(spark, d):
    return _snap_parts(spark, d)


def _lift(keys: str) -> str:
    v = lambda p, c: f"max({c}) FILTER (WHERE part = '{p}')"
    k = f"{keys}, " if keys else ""
    return f"SELECT {k}round(100 * ({v('complete', 'dup_pct')} / nullif({v('reachable', 'dup_pct')}, 0) - 1), 4) AS lift_complete, round(100 * ({v('unreachable', 'dup_pct')} / nullif({v('reachable', 'dup_pct')}, 0) - 1), 4) AS lift_unreachable, round({v('complete', 'duplicates')}::DOUBLE / nullif({v('reachable', 'duplicates')}, 0), 4) AS absolute_ratio FROM pt {'GROUP BY ' + keys if keys else ''}"


@query("lifts", f"WITH RECURSIVE {EL}, {REACH}, {_part_sql(body='el')} {_lift('')}")
def _(spark, d):
    return measures.lifts(measures.component_table(lists(spark, d), _reach(spark, d)))


@query("lifts_by_snapshot", f"WITH RECURSIVE {ES}, {REACH}, {_part_sql('snapshot', 'es')} {_lift('snapshot')}")
def _(spark, d):
    return measures.lifts(_snap_parts(spark, d), "snapshot")


def _pct(part: str) -> str:
    return f"max(dup_pct) FILTER (WHERE part = '{part}')"


@query("lifts_published", f"WITH RECURSIVE {ES}, {REACH}, {_part_sql('snapshot', 'es')}, p AS (SELECT snapshot, {_pct('complete')} AS c, {_pct('reachable')} AS r, {_pct('unreachable')} AS u FROM pt GROUP BY snapshot) SELECT round(avg(100 * (c / nullif(r, 0) - 1)), 2) AS mean_lift_complete, round(avg(100 * (u / nullif(r, 0) - 1)), 2) AS mean_lift_unreachable FROM p")
def _(spark, d):
    """The summary that is published, an unweighted mean of the snapshots' lifts, on the snapshots of the documents."""
    return measures.mean_lifts(_snap_parts(spark, d), "snapshot")


@query("crawl_domains_vs_single", f"WITH RECURSIVE {LINKS}, a(node) AS (SELECT doc_id FROM documents WHERE doc_id < 20 UNION SELECT dst FROM a JOIN links ON src = node), b(node) AS (SELECT 0::BIGINT UNION SELECT dst FROM b JOIN links ON src = node) SELECT 'domains' AS seeds, count(*) AS found FROM a UNION ALL SELECT 'single', count(*) FROM b")
def _(spark, d):
    everything = docs(spark, d)
    found = lambda kind: graph.crawl(links(everything), everything, kind).agg(F.lit(kind).alias("seeds"), F.count(F.lit(1)).alias("found"))
    return found("domains").unionByName(found("single"))


@query("reachable_only_dup_stats", f"WITH RECURSIVE {EL}, {REACH}, sz AS (SELECT count(*) AS cluster_size FROM el JOIN reach ON node = doc_id GROUP BY {SIG['bag'].format('dj')}), t AS (SELECT sum(cluster_size)::BIGINT AS docs, {STATS} FROM sz) SELECT *, {PCT} FROM t")
def _(spark, d):
    """Baseline: duplicates that a crawl by links alone would report."""
    everything = docs(spark, d)
    held = stored(baselines.reachable_only(everything, links(everything)), "crawl")
    return measures.duplicate_stats(duplicates.cluster_sizes(shingle_lists(eligible(held), "disjoint")))


@query("crawl_tradeoff", f"WITH RECURSIVE {EL}, {REACH}, gr AS (SELECT count(*) AS n, count(reach.node) AS r FROM el LEFT JOIN reach ON reach.node = doc_id GROUP BY {SIG['bag'].format('dj')}) SELECT round(100.0 * sum(r) / sum(n), 4) AS docs_pct, round(100.0 * count(*) FILTER (WHERE r > 0) / count(*), 4) AS contents_pct, round(100.0 * sum(greatest(r - 1, 0)) / sum(n - 1), 4) AS duplicates_pct FROM gr")
def _(spark, d):
    return measures.crawl_tradeoff(lists(spark, d), _reach(spark, d))
