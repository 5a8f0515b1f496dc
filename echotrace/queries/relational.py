"""Operators around the methods: scans, joins, aggregations, windows, functions, sinks; one query each."""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.text import html_text, register_functions, sentences
from ..operators.duplicates import cluster_sizes
from ..operators.shingles import eligible, shingles
from ..plans.tables import shared_dir
from ..sources.standins import query_log, snapshots
from ..sources.tables import read_any, read_table, run_sql, write_any
from . import query
from .fragments import DOC, EL, ES, LIFE, LOG, SIG, html_text as html_sql
from .static import docs, fit, lists

def N():  # noqa: N802
    return F.count(F.lit(1))


@query("op_scan_filter", "SELECT doc_id, lang, source, n_chars FROM documents WHERE n_chars > 450 AND lang = 'en'")
def _(spark, d):
    return docs(spark, d).where("n_chars > 450 and lang = 'en'").select("doc_id", "lang", "source", "n_chars")


@query("op_project_exprs", "SELECT doc_id, upper(lang) AS lang, round(n_chars / 1000.0::DOUBLE, 3) AS kilo, substr(source, 4)::INTEGER AS source_no FROM documents")
def _(spark, d):
    return docs(spark, d).select("doc_id", F.upper("lang").alias("lang"), F.round(F.col("n_chars") / 1000.0, 3).alias("kilo"), F.expr("cast(substring(source, 4) as int)").alias("source_no"))


@query("op_join_broadcast", "SELECT doc_id, quality, toxic, lang FROM documents JOIN labels USING (doc_id)")
def _(spark, d):
    return docs(spark, d).select("doc_id", "lang").join(read_table(spark, d, "labels").hint("broadcast"), "doc_id").select("doc_id", "quality", "toxic", "lang")


@query("op_join_sortmerge", "SELECT o_orderkey, count(*) AS items, round(sum(l_quantity), 2) AS quantity FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderkey")
def _(spark, d):
    o, l = read_table(spark, d, "orders").select("o_orderkey"), read_table(spark, d, "lineitem").select("l_orderkey", "l_quantity")
    return o.hint("merge").join(l, F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderkey").agg(N().alias("items"), F.round(F.sum("l_quantity"), 2).alias("quantity"))


@query("op_join_shuffle_hash", f"WITH {EL}, r AS (SELECT DISTINCT doc_id, unnest(dj) AS sh FROM el) SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS shared FROM r a JOIN r b ON a.sh = b.sh AND a.doc_id < b.doc_id GROUP BY ALL")
def _(spark, d):
    r = shingles(fit(spark, d), "disjoint", key="md5").select("doc_id", "shingle").distinct()
    return r.withColumnRenamed("doc_id", "a").join(r.withColumnRenamed("doc_id", "b").hint("shuffle_hash"), "shingle").where("a < b").groupBy("a", "b").agg(N().alias("shared"))


@query("op_join_left_outer", "SELECT doc_id, quality FROM documents LEFT JOIN labels USING (doc_id)")
def _(spark, d):
    return docs(spark, d).select("doc_id").join(read_table(spark, d, "labels").select("doc_id", "quality"), "doc_id", "left")


@query("op_join_full_outer", f"WITH {LIFE}, a AS (SELECT url FROM life WHERE 0 BETWEEN born AND dies), b AS (SELECT url FROM life WHERE 1 BETWEEN born AND dies) SELECT CASE WHEN b.url IS NULL THEN 'gone' WHEN a.url IS NULL THEN 'new' ELSE 'kept' END AS fate, count(*) AS urls FROM a FULL JOIN b ON a.url = b.url GROUP BY 1")
def _(spark, d):
    at = lambda t, c: snapshots(docs(spark, d), t).select("url", F.lit(True).alias(c))
    fate = F.when(F.col("b").isNull(), "gone").when(F.col("a").isNull(), "new").otherwise("kept")
    return at(0, "a").join(at(1, "b"), "url", "full").groupBy(fate.alias("fate")).agg(N().alias("urls"))


for _name, _kind, _not in (("op_semi", "left_semi", ""), ("op_anti", "left_anti", "NOT")):

    @query(_name, f"WITH {ES}, o AS (SELECT DISTINCT unnest(ov) AS sh FROM es WHERE snapshot = 0), n AS (SELECT DISTINCT doc_id, unnest(ov) AS sh FROM es WHERE snapshot = 1) SELECT doc_id FROM es WHERE snapshot = 1 AND doc_id {_not} IN (SELECT doc_id FROM n JOIN o USING (sh))")
    def _(spark, d, kind=_kind):
        at = lambda t: eligible(snapshots(docs(spark, d), t))
        hit = shingles(at(1), key="md5").join(shingles(at(0), key="md5").select("shingle"), "shingle", "left_semi").select("doc_id")
        return at(1).select("doc_id").join(hit, "doc_id", kind)


@query("op_theta_band", "SELECT a.doc_id AS a, b.doc_id AS b FROM documents a JOIN documents b ON a.source = b.source AND a.doc_id < b.doc_id AND abs(a.n_chars - b.n_chars) * 20 <= greatest(a.n_chars, b.n_chars)")
def _(spark, d):
    a, b = (docs(spark, d).select("source", F.col("doc_id").alias(x), F.col("n_chars").alias(f"n_{x}")) for x in "ab")
    return a.join(b, "source").where("a < b and abs(n_a - n_b) * 20 <= greatest(n_a, n_b)").select("a", "b")


@query("op_nested_loop", "SELECT n_name, r_name FROM nation, region WHERE n_regionkey <> r_regionkey")
def _(spark, d):
    return read_table(spark, d, "nation").join(F.broadcast(read_table(spark, d, "region")), F.col("n_regionkey") != F.col("r_regionkey")).select("n_name", "r_name")


@query("op_interval_join", f"WITH {LOG}, p AS (SELECT * FROM (VALUES (0, 2, 9), (1, 12, 19), (2, 22, 29)) v(period, lo, hi)) SELECT period, count(*) AS events FROM log JOIN p ON day BETWEEN lo AND hi GROUP BY period")
def _(spark, d):
    p = F.broadcast(spark.createDataFrame([(0, 2, 9), (1, 12, 19), (2, 22, 29)], "period int, lo int, hi int"))
    return query_log(spark, d).join(p, F.col("day").between(F.col("lo"), F.col("hi"))).groupBy("period").agg(N().alias("events"))


@query("op_asof", f"WITH {LOG} SELECT event_id, lag(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS earlier FROM log")
def _(spark, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    return query_log(spark, d).select("event_id", F.last("event_id", ignorenulls=True).over(w).alias("earlier"))


@query("op_agg_hash", "SELECT lang, count(*) AS docs, sum(n_chars)::BIGINT AS chars, round(avg(n_chars), 4) AS mean FROM documents GROUP BY lang")
def _(spark, d):
    return docs(spark, d).groupBy("lang").agg(N().alias("docs"), F.sum("n_chars").alias("chars"), F.round(F.avg("n_chars"), 4).alias("mean"))


@query("op_agg_distinct", "SELECT lang, count(DISTINCT source) AS sources FROM documents GROUP BY lang")
def _(spark, d):
    return docs(spark, d).groupBy("lang").agg(F.countDistinct("source").alias("sources"))


@query("op_agg_collect", "SELECT lang, source, string_agg(doc_id::VARCHAR, ',' ORDER BY doc_id) AS ids FROM documents WHERE n_chars > 5000 GROUP BY ALL")
def _(spark, d):
    ids = F.array_join(F.transform(F.array_sort(F.collect_list("doc_id")), lambda x: x.cast("string")), ",")
    return docs(spark, d).where("n_chars > 5000").groupBy("lang", "source").agg(ids.alias("ids"))


@query("op_agg_approx")
def _(spark, d):
    rows = shingles(fit(spark, d), key="md5")
    out = rows.agg(F.countDistinct("shingle").alias("exact"), F.approx_count_distinct("shingle", 0.02).alias("approx"), F.hll_sketch_estimate(F.hll_sketch_agg("shingle")).alias("hll"))
    return out.withColumn("error", F.round(F.abs(F.col("approx") - F.col("exact")) / F.col("exact"), 6))


@query("op_percentiles", f"WITH {DOC} SELECT lang, round(quantile_cont(len(s), 0.5), 4) AS median, round(quantile_cont(len(s), 0.95), 4) AS p95 FROM doc GROUP BY lang")
def _(spark, d):
    n = docs(spark, d).select("lang", F.size(sentences("text")).alias("n"))
    return n.groupBy("lang").agg(F.round(F.percentile("n", 0.5), 4).alias("median"), F.round(F.percentile("n", 0.95), 4).alias("p95"))


for _kind in ("cube", "rollup"):

    @query(f"op_{_kind}", f"WITH {ES} SELECT snapshot, lang, grouping_id(snapshot, lang)::BIGINT AS gid, count(*) AS docs FROM es GROUP BY {_kind}(snapshot, lang)")
    def _(spark, d, kind=_kind):
        e = eligible(snapshots(docs(spark, d))).select("snapshot", "lang")
        return getattr(e, kind)("snapshot", "lang").agg(F.grouping_id().alias("gid"), N().alias("docs")).select("snapshot", "lang", "gid", "docs")


@query("op_grouping_sets", "SELECT lang, source, count(*) AS docs FROM documents GROUP BY GROUPING SETS ((lang), (source), ())")
def _(spark, d):
    return docs(spark, d).groupingSets([["lang"], ["source"], []], "lang", "source").agg(N().alias("docs"))


@query("op_pivot", "SELECT source, count(*) FILTER (WHERE lang = 'en') AS en, count(*) FILTER (WHERE lang = 'de') AS de FROM documents GROUP BY source")
def _(spark, d):
    return docs(spark, d).groupBy("source").pivot("lang", ["en", "de"]).agg(N()).na.fill(0).select("source", "en", "de")


@query("op_unpivot", "SELECT doc_id, 'quality' AS label, quality::INTEGER AS value FROM labels UNION ALL SELECT doc_id, 'toxic', toxic::INTEGER FROM labels")
def _(spark, d):
    flat = read_table(spark, d, "labels").select("doc_id", F.col("quality").cast("int"), F.col("toxic").cast("int"))
    return flat.unpivot(["doc_id"], ["quality", "toxic"], "label", "value")


SZ = f"{EL}, sz AS (SELECT min(doc_id) AS cluster_id, count(*) AS cluster_size FROM el GROUP BY {SIG['bag'].format('dj')}), big AS (SELECT * FROM sz WHERE cluster_size > 1)"


@query("op_win_rank", f"WITH {SZ} SELECT cluster_id, row_number() OVER w AS rn, rank() OVER (ORDER BY cluster_size DESC) AS rk, dense_rank() OVER (ORDER BY cluster_size DESC) AS dr, ntile(4) OVER w AS quarter FROM big WINDOW w AS (ORDER BY cluster_size DESC, cluster_id)")
def _(spark, d):
    big = cluster_sizes(lists(spark, d)).where("cluster_size > 1")
    w, v = Window.orderBy(F.desc("cluster_size"), "cluster_id"), Window.orderBy(F.desc("cluster_size"))
    return big.select("cluster_id", F.row_number().over(w).cast("long").alias("rn"), F.rank().over(v).cast("long").alias("rk"), F.dense_rank().over(v).cast("long").alias("dr"), F.ntile(4).over(w).cast("long").alias("quarter"))


@query("op_win_lag", f"WITH {LOG}, c AS (SELECT day, count(*) AS n FROM log GROUP BY day) SELECT day, n, n - lag(n) OVER (ORDER BY day) AS change FROM c")
def _(spark, d):
    c = query_log(spark, d).groupBy(F.col("day").cast("long").alias("day")).agg(N().alias("n"))
    return c.withColumn("change", F.col("n") - F.lag("n").over(Window.orderBy("day")))


@query("op_win_range", f"WITH {LOG} SELECT event_id, count(*) OVER (PARTITION BY query_id ORDER BY day RANGE BETWEEN 5 PRECEDING AND CURRENT ROW) AS recent FROM log")
def _(spark, d):
    return query_log(spark, d).select("event_id", F.count(F.lit(1)).over(Window.partitionBy("query_id").orderBy("day").rangeBetween(-5, 0)).alias("recent"))


@query("op_topk", "SELECT source, doc_id, n_chars FROM (SELECT *, row_number() OVER (PARTITION BY source ORDER BY n_chars DESC, doc_id) AS rn FROM documents) WHERE rn <= 5")
def _(spark, d):
    w = Window.partitionBy("source").orderBy(F.desc("n_chars"), "doc_id")
    return docs(spark, d).withColumn("rn", F.row_number().over(w)).where("rn <= 5").select("source", "doc_id", "n_chars")


@query("op_offset_limit", f"WITH {LOG} SELECT query_id, count(*) AS freq FROM log GROUP BY query_id ORDER BY freq DESC, query_id LIMIT 60 OFFSET 6")
def _(spark, d):
    return query_log(spark, d).groupBy("query_id").agg(N().alias("freq")).orderBy(F.desc("freq"), "query_id").offset(6).limit(60)


for _name, _op, _method in (("op_union", "UNION", lambda a, b: a.union(b).distinct()), ("op_union_all", "UNION ALL", lambda a, b: a.unionByName(b)), ("op_intersect", "INTERSECT", lambda a, b: a.intersect(b)), ("op_intersect_all", "INTERSECT ALL", lambda a, b: a.intersectAll(b)), ("op_except", "EXCEPT", lambda a, b: a.subtract(b)), ("op_except_all", "EXCEPT ALL", lambda a, b: a.exceptAll(b))):

    @query(_name, f"WITH {LOG} SELECT query_id FROM log WHERE log_id = 0 AND user_id < 20 {_op} SELECT query_id FROM log WHERE log_id = 1 AND user_id < 15")
    def _(spark, d, method=_method):
        log = query_log(spark, d)
        return method(log.where("log_id = 0 and user_id < 20").select("query_id"), log.where("log_id = 1 and user_id < 15").select("query_id"))


@query("op_string_funcs", "SELECT doc_id, len(regexp_extract_all(text, '[0-9]+'))::INTEGER AS numbers, md5(regexp_replace(text, '[ \\t\\r\\n\\f]+', ' ', 'g')) AS flat_md5, trim(split_part(text, '.', 1)) AS head, translate(lang, 'de', 'ed') AS swapped, length(text)::INTEGER AS size, source || '/' || lang AS place FROM documents")
def _(spark, d):
    return docs(spark, d).select(
        "doc_id", F.size(F.regexp_extract_all("text", F.lit("[0-9]+"), F.lit(0))).alias("numbers"), F.md5(F.regexp_replace("text", "[ \\t\\r\\n\\f]+", " ").cast("binary")).alias("flat_md5"),
        F.trim(F.split_part("text", F.lit("."), F.lit(1))).alias("head"), F.translate("lang", "de", "ed").alias("swapped"), F.length("text").alias("size"), F.concat_ws("/", "source", "lang").alias("place"),
    )


@query("op_url_funcs", "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#:]+)', 1) AS host, regexp_extract(url, '^[a-z]+://[^/?#]+([^?#]*)', 1) AS path, regexp_replace(lower(url), '[?#].*$', '') AS canonical FROM pages")
def _(spark, d):
    return read_table(spark, d, "pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), F.parse_url("url", F.lit("PATH")).alias("path"), F.regexp_replace(F.lower("url"), "[?#].*$", "").alias("canonical"))


@query("op_date_funcs", "SELECT event_id, date_trunc('month', ts)::DATE AS month, date_diff('day', DATE '2024-01-01', ts::DATE)::INTEGER AS days, (ts::DATE + INTERVAL 1 MONTH)::DATE AS later FROM events")
def _(spark, d):
    day = F.to_date("ts")
    return read_table(spark, d, "events").select("event_id", F.trunc(day, "month").alias("month"), F.datediff(day, F.lit("2024-01-01").cast("date")).alias("days"), F.add_months(day, 1).alias("later"))


@query("op_math_funcs", "SELECT doc_id, ceil(0.7::DOUBLE * n_chars)::BIGINT AS need, round(ln(1.0::DOUBLE + n_chars), 6) AS weight, (n_chars % 7)::BIGINT AS part, greatest(n_chars, 1000)::BIGINT AS hi, least(n_chars, 1000)::BIGINT AS lo FROM documents")
def _(spark, d):
    n = F.col("n_chars")
    return docs(spark, d).select("doc_id", F.ceil(F.lit(0.7) * n).alias("need"), F.round(F.log(1.0 + n), 6).alias("weight"), F.pmod(n, F.lit(7)).alias("part"), F.greatest(n, F.lit(1000)).alias("hi"), F.least(n, F.lit(1000)).alias("lo"))


@query("op_array_funcs", f"WITH {EL}, p AS (SELECT a.doc_id, a.dj AS x, b.dj AS y FROM el a JOIN el b ON b.doc_id = a.doc_id + 20) SELECT doc_id, len(list_intersect(list_distinct(x), list_distinct(y)))::INTEGER AS common, len(list_distinct(list_concat(x, y)))::INTEGER AS either, len(x[1:3])::INTEGER AS head FROM p")
def _(spark, d):
    a = lists(spark, d)
    b = a.select((F.col("doc_id") - 20).alias("doc_id"), F.col("shingles").alias("y"))
    return a.join(b, "doc_id").select("doc_id", F.size(F.array_intersect("shingles", "y")).alias("common"), F.size(F.array_union("shingles", "y")).alias("either"), F.size(F.slice("shingles", 1, 3)).alias("head"))


@query("op_map_funcs", "SELECT user_id, count(*) FILTER (WHERE event_type = 'click') AS clicks, count(DISTINCT event_type)::INTEGER AS kinds FROM events GROUP BY user_id")
def _(spark, d):
    e = read_table(spark, d, "events").groupBy("user_id", "event_type").agg(N().alias("n"))
    m = e.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return m.select("user_id", F.coalesce(F.try_element_at("m", F.lit("click")), F.lit(0)).alias("clicks"), F.size(F.map_keys("m")).alias("kinds"))


@query("op_json_funcs", "SELECT event_id, (props::JSON ->> '$.k')::INTEGER AS k, '{\"k\":' || (props::JSON ->> '$.k') || '}' AS back FROM events")
def _(spark, d):
    parsed = F.from_json("props", T.StructType([T.StructField("k", T.IntegerType())]))
    return read_table(spark, d, "events").select("event_id", parsed["k"].alias("k"), F.to_json(parsed).alias("back"))


@query("op_html_text", f"SELECT page_id, md5({html_sql('html')}) AS text_md5 FROM pages")
def _(spark, d):
    return read_table(spark, d, "pages").select("page_id", F.md5(html_text("html").cast("binary")).alias("text_md5"))


@query("op_explode", f"WITH {DOC} SELECT doc_id, i - 1 AS pos, length(s[i]) AS size FROM (SELECT doc_id, s, unnest(range(1, len(s) + 1)) AS i FROM doc) UNION ALL SELECT doc_id, NULL, NULL FROM doc WHERE len(s) = 0")
def _(spark, d):
    return docs(spark, d).select("doc_id", F.posexplode_outer(sentences("text")).alias("pos", "s")).select("doc_id", F.col("pos").cast("long").alias("pos"), F.length("s").cast("long").alias("size"))


@query("op_sample_hash", "SELECT doc_id, source FROM documents WHERE substr(md5(doc_id::VARCHAR), 1, 1) IN ('0', '1')")
def _(spark, d):
    return docs(spark, d).where(F.substring(F.md5(F.col("doc_id").cast("string").cast("binary")), 1, 1).isin("0", "1")).select("doc_id", "source")


@query("op_subquery", "SELECT doc_id FROM documents d WHERE n_chars > (SELECT avg(n_chars) FROM documents e WHERE e.source = d.source) AND EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = d.doc_id) AND NOT EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = d.doc_id AND l.toxic = 1)")
def _(spark, d):
    return run_sql(spark, d, "SELECT doc_id FROM documents d WHERE n_chars > (SELECT avg(n_chars) FROM documents e WHERE e.source = d.source) AND EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = d.doc_id) AND NOT EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = d.doc_id AND l.toxic = 1)")


@query("op_lateral", f"WITH {DOC} SELECT doc_id, md5(sen) AS sentence FROM (SELECT doc_id, sen, row_number() OVER (PARTITION BY doc_id ORDER BY length(sen) DESC, sen) AS rn FROM (SELECT doc_id, unnest(s) AS sen FROM doc)) WHERE rn <= 3")
def _(spark, d):
    register_functions(spark)
    docs(spark, d).createOrReplaceTempView("documents")
    # the three are taken inside the row, so no sentence and no text is shuffled
    longest = "transform(slice(array_sort(transform(text_sentences(text), x -> struct(-length(x) AS size, x AS sen))), 1, 3), y -> y.sen)"
    return spark.sql(f"SELECT doc_id, md5(cast(sen AS binary)) AS sentence FROM (SELECT doc_id, {longest} AS three FROM documents), LATERAL explode(three) AS t(sen)")


@query("op_sql_functions", f"WITH {DOC}, l AS (SELECT doc_id, len(CASE WHEN len(s) >= 3 THEN range(1, len(s) - 1) ELSE [] END) AS ov, len(CASE WHEN len(s) >= 3 THEN range(1, len(s) - 1, 3) ELSE [] END) AS dj FROM doc) SELECT doc_id, ov::INTEGER AS ov, dj::INTEGER AS dj, CASE WHEN dj > 0 THEN 1.0::DOUBLE END AS self FROM l")
def _(spark, d):
    register_functions(spark)
    docs(spark, d).createOrReplaceTempView("documents")
    return spark.sql("SELECT doc_id, size(shingles_overlap(text)) AS ov, size(shingles_disjoint(text)) AS dj, bag_similarity(shingles_disjoint(text), shingles_disjoint(text), 'max') AS self FROM documents")


@query("op_null_safe", "SELECT count(*) AS pairs FROM (SELECT d.doc_id, l.quality FROM documents d LEFT JOIN labels l USING (doc_id)) a JOIN (SELECT d.doc_id - 1 AS doc_id, l.quality FROM documents d LEFT JOIN labels l USING (doc_id)) b ON a.doc_id = b.doc_id AND a.quality IS NOT DISTINCT FROM b.quality")
def _(spark, d):
    a = docs(spark, d).select("doc_id").join(read_table(spark, d, "labels").select("doc_id", "quality"), "doc_id", "left")
    b = a.select((F.col("doc_id") - 1).alias("id"), F.col("quality").alias("q"))
    return a.join(b, (a["doc_id"] == b["id"]) & a["quality"].eqNullSafe(b["q"])).agg(N().alias("pairs"))


@query("op_udf_splitter", f"WITH {DOC} SELECT doc_id, len(s)::INTEGER AS n FROM doc")
def _(spark, d):
    """Python cross-check of the native splitter."""
    import re

    cut = re.compile(r"[^.]{0,149}\.|[^.]{1,150}")

    @F.pandas_udf("int")
    def split(text: pd.Series) -> pd.Series:
        flat = text.fillna("").str.replace(r"[ \t\r\n\f]+", " ", regex=True).str.strip(" ")
        return flat.map(lambda t: sum(p.strip(" ") not in ("", ".") for p in cut.findall(t))).astype("int32")

    return docs(spark, d).select("doc_id", split("text").alias("n"))


@query("op_udtf_shingles", f"WITH {EL} SELECT doc_id, len(dj) AS n FROM el")
def _(spark, d):
    """A Python table function over sentence arrays, as a cross-check."""

    class Rows:
        def eval(self, sents):
            for i in range(0, len(sents) - 2, 3):
                yield (" ".join(sents[i : i + 3]),)

    spark.udtf.register("shingle_rows", F.udtf(Rows, returnType="shingle string"))
    fit(spark, d).select("doc_id", "sents").createOrReplaceTempView("fit_documents")
    return spark.sql("SELECT doc_id, count(*) AS n FROM fit_documents, LATERAL shingle_rows(sents) GROUP BY doc_id")


@query("op_udaf_share", "SELECT source, round(sum(quality * n_chars)::DOUBLE / sum(n_chars), 6) AS good_share FROM documents JOIN labels USING (doc_id) GROUP BY source")
def _(spark, d):
    @F.pandas_udf("double")
    def share(flag: pd.Series, weight: pd.Series) -> float:
        return round(float((flag * weight).sum() / weight.sum()), 6)

    return docs(spark, d).join(read_table(spark, d, "labels"), "doc_id").groupBy("source").agg(share("quality", "n_chars").alias("good_share"))


@query("op_sink_roundtrip", "SELECT format, (SELECT count(*) FROM documents) AS rows FROM (VALUES ('parquet'), ('json'), ('csv'), ('orc')) v(format)")
def _(spark, d):
    """Written partitioned by language in four formats under the shared folder, and read back."""
    plain = docs(spark, d).select("doc_id", "source", "n_chars", "lang")
    out = None
    for kind in ("parquet", "json", "csv", "orc"):
        path = f"{shared_dir(spark)}/sink-{kind}-{uuid.uuid4().hex}"
        write_any(plain, path, kind, ("lang",))
        n = read_any(spark, path, kind, plain.schema).agg(N().alias("rows")).select(F.lit(kind).alias("format"), "rows")
        out = n if out is None else out.unionByName(n)
    return out


@query("op_vector_cosine", "WITH q AS (SELECT embedding AS v FROM embeddings WHERE vec_id = 0), s AS (SELECT vec_id, round(list_cosine_similarity(embedding::DOUBLE[], v::DOUBLE[]), 6) AS cosine FROM embeddings, q WHERE vec_id <> 0) SELECT * FROM s ORDER BY cosine DESC, vec_id LIMIT 5")
def _(spark, d):
    e = read_table(spark, d, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("v"))
    first = e.where("vec_id = 0").first()
    q = F.array(*[F.lit(float(x)) for x in first["v"]])
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
    cosine = F.round(dot(F.col("v"), q) / F.sqrt(dot(F.col("v"), F.col("v")) * dot(q, q)), 6)
    return e.where("vec_id <> 0").select("vec_id", cosine.alias("cosine")).orderBy(F.desc("cosine"), "vec_id").limit(5)


STAR = "SELECT r_name, n_name, year(o_orderdate)::INTEGER AS y, round(sum(l_extendedprice * (1 - l_discount)), 0) AS revenue FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name, year(o_orderdate))"


@query("op_star_rollup", STAR)
def _(spark, d):
    return run_sql(spark, d, STAR.replace("year(o_orderdate)::INTEGER", "year(o_orderdate)"))


