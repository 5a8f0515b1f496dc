"""Mixing sources to target weights: Poisson replication (operator 6).

Every document gets a whole number of copies drawn by inverting the Poisson distribution at a uniform number
hashed from (seed, doc_id); the mean is the repetition rate that its source needs to reach its target share.
The copies are then put into one global random order. Only DataFrame functions are used: the counts per source
are pre-aggregated, each source's distribution is one sorted array (all its values between 12 standard deviations
below and above the mean, so any rate is drawn as it is), the inversion counts the array's values below the uniform
number, and the only wide step deals the copies out by the leading digits of their random key, which is uniform:
no hot source can skew it and no sampling pass is needed. Partitions are in the order of the key and sorted by it.

Defined cases: a null source is a source of its own; sources without a target weight share `rest` equally by
size, that is they keep the rate 1 x scale; null or empty texts are documents like others; repeated rows are
drawn alike (same id, same count) and every one is replicated; a null doc_id is drawn by a digest of its text; a rate of
0 drops a source; an empty table gives an empty result; extra columns stay.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import only

#: Standard deviations on either side of the mean that a source's distribution is listed for, and values added there:
#: what lies beyond has less than 1e-30 of the mass, and a uniform number has 52 bits.
SPREAD, MARGIN = 12, 30
#: Production targets of the registered query: wanted shares of these sources; all others keep their own size.
TARGETS = {"src0": 0.10, "src1": 0.10, "src2": 0.08, "src3": 0.06}
SEED = 20260


def uniform(key: Column, seed: int) -> Column:
    """Uniform number in (0, 1) from the first 52 bits of an md5, the same in any engine."""
    digest = F.md5(F.concat(F.lit(f"{seed}:"), key).cast("binary"))
    return (F.conv(F.substring(digest, 1, 13), 16, 10).cast("double") + F.lit(0.5)) / F.lit(float(1 << 52))


def draw_key(docs: DataFrame) -> Column:
    """doc_id as text; where it is null, a digest of the text (if there is one) in its place."""
    text = docs["text"] if "text" in docs.columns else F.lit(None).cast("string")
    return F.coalesce(docs["doc_id"].cast("string"), F.concat(F.lit("null:"), F.md5(F.coalesce(text, F.lit("")).cast("binary"))))


def _log_factorial(k: Column) -> Column:
    """ln k!, above 20 by Stirling's series."""
    x = k.cast("double") + 1.0
    series = (x - 0.5) * F.log(x) - x + 0.5 * F.log(F.lit(2.0) * F.pi()) + 1 / (12 * x) - 1 / (360 * x * x * x) + 1 / (1260 * x * x * x * x * x)
    return F.when(k <= 20, F.log(F.factorial(F.least(k, F.lit(20)).cast("int")).cast("double"))).otherwise(series)


def distributions(table: DataFrame) -> DataFrame:
    """source, first long, sums array<double>: P(X <= k) of X ~ Poisson(rate) for k from `first` on."""
    rate, k = F.col("rate"), F.col("k")
    low = F.greatest(F.lit(0), F.floor(rate - SPREAD * F.sqrt(rate) - MARGIN))
    listed = table.select("source", "rate", low.alias("first"), F.explode(F.sequence(low, F.ceil(rate + SPREAD * F.sqrt(rate) + MARGIN))).alias("k"))
    chance = F.when(rate > 0, F.exp(k * F.log(rate) - rate - _log_factorial(k))).otherwise((k == 0).cast("double"))
    upto = listed.withColumn("sum", F.sum(chance).over(Window.partitionBy("source").orderBy("k")))
    return upto.groupBy("source", "first").agg(F.sort_array(F.collect_list("sum")).alias("sums"))


def copies(u: Column, sums: Column, first: Column) -> Column:
    """Smallest k with P(X <= k) >= u: the values of the distribution below u, counted on from its first."""
    return (first + F.size(F.filter(sums, lambda c: c < u))).cast("int")


def rates(docs: DataFrame, targets: dict[str, float], scale: float = 1.0) -> DataFrame:
    """(source, n_docs, rate): share wanted x all documents x scale / documents of the source; the rest keep `scale`
    times what remains of the total, split by size."""
    if any(w < 0 for w in targets.values()) or sum(targets.values()) > 1:
        raise ValueError("target weights must be >= 0 and add up to 1 at most")
    sizes = docs.groupBy("source").agg(F.count(F.lit(1)).alias("n_docs"))
    wanted = F.lit(None).cast("double")
    for name, weight in targets.items():
        wanted = F.when(F.col("source").eqNullSafe(F.lit(name)), F.lit(float(weight))).otherwise(wanted)
    listed = sizes.withColumn("wanted", wanted)
    total = listed.agg(F.sum("n_docs").alias("docs"), F.sum(F.when(F.col("wanted").isNull(), F.col("n_docs"))).alias("rest"), F.sum("wanted").alias("sum")).first()
    rest = (1 - (total["sum"] or 0.0)) / total["rest"] if total["rest"] else 0.0
    return listed.select("source", "n_docs", (F.coalesce(F.col("wanted") / F.col("n_docs"), F.lit(rest)) * F.lit(float(total["docs"] or 0)) * F.lit(float(scale))).alias("rate"))


def replicate(docs: DataFrame, targets: dict[str, float], seed: int = SEED, scale: float = 1.0, order: bool = True) -> DataFrame:
    """All columns of `docs` plus copy (from 1), n_copies and shuffle_key; globally ordered by shuffle_key."""
    table = rates(only(docs, "source"), targets, scale)
    named = distributions(table).select(F.col("source").alias("_src"), F.col("first").alias("_first"), F.col("sums").alias("_sums"))
    # one row a source, whose array grows with the root of its rate; broadcast only where all are counted to be few
    size = table.agg(F.sum(F.sqrt("rate") * 2 * SPREAD + 2 * MARGIN).alias("values")).first()["values"] or 0
    out = docs.withColumn("_draw", draw_key(docs))
    out = out.join(F.broadcast(named) if size <= 1_000_000 else named, out["source"].eqNullSafe(named["_src"]), "inner")
    out = out.withColumn("n_copies", copies(uniform(F.col("_draw"), seed), F.col("_sums"), F.col("_first"))).drop("_src", "_first", "_sums")
    out = out.where("n_copies > 0").withColumn("copy", F.explode(F.sequence(F.lit(1), F.col("n_copies"))))
    key = F.md5(F.concat(F.lit(f"{seed}/"), F.col("_draw"), F.lit("/"), F.col("copy").cast("string")).cast("binary"))
    out = out.withColumn("shuffle_key", key).drop("_draw")
    return globally_ordered(out) if order else out


def globally_ordered(df: DataFrame) -> DataFrame:
    """Rows in the order of the hexadecimal shuffle_key: its first 32 bits, which are uniform, name the partition."""
    parts = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    lead = F.conv(F.substring("shuffle_key", 1, 8), 16, 10).cast("long")
    dealt = df.repartitionById(parts, F.shiftright(lead * F.lit(parts), 32).cast("int"))
    return dealt.sortWithinPartitions("shuffle_key", "doc_id", "copy")


def op6_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Whole `documents` mixed to TARGETS; the texts travel through the global shuffle, the digest is taken after it."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    mixed = replicate(only(docs, "doc_id", "text", "source"), TARGETS)
    return mixed.select("doc_id", "copy", "n_copies", "source", "shuffle_key", F.md5(F.coalesce("text", F.lit("")).cast("binary")).alias("text_md5"))


def _case() -> str:
    return "CASE source " + " ".join(f"WHEN '{k}' THEN CAST({v!r} AS DOUBLE)" for k, v in TARGETS.items()) + " END"


SQL = {
    "op6_mix_sources": f"""
WITH sizes AS (SELECT source, count(*) AS n_docs, {_case()} AS wanted FROM documents GROUP BY source),
total AS (SELECT sum(n_docs)::DOUBLE AS all_docs, sum(n_docs) FILTER (WHERE wanted IS NULL)::DOUBLE AS rest_docs, sum(wanted) AS wanted_sum FROM sizes),
rate AS (SELECT source, coalesce(wanted / n_docs, (1 - coalesce(wanted_sum, 0.0)) / rest_docs) * all_docs AS rate FROM sizes, total),
cdf AS (SELECT source, k, sum(exp(-rate + k * ln(nullif(rate, 0)) - lgamma(k + 1))) OVER (PARTITION BY source ORDER BY k) AS c
  FROM (SELECT source, rate, unnest(range(0, ceil(rate + 12 * sqrt(rate) + 31)::BIGINT)) AS k FROM rate)),
draw AS (SELECT d.doc_id, d.source, d.text, (('0x' || substr(md5('{SEED}:' || d.doc_id), 1, 13))::BIGINT::DOUBLE + 0.5) / 4503599627370496.0 AS u FROM documents d),
counted AS (SELECT doc_id, source, text, (SELECT min(k) FROM cdf WHERE cdf.source IS NOT DISTINCT FROM draw.source AND cdf.c >= draw.u)::INTEGER AS n_copies FROM draw)
SELECT doc_id, copy::INTEGER AS copy, n_copies, source, md5('{SEED}/' || doc_id || '/' || copy) AS shuffle_key, md5(coalesce(text, '')) AS text_md5
FROM (SELECT *, unnest(range(1, n_copies + 1)) AS copy FROM counted)
""",
}
