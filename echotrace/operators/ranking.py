"""Answers of queries on an old collection by published scorers; only postings of query terms are made."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.tables import small, stored

WORD = "[a-zß-ÿ]+"
K1, B = 1.2, 0.75


def tokens(text: str = "text"):
    return F.regexp_extract_all(F.lower(F.col(text)), F.lit(WORD), F.lit(0))


def rank_answers(queries: DataFrame, docs: DataFrame, k: int = 10, scorer: str = "bm25") -> DataFrame:
    """query_id, doc_id, rank, score of the k best documents of each query; scores are rounded to 6 digits before they
    are ranked, ties go to the smaller doc_id. scorer: bm25, tfidf (over the document's vector norm) or overlap."""
    words = small(queries.select("query_id", F.explode(F.array_distinct("terms")).alias("term")))
    wanted = small(words.select("term").distinct())
    # tokens once: the lengths, the postings of the wanted terms and the norms all read this table
    toks = stored(docs.select("doc_id", tokens().alias("toks")).withColumn("len", F.size("toks")), "tokens")
    totals = toks.agg(F.count(F.lit(1)).alias("n"), F.avg("len").alias("mean")).first()
    n, mean = totals["n"] or 0, totals["mean"] or 1.0
    terms = toks.select("doc_id", "len", F.explode("toks").alias("term"))
    tf = stored(terms.join(wanted, "term").groupBy("doc_id", "len", "term").agg(F.count(F.lit(1)).alias("tf")), "postings")
    df = small(tf.groupBy("term").agg(F.count(F.lit(1)).alias("df")))
    hits = tf.join(df, "term").join(words, "term")
    if scorer == "bm25":
        gain = F.log(1 + (n - F.col("df") + 0.5) / (F.col("df") + 0.5)) * F.col("tf") * (K1 + 1) / (F.col("tf") + K1 * (1 - B + B * F.col("len") / F.lit(mean)))
    elif scorer == "tfidf":
        gain = F.col("tf") * F.log(F.lit(n) / F.col("df"))
    elif scorer == "overlap":
        gain = F.lit(1.0)
    else:
        raise ValueError("scorer: bm25, tfidf or overlap")
    scored = hits.groupBy("query_id", "doc_id").agg(F.sum(gain).alias("score"))
    if scorer == "tfidf":
        every = terms.groupBy("doc_id", "term").agg(F.count(F.lit(1)).alias("tf"))
        weight = every.join(every.groupBy("term").agg(F.count(F.lit(1)).alias("df")), "term")
        norm = weight.groupBy("doc_id").agg(F.sqrt(F.sum(F.pow(F.col("tf") * F.log(F.lit(n) / F.col("df")), 2))).alias("norm"))
        scored = scored.join(norm, "doc_id").withColumn("score", F.try_divide("score", "norm"))
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "doc_id")
    scored = scored.withColumn("score", F.round("score", 6))
    return scored.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "doc_id", "rank", "score")


def total_answer_set(answers: DataFrame) -> DataFrame:
    return answers.select("doc_id").distinct()
