"""The pipeline's stages, each against a plainer version on its own input."""

import hashlib
import math
from collections import Counter

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from echotrace.llm import mixing, toxicity
from tests.conftest import SF
from tests.llm.test_operators import brute_classes, brute_repeats


def test_stages(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    columns = docs.columns
    results = [docs]
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, results[-1], SF)
        rows = out.collect()
        results.append(spark.createDataFrame(rows, out.schema))
        if name != corpus_pipeline.STAGES[-1][0]:
            assert out.columns == columns
    clean, distinct, cut, mixed, coded = results[1:]
    model = toxicity.fit(docs, spark.read.parquet(f"{SF}/labels.parquet"))
    bad = {r["doc_id"] for r in toxicity.score(docs, model).where(f"score >= {toxicity.THRESHOLD}").collect()}
    ids = lambda df: {r["doc_id"] for r in df.select("doc_id").collect()}
    assert ids(clean) == ids(docs) - bad
    assert ids(distinct) == {c for _, c in brute_classes([(r["doc_id"], r["text"]) for r in clean.collect()])}
    before = {r["doc_id"]: r["text"] for r in distinct.collect()}
    removed = dict(zip(before, brute_repeats(list(before.values()), 200), strict=True))
    after = {r["doc_id"]: r["text"] for r in cut.collect()}
    assert ids(cut) == ids(distinct) and all(after[d] == before[d] for d, r in removed.items() if not r[1])
    assert all(len(after[d].encode()) <= r[0] - r[1] for d, r in removed.items())
    # mixing: every copy that the draws of plain Python give, and no other
    rows = cut.collect()
    sizes = Counter(r["source"] for r in rows)
    rest = sum(n for s, n in sizes.items() if s not in mixing.TARGETS)
    want = Counter()
    for r in rows:
        share = mixing.TARGETS.get(r["source"])
        rate = len(rows) * (share / sizes[r["source"]] if share is not None else (1 - sum(w for s, w in mixing.TARGETS.items() if s in sizes)) / rest)
        u = (int(hashlib.md5(f"{mixing.SEED}:{r['doc_id']}".encode()).hexdigest()[:13], 16) + 0.5) / 2**52
        k, term = 0, math.exp(-rate)
        total = term
        while total < u:
            k += 1
            term *= rate / k
            total += term
        want[tuple(r)] += k
    assert Counter(tuple(r) for r in mixed.collect()) == +want
    assert coded.count() == mixed.count()


@pytest.mark.parametrize("empty", [False, True])
def test_stages_on_odd_rows(spark, empty):
    """Nulls in any column, empty, repeated and long texts, ties and a column with a clashing name go through all stages."""
    rows = [(None, None, None, None, 1), (None, "the same few words", "en", "src0", 2), (1, "", "en", None, 3), (2, "x" * 5000, None, "src1", 4), (2, "x" * 5000, None, "src1", 4), (3, "a b c d e f g " * 90, "de", "src1", 5), (4, "a b c d e f g " * 90, "de", "src1", 6)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, th int").withColumn("n_chars", F.length("text").cast("long"))
    docs = docs.limit(0) if empty else docs
    columns, out = docs.columns, docs
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, out, SF)
        got = out.collect()
        if name != corpus_pipeline.STAGES[-1][0]:
            assert out.columns == columns
            out = spark.createDataFrame(got, out.schema)
        if name == "toxicity":
            assert len(got) == docs.count()
        if name == "minhash_near_dedup" and not empty:
            assert sorted((r["doc_id"] if r["doc_id"] is not None else -1 for r in got)) == [-1, 1, 2, 3]
