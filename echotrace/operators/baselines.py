"""Baselines and controls that the methods are compared with."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.text import bound
from ..plans.tables import stored
from .evolution import sample_old, similar_docs
from .graph import crawl
from .neardup import MEASURES, checked
from .shingles import sampled

#: Published duplicate rates that the collections are compared with, in percent.
LITERATURE = [("earlier study, first", 27.0), ("earlier study, second", 22.0), ("crawl of 1999 by links alone", 24.9)]
#: Words of 64 bits in the bitmap of a bag.
WORDS = 4


def literature_rates(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(LITERATURE, "study string, pct double")


def literature_delta(stats: DataFrame, spark: SparkSession) -> DataFrame:
    """Points by which a collection's duplicate percentage exceeds each study (three rows, broadcast)."""
    return stats.crossJoin(F.broadcast(literature_rates(spark))).select("study", "pct", "dup_pct", F.round(F.col("dup_pct") - F.col("pct"), 4).alias("excess"))


def reachable_only(docs: DataFrame, links: DataFrame, start: int = 0) -> DataFrame:
    """What a crawl that only follows links from one start would hold."""
    return crawl(links, docs, "single", start)


def random_old(docs: DataFrame, n: int, seed: int = 7) -> DataFrame:
    """As many random old documents as there are answers, in place of the answers."""
    return sample_old(docs, n=n, seed=seed)


def sampled_pairs(old: DataFrame, new: DataFrame, fraction_16: int = 4) -> DataFrame:
    """Similar documents by sampled shingles."""
    return similar_docs(sampled(old, fraction_16), sampled(new, fraction_16))


def _may_reach(x: pa.Table, y: pa.Table, percent: int, measure: str) -> tuple[np.ndarray, np.ndarray]:
    """Row numbers of the pairs of both tables whose bitmaps leave the threshold possible. Every bit that one side lacks
    is at least one shingle that is not common, so `most` is never less than what is common."""
    n_x, n_y = (np.asarray(t["n"]).astype(np.int32) for t in (x, y))
    bits_x, bits_y = (np.asarray(t["bits"].combine_chunks().flatten()).view(np.uint64).reshape(-1, WORDS) for t in (x, y))
    loose_x, loose_y = (n - np.bitwise_count(b).sum(axis=1, dtype=np.int32) for n, b in ((n_x, bits_x), (n_y, bits_y)))
    den = {"max": lambda m, a, b: 2 * np.maximum(a, b), "min": lambda m, a, b: 2 * np.minimum(a, b), "jaccard": lambda m, a, b: 2 * (a + b - m), "dice": lambda m, a, b: a + b}[measure]
    left, right = [], []
    for i in range(0, len(n_x), 32):
        most = np.minimum(loose_x[i : i + 32, None], loose_y)
        for k in range(WORDS):
            most += np.bitwise_count(bits_x[i : i + 32, k, None] & bits_y[:, k])
        u, v = np.nonzero(200 * most >= percent * den(most, n_x[i : i + 32, None], n_y))
        left.append(u + i)
        right.append(v)
    return (np.concatenate(left), np.concatenate(right)) if left else (np.zeros(0, np.int64), np.zeros(0, np.int64))


def brute_force_pairs(reps: DataFrame, percent: int, measure: str = "max", block: int = 4_000) -> DataFrame:
    """All pairs compared, for any number of bags: every pair of a cell in a grid of blocks meets by bitmaps of hashed
    shingles, and is compared in full where these leave the threshold possible. The work is quadratic."""
    if measure not in MEASURES:
        raise ValueError(f"measure: one of {MEASURES}")
    reps = stored(reps.where("n > 0 and doc_id is not null").select("doc_id", "n", "shingles"), "brute-reps")
    grid = max(1, -(-reps.count() // block))
    hashes = F.transform("shingles", lambda s: F.pmod(F.xxhash64(s), F.lit(64 * WORDS)))
    bit = lambda h: F.call_function("shiftleft", F.lit(1).cast("long"), F.pmod(h, F.lit(64)).cast("int"))
    word = lambda hs, k: F.aggregate(F.filter(hs, lambda h: F.floor(h / 64) == k), F.lit(0).cast("long"), lambda m, h: m.bitwiseOR(bit(h)))
    words = lambda hs: F.array(*[word(hs, k) for k in range(WORDS)])
    keyed = stored(reps.select("doc_id", "n", bound(hashes, words).alias("bits")), "brute-bits")
    mine = F.pmod(F.xxhash64("doc_id"), F.lit(grid)).cast("int")
    cells = keyed.withColumns({"mine": mine, "other": F.explode(F.sequence(F.lit(0), F.lit(grid - 1)))})
    cells = cells.select("doc_id", "n", "bits", "mine", F.least("mine", "other").alias("x"), F.greatest("mine", "other").alias("y"))

    def meet(cell: pa.Table) -> pa.Table:
        where = [np.asarray(cell[c]) for c in ("mine", "x", "y")]
        x, y = (cell.filter(pa.array(where[0] == w)) for w in where[1:])
        u, v = _may_reach(x, y, percent, measure)
        a, b = np.asarray(x["doc_id"])[u], np.asarray(y["doc_id"])[v]
        once = a < b if (where[1] == where[2]).all() else a != b
        return pa.table({"a": np.minimum(a, b)[once], "b": np.maximum(a, b)[once]})

    return checked(cells.groupBy("x", "y").applyInArrow(meet, "a long, b long"), reps, percent, measure).where("common > 0")
