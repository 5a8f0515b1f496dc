"""Near-duplicates: shares of identical shingle paragraphs under four denominators, with lossless pruning."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.text import bag_common, signature
from ..plans.tables import stored
from .components import connected
from .shingles import bag_rows

MEASURES = ("max", "min", "jaccard", "dice")


def denominator(measure: str, common: Column, a: Column, b: Column) -> Column:
    """Twice the denominator (so that dice stays whole) of common / denominator."""
    forms = {"max": lambda: 2 * F.greatest(a, b), "min": lambda: 2 * F.least(a, b), "jaccard": lambda: 2 * (a + b - common), "dice": lambda: a + b}
    if measure not in forms:
        raise ValueError(f"measure: one of {MEASURES}")
    return forms[measure]()


def reaches(percent: int, measure: str, common: Column, a: Column, b: Column) -> Column:
    """common / denominator >= percent / 100 in whole numbers, so that both engines agree at the border."""
    return 200 * common >= percent * denominator(measure, common, a, b)


def collapse_exact(lists: DataFrame) -> DataFrame:
    """One row a distinct bag: doc_id (least member), copies, shingles, n."""
    groups = lists.groupBy(signature("shingles").alias("sig")).agg(F.min("doc_id").alias("doc_id"), F.count(F.lit(1)).alias("copies"), F.first("shingles").alias("shingles"))
    return groups.select("doc_id", "copies", "shingles", F.size("shingles").cast("long").alias("n"))


def checked(pairs: DataFrame, reps: DataFrame, percent: int, measure: str) -> DataFrame:
    """a, b, common, n_a, n_b of the given pairs that reach the threshold on their whole bags."""
    a = reps.select(F.col("doc_id").alias("a"), F.col("n").alias("n_a"), F.col("shingles").alias("s_a"))
    b = reps.select(F.col("doc_id").alias("b"), F.col("n").alias("n_b"), F.col("shingles").alias("s_b"))
    full = pairs.join(a, "a").join(b, "b").withColumn("common", bag_common(F.col("s_a"), F.col("s_b")).cast("long"))
    return full.where(reaches(percent, measure, F.col("common"), F.col("n_a"), F.col("n_b"))).select("a", "b", "common", "n_a", "n_b")


def near_pairs_full(reps: DataFrame, percent: int, measure: str) -> DataFrame:
    """Pairs by the plain join on (shingle, ordinal): every shared shingle is a row."""
    rows = bag_rows(reps, "n")
    other = rows.select(F.col("doc_id").alias("b"), F.col("n").alias("n_b"), "shingle", "occ")
    joined = rows.select(F.col("doc_id").alias("a"), F.col("n").alias("n_a"), "shingle", "occ").join(other, ["shingle", "occ"]).where("a < b")
    pairs = joined.groupBy("a", "b", "n_a", "n_b").agg(F.count(F.lit(1)).alias("common"))
    return pairs.where(reaches(percent, measure, F.col("common"), F.col("n_a"), F.col("n_b"))).select("a", "b", "common", "n_a", "n_b")


def near_pairs(reps: DataFrame, percent: int, measure: str = "max", prune: bool = True) -> DataFrame:
    """a < b, common, n_a, n_b of the distinct bags that share at least `percent` of their shingles.

    Pruned: a pair must share one of the rarest n - need + 1 shingles of each side, need being the least overlap that
    the threshold leaves possible for a document of n shingles; sizes outside the threshold's band never meet. The
    minimum as denominator only binds the smaller side, whose prefix meets all shingles of the larger one.
    """
    if not prune:
        return near_pairs_full(reps, percent, measure)
    rows = bag_rows(reps, "n")
    frequency = rows.groupBy("shingle", "occ").agg(F.count(F.lit(1)).alias("df"))
    ranked = rows.join(frequency.where("df > 1"), ["shingle", "occ"])  # a shingle of one document leads nowhere
    n = F.col("n")
    need = F.ceil(percent * n / F.lit(200 - percent)) if measure == "dice" else F.ceil(percent * n / F.lit(100))
    # the singles come first in the order of rarity, so they use up prefix places
    lists = ranked.groupBy("doc_id", "n").agg(F.array_sort(F.collect_list(F.struct("df", F.md5(F.col("shingle").cast("binary")).alias("h"), "occ"))).alias("order"))
    places = (n - need + 1) - (n - F.size("order"))
    prefix = lists.where(places > 0).select("doc_id", "n", F.explode(F.slice("order", F.lit(1), F.greatest(places, F.lit(1)).cast("int"))).alias("s")).select("doc_id", "n", "s.h", "s.occ")
    left = prefix.select(F.col("doc_id").alias("x"), F.col("n").alias("n_x"), "h", "occ")
    if measure == "min":
        every = lists.select("doc_id", "n", F.explode("order").alias("s")).select(F.col("doc_id").alias("y"), F.col("n").alias("n_y"), "s.h", "s.occ")
        met = left.join(every, ["h", "occ"]).where("x <> y and n_x <= n_y")
    else:
        right = prefix.select(F.col("doc_id").alias("y"), F.col("n").alias("n_y"), "h", "occ")
        band = F.col("n_x") * (200 - percent) >= F.col("n_y") * percent if measure == "dice" else F.col("n_x") * 100 >= F.col("n_y") * percent
        met = left.join(right, ["h", "occ"]).where((F.col("n_x") < F.col("n_y")) | ((F.col("n_x") == F.col("n_y")) & (F.col("x") < F.col("y")))).where(band)
    pairs = met.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct()
    return checked(pairs, reps, percent, measure)


def near_stats(lists: DataFrame, percent: int, measure: str = "max", accounting: str = "components", prune: bool = True) -> DataFrame:
    """One row: percent, pairs (of documents), near_docs, duplicates, near_only, docs. Copies count without being paired:
    a bag of c copies has c (c - 1) / 2 equal pairs, two near bags c x d near pairs."""
    reps = collapse_exact(lists)
    return _summary(reps.select("doc_id", "copies"), near_pairs(reps, percent, measure, prune), percent, accounting)


def near_table(lists: DataFrame, percents: tuple[int, ...] = (50, 70, 90), measure: str = "max", accounting: str = "components") -> DataFrame:
    """near_stats at all thresholds from one join: the pairs of a higher threshold are among those of the least."""
    reps = stored(collapse_exact(lists), "near-reps")
    pairs = stored(near_pairs(reps, min(percents), measure), "near-pairs")
    out = None
    for p in percents:
        mine = pairs.where(reaches(p, measure, F.col("common"), F.col("n_a"), F.col("n_b")))
        row = _summary(reps.select("doc_id", "copies"), mine, p, accounting)
        out = row if out is None else out.unionByName(row)
    return out


def _summary(copies: DataFrame, pairs: DataFrame, percent: int, accounting: str) -> DataFrame:
    between = pairs.join(copies.select(F.col("doc_id").alias("a"), F.col("copies").alias("c_a")), "a").join(copies.select(F.col("doc_id").alias("b"), F.col("copies").alias("c_b")), "b").agg(F.coalesce(F.sum(F.col("c_a") * F.col("c_b")), F.lit(0)).alias("between"))
    if accounting == "components":
        labels = connected(pairs)
        named = copies.join(labels.select(F.col("node").alias("doc_id"), "label"), "doc_id", "left").withColumn("label", F.coalesce("label", "doc_id"))
        near = named.groupBy("label").agg(F.sum("copies").alias("size")).agg(F.sum(F.col("size") - 1).alias("near_docs"))
    elif accounting == "later_doc":
        later = pairs.select(F.col("b").alias("doc_id")).distinct().withColumn("later", F.lit(1))
        near = copies.join(later, "doc_id", "left").agg(F.sum(F.col("copies") - 1 + F.coalesce("later", F.lit(0))).alias("near_docs"))
    else:
        raise ValueError("accounting: components or later_doc")
    totals = copies.agg(F.sum(F.col("copies") * (F.col("copies") - 1) / 2).cast("long").alias("equal"), F.sum(F.col("copies") - 1).alias("duplicates"), F.sum("copies").alias("docs"))
    return totals.crossJoin(between).crossJoin(near).select(  # single rows
        F.lit(percent).alias("percent"), (F.col("equal") + F.col("between")).cast("long").alias("pairs"), "near_docs", "duplicates", (F.col("near_docs") - F.col("duplicates")).alias("near_only"), "docs"
    )


def band_keys(k: int = 32, bands: int = 8) -> Column:
    """array<long>: one key a band of k least salted hashes of the shingles."""
    rows = k // bands
    hashes = F.array(*[F.array_min(F.transform("shingles", lambda s, i=i: F.xxhash64(s, F.lit(i)))) for i in range(k)])
    return F.transform(F.sequence(F.lit(0), F.lit(bands - 1)), lambda j: F.xxhash64(F.slice(hashes, j * rows + 1, rows), j))


def minhash_pairs(lists: DataFrame, percent: int = 70, k: int = 32, bands: int = 8, block: int = 2_000) -> DataFrame:
    """a < b: distinct bags that agree in a band of k least salted hashes and whose Jaccard similarity is at least
    `percent`, checked on the shingles; a copy is paired with the least member of its bag.

    All members of a bucket meet each other; a bucket above `block` members does so in a grid of blocks.
    """
    full = lists.where(F.size("shingles") > 0).select("doc_id", "shingles")
    reps = stored(collapse_exact(full), "minhash-reps")
    keyed = stored(reps.select("doc_id", "n", band_keys(k, bands).alias("keys")), "minhash-keys")
    buckets = keyed.select("doc_id", "n", "keys", F.posexplode("keys").alias("band", "key"))
    grids = buckets.groupBy("band", "key").agg(F.count(F.lit(1)).alias("size")).where("size > 1").select("band", "key", F.ceil(F.col("size") / F.lit(block)).cast("int").alias("grid"))
    members = buckets.join(grids, ["band", "key"]).withColumn("mine", F.pmod(F.xxhash64("doc_id"), F.col("grid")).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("grid") - 1)))
    members = members.withColumns({"x": F.least("mine", "other"), "y": F.greatest("mine", "other")})
    side = lambda c: members.select("band", "key", "x", "y", F.col("doc_id").alias(c), *[F.col(v).alias(f"{v}_{c}") for v in ("n", "keys", "mine")])
    met = side("a").join(side("b"), ["band", "key", "x", "y"]).where("a < b and (x = y or mine_a <> mine_b)")
    # a pair that meets in several bands is taken from the first of them alone
    first = F.array_position(F.zip_with("keys_a", "keys_b", lambda u, v: u == v), True) == F.col("band") + 1
    met = met.where(first & (100 * F.least("n_a", "n_b") >= percent * F.greatest("n_a", "n_b"))).select("a", "b")
    near = checked(met, reps, percent, "jaccard").select("a", "b")
    signed = full.select(F.col("doc_id").alias("b"), signature("shingles").alias("sig"))
    copies = signed.join(signed.groupBy("sig").agg(F.min("b").alias("a")), "sig").where("a <> b").select("a", "b")
    return near.unionByName(copies)
