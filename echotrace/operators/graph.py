"""Link graph: extraction, reachability by frontier joins, random starts with retry, macro-structure, crawls."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.tables import discard, stored


def extract_links(pages: DataFrame) -> DataFrame:
    """page_id, href, target: hrefs of the markup, resolved against the page's host when they are site-relative."""
    href = F.explode(F.regexp_extract_all("html", F.lit('<a href="([^"]*)"'), F.lit(1))).alias("href")
    host = F.concat(F.regexp_extract("url", "^([a-z]+://)", 1), F.regexp_extract("url", "^[a-z]+://([^/?#]+)", 1))
    out = pages.select("page_id", host.alias("host"), href)
    return out.select("page_id", "href", F.when(F.col("href").startswith("/"), F.concat("host", "href")).otherwise(F.col("href")).alias("target"))


def reach(links: DataFrame, seeds: DataFrame, max_hops: int | None = None) -> DataFrame:
    """node, hops: nodes reached from the seeds (column node). Only the frontier moves; every hop is written out, so an
    executor that goes takes no lineage with it, and the loop ends when a hop finds nothing new."""
    edges = links.select(F.col("src").alias("node"), "dst").where("node <> dst").distinct()
    edges = stored(edges, "edges")
    frontier = stored(seeds.select("node").distinct().withColumn("hops", F.lit(0)), "hop")
    visited, hop, parts = frontier, 0, [frontier]
    while max_hops is None or hop < max_hops:
        hop += 1
        found = frontier.select("node").join(edges, "node").select(F.col("dst").alias("node")).distinct()
        frontier = stored(found.join(visited, "node", "left_anti").withColumn("hops", F.lit(hop)), "hop")
        if frontier.limit(1).count() == 0:
            break
        visited = visited.unionByName(frontier)
        parts.append(frontier)
        if hop % 8 == 0:  # one table in place of the rounds so far; the last one is still to be followed
            visited = stored(visited, "visited")
            for old in parts[:-1]:
                discard(old)
            parts = [visited, frontier]
    discard(edges)
    return visited


def reachable(links: DataFrame, docs: DataFrame, start: int, max_hops: int | None = None) -> DataFrame:
    """doc_id, reachable, hops (null if unreachable)."""
    seeds = docs.where(F.col("doc_id") == start).select(F.col("doc_id").alias("node"))
    hit = reach(links, seeds, max_hops)
    return docs.select("doc_id").join(hit.select(F.col("node").alias("doc_id"), "hops"), "doc_id", "left").select("doc_id", F.col("hops").isNotNull().alias("reachable"), "hops")


def reach_masks(links: DataFrame, seeds: list[int]) -> DataFrame:
    """node, mask: bit i is set where seed i reaches the node. At most 63 starts share one pass over the graph."""
    spark = links.sparkSession
    if len(seeds) > 63:
        raise ValueError("at most 63 seeds share a pass")
    edges = stored(links.select(F.col("src").alias("node"), "dst").where("node <> dst").distinct(), "edges")
    state = stored(spark.createDataFrame([(s, 1 << i) for i, s in enumerate(seeds)], "node long, mask long").groupBy("node").agg(F.bit_or("mask").alias("mask")), "masks")
    fresh = state
    while True:
        come = fresh.join(edges, "node").groupBy(F.col("dst").alias("node")).agg(F.bit_or("mask").alias("come"))
        both = state.join(come, "node", "full").select("node", F.coalesce("mask", F.lit(0)).alias("old"), F.coalesce("mask", F.lit(0)).bitwiseOR(F.coalesce("come", F.lit(0))).alias("mask"))
        both = stored(both, "masks")
        discard(state)
        fresh = both.where("mask <> old").select("node", "mask")
        state = both.select("node", "mask")
        if fresh.limit(1).count() == 0:
            discard(edges)
            return state


def pick_component(links: DataFrame, docs: DataFrame, seed: int = 0, min_share: float = 0.5, max_tries: int = 1_008, together: int = 16) -> DataFrame:
    """One row: start, try_no, reached, share, min_share_met. Starts are tried in hash order of doc_id, `together` of them
    in one pass, until one reaches the share. If none of max_tries does, the one that reaches most is returned and flagged."""
    starts = [r["doc_id"] for r in docs.select("doc_id").orderBy(F.md5(F.concat_ws(":", F.lit(seed), "doc_id").cast("binary")), "doc_id").limit(max_tries).collect()]
    total = docs.count()
    reached: list[int] = []
    good: list[int] = []
    while len(reached) < len(starts) and not good:
        some = starts[len(reached) : len(reached) + together]
        masks = reach_masks(links, some).join(docs.select(F.col("doc_id").alias("node")), "node", "left_semi")
        counts = masks.agg(*[F.sum(F.shiftright("mask", i).bitwiseAND(F.lit(1))).alias(str(i)) for i in range(len(some))]).first()
        reached += [counts[str(i)] or 0 for i in range(len(some))]
        good = [i for i, n in enumerate(reached) if n >= min_share * total]
    best = good[0] if good else max(range(len(reached)), key=lambda i: (reached[i], -i))
    return docs.sparkSession.createDataFrame([(starts[best], best + 1, int(reached[best]), reached[best] / total, bool(good))], "start long, try_no int, reached long, share double, min_share_met boolean")


def bow_tie(links: DataFrame, docs: DataFrame, core_seed: int) -> DataFrame:
    """doc_id, part: core (both ways), out (reached only), in (reaches only), other."""
    seeds = docs.where(F.col("doc_id") == core_seed).select(F.col("doc_id").alias("node"))
    ahead = reach(links, seeds).select(F.col("node").alias("doc_id"), F.lit(True).alias("f"))
    back = reach(links.select(F.col("dst").alias("src"), F.col("src").alias("dst")), seeds).select(F.col("node").alias("doc_id"), F.lit(True).alias("b"))
    both = docs.select("doc_id").join(ahead, "doc_id", "left").join(back, "doc_id", "left")
    part = F.when(F.col("f") & F.col("b"), "core").when(F.col("f"), "out").when(F.col("b"), "in").otherwise("other")
    return both.select("doc_id", part.alias("part"))


def crawl(links: DataFrame, docs: DataFrame, seeds: str = "domains", start: int = 0, max_hops: int | None = None) -> DataFrame:
    """Documents that a crawl finds: from every home page, or from one start."""
    homes = docs.where("doc_id < 20") if seeds == "domains" else docs.where(F.col("doc_id") == start)
    found = reach(links, homes.select(F.col("doc_id").alias("node")), max_hops)
    return docs.join(found.select(F.col("node").alias("doc_id")), "doc_id", "left_semi")
