"""Connected components by min-label propagation with pointer jumping, as a loop of DataFrame plans."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.tables import discard, stored


def connected(edges: DataFrame, a: str = "a", b: str = "b", max_rounds: int = 200) -> DataFrame:
    """(node, label) for every node with an edge; label = least node of its component.

    A round takes the least label among the neighbours, then the label of that label, so paths shorten to a
    fraction each round. Each round is written out; the loop ends when no label changed, and raises if it cannot.
    """
    pairs = edges.select(F.col(a).cast("long").alias("a"), F.col(b).cast("long").alias("b")).where("a <> b")
    both = stored(pairs.unionByName(pairs.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "edges")
    labels = stored(both.groupBy(F.col("a").alias("node")).agg(F.least(F.min("b"), F.first("a")).alias("label")), "labels")
    for _ in range(max_rounds):
        near = both.join(labels.select(F.col("node").alias("b"), "label"), "b").groupBy(F.col("a").alias("node")).agg(F.min("label").alias("near"))
        least = labels.join(near, "node").select("node", F.col("label").alias("old"), F.least("label", "near").alias("label"))
        least = stored(least, "labels")
        jump = least.select(F.col("node").alias("label"), F.col("label").alias("next"))
        moved = least.join(jump, "label").select("node", "old", F.least("label", "next").alias("label"))
        moved = stored(moved, "labels")
        discard(least)
        discard(labels)
        labels = moved.select("node", "label")
        if moved.where("label <> old").limit(1).count() == 0:
            discard(both)
            return labels
    raise RuntimeError(f"labels still change after {max_rounds} rounds")


def first_seen(pairs: list[tuple[int, int]]) -> dict[int, int]:
    """The ordered variant for small lists: the first pair of two unplaced documents opens a cluster, a pair with one
    placed document adds the other one to its cluster, a pair of two placed documents changes nothing."""
    place: dict[int, int] = {}
    for a, b in pairs:
        if a not in place and b not in place:
            place[a] = place[b] = min(a, b)
        elif a not in place or b not in place:
            place.setdefault(a, place.get(b, a))
            place.setdefault(b, place[a])
    return place
