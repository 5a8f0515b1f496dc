"""Exact top-k inner-product search by dual-tree descent over cover trees (operator 9).

Vectors become whole numbers, so scores are exact. Queries and candidates are both indexed by cover trees:

1. Top level. A bounded sample gives a cover tree whose leaves are the cells; every row goes to the cell of the nearest
   centre, and every cell's covering radius is taken over all its rows. A cell's rows are dealt to blocks of `rows`.
2. Thresholds. Every query block is searched in one candidate block of its own cell: the k-th scores found there bound
   the true ones from below.
3. Node pairs. A pair of a query cell and a candidate cell survives if the inner product of any two of their members,
   which is at most  <q, p> + R(Q) |p| + R(P) |q| + R(Q) R(P),  can reach the worst threshold of the query cell. Only
   blocks of surviving pairs are joined, by cell and block number.
4. Descent. In a joined pair both blocks have a cover tree: a node splits into a net at half its radius, whose leaders
   are farther apart than that and the first of which is the node's own centre; every node holds its exact covering
   radius. Node pairs leave a queue best bound first, are pruned against the worst k-th score below the query node, and
   else split on the side with the larger radius. Equal scores are kept, because ties go to the smaller vec_id.

Where vectors have no structure (a net would need more leaders than an eighth of the members), a node stays a leaf, and
leaf pairs are matrix products: the search then costs all inner products of the stated query set, and never more.

Defined cases: null vectors and vectors that hold null, NaN or infinite components take no part; vectors shorter than
the longest are padded with zeros; ties take the smaller vec_id; repeated rows are one candidate each; a query row that
occurs several times is answered once, and rows of one vec_id with different vectors are queries of their own; rows with
the query's vec_id are never its candidates; an empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import lean_worker, only, stored

K = 20
SCALE = 64
#: Rows of a block, of a leaf that structure allows, and of the sample of the top level; most cells.
BLOCK = 4096
LEAF = 64
SAMPLE = 4096
CELLS = 1024
_LEAST = np.iinfo(np.int64).min
_NOBODY = np.iinfo(np.int64).max


def distances(x: np.ndarray, squares: np.ndarray, lead: int) -> np.ndarray:
    return np.sqrt(np.maximum(squares + squares[lead] - 2 * (x @ x[lead]), 0))


class CoverTree:
    """Flat lists: centre, radius, children and member range of each node; members of a node are contiguous in `order`."""

    def __init__(self, x: np.ndarray, leaf: int = LEAF, most_leaves: int | None = None):
        self.x = x.astype(np.float64)
        self.squares = (self.x**2).sum(1)
        self.norm = np.sqrt(self.squares)
        self.order = np.arange(len(x))
        self.centre: list[int] = []
        self.radius: list[float] = []
        self.children: list[list[int]] = []
        self.span: list[tuple[int, int]] = []
        if len(x):
            self._build(leaf, most_leaves)

    def _node(self, lead: int, a: int, b: int, away: np.ndarray) -> int:
        self.centre.append(lead)
        # sums of squares are rounded: the radius is taken a little larger
        self.radius.append(float(away.max()) * (1 + 1e-9) + 1e-3 * (float(away.max()) > 0))
        self.children.append([])
        self.span.append((a, b))
        return len(self.centre) - 1

    def _build(self, leaf: int, most_leaves: int | None) -> None:
        mean = self.x.mean(0)
        lead = int(((self.x - mean) ** 2).sum(1).argmin())
        away = distances(self.x, self.squares, lead)
        todo = [(-float(away.max()), self._node(lead, 0, len(self.x), away), away)]
        leaves = 1
        while todo:
            _, node, away = heapq.heappop(todo) if most_leaves else todo.pop()
            a, b = self.span[node]
            size = b - a
            if size <= leaf or not away.any():
                continue
            members = self.order[a:b]
            x, squares = self.x[members], self.squares[members]
            half = away.max() / 2
            # the net: the centre first, then always the member farthest from all leaders, until none is beyond half
            leads, near, owner = [self.centre[node]], away.copy(), np.zeros(size, np.int64)
            while near.max() > half and len(leads) <= size // 8:
                far = int(near.argmax())
                d = distances(x, squares, far)
                closer = d < near
                near[closer], owner[closer] = d[closer], len(leads)
                leads.append(int(members[far]))
            if near.max() > half or (most_leaves and leaves + len(leads) - 1 > most_leaves):
                continue  # no structure at this scale, or as many leaves as wanted
            leaves += len(leads) - 1
            arranged = np.argsort(owner, kind="stable")
            self.order[a:b], near = members[arranged], near[arranged]
            bounds = np.searchsorted(owner[arranged], np.arange(len(leads) + 1))
            for lead, c, d in zip(leads, bounds[:-1].tolist(), bounds[1:].tolist(), strict=False):
                if d > c:
                    child = self._node(lead, a + c, a + d, near[c:d])
                    self.children[node].append(child)
                    todo.append((0.0, child, near[c:d])) if not most_leaves else heapq.heappush(todo, (-float(near[c:d].max()), child, near[c:d]))

    def leaves(self) -> list[int]:
        return [i for i, c in enumerate(self.children) if not c]


def pair_bounds(q: np.ndarray, rq: np.ndarray, p: np.ndarray, rp: np.ndarray) -> np.ndarray:
    """Largest inner product that members of balls around q and p can have, for all pairs of rows; a little rounded up."""
    nq, np_ = np.sqrt((q**2).sum(1)), np.sqrt((p**2).sum(1))
    bound = q @ p.T + rq[:, None] * np_[None, :] + nq[:, None] * rp[None, :] + rq[:, None] * rp[None, :]
    return bound + np.abs(bound) * 1e-9 + 1e-3


class Best:
    """The k best (score, -id) of each query so far; scores below a query's floor are of no use."""

    def __init__(self, n: int, k: int, floor: np.ndarray | None = None):
        self.score = np.full((n, k), _LEAST)
        self.id = np.full((n, k), _NOBODY)
        self.floor = np.full(n, _LEAST) if floor is None else floor.copy()

    def add(self, queries: np.ndarray, scores: np.ndarray, ids: np.ndarray, own: np.ndarray) -> None:
        """scores: queries x ids; candidates with the query's own id are left out. Only scores that reach a query's
        floor are sorted in."""
        k = self.score.shape[1]
        least = self.floor[queries]
        # the own id may occur any number of times: it must not count among the k best
        scores = np.where(ids[None, :] == own[:, None], _LEAST, scores)
        reach = np.flatnonzero(scores.max(1) >= least)
        if scores.shape[1] > k:
            least[reach] = np.maximum(least[reach], np.partition(scores[reach], -k, axis=1)[:, -k])
        q, c = np.nonzero(scores[reach] >= least[reach][:, None])
        q = reach[q]
        other = ids[c] != own[q]
        q, c = q[other], c[other]
        touched, q = np.unique(q, return_inverse=True)
        if not len(touched):
            return
        row = np.concatenate([np.repeat(np.arange(len(touched)), k), q])
        score = np.concatenate([self.score[queries[touched]].ravel(), scores[touched[q], c]])
        id_ = np.concatenate([self.id[queries[touched]].ravel(), ids[c]])
        order = np.lexsort((id_, -np.maximum(score, -(1 << 62)), row))
        first = np.searchsorted(row[order], np.arange(len(touched)))
        best = order[(first[:, None] + np.arange(k)[None, :]).ravel()]
        at = queries[touched]
        self.score[at] = score[best].reshape(-1, k)
        self.id[at] = id_[best].reshape(-1, k)
        self.floor[at] = np.maximum(self.floor[at], self.score[at, -1])


def products(a: np.ndarray, b: np.ndarray, whole: bool) -> np.ndarray:
    """Exact inner products of whole numbers: in doubles where these hold them, else in 64-bit integers."""
    return np.rint(a @ b.T).astype(np.int64) if not whole else a.astype(np.int64) @ b.astype(np.int64).T


def dual_search(queries: CoverTree, query_ids: np.ndarray, points: CoverTree, point_ids: np.ndarray, k: int = K, floor: np.ndarray | None = None) -> tuple[Best, int]:
    """(k best of every query, number of inner products computed), by best-first descent of node pairs."""
    best, count = Best(len(query_ids), k, floor), 0
    if not len(query_ids) or not len(point_ids):
        return best, 0
    whole = float(np.abs(queries.x).max(initial=0)) * float(np.abs(points.x).max(initial=0)) * queries.x.shape[1] >= 2.0**53
    q_radius, p_radius = np.array(queries.radius), np.array(points.radius)
    q_centre, p_centre = queries.x[queries.centre], points.x[points.centre]

    def bounds(qs: list[int], ps: list[int]) -> np.ndarray:
        return pair_bounds(q_centre[qs], q_radius[qs], p_centre[ps], p_radius[ps])

    def worst(q: int) -> int:
        a, b = queries.span[q]
        return int(best.floor[queries.order[a:b]].min())

    work = [(-float(bounds([0], [0])[0, 0]), 0, 0)]
    while work:
        upper, q, p = heapq.heappop(work)
        if -upper < worst(q):
            continue
        q_kids, p_kids = queries.children[q], points.children[p]
        if q_kids or p_kids:
            on_q = bool(q_kids) and (not p_kids or q_radius[q] >= p_radius[p])
            qs, ps = (q_kids, [p]) if on_q else ([q], p_kids)
            values = bounds(qs, ps)
            for i, qq in enumerate(qs):
                least = worst(qq)
                for j in np.flatnonzero(values[i] >= least).tolist():
                    heapq.heappush(work, (-float(values[i, j]), qq, ps[j]))
            continue
        (a, b), (c, d) = queries.span[q], points.span[p]
        for i in range(a, b, 256):
            mine = queries.order[i : min(i + 256, b)]
            for j in range(c, d, 512):
                members = points.order[j : min(j + 512, d)]
                scores = products(queries.x[mine], points.x[members], whole)
                count += scores.size
                best.add(mine, scores, point_ids[members], query_ids[mine])
    return best, count


def quantised(vectors: DataFrame, column: str = "embedding", scale: int = SCALE) -> DataFrame:
    """vec_id, v array<long>: floor(scale x) of the vectors without null or non-finite components."""
    finite = lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf")))
    usable = F.col("vec_id").isNotNull() & F.col(column).isNotNull() & F.forall(F.col(column).cast("array<double>"), finite)
    return only(vectors, "vec_id", column).where(usable).select("vec_id", F.transform(F.col(column).cast("array<double>"), lambda x: F.floor(x * scale)).alias("v"))


def _matrix(column: pa.Array, width: int) -> np.ndarray:
    """Rows of a list column, padded with zeros."""
    size = np.diff(np.asarray(column.offsets))
    out = np.zeros((len(column), width), np.int64)
    out[np.repeat(np.arange(len(column)), size), np.arange(size.sum()) - np.repeat(np.cumsum(size) - size, size)] = np.asarray(column.flatten())
    return out


def top_cells(sample: np.ndarray, cells: int = CELLS, leaf: int = LEAF) -> np.ndarray:
    """Centres of the leaves of the sample's cover tree."""
    tree = CoverTree(sample, leaf, cells)
    return tree.x[[tree.centre[i] for i in tree.leaves()]]


def assigned(rows: DataFrame, centres: np.ndarray, width: int) -> DataFrame:
    """vec_id, v, row, cell, away: each row with its nearest centre and the distance to it."""
    squares = (centres**2).sum(1)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lean_worker()
        for batch in batches:
            for a in range(0, batch.num_rows, 1024):
                part = batch.slice(a, 1024)
                x = _matrix(part.column(1), width).astype(np.float64)
                gap = (x**2).sum(1)[:, None] + squares[None, :] - 2 * (x @ centres.T)
                cell = gap.argmin(1)
                away = np.sqrt(np.maximum(gap[np.arange(len(x)), cell], 0))
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(cell.astype(np.int32)), pa.array(away)], names=["vec_id", "v", "row", "cell", "away"])

    return rows.mapInArrow(run, "vec_id long, v array<long>, row long, cell int, away double")


def blocks(rows: DataFrame, width: int, kind: str, per_block: int) -> DataFrame:
    """cell int, slot int, ids binary, data binary: each cell's rows dealt to as many blocks as its size asks for."""
    sizes = rows.groupBy("cell").agg(F.ceil(F.count(F.lit(1)) / F.lit(per_block)).cast("int").alias("slots"))
    dealt = rows.join(F.broadcast(sizes), "cell").withColumn("slot", F.pmod(F.xxhash64("row"), F.col("slots")).cast("int"))  # at most CELLS rows

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lean_worker()
        key: tuple[int, int] | None = None
        ids: list[np.ndarray] = []
        held: list[np.ndarray] = []

        def packed() -> pa.RecordBatch:
            out = pa.RecordBatch.from_arrays(
                [pa.array([key[0]], pa.int32()), pa.array([key[1]], pa.int32()), pa.array([np.concatenate(ids).tobytes()], pa.binary()), pa.array([np.concatenate(held).tobytes()], pa.binary())],
                names=["cell", "slot", "ids", "data"],
            )
            ids.clear()
            held.clear()
            return out

        for batch in batches:
            cell, slot, vec = (np.asarray(batch.column(i)) for i in range(3))
            x = _matrix(batch.column(3), width).astype(kind)
            new = np.flatnonzero(np.concatenate([[True], (cell[1:] != cell[:-1]) | (slot[1:] != slot[:-1])])) if len(cell) else np.zeros(0, np.int64)
            for a, b in zip(new.tolist(), [*new[1:].tolist(), len(cell)], strict=False):
                here = (int(cell[a]), int(slot[a]))
                if key != here and ids:
                    yield packed()
                key = here
                ids.append(vec[a:b].astype(np.int64))
                held.append(x[a:b])
        if ids:
            yield packed()

    ordered = dealt.select("cell", "slot", "vec_id", "v").repartition("cell", "slot").sortWithinPartitions("cell", "slot")
    return ordered.mapInArrow(run, "cell int, slot int, ids binary, data binary")


class _Trees:
    """The trees of the last few blocks that a worker has seen."""

    def __init__(self, width: int, kind: str):
        self.width, self.kind, self.kept = width, kind, {}

    def __call__(self, data: bytes) -> CoverTree:
        if data not in self.kept:
            if len(self.kept) >= 4:
                self.kept.clear()
            self.kept[data] = CoverTree(np.frombuffer(data, self.kind).reshape(-1, self.width))
        return self.kept[data]


def top_k(vectors: DataFrame, is_query: Column, k: int = K, column: str = "embedding", rows: int = BLOCK, sample: int = SAMPLE, cells: int = CELLS) -> DataFrame:
    """query_id, rank, vec_id, score: the k best other vectors of each distinct query row."""
    spark = vectors.sparkSession
    whole = stored(quantised(vectors, column).withColumn("row", F.monotonically_increasing_id()), "vectors")
    shape = whole.agg(F.max(F.size("v")).alias("width"), F.max(F.array_max(F.transform("v", lambda x: F.abs(x)))).alias("most")).first()
    width, most = max(int(shape["width"] or 0), 1), int(shape["most"] or 0)
    kind = "int16" if most < 1 << 15 else "int32" if most < 1 << 31 else "int64"
    first = whole.select("row", "v").orderBy(F.xxhash64("row"), "row").limit(sample).collect()
    centres = np.zeros((1, width))
    if first:
        picked = np.zeros((len(first), width))
        for i, r in enumerate(first):
            picked[i, : len(r["v"])] = r["v"]
        centres = top_cells(picked, cells)
    placed = stored(assigned(whole, centres, width), "placed")
    candidates = stored(blocks(placed, width, kind, rows), "candidate-blocks")
    asked = placed.where(is_query).dropDuplicates(["vec_id", "v"])
    queries = stored(blocks(asked, width, kind, rows), "query-blocks")

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """The k best of every query of a pair of blocks that reach its floor."""
        lean_worker()
        tree = _Trees(width, kind)
        for batch in batches:
            for r in range(batch.num_rows):
                cell, slot, q_ids, q_data, floors, ids, data = (batch.column(c)[r].as_py() for c in range(7))
                queried, point_ids = np.frombuffer(q_ids, np.int64), np.frombuffer(ids, np.int64)
                best, _ = dual_search(tree(q_data), queried, tree(data), point_ids, k, np.frombuffer(floors, np.int64))
                real = best.id != _NOBODY
                number = np.repeat(np.arange(len(queried)), real.sum(1))
                place = [pa.array(np.full(len(number), x, np.int32)) for x in (cell, slot)]
                yield pa.RecordBatch.from_arrays([*place, pa.array(number), pa.array(queried[number]), pa.array(best.id[real]), pa.array(best.score[real])], names=["q_cell", "q_slot", "number", "query_id", "vec_id", "score"])

    def thresholds(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lean_worker()
        tree = _Trees(width, kind)
        for batch in batches:
            for r in range(batch.num_rows):
                cell, slot, q_ids, q_data, ids, data = (batch.column(c)[r].as_py() for c in range(6))
                queried = np.frombuffer(q_ids, np.int64)
                best = Best(len(queried), k) if data is None else dual_search(tree(q_data), queried, tree(data), np.frombuffer(ids, np.int64), k)[0]
                yield pa.RecordBatch.from_arrays([pa.array([cell], pa.int32()), pa.array([slot], pa.int32()), pa.array([best.floor.tobytes()], pa.binary()), pa.array([int(best.floor.min())])], names=["cell", "slot", "floors", "worst"])

    # what is known of the cells, at most CELLS rows, goes to the driver
    of_rows = {r["cell"]: r for r in placed.groupBy("cell").agg(F.max("away").alias("radius"), F.ceil(F.count(F.lit(1)) / F.lit(rows)).cast("int").alias("slots")).collect()}
    slots = F.broadcast(spark.createDataFrame([(c, r["slots"]) for c, r in of_rows.items()], "cell int, slots int"))
    near = candidates.select("cell", F.col("slot").alias("one"), "ids", "data")
    asking = queries.select("cell", "slot", F.col("ids").alias("q_ids"), F.col("data").alias("q_data"))
    met = asking.join(slots, "cell").withColumn("one", F.pmod("slot", "slots")).join(near, ["cell", "one"], "left")
    floors = stored(met.select("cell", "slot", "q_ids", "q_data", "ids", "data").mapInArrow(thresholds, "cell int, slot int, floors binary, worst long"), "floors")

    # pairs of cells that can hold a neighbour
    of_queries = {r["cell"]: r for r in floors.groupBy("cell").agg(F.min("worst").alias("worst")).collect()}
    qs, ps = sorted(of_queries), sorted(of_rows)
    widened = lambda cs: np.array([of_rows[c]["radius"] * (1 + 1e-9) + 1e-3 for c in cs])
    able = pair_bounds(centres[qs], widened(qs), centres[ps], widened(ps)) >= np.array([of_queries[c]["worst"] for c in qs], float)[:, None] if qs else np.zeros((0, 0), bool)
    reached = [(qs[i], ps[j], of_rows[ps[j]]["slots"]) for i, j in zip(*np.nonzero(able), strict=True)]
    meet = spark.createDataFrame([(int(a), int(b), int(n)) for a, b, n in reached], "q_cell int, cell int, slots int")
    asking = asking.join(floors, ["cell", "slot"]).select(F.col("cell").alias("q_cell"), F.col("slot").alias("q_slot"), "q_ids", "q_data", "floors")
    pairs = asking.join(meet, "q_cell").withColumn("slot", F.explode(F.sequence(F.lit(0), F.col("slots") - 1))).join(candidates, ["cell", "slot"])
    pairs = pairs.select("q_cell", "q_slot", "q_ids", "q_data", "floors", "ids", "data")
    found = pairs.mapInArrow(search, "q_cell int, q_slot int, number long, query_id long, vec_id long, score long")
    order = Window.partitionBy("q_cell", "q_slot", "number").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op9_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return top_k(spark.read.parquet(f"{sf_dir}/embeddings.parquet"), F.col("vec_id") % 20 == 0)


SQL = {
    "op9_top_k": f"""
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: floor({SCALE} * x::DOUBLE)::BIGINT) AS v FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
q AS (SELECT DISTINCT vec_id, v FROM v WHERE vec_id % 20 = 0),
s AS (SELECT q.vec_id AS query_id, q.v AS asked, c.vec_id, list_inner_product(q.v::DOUBLE[], c.v::DOUBLE[])::BIGINT AS score FROM q JOIN v c ON q.vec_id <> c.vec_id),
r AS (SELECT *, row_number() OVER (PARTITION BY query_id, asked ORDER BY score DESC, vec_id) AS rank FROM s)
SELECT query_id, rank::INTEGER AS rank, vec_id, score FROM r WHERE rank <= {K}
""",
}
