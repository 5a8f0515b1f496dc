"""Near-duplicate classes by DartMinHash (operator 7).

Signatures. A text is a weighted set of five-word shingles. The plane (weight x rank) of every possible shingle is cut
into fixed dyadic regions; a hash of (shingle, region) says how many darts hit the region (a Poisson number with the
region's area as its mean) and where. A text looks only at the regions under its weights, up to a rank at which it
expects about k ln k + 2k darts whatever its size; every dart belongs to one of k coordinates, and a coordinate keeps
its dart of least rank. Two texts agree in a coordinate with the probability of their weighted Jaccard similarity.

Classes. Texts with the same shingle set fall together by a 128-bit set hash, so copies never form pairs. The distinct
sets are the nodes of a graph, joined on bands of coordinates. Within a bucket every member is compared
with one leader, the member whose buckets are fullest, so a bucket of n members gives n - 1 pairs; pairs are checked
exactly on their texts (hot leaders are salted) and accepted ones are joined into components. Buckets that still hold
several components compare members of different components, and only those: the members outside the largest component
meet it and each other in bounded blocks, first by signature alone; texts travel only to members that have a likely
partner in their block, where an exact check gives the links that join components.

Defined cases: null, empty and blank texts have no shingles and share one class; texts under five words are one shingle
of all their words; the class id is the least doc_id of the class, null where all its ids are null; repeated rows give one
output row each; rows of one doc_id with different texts are compared each by its own; an empty table gives an empty
result; extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.components import connected
from .common import TEXT_ROWS, discard, mix64, only, span_hashes, stored, string_buffers, text_chunks, word_spans

WORDS = 5
SIMILARITY = 0.8
COORDINATES = 64
BANDS = 16
#: Lowest dyadic rank: the regions are [0, 2^LOWEST), [2^LOWEST, 2^(LOWEST + 1)), ...
LOWEST = -12
#: Coordinates in which two signatures must agree for their texts to be compared: at the similarity of 0.8 the number is
#: 51 on average and under 36 about once in 100,000 pairs (a parameter of `classes`). Members of a bucket in one block.
LEAST_EQUAL = 36
GRID = 256
#: Bytes of the bit table of a block; beyond it pairs are compared by their sorted shingles.
BITS = 48 << 20
#: Pairs of one leader that share a task.
SALT_PAIRS = 200


def shingle_sets(data: np.ndarray, offsets: np.ndarray, words: int = WORDS) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, shingle hash, count) of the distinct shingles of each text, ordered by row."""
    s, e, row = word_spans(data, offsets)
    if not len(s):
        return np.zeros(0, np.int64), np.zeros(0, np.uint64), np.zeros(0, np.int64)
    hashes = span_hashes(data, s, e, 1)
    per_row = np.bincount(row, minlength=len(offsets) - 1)
    n = len(s)
    with np.errstate(over="ignore"):
        gram = np.zeros(n, np.uint64)
        for k in range(words):
            part = np.zeros(n, np.uint64)
            left = max(n - k, 0)
            part[:left] = hashes[k:]
            same = np.zeros(n, bool)
            same[:left] = row[k:] == row[:left]
            gram = mix64(gram * np.uint64(0x9E3779B97F4A7C15) + np.where(same, part, np.uint64(0)), 2)
        first = np.concatenate([[0], np.cumsum(per_row)])[row]
        keep = (np.arange(n) - first) <= np.maximum(per_row[row] - words, 0)
        gram, row = gram[keep], row[keep]
    order = np.lexsort((gram, row))
    gram, row = gram[order], row[order]
    new = np.concatenate([[True], (gram[1:] != gram[:-1]) | (row[1:] != row[:-1])])
    at = np.flatnonzero(new)
    return row[at], gram[at], np.diff(np.append(at, len(gram)))


def _poisson(u: np.ndarray, area: float) -> np.ndarray:
    k = np.arange(int(area + 12 * np.sqrt(area) + 30))
    terms = np.exp(-area + k * np.log(area) - np.cumsum(np.log(np.maximum(k, 1))))
    return np.searchsorted(np.cumsum(terms), u, side="left")


def _unit(h: np.ndarray) -> np.ndarray:
    return (h >> np.uint64(11)).astype(np.float64) * 2.0**-53


def _darts(row: np.ndarray, shingle: np.ndarray, weight: np.ndarray, level: int, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row x coordinate, rank, dart id) of the darts in one rank level of the given weighted shingles."""
    lo, hi = (0.0, 2.0**LOWEST) if level == LOWEST else (2.0 ** (level - 1), 2.0**level)
    out = []
    w_lo, w_hi, slab = 0.0, 1.0, 0
    while True:
        under = weight > w_lo
        if not under.all():
            row, shingle, weight = row[under], shingle[under], weight[under]
        if not len(row):
            break
        region = mix64(shingle, 1000 * slab + level - LOWEST + 100)
        hits = _poisson(_unit(region), (hi - lo) * (w_hi - w_lo))
        hit = np.flatnonzero(hits)
        if len(hit):
            times = hits[hit]
            which = np.repeat(hit, times)
            nth = np.arange(len(which)) - np.repeat(np.cumsum(times) - times, times)
            with np.errstate(over="ignore"):
                dart = mix64(region[which] + nth.astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93), 3)
            inside = w_lo + (w_hi - w_lo) * _unit(mix64(dart, 4)) < weight[which] if w_lo or w_hi > 1 else np.ones(len(which), bool)
            which, dart = which[inside], dart[inside]
            out.append((row[which] * k + (mix64(dart, 5) % np.uint64(k)).astype(np.int64), lo + (hi - lo) * _unit(mix64(dart, 6)), dart))
        w_lo, w_hi, slab = w_hi, 2 * w_hi, slab + 1
    if not out:
        return np.zeros(0, np.int64), np.zeros(0), np.zeros(0, np.uint64)
    return tuple(np.concatenate(x) for x in zip(*out, strict=True))  # type: ignore[return-value]


def signatures(row: np.ndarray, shingle: np.ndarray, weight: np.ndarray, n: int, k: int = COORDINATES) -> np.ndarray:
    """n x k dart ids; rows without shingles stay 0."""
    out = np.zeros(n * k, np.uint64)
    total = np.bincount(row, weight, n)
    darts = k * np.log(k) + 2 * k
    with np.errstate(divide="ignore"):
        top = np.where(total > 0, np.maximum(np.ceil(np.log2(darts / np.maximum(total, 1e-9))), LOWEST), LOWEST - 1).astype(np.int64)
    open_ = total > 0
    level = LOWEST
    found: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
    while open_.any():
        use = open_[row]
        if not use.all():
            row, shingle, weight = row[use], shingle[use], weight[use]
        found.append(_darts(row, shingle, weight, level, k))
        ended = open_ & (top <= level)
        if ended.any():
            at, rank, dart = (np.concatenate(x) for x in zip(*found, strict=True))
            mine = ended[at // k]
            a, r, d = at[mine], rank[mine], dart[mine]
            order = np.lexsort((d, r, a))
            first = order[np.concatenate([[True], a[order][1:] != a[order][:-1]])] if len(order) else order
            full = np.zeros(n, bool)
            full[np.flatnonzero(np.bincount(a[first] // k, minlength=n) == k)] = True
            take = first[full[a[first] // k]]
            out[a[take]] = d[take]
            open_ = open_ & ~(ended & full)
            top[ended & ~full] += 1  # a coordinate is still empty: look one level higher
            found = [(at[~mine | ~full[at // k]], rank[~mine | ~full[at // k]], dart[~mine | ~full[at // k]])]
        level += 1
    return out.reshape(n, k)


def sketch(docs: DataFrame, weights: str = "set", k: int = COORDINATES, bands: int = BANDS, words: int = WORDS) -> DataFrame:
    """doc_id, th (hash of the text), set_hi, set_lo (hash of the shingle set), bands array<long>, sig (16 bits a
    coordinate); weights 'set' (1 each) or 'count'."""
    if weights not in ("set", "count"):
        raise ValueError("weights: set or count")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows, offsets, data in text_chunks(batches):
            n = len(offsets) - 1
            row, shingle, count = shingle_sets(data, offsets, words)
            weight = np.ones(len(row)) if weights == "set" else count.astype(float)
            sign = signatures(row, shingle, weight, n, k)
            first = np.searchsorted(row, np.arange(n + 1))
            keyed = shingle if weights == "set" else mix64(shingle + count.astype(np.uint64), 12)
            with np.errstate(over="ignore"):
                sums = [np.concatenate([np.zeros(1, np.uint64), np.cumsum(mix64(keyed, seed))]) for seed in (7, 8)]
                hi, lo = (mix64(x[first[1:]] - x[first[:-1]], 9).view(np.int64) for x in sums)
                band = np.zeros((n, bands), np.uint64)
                for j in range(k // bands):
                    band = mix64(band * np.uint64(0x9E3779B97F4A7C15) + sign[:, j :: k // bands][:, :bands], 10)
                band = mix64(band + np.arange(bands, dtype=np.uint64)[None, :], 11)
            some = np.diff(first) > 0
            ends = np.concatenate([[0], np.cumsum(np.where(some, bands, 0))]).astype(np.int32)
            listed = pa.ListArray.from_arrays(pa.array(ends), pa.array(band[some].ravel().view(np.int64)))
            short = pa.array([x.tobytes() for x in (sign & np.uint64(0xFFFF)).astype(np.uint16)], pa.binary())
            yield pa.RecordBatch.from_arrays([rows.column(0), rows.column(1), pa.array(hi), pa.array(lo), listed, short], names=["doc_id", "th", "set_hi", "set_lo", "bands", "sig"])

    keyed = only(docs, "doc_id", "text").select("doc_id", F.xxhash64("text").alias("th"), "text")
    return keyed.mapInArrow(run, "doc_id long, th long, set_hi long, set_lo long, bands array<long>, sig binary")


def similarities(data_a: np.ndarray, off_a: np.ndarray, data_b: np.ndarray, off_b: np.ndarray, weights: str = "set", words: int = WORDS) -> np.ndarray:
    """Exact (weighted) Jaccard similarity of the shingles of the texts of each row."""
    n = len(off_a) - 1
    sides = [shingle_sets(d, o, words) for d, o in ((data_a, off_a), (data_b, off_b))]
    row = np.concatenate([x[0] for x in sides])
    gram = np.concatenate([x[1] for x in sides])
    count = np.concatenate([np.ones(len(x[2])) if weights == "set" else x[2].astype(float) for x in sides])
    order = np.lexsort((gram, row))
    row, gram, count = row[order], gram[order], count[order]
    same = np.flatnonzero((gram[1:] == gram[:-1]) & (row[1:] == row[:-1]))
    common = np.bincount(row[same], np.minimum(count[same], count[same + 1]), n)
    union = np.bincount(row, count, n) - common
    return np.divide(common, union, out=np.ones(n), where=union > 0)


def verify(pairs: DataFrame, texts: DataFrame, similarity: float = SIMILARITY, weights: str = "set") -> DataFrame:
    """The pairs (a leader, b member) of nodes whose texts are at least so similar; leaders with many pairs are salted."""
    load = pairs.groupBy("a").agg(F.ceil(F.count(F.lit(1)) / F.lit(SALT_PAIRS)).cast("int").alias("salts"))
    left = texts.select(F.col("node").alias("a"), F.col("text").alias("text_a")).join(load, "a").withColumn("salt", F.explode(F.sequence(F.lit(0), F.col("salts") - 1))).drop("salts")
    right = pairs.join(load, "a").withColumn("salt", F.pmod(F.xxhash64("b"), F.col("salts")).cast("int")).drop("salts")
    right = right.join(texts.select(F.col("node").alias("b"), F.col("text").alias("text_b")), "b")
    joined = right.join(left, ["a", "salt"]).select("a", "b", "text_a", "text_b")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows, off_a, data_a in text_chunks(batches, "text_a"):
            off_b, data_b = string_buffers(rows.column(3))
            keep = similarities(data_a, off_a, data_b, off_b, weights) >= similarity
            yield rows.select([0, 1]).filter(pa.array(keep))

    return joined.mapInArrow(run, "a long, b long")


def _likely(reps: np.ndarray, labels: np.ndarray, bands: np.ndarray, sides: np.ndarray, sig: np.ndarray, least: int, across: bool) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Pairs (places in the block) of different labels whose signatures agree often enough; `across` takes only pairs of
    different sides. A pair that meets in several buckets is looked at in the first of them alone."""
    width = sig.shape[1] // BANDS
    for i in range(0, len(reps), 64):
        own = sig[i : i + 64]
        equal = np.zeros((len(own), len(reps)), np.uint8)
        first = np.full(equal.shape, BANDS, np.uint8)
        for band in range(BANDS - 1, -1, -1):
            whole = np.ones(equal.shape, bool)
            for c in range(band * width, (band + 1) * width):
                same = own[:, c, None] == sig[None, :, c]
                equal += same
                whole &= same
            first[whole] = band
        pick = (equal >= least) & (reps[i : i + 64, None] < reps[None, :]) & (labels[i : i + 64, None] != labels[None, :]) & (first == bands[i : i + 64, None])
        if across:
            pick &= sides[i : i + 64, None] != sides[None, :]
        p, q = np.nonzero(pick)
        yield p + i, q


def _joined(pairs: Iterator[tuple[np.ndarray, np.ndarray]], reps: np.ndarray, labels: np.ndarray, texts: list[str], similarity: float, weights: str) -> list[tuple[int, int]]:
    """Links that join the labels of one block of a bucket: a spanning forest of the pairs that are similar enough."""
    raw = [t.encode() for t in texts]
    row, gram, count = shingle_sets(np.frombuffer(b"".join(raw), np.uint8), np.concatenate([[0], np.cumsum([len(t) for t in raw])]).astype(np.int64))
    value = np.ones(len(row), np.int64) if weights == "set" else count
    if weights == "count":  # the n-th occurrence of a shingle is an element of its own
        times = np.repeat(np.arange(len(row)), count)
        nth = np.arange(len(times)) - np.repeat(np.cumsum(count) - count, count)
        row, gram, value = row[times], mix64(gram[times] + nth.astype(np.uint64), 13), np.ones(len(times), np.int64)
    size = np.bincount(row, value, len(reps))
    # only shingles of two members or more can be common: one bit each
    values, which, often = np.unique(gram, return_inverse=True, return_counts=True)
    place = np.cumsum(often > 1) - 1
    shared = often[which] > 1
    across = -(-max(1, int((often > 1).sum())) // 8)
    dense = across * len(reps) <= BITS
    bits = np.zeros((len(reps), across if dense else 1), np.uint8)
    if dense:
        np.bitwise_or.at(bits, (row[shared], place[which[shared]] >> 3), (1 << (place[which[shared]] & 7)).astype(np.uint8))
    begin = np.searchsorted(row, np.arange(len(reps) + 1))
    parent = {int(x): int(x) for x in np.unique(labels)}

    def root(x: int) -> int:
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    links = []
    step = max(1, (8 << 20) // bits.shape[1])
    for p, q in pairs:
        for k in range(0, len(p), step):
            a, b = p[k : k + step], q[k : k + step]
            if dense:
                common = np.bitwise_count(bits[a] & bits[b]).sum(1)
            else:  # shingles are sorted and distinct within a member
                common = np.array([len(np.intersect1d(gram[begin[x] : begin[x + 1]], gram[begin[y] : begin[y + 1]], assume_unique=True)) for x, y in zip(a.tolist(), b.tolist(), strict=True)])
            for x, y in zip(*(v[common >= similarity * (size[a] + size[b] - common)].tolist() for v in (a, b)), strict=True):
                u, v = root(int(labels[x])), root(int(labels[y]))
                if u != v:
                    parent[max(u, v)] = min(u, v)
                    links.append((int(reps[x]), int(reps[y])))
    return links


_MEMBER = "bucket long, kind int, x int, y int, band int, rep long, label long, side int, sig binary"
_BLOCK = ("bucket", "kind", "x", "y")


def _by_block(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[tuple, list[tuple]]]:
    """(block, its rows) of rows that come sorted by block."""
    group: list[tuple] = []
    now = None
    for batch in batches:
        for row in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            if row[:4] != now:
                if group:
                    yield now, group
                group, now = [], row[:4]
            group.append(row[4:])
    if group:
        yield now, group


def _arrays(rows: list[tuple]) -> tuple[np.ndarray, ...]:
    band, rep, label, side = (np.array([r[k] for r in rows]) for k in range(4))
    return rep, label, band, side, np.frombuffer(b"".join(r[4] for r in rows), np.uint16).reshape(len(rows), -1)


def in_blocks(members: DataFrame, block: int) -> DataFrame:
    """Members of mixed buckets (bucket, band, rep, label, sig) dealt to blocks. Those of the bucket's largest label
    (side 0) need no comparison with each other: the others (side 1) meet them in blocks of kind 0, and each other in
    blocks of kind 1."""
    counts = members.groupBy("bucket", "label").agg(F.count(F.lit(1)).alias("n"))
    main = stored(counts.groupBy("bucket").agg(F.max_by("label", F.struct("n", -F.col("label"))).alias("main"), F.max("n").alias("n_main"), F.sum("n").alias("n")), "mains")  # a table of its own, so that the join below can split a hot bucket
    parts = lambda n: F.greatest(F.lit(1), F.ceil(n / F.lit(block))).cast("int")
    sized = members.join(main.select("bucket", "main", parts(F.col("n_main")).alias("mains"), parts(F.col("n") - F.col("n_main")).alias("others")), "bucket")
    sized = sized.withColumn("side", (F.col("label") != F.col("main")).cast("int"))
    sized = sized.withColumn("mine", F.pmod(F.xxhash64("rep"), F.when(F.col("side") == 0, F.col("mains")).otherwise(F.col("others"))).cast("int"))
    upto = lambda n: F.sequence(F.lit(0), F.col(n) - 1)
    place = lambda kind, x, y: F.struct(F.lit(kind).alias("kind"), x.alias("x"), y.alias("y"))
    mine = F.col("mine")
    as_main = F.transform(upto("others"), lambda x: place(0, x, mine))
    as_other = F.concat(F.transform(upto("mains"), lambda y: place(0, mine, y)), F.transform(upto("others"), lambda z: place(1, F.least(mine, z), F.greatest(mine, z))))
    dealt = sized.withColumn("p", F.explode(F.when(F.col("side") == 0, as_main).otherwise(as_other)))
    return dealt.select("bucket", "p.kind", "p.x", "p.y", F.col("band").cast("int").alias("band"), "rep", "label", "side", "sig")


def mixed_links(members: DataFrame, texts: DataFrame, similarity: float, weights: str, least: int = LEAST_EQUAL, block: int | None = None) -> DataFrame:
    """Links between the labels that meet in one bucket: a forest in each block, at most a row a member."""

    def candidates(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for key, rows in _by_block(batches):
            if len({r[2] for r in rows}) < 2:
                continue
            rep, label, band, side, sig = _arrays(rows)
            hit = np.zeros(len(rows), bool)
            for p, q in _likely(rep, label, band, side, sig, least, key[1] == 0):
                hit[p] = hit[q] = True
            found = [(*key, *r) for r, h in zip(rows, hit.tolist(), strict=True) if h]
            if found:
                yield pa.RecordBatch.from_pylist([dict(zip(names, r, strict=True)) for r in found], schema)

    def check(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for key, rows in _by_block(batches):
            rep, label, band, side, sig = _arrays(rows)
            found = _joined(_likely(rep, label, band, side, sig, least, key[1] == 0), rep, label, [r[5] or "" for r in rows], similarity, weights)
            if found:
                yield pa.RecordBatch.from_arrays([pa.array([f[0] for f in found]), pa.array([f[1] for f in found])], names=["a", "b"])

    names = [c.split()[0] for c in _MEMBER.split(", ")]
    kinds = {"long": pa.int64(), "int": pa.int32(), "binary": pa.binary()}
    schema = pa.schema([(n, kinds[c.split()[1]]) for n, c in zip(names, _MEMBER.split(", "), strict=True)])
    ordered = lambda df: df.repartition(*_BLOCK).sortWithinPartitions(*_BLOCK)
    likely = ordered(in_blocks(members, block or GRID)).mapInArrow(candidates, _MEMBER)
    return ordered(likely.join(texts.select(F.col("node").alias("rep"), "text"), "rep").select(*names, "text")).mapInArrow(check, "a long, b long")


def classes(docs: DataFrame, similarity: float = SIMILARITY, weights: str = "set", least: int = LEAST_EQUAL) -> DataFrame:
    """doc_id, class_id (least doc_id of the class) for every row of `docs`."""
    sketched = stored(sketch(docs, weights), "sketch", TEXT_ROWS)
    # one node a shingle set, with the row whose text stands for it
    order = F.struct(F.col("doc_id").isNull(), "doc_id", "th")
    sets = sketched.groupBy("set_hi", "set_lo").agg(F.min_by(F.struct("doc_id", "th", "bands", "sig"), order).alias("s"))
    nodes = stored(sets.select("set_hi", "set_lo", "s.*", F.monotonically_increasing_id().alias("node")), "sets")
    buckets = nodes.select("node", F.posexplode("bands").alias("band", "bucket"))
    sizes = buckets.groupBy("bucket").agg(F.count(F.lit(1)).alias("size")).where("size > 1")
    members = stored(buckets.join(sizes, "bucket"), "buckets")
    fame = members.groupBy("node").agg(F.sum("size").alias("fame"))
    wanted = nodes.join(members.select("node").distinct(), "node", "left_semi").select("node", F.col("doc_id").alias("_id"), F.col("th").alias("_th"))
    keyed = only(docs, "doc_id", "text").withColumn("th", F.xxhash64("text"))
    texts = stored(keyed.join(wanted, keyed["doc_id"].eqNullSafe(wanted["_id"]) & (keyed["th"] == wanted["_th"])).select("node", "text").dropDuplicates(["node"]), "texts")

    # first every member against its bucket's leader
    famed = members.join(fame, "node")
    leader = famed.groupBy("bucket").agg(F.max_by("node", F.struct("fame", -F.col("node"))).alias("a"))
    pairs = stored(members.select("bucket", F.col("node").alias("b")).join(leader, "bucket").where("a <> b").select("a", "b").distinct(), "pairs")
    links = stored(verify(pairs, texts, similarity, weights), "links", TEXT_ROWS)
    labels = connected(links).select("node", "label")

    # then the buckets that still hold several components
    label = members.join(labels, "node", "left").withColumn("label", F.coalesce("label", "node")).select("bucket", "band", F.col("node").alias("rep"), "label")
    label = stored(label, "labelled")
    several = label.groupBy("bucket").agg(F.min("label").alias("low"), F.max("label").alias("high")).where("low < high").select("bucket")
    mixed = label.join(several, "bucket", "left_semi").join(nodes.select(F.col("node").alias("rep"), "sig"), "rep")
    extra = stored(mixed_links(mixed, texts, similarity, weights, least), "links", TEXT_ROWS)
    if extra.limit(1).count():
        labels = connected(links.unionByName(extra)).select("node", "label")
    for table in (texts, label):
        discard(table)
    named = stored(nodes.join(labels, "node", "left").select("set_hi", "set_lo", "doc_id", F.coalesce("label", "node").alias("label")), "named")
    ids = named.groupBy("label").agg(F.min("doc_id").alias("class_id"))
    named = named.join(ids, "label").select("set_hi", "set_lo", "class_id")
    return sketched.select("doc_id", "set_hi", "set_lo").join(named, ["set_hi", "set_lo"]).select("doc_id", "class_id")


def keep_one(docs: DataFrame, similarity: float = SIMILARITY, weights: str = "set") -> DataFrame:
    """One row of `docs`, all columns, of each class: that of the least doc_id. A row is told by its doc_id and text, so
    a null doc_id (which comes last) or one that several texts share is a row like others."""
    keyed = docs.withColumn("_row", F.xxhash64(docs["doc_id"].isNull(), docs["doc_id"], docs["text"].isNull(), docs["text"]))
    named = classes(keyed.select(F.col("_row").alias("doc_id"), "text"), similarity, weights).select(F.col("doc_id").alias("_row"), "class_id").distinct()
    order = F.struct(F.col("doc_id").isNull(), F.col("doc_id"), F.col("_row"))
    kept = keyed.select("_row", "doc_id").distinct().join(named, "_row").groupBy("class_id").agg(F.min_by("_row", order).alias("_row")).select("_row")
    return keyed.join(kept, "_row", "left_semi").dropDuplicates(["_row"]).select(*docs.columns)


def op7_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classes(spark.read.parquet(f"{sf_dir}/documents.parquet"))
