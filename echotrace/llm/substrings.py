"""Suffix-array dedup (operator 1): bytes covered by a long string that also starts anywhere else.

A string of `length` bytes is found where its suffix shares a bucket of depth `length` with another suffix. A full
suffix array would ship every position of the corpus; here positions reach refinement only where a repeat is possible:

1. Anchors. Every window of `length` bytes picks the position of its least-hashed q-gram, so equal windows pick equal
   anchors, about one per 69 bytes. The q-gram buckets of anchors are the initial buckets of the suffix array, keyed by
   hash and counted with partial sums; singletons leave at once.
2. Hulls. The window starts that picked one anchor are a run; the bytes they cover are the run's hull. Equal hulls are one
   bucket whatever their depth, so all their starts repeat: they are counted by a cryptographic digest of 128 bits, and
   rows of offsets and digests travel, not bytes.
3. Refinement. The distinct hulls of a q-gram split on the identifier of the bytes that follow it, and on that of the
   bytes before it: a string of `length` bytes around the q-gram holds half of the rest on one side at least. Only hulls
   of a bucket that still holds two are cut from the texts. They meet in one task, which refines by bucket pointers:
   buckets of depth d are sorted on the bucket identifier d bytes further on, and the new identifiers serve the next
   depth (50, 100, 200). A bucket with more than `crowd` hulls first splits in distributed rounds over rows of hulls: each
   halves the range of starts before the q-gram, which adds common bytes, until the buckets fit a task or whole halves are
   equal. Strings are compared byte by byte before they count as equal in a task.

Matches never cross documents, and strings are judged on the input. Hot passages cost rows in proportion to their
copies: a q-gram is a key of partial sums or of a join that can be split, and a crowded bucket is spread by its halves.

Defined cases: null and empty texts have no bytes and lose none; texts under `length` bytes lose none; repeated rows are
copies of each other; a null doc_id is told apart by its text; very long texts are read in overlapping pieces; an empty
table gives an empty result; extra columns stay in `remove_repeats`.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import BASE, INVERSE, TEXT_ROWS, _powers, chunks, discard, lean_worker, mix64, only, stored, string_buffers, text_chunks

LENGTH = 200
GRAM = 64
#: Depths of the bucket refinement; each is twice the one before, the last is LENGTH.
DEPTHS = (50, 100, 200)
#: Distinct hulls of one bucket that a task takes at most (a hull has at most 2 LENGTH - GRAM bytes).
CROWD = 1_000
#: Bytes of hulls that a task refines together; bytes of text that a numpy pass works on.
BATCH = 2 << 20
PIECE = 1 << 19


def window_hashes(data: np.ndarray, width: int, seed: int = 0) -> np.ndarray:
    """Hash of the `width` bytes from every position that has so many after it in the chunk."""
    n = len(data) - width + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    with np.errstate(over="ignore"):
        sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(mix64(np.arange(256), 17 + seed)[data] * _powers(len(data), BASE)[: len(data)])])
        return mix64((sums[width:] - sums[:-width]) * _powers(len(data) + 1, INVERSE)[:n], seed)


def anchors(data: np.ndarray, offsets: np.ndarray, length: int = LENGTH, gram: int = GRAM) -> tuple[np.ndarray, ...]:
    """(row, q-gram hash, position in the row, first start, last start) of each anchor; starts are positions in the row."""
    grams = window_hashes(data, gram)
    n = len(data) - length + 1
    if n <= 0:
        return tuple(np.zeros(0, np.int64) for _ in range(5))
    with np.errstate(over="ignore"):
        # the position in the low bits: the least hash, the leftmost of equal ones
        least = (grams & np.uint64(0xFFFFFFFF00000000)) | np.arange(len(grams), dtype=np.uint64)
    width, have = length - gram + 1, 1
    while have < width:
        step = min(have, width - have)
        least = np.minimum(least[: len(least) - step], least[step:])
        have += step
    pick = (least[:n] & np.uint64(0xFFFFFFFF)).astype(np.int64)
    room = np.maximum(np.diff(offsets) - length + 1, 0)
    valid = np.repeat(offsets[:-1] - np.concatenate([[0], np.cumsum(room)])[:-1], room) + np.arange(room.sum())
    row = np.repeat(np.arange(len(room)), room)
    if not len(valid):
        return tuple(np.zeros(0, np.int64) for _ in range(5))
    pick = pick[valid]
    first = np.flatnonzero(np.concatenate([[True], (pick[1:] != pick[:-1]) | (row[1:] != row[:-1])]))
    last = np.append(first[1:], len(pick)) - 1
    row, at = row[first], pick[first]
    begin = offsets[:-1][row]
    return row, grams[at].view(np.int64), at - begin, valid[first] - begin, valid[last] - begin


def anchors_in_pieces(data: np.ndarray, offsets: np.ndarray, length: int, gram: int, piece: int = PIECE) -> tuple[np.ndarray, ...]:
    """The same; a single long text is read in overlapping pieces, each with its own window starts."""
    if len(offsets) != 2 or len(data) <= piece + length:
        return anchors(data, offsets, length, gram)
    found = []
    for a in range(0, len(data) - length + 1, piece):
        part = data[a : a + piece + length - 1]
        row, code, *places = anchors(part, np.array([0, len(part)]), length, gram)
        found.append((row, code, *(x + a for x in places)))
    return tuple(np.concatenate(x) for x in zip(*found, strict=True))


def _row_id(docs: DataFrame) -> Column:
    """doc_id, or where that is null a hash of the text in its place."""
    return F.coalesce(docs["doc_id"], F.xxhash64(F.lit("no id"), docs["text"]))


def _keyed(docs: DataFrame) -> DataFrame:
    """doc_id, the hash that tells rows of one doc_id apart, and the text."""
    return only(docs, "doc_id", "text").select(_row_id(docs).alias("doc_id"), F.xxhash64("text").alias("th"), F.coalesce("text", F.lit("")).alias("text"))


def find_anchors(docs: DataFrame, length: int, gram: int) -> DataFrame:
    """doc_id, th, grams array<long>, places array<long> (position, distance to the first and last start in one long)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows, offsets, data in text_chunks(batches, limit=PIECE):
            row, code, at, lo, hi = anchors_in_pieces(data, offsets, length, gram)
            place = at << 20 | (at - lo) << 10 | (at - hi)
            ends = pa.array(np.searchsorted(row, np.arange(len(offsets))).astype(np.int32))
            yield pa.RecordBatch.from_arrays([rows.column(0), rows.column(1), pa.ListArray.from_arrays(ends, pa.array(code)), pa.ListArray.from_arrays(ends, pa.array(place))], names=["doc_id", "th", "grams", "places"])

    return _keyed(docs).mapInArrow(run, "doc_id long, th long, grams array<long>, places array<long>")


def digest_hulls(flagged: DataFrame, length: int, gram: int) -> DataFrame:
    """gram, h1, h2 (digest of the hull), sides (identifiers of the bytes after and before the q-gram), doc_id, th, lo, hi
    of the flagged anchors; `flagged` has marks array<struct<gram,place>>."""
    half = (length - gram) // 2

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows, offsets, data in text_chunks(batches, limit=PIECE):
            marks = rows.column(3)
            flat = marks.flatten()
            owner = np.repeat(np.arange(len(marks)), np.diff(np.asarray(marks.offsets)))
            every, places = (np.asarray(flat.field(i)) for i in (0, 1))
            raw = data.tobytes()
            for a in range(0, len(owner), 20_000):
                row, code, place = owner[a : a + 20_000], every[a : a + 20_000], places[a : a + 20_000]
                at, before, after = place >> 20, place >> 10 & 1023, place & 1023
                lo, hi = at - before, at - after
                base = offsets[row]
                whole = b"".join(hashlib.blake2b(raw[x:y], digest_size=16).digest() for x, y in zip((base + lo).tolist(), (base + hi + length).tolist(), strict=True))
                digest = np.frombuffer(whole, np.int64).reshape(-1, 2)
                sides = []
                for x, y, z, w in zip((base + at).tolist(), (before >= half).tolist(), (after <= length - gram - half).tolist(), code.tolist(), strict=True):
                    sides.append(([zlib.crc32(raw[x + gram : x + gram + half], w & 0xFFFFFFFF) << 1] if z else []) + ([zlib.crc32(raw[x - half : x], w & 0xFFFFFFFF) << 1 | 1] if y else []))
                take = pa.array(row)
                yield pa.RecordBatch.from_arrays([pa.array(code), pa.array(digest[:, 0]), pa.array(digest[:, 1]), pa.array(sides, pa.list_(pa.int64())), rows.column(0).take(take), rows.column(1).take(take), pa.array(lo), pa.array(hi)], names=["gram", "h1", "h2", "sides", "doc_id", "th", "lo", "hi"])

    return flagged.select("doc_id", "th", "text", "marks").mapInArrow(run, "gram long, h1 long, h2 long, sides array<long>, doc_id long, th long, lo long, hi long")


def cut_hulls(open_: DataFrame, length: int) -> DataFrame:
    """bucket, m, n, doc_id, th, lo, hull; `open_` has doc_id, th, text and cuts array<struct<bucket,m,n,lo,hi>>."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows, offsets, data in text_chunks(batches, limit=PIECE):
            cuts = rows.column(3)
            flat = cuts.flatten()
            owner = np.repeat(np.arange(len(cuts)), np.diff(np.asarray(cuts.offsets)))
            raw = data.tobytes()
            for a in range(0, len(owner), 10_000):
                row, part = owner[a : a + 10_000], flat.slice(a, 10_000)
                bucket, m, n, lo, hi = (part.field(i) for i in range(5))
                s, e = offsets[row] + np.asarray(lo), offsets[row] + np.asarray(hi) + length
                hulls = pa.array([raw[x:y] for x, y in zip(s.tolist(), e.tolist(), strict=True)], pa.binary())
                take = pa.array(row)
                yield pa.RecordBatch.from_arrays([bucket, m, n, rows.column(0).take(take), rows.column(1).take(take), lo, hulls], names=["bucket", "m", "n", "doc_id", "th", "lo", "hull"])

    return open_.select("doc_id", "th", "text", "cuts").mapInArrow(run, "bucket long, m long, n long, doc_id long, th long, lo long, hull binary")


def refine_buckets(data: np.ndarray, starts: np.ndarray, depths: tuple[int, ...] = DEPTHS) -> np.ndarray:
    """Bucket identifier of depth depths[-1] of each start; equal identifiers mean equal strings.

    The initial buckets hold equal depths[0]-grams. A refinement sorts a bucket's positions on the bucket identifier
    found one depth further on; only positions that a start still needs and whose bucket is shared are sorted, and the
    identifiers just made are the ones read by the next depth.
    """
    q = depths[0]
    need = [starts]
    for d in reversed(depths[:-1]):
        need.append(np.unique(np.concatenate([need[-1], need[-1] + d])))
    need.reverse()
    pointer = np.full(len(data) + 1, -1, np.int64)
    codes = window_hashes(data, q, 31)[need[0]]
    pointer[need[0]] = np.unique(codes, return_inverse=True)[1]
    for d, wanted in zip(depths[:-1], need[1:], strict=True):
        bucket = pointer[wanted]
        shared = np.bincount(bucket)[bucket] > 1
        p = wanted[shared]
        key = pointer[p] * (len(data) + 1) + pointer[p + d]
        fresh = np.unique(key, return_inverse=True)[1]
        # shared buckets split; the others keep identifiers of their own beyond them
        alone = np.flatnonzero(~shared)
        updated = np.empty(len(wanted), np.int64)
        updated[shared] = fresh
        updated[alone] = (fresh.max() + 1 if len(fresh) else 0) + np.arange(len(alone))
        pointer = np.full(len(data) + 1, -1, np.int64)
        pointer[wanted] = updated
    return pointer[starts]


def _starts(hulls: list[bytes], length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(bytes of all hulls, positions of their starts, hull of each start)."""
    size = np.array([len(h) for h in hulls], np.int64)
    head = np.concatenate([[0], np.cumsum(size)])[:-1]
    room = size - length + 1
    hull = np.repeat(np.arange(len(hulls)), room)
    return np.frombuffer(b"".join(hulls), np.uint8), head[hull] + np.arange(room.sum()) - np.repeat(np.cumsum(room) - room, room), hull


def _compare(data: np.ndarray, at: np.ndarray, bucket: np.ndarray, length: int) -> None:
    """Raises unless all strings of a bucket are equal byte by byte to the bucket's first."""
    if not len(at):
        return
    leader = np.zeros(int(bucket.max()) + 1, np.int64)
    leader[bucket[::-1]] = at[::-1]
    other = leader[bucket]
    width = min(8, length)
    kind = np.dtype(np.uint64 if width == 8 else np.uint8)
    words = np.ndarray((len(data) - kind.itemsize + 1,), kind, data.tobytes(), 0, (1,))  # a number from every byte on
    for d in [*range(0, length - width, kind.itemsize), length - kind.itemsize]:
        if (words[at + d] != words[other + d]).any():
            raise RuntimeError("bucket identifiers collide")


def repeated_starts(hulls: list[bytes], known: np.ndarray, group: np.ndarray, length: int = LENGTH, depths: tuple[int, ...] = DEPTHS) -> tuple[np.ndarray, np.ndarray]:
    """(hull, start in the hull) of the starts whose string has another start in a hull of the group or in the hull
    itself; `known` marks hulls found more than once. One hull may stand in several groups."""
    data, at, hull = _starts(hulls, length)
    bucket = refine_buckets(data, at, depths)
    bucket = np.unique(bucket * (int(group[-1]) + 1) + group[hull], return_inverse=True)[1]
    weight = np.bincount(bucket, np.where(known[hull], 2, 1))[bucket]
    _compare(data, at[weight > 1], bucket[weight > 1], length)
    head = np.concatenate([[0], np.cumsum([len(h) for h in hulls])])[:-1]
    hit = (weight > 1) & ~known[hull]
    return hull[hit], at[hit] - head[hull[hit]]


def _runs(owner: np.ndarray, start: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(owner, first, last) of runs of consecutive starts."""
    if not len(owner):
        return owner, start, start
    first = np.flatnonzero(np.concatenate([[True], (owner[1:] != owner[:-1]) | (start[1:] != start[:-1] + 1)]))
    return owner[first], start[first], start[np.append(first[1:], len(start)) - 1]


_RUN = "doc_id long, th long, lo long, hi long"


def refine(members: DataFrame, length: int, depths: tuple[int, ...]) -> DataFrame:
    """Runs of repeated starts of the hulls found once; rows come sorted by bucket, whole buckets are refined together."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lean_worker()
        group: list[tuple] = []
        ready: list[list[tuple]] = []
        size = 0

        def flush() -> Iterator[pa.RecordBatch]:
            nonlocal size
            if ready:
                rows = [r for g in ready for r in g]
                owner, start = repeated_starts([r[0] for r in rows], np.array([r[1] > 1 for r in rows]), np.repeat(np.arange(len(ready)), [len(g) for g in ready]), length, depths)
                owner, first, last = _runs(owner, start)
                ids, th, lo = (np.array([r[k] for r in rows], np.int64)[owner] for k in (2, 3, 4))
                yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(th), pa.array(lo + first), pa.array(lo + last)], names=["doc_id", "th", "lo", "hi"])
            ready.clear()
            size = 0

        def close() -> None:
            nonlocal size
            if len(group) > 1:
                ready.append(group.copy())
                size += sum(len(r[0]) for r in group)
            group.clear()

        now = None
        for batch in batches:
            buckets = batch.column(0).to_pylist()
            values = zip(*(batch.column(k).to_pylist() for k in range(1, 6)), strict=True)
            for bucket, value in zip(buckets, values, strict=True):
                if bucket != now:
                    close()
                    now = bucket
                    if size > BATCH:
                        yield from flush()
                group.append(value)
        close()
        yield from flush()

    rows = members.select("bucket", "hull", "n", "doc_id", "th", "lo").repartition("bucket").sortWithinPartitions("bucket")
    return rows.mapInArrow(run, _RUN)


_HALF = "bucket long, h1 long, h2 long, a int, b int, n long, doc_id long, th long, lo long, hull binary"


def halve_hulls(members: DataFrame, length: int, gram: int) -> DataFrame:
    """Two rows of a hull at most: its starts that lie a..b bytes before the q-gram, for either half of the bucket's own
    a..b, with the hull that they cover (h1, h2: its digest). The new bucket is named by the bytes that all strings of the
    half have in common, which are more than those of the bucket."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lean_worker()
        for batch in batches:
            offsets, _ = string_buffers(batch.column(5))
            for x, y in chunks(offsets, BATCH // 8):
                part = batch.slice(x, y - x)
                hulls = part.column(5).to_pylist()
                size = np.array([len(h) for h in hulls], np.int64)
                # all windows of a hull pick one anchor, so there is one a row
                _, _, at, _, _ = anchors(np.frombuffer(b"".join(hulls), np.uint8), np.concatenate([[0], np.cumsum(size)]), length, gram)
                out = []
                for at_, bucket, n, doc_id, th, lo, hull, a, b in zip(at.tolist(), *(part.column(k).to_pylist() for k in range(8)), strict=True):
                    least = at_ - (len(hull) - length)
                    for c, d in ((a, (a + b) // 2), ((a + b) // 2 + 1, b)):
                        first, last = max(c, least), min(d, at_)
                        if first > last:
                            continue
                        name = struct.pack("<qHH", bucket, c, d)
                        core = hashlib.blake2b(hull[at_ - c : at_ + length - d], digest_size=8, salt=name).digest()
                        cut = hull[at_ - last : at_ + length - first]
                        whole = hashlib.blake2b(cut, digest_size=16, salt=name + struct.pack("<HH", first, last)).digest()
                        out.append((*struct.unpack("<q", core), *struct.unpack("<qq", whole), c, d, n, doc_id, th, lo + at_ - last, cut))
                if out:
                    kinds = (*[pa.int64()] * 3, pa.int32(), pa.int32(), *[pa.int64()] * 4, pa.binary())
                    yield pa.RecordBatch.from_arrays([pa.array(v, k) for v, k in zip(zip(*out, strict=True), kinds, strict=True)], names=["bucket", "h1", "h2", "a", "b", "n", "doc_id", "th", "lo", "hull"])

    return members.select("bucket", "n", "doc_id", "th", "lo", "hull", "a", "b").mapInArrow(run, _HALF)


def refine_crowded(members: DataFrame, length: int, gram: int, depths: tuple[int, ...], crowd: int) -> list[DataFrame]:
    """The same for buckets with too many hulls for one task, in distributed rounds over rows of hulls.

    Equal windows pick anchors at equal places, so strings of a bucket can only be equal if they start equally far before
    the q-gram. A round halves that range. Equal halves of hulls repeat in all their starts and go on as one row; a half
    whose common bytes no other hull has leaves; buckets that a task can take are refined there. The last half is a single
    start, whose common bytes are the whole string, so nothing is crowded after it.
    """
    half = (length - gram) // 2
    after = F.col("bucket").bitwiseAND(F.lit(1)) == 0  # the bucket's strings agree after the q-gram, else before it
    border = length - gram - half
    rows = members.withColumns({"a": F.when(after, 0).otherwise(border + 1), "b": F.when(after, border).otherwise(length - gram)})
    found, same = [], ["bucket", "h1", "h2"]
    while True:
        halves = stored(halve_hulls(rows, length, gram), "halves")
        one = F.min(F.struct("doc_id", "th", "lo", "hull", "a", "b")).alias("at")
        distinct = stored(halves.groupBy(*same).agg(F.sum(F.least("n", F.lit(2))).alias("n"), one).select(*same, "n", "at.*"), "halves-distinct")
        equal = halves.where("n = 1").join(distinct.where("n > 1").select(*same), same)
        found.append(equal.select("doc_id", "th", "lo", (F.col("lo") + F.length("hull") - length).alias("hi")))
        open_ = stored(distinct.groupBy("bucket").agg(F.count(F.lit(1)).alias("m"), F.count_if(F.col("n") == 1).alias("once")).where("m > 1 and once > 0").select("bucket", "m"), "halves-open")
        rows = stored(distinct.join(open_, "bucket"), "halves-members")
        found.append(refine(rows.where(F.col("m") <= crowd), length, depths))
        rows = rows.where(F.col("m") > crowd)
        if not rows.limit(1).count():
            return found


def repeated_runs(docs: DataFrame, length: int = LENGTH, gram: int = GRAM, depths: tuple[int, ...] = DEPTHS, crowd: int = CROWD) -> DataFrame:
    """doc_id, th, runs array<struct<lo,hi>>: the starts of repeated strings, by document."""
    if depths[-1] != length or any(b != 2 * a for a, b in zip(depths, depths[1:], strict=False)) or gram > length:
        raise ValueError("depths must double up to the length, the q-gram must fit into it")
    key = ["doc_id", "th"]
    found = stored(find_anchors(docs, length, gram), "anchors", TEXT_ROWS)
    every = found.select(*key, F.explode(F.arrays_zip("grams", "places")).alias("m")).select(*key, F.col("m.grams").alias("gram"), F.col("m.places").alias("place"))
    # written are tables that are read twice, and the keys of joins that a hot key must be able to split
    often = stored(every.groupBy("gram").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("gram"), "often")
    marks = every.join(often, "gram").groupBy(*key).agg(F.collect_list(F.struct("gram", "place")).alias("marks"))
    hulls = stored(digest_hulls(_keyed(docs).join(marks, key), length, gram), "hulls", TEXT_ROWS)
    discard(found)
    discard(often)
    digest = ["gram", "h1", "h2"]
    distinct = stored(hulls.groupBy(*digest).agg(F.count(F.lit(1)).alias("n"), F.min(F.struct(*key, "lo", "hi")).alias("at"), F.first("sides").alias("sides")), "distinct")
    whole = hulls.join(distinct.where("n > 1").select(*digest), digest).select(*key, "lo", "hi")
    # a bucket of depth gram + half: the q-gram and the bytes on one of its sides; the last bit tells the side
    bucket = F.xxhash64("gram", "side").bitwiseAND(F.lit(-2)).bitwiseOR(F.col("side").bitwiseAND(F.lit(1)))
    sided = distinct.select(F.explode("sides").alias("side"), "gram", "n", "at").select(bucket.alias("bucket"), "n", "at.*")
    open_ = sided.groupBy("bucket").agg(F.count(F.lit(1)).alias("m"), F.count_if(F.col("n") == 1).alias("once")).where("m > 1 and once > 0").select("bucket", "m")
    open_ = stored(open_, "open")
    cuts = sided.join(open_, "bucket").groupBy(*key).agg(F.collect_list(F.struct("bucket", "m", "n", "lo", "hi")).alias("cuts"))
    members = stored(cut_hulls(_keyed(docs).join(cuts, key), length), "members", TEXT_ROWS)
    discard(open_)
    parts = refine(members.where(F.col("m") <= crowd), length, depths)
    crowded = members.where(F.col("m") > crowd)
    if crowded.limit(1).count():
        for more in refine_crowded(crowded, length, gram, depths, crowd):
            parts = parts.unionByName(more)
    return whole.unionByName(parts).distinct().groupBy(*key).agg(F.collect_list(F.struct("lo", "hi")).alias("runs"))


def _spans(runs: list[dict], length: int) -> np.ndarray:
    """Maximal removed [start, end) byte spans from runs of starts."""
    if not runs:
        return np.zeros((0, 2), np.int64)
    x = np.array(sorted((r["lo"], r["hi"] + length) for r in runs), np.int64)
    upto = np.maximum.accumulate(x[:, 1])
    new = np.flatnonzero(np.concatenate([[True], x[1:, 0] > upto[:-1]]))
    return np.column_stack([x[new, 0], upto[np.append(new[1:], len(x)) - 1]])


def _kept(text: str | None, spans: np.ndarray) -> bytes:
    raw, at, out = (text or "").encode(), 0, []
    for a, b in spans.tolist():
        out.append(raw[at:a])
        at = b
    return b"".join([*out, raw[at:]])


def _with_runs(docs: DataFrame, runs: DataFrame) -> DataFrame:
    keyed = docs.withColumns({"_th": F.xxhash64(docs["text"]), "_row": _row_id(docs)})
    named = runs.select(F.col("doc_id").alias("_id"), F.col("th").alias("_key"), F.col("runs").alias("_runs"))
    return keyed.join(named, (keyed["_row"] == named["_id"]) & (keyed["_th"] == named["_key"]), "left").drop("_id", "_key", "_th", "_row")


def measure(docs: DataFrame, length: int = LENGTH, **options) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 of every row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lean_worker()
        for batch in batches:
            for a in range(0, batch.num_rows, 256):
                part = batch.slice(a, 256)
                out = []
                for doc_id, text, runs in zip(*(part.column(k).to_pylist() for k in range(3)), strict=True):
                    spans = _spans(runs, length)
                    kept = _kept(text, spans)
                    removed = int((spans[:, 1] - spans[:, 0]).sum())
                    out.append((doc_id, len(kept) + removed, removed, len(spans), hashlib.sha256(kept).hexdigest()))
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in zip(*out, strict=True)], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])

    plain = only(docs, "doc_id", "text")
    return _with_runs(plain, repeated_runs(docs, length, **options)).mapInArrow(run, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")


def remove_repeats(docs: DataFrame, length: int = LENGTH, **options) -> DataFrame:
    """`docs` with the repeated bytes taken out of the text; a character cut in half goes whole. A column n_chars
    follows the text where there is one. Columns and rows stay."""
    columns = docs.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lean_worker()
        for batch in batches:
            for a in range(0, batch.num_rows, 256):
                part = batch.slice(a, 256)
                text = part.column(columns.index("text")).to_pylist()
                kept = [t if not r else _kept(t, _spans(r, length)).decode("utf-8", "ignore") for t, r in zip(text, part.column(len(columns)).to_pylist(), strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array(kept, pa.string()) if c == "text" else part.column(i) for i, c in enumerate(columns)], names=columns)

    out = _with_runs(docs, repeated_runs(docs, length, **options)).mapInArrow(run, docs.schema)
    return out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in columns else out


def op1_substrings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measure(spark.read.parquet(f"{sf_dir}/documents.parquet"))
