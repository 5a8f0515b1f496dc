"""Byte-level BPE encoding and decoding (operator 3).

Slice borders come from class arrays and scans (pretokens); each slice then goes through a cache of merged slices, and
the slices that are not in it are merged pair by pair by rank, side by side. Encoded rows keep the byte offset of every token, so any part
of a text can be decoded from its ids. The vocabulary path is a parameter; executors open their own installed copy.

Defined cases: null and empty texts have no ids; very long texts are passes of their own; repeated rows are encoded
each; a null doc_id stays null; an empty table gives an empty result; extra columns are ignored by the query.
"""

from __future__ import annotations

import base64
import bisect
import hashlib
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from .common import only, span_hashes, text_chunks
from .pretokens import code_points, slice_starts

VOCABULARY = "byte_bpe_50k.tiktoken"
#: Merged slices that a worker remembers before it starts afresh.
CACHE = 500_000
#: Bytes above which a slice is merged by itself.
LONG = 64
NONE = np.int64(1 << 40)


class Merger:
    """Merges slices by rank and remembers them: sorted hashes of slices point into one pool of ids."""

    def __init__(self, path: str):
        with open(path, "rb") as file:
            self.ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, file)}
        self.vocabulary = {i: token for token, i in self.ranks.items()}
        self.written = {i: str(i) for i in self.vocabulary}
        self.single = np.array([self.ranks[bytes([b])] for b in range(256)], np.int64)
        pairs = {}
        for token, rank in self.ranks.items():
            for k in range(1, len(token)):
                left, right = self.ranks.get(token[:k]), self.ranks.get(token[k:])
                if left is not None and right is not None:
                    pairs[left << 20 | right] = rank
        keys = np.fromiter(pairs, np.int64, len(pairs))
        order = np.argsort(keys)
        self.keys, self.merged = keys[order], np.fromiter(pairs.values(), np.int64, len(pairs))[order]
        self.seed = 4
        self.forget()

    def forget(self) -> None:
        self.known, self.check = np.zeros(0, np.uint64), np.zeros(0, np.uint64)
        self.at, self.size, self.pool = np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.int32)

    def ids(self, data: np.ndarray, s: np.ndarray, e: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all slices in order, number of ids up to each slice). Two 64-bit hashes identify a slice; should they
        ever disagree, the chunk is done again with other hashes."""
        code, check = span_hashes(data, s, e, self.seed), span_hashes(data, s, e, self.seed + 1)
        values, first, which = np.unique(code, return_index=True, return_inverse=True)
        if len(self.known) + len(values) > CACHE:
            self.forget()
        place = np.searchsorted(self.known, values)
        near = np.minimum(place, max(0, len(self.known) - 1))
        hit = self.known[near] == values if len(self.known) else np.zeros(len(values), bool)
        if (check[first][which] != check).any() or (self.check[near[hit]] != check[first][hit]).any():
            self.seed += 2
            self.forget()
            return self.ids(data, s, e)
        at, size = np.zeros(len(values), np.int64), np.zeros(len(values), np.int64)
        at[hit], size[hit] = self.at[near[hit]], self.size[near[hit]]
        new = np.flatnonzero(~hit)
        if len(new):
            a, b = s[first[new]], e[first[new]]
            long = b - a > LONG
            flat, bounds = self.merge(data, a[~long], b[~long])
            size[new[~long]], at[new[~long]] = np.diff(bounds), bounds[:-1] + len(self.pool)
            extra, end = [flat], len(self.pool) + len(flat)
            for k in np.flatnonzero(long):
                extra.append(np.array(self._merge_long(data[a[k] : b[k]].tobytes()), np.int32))
                at[new[k]], size[new[k]], end = end, len(extra[-1]), end + len(extra[-1])
            self.pool = np.concatenate([self.pool, *extra])
            for name, add in (("known", values), ("check", check[first]), ("at", at), ("size", size)):
                setattr(self, name, np.insert(getattr(self, name), place[new], add[new]))
        upto = np.concatenate([[0], np.cumsum(size[which])])
        return self.pool[np.repeat(at[which] - upto[:-1], size[which]) + np.arange(upto[-1])], upto

    def rank(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        key = left << 20 | right
        at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        return np.where(self.keys[at] == key, self.merged[at], NONE)

    def merge(self, data: np.ndarray, s: np.ndarray, e: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all spans of bytes, their bounds): every round merges the first lowest-ranked pair of every span."""
        size = e - s
        seq = np.repeat(np.arange(len(s)), size)
        head = np.concatenate([[0], np.cumsum(size)])
        sym = self.single[data[np.arange(head[-1]) + (s - head[:-1])[seq]]]
        rank = np.full(len(sym), NONE)
        inner = np.flatnonzero(seq[1:] == seq[:-1])
        rank[inner] = self.rank(sym[inner], sym[inner + 1])
        done: list[tuple[np.ndarray, np.ndarray]] = []
        while len(sym):
            first = np.flatnonzero(np.concatenate([[True], seq[1:] != seq[:-1]]))
            lengths = np.diff(np.append(first, len(sym)))
            low = np.repeat(np.minimum.reduceat(rank, first), lengths)
            over = low == NONE
            if over.any():
                done.append((seq[over], sym[over]))
                sym, seq, rank, low = sym[~over], seq[~over], rank[~over], low[~over]
                if not len(sym):
                    break
            hit = np.flatnonzero(rank == low)
            at = hit[np.concatenate([[True], seq[hit[1:]] != seq[hit[:-1]]])]
            sym[at] = low[at]
            keep = np.ones(len(sym), bool)
            keep[at + 1] = False
            at = at - np.arange(len(at))  # one symbol went from each sequence before it
            sym, seq, rank = sym[keep], seq[keep], rank[keep]
            for i in (at, at[at > 0] - 1):
                next_ = np.minimum(i + 1, len(sym) - 1)
                rank[i] = np.where((next_ > i) & (seq[i] == seq[next_]), self.rank(sym[i], sym[next_]), NONE)
        seq, sym = (np.concatenate(x) for x in zip(*done, strict=True)) if done else (seq, sym)
        sym = sym[np.argsort(seq, kind="stable")]
        return sym.astype(np.int32), np.concatenate([[0], np.cumsum(np.bincount(seq, minlength=len(s)))])

    def _merge_long(self, piece: bytes) -> list[int]:
        """The same by a heap over a linked list, for a slice with many merges."""
        import heapq

        n, ranks = len(piece), self.ranks
        end = list(range(1, n + 1))  # part at i is piece[i : end[i]], 0 where it was merged away
        left = list(range(-1, n - 1))
        heap = [(r, i, i + 2) for i in range(n - 1) if (r := ranks.get(piece[i : i + 2])) is not None]
        heapq.heapify(heap)
        while heap:
            _, i, to = heapq.heappop(heap)
            j = end[i]
            if not j or j >= n or end[j] != to:
                continue
            end[i], end[j] = to, 0
            if to < n:
                left[to] = i
                if (r := ranks.get(piece[i : end[to]])) is not None:
                    heapq.heappush(heap, (r, i, end[to]))
            if (k := left[i]) >= 0 and (r := ranks.get(piece[k:to])) is not None:
                heapq.heappush(heap, (r, k, to))
        return [ranks[piece[i : end[i]]] for i in range(n) if end[i]]


@cache
def merger(path: str) -> Merger:
    return Merger(path)


def default_path(name: str = VOCABULARY) -> str:
    from echotrace import _tokenizer_assets

    return _tokenizer_assets.path(name)


def encode_rows(data: np.ndarray, offsets: np.ndarray, merged: Merger) -> Iterator[list[int]]:
    """The ids of each row of a chunk."""
    _, points, at = code_points(data, offsets)
    starts = slice_starts(points, at[:-1])
    if not len(starts):
        yield from ([] for _ in offsets[1:])
        return
    s = starts if len(points) == len(data) else np.flatnonzero((data & 0xC0) != 0x80)[starts]
    ids, upto = merged.ids(data, s, np.append(s[1:], len(data)))
    marks = upto[np.searchsorted(starts, at)]
    ids = ids.tolist()
    for a, b in zip(marks.tolist(), marks[1:].tolist(), strict=False):
        yield ids[a:b]


def encode(docs: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, ids array<int>, starts array<int>: the ids of each whole text and the byte offset of every token."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        merged = merger(path or default_path())
        for rows, offsets, data in text_chunks(batches):
            ids = list(encode_rows(data, offsets, merged))
            starts = [np.concatenate([[0], np.cumsum([len(merged.vocabulary[i]) for i in row])])[:-1].astype(np.int32) if row else [] for row in ids]
            yield pa.RecordBatch.from_arrays([rows.column(0), pa.array(ids, pa.list_(pa.int32())), pa.array(starts, pa.list_(pa.int32()))], names=["doc_id", "ids", "starts"])

    return only(docs, "doc_id", "text").mapInArrow(run, "doc_id long, ids array<int>, starts array<int>")


def decode(encoded: DataFrame, path: str | None = None, begin: int | None = None, end: int | None = None) -> DataFrame:
    """doc_id and the bytes that the ids of each row spell; with begin or end, only the bytes in that range of each text,
    from the tokens that the kept offsets place there."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        vocabulary = merger(path or default_path()).vocabulary
        for batch in batches:
            out = []
            for ids, starts in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                ids, starts, a, skip = ids or [], starts or [], 0, 0
                if begin:
                    a = max(bisect.bisect_right(starts, begin) - 1, 0)
                    skip = begin - starts[a] if starts else 0
                b = len(ids) if end is None else bisect.bisect_left(starts, end)
                spelt = b"".join(map(vocabulary.__getitem__, ids[a:b]))[skip:]
                out.append(spelt if end is None else spelt[: max(end - (begin or 0), 0)])
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out, pa.binary())], names=["doc_id", "bytes"])

    return only(encoded, "doc_id", "ids", "starts").mapInArrow(run, "doc_id long, bytes binary")


def round_trip(docs: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256: encodes, decodes and digests in one pass, so that ids stay in the worker."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        merged = merger(path or default_path())
        spell, write = merged.vocabulary.__getitem__, merged.written.__getitem__
        for rows, offsets, data in text_chunks(batches):
            count, ids_digest, bytes_digest = [], [], []
            for ids in encode_rows(data, offsets, merged):
                count.append(len(ids))
                ids_digest.append(hashlib.sha256(" ".join(map(write, ids)).encode()).hexdigest())
                bytes_digest.append(hashlib.sha256(b"".join(map(spell, ids))).hexdigest())
            yield pa.RecordBatch.from_arrays([rows.column(0), pa.array(count, pa.int64()), pa.array(ids_digest, pa.string()), pa.array(bytes_digest, pa.string())], names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return only(docs, "doc_id", "text").mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")


def op3_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return round_trip(spark.read.parquet(f"{sf_dir}/documents.parquet"))
