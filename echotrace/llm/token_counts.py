"""Token counts (operator 10) by rank-synchronous array merging.

A chunk's pre-tokens are reduced to its distinct ones (by two 64-bit names, which hold all bytes of a short one) and those
that no earlier chunk of the worker counted are laid out as one ragged array of symbols. A round looks at all adjacent
pairs, finds the lowest rank of every sequence, merges all its occurrences in all sequences at once, and drops the
sequences that have no pair left; what survives is the token count. A pre-token of over LONG bytes, which would need very
many rounds, gives its merges in the same order by a heap. The string of a special token inside a text is one token, and
splits the text, as is the library's default; of two that start alike the longer one counts.

Defined cases: null and empty texts have 0 tokens; very long texts are passes of their own; repeated rows are counted
each; a null doc_id stays null; an empty table gives an empty result; extra columns are ignored by the query.
"""

from __future__ import annotations

import heapq
import json
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from .bpe import default_path
from .common import only, span_names, text_chunks
from .pretokens import code_points, slice_starts

VOCABULARY = "byte_bpe_50k.json"
LIMIT = 1024
CACHE = 400_000
#: Bytes above which a pre-token is merged by itself.
LONG = 2_048
_NONE = np.int32(np.iinfo(np.int32).max)


def byte_letters() -> list[str]:
    """The letter that stands for each byte in the vocabulary file: itself where it prints, else the next one from 256 up."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    out, spare = {b: chr(b) for b in shown}, 256
    for b in range(256):
        if b not in out:
            out[b] = chr(spare)
            spare += 1
    return [out[b] for b in range(256)]


class Counter:
    def __init__(self, path: str):
        with open(path, encoding="utf-8") as file:
            spec = json.load(file)
        vocabulary = spec["model"]["vocab"]
        self.specials = [t["content"] for t in spec["added_tokens"]]
        self.symbols = np.array([vocabulary[c] for c in byte_letters()], np.int64)
        pairs = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in spec["model"]["merges"]]
        keys = np.array([vocabulary[a] << 20 | vocabulary[b] for a, b in pairs], np.int64)
        merged = np.array([vocabulary[a + b] for a, b in pairs], np.int64)
        order = np.argsort(keys, kind="stable")
        self.keys, self.ranks, self.merged = keys[order], order.astype(np.int32), merged
        self.by_pair = dict(zip(keys.tolist(), range(len(keys)), strict=True))
        self.known: dict[tuple[int, int], int] = {}

    def rank(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        key = left << 20 | right
        at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        return np.where(self.keys[at] == key, self.ranks[at], _NONE)

    def merge(self, data: np.ndarray, s: np.ndarray, e: np.ndarray) -> np.ndarray:
        """Number of symbols that survive in each span of bytes."""
        size = e - s
        left = size.astype(np.int64)
        long = size > LONG
        for i in np.flatnonzero(long).tolist():
            left[i] = self.merge_long(self.symbols[data[s[i] : e[i]]].tolist())
        size = np.where(long, 0, size)
        seq = np.repeat(np.arange(len(s)), size)
        head = np.concatenate([[0], np.cumsum(size)])
        sym = self.symbols[data[np.arange(head[-1]) - head[seq] + s[seq]]]
        rank = np.full(len(sym), _NONE, np.int32)
        inner = np.flatnonzero(seq[1:] == seq[:-1])
        rank[inner] = self.rank(sym[inner], sym[inner + 1])
        while len(sym):
            first = np.flatnonzero(np.concatenate([[True], seq[1:] != seq[:-1]]))
            low = np.minimum.reduceat(rank, first)
            lengths = np.diff(np.append(first, len(sym)))
            alive = np.repeat(low != _NONE, lengths)
            if not alive.all():
                sym, seq, rank, low = sym[alive], seq[alive], rank[alive], np.repeat(low, lengths)[alive]
            else:
                low = np.repeat(low, lengths)
            if not len(sym):
                break
            chosen = rank == low
            # of overlapping occurrences (a a a) every second one, from the left
            at = np.flatnonzero(chosen)
            touching = np.concatenate([[False], (at[1:] == at[:-1] + 1)])
            if touching.any():
                begin = np.maximum.accumulate(np.where(touching, 0, np.arange(len(at))))
                at = at[(np.arange(len(at)) - begin) % 2 == 0]
            sym[at] = self.merged[low[at]]
            np.subtract.at(left, seq[at], 1)
            keep = np.ones(len(sym), bool)
            keep[at + 1] = False
            new = (np.cumsum(keep) - 1)[at]
            sym, seq, rank = sym[keep], seq[keep], rank[keep]
            for i in (new, new[new > 0] - 1):
                i = i[i < len(sym)]
                last = (i + 1 >= len(sym)) | (seq[i] != seq[np.minimum(i + 1, len(sym) - 1)])
                rank[i] = np.where(last, _NONE, self.rank(sym[i], sym[np.minimum(i + 1, len(sym) - 1)]))
        return left

    def merge_long(self, symbols: list[int]) -> int:
        """Number of symbols that survive in one sequence: pairs leave a heap by rank and place, over a linked list."""
        n = len(symbols)
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        ranks = self.rank(np.array(symbols[:-1], np.int64), np.array(symbols[1:], np.int64)).tolist()
        heap = [(r, i, symbols[i], symbols[i + 1]) for i, r in enumerate(ranks) if r != _NONE]
        heapq.heapify(heap)
        alive = n
        while heap:
            rank, i, a, b = heapq.heappop(heap)
            j = after[i] if symbols[i] == a else n
            if j >= n or symbols[j] != b:
                continue
            symbols[i], symbols[j], alive = int(self.merged[rank]), -1, alive - 1
            after[i] = k = after[j]
            if k < n:
                before[k] = i
            for x, y in ((before[i], i), (i, k)):
                if x >= 0 and y < n and (r := self.by_pair.get(symbols[x] << 20 | symbols[y])) is not None:
                    heapq.heappush(heap, (r, x, symbols[x], symbols[y]))
        return alive

    def count(self, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        """Tokens of each row of a chunk."""
        text, points, at = code_points(data, offsets)
        borders, special, length = at[:-1], np.zeros(0, np.int64), np.zeros(0, np.int64)
        found = []
        i = 0
        while (hits := [(k, -len(name)) for name in self.specials if (k := text.find(name, i)) >= 0]) if self.specials else ():
            k, n = min(hits)
            inside = k - n <= at[np.searchsorted(at, k, side="right")]
            if inside:
                found.append((k, -n))
            i = k - n if inside else k + 1
        if found:
            special, length = np.array(found).T
            borders = np.concatenate([borders, special, special + length])
        starts = slice_starts(points, borders)
        if not len(starts):
            return np.zeros(len(offsets) - 1, np.int64)
        heads = starts if len(points) == len(data) else np.flatnonzero((data & 0xC0) != 0x80)[starts]
        ends = np.append(heads[1:], len(data))
        code, check = span_names(data, heads, ends)
        values, first, which = np.unique(code, return_index=True, return_inverse=True)
        if (check[first][which] != check).any():
            raise RuntimeError("names of pre-tokens collide")
        known = self.known
        names = list(zip(values.tolist(), check[first].tolist(), strict=True))
        counts = np.array([known.get(name, 0) for name in names], np.int64)
        new = np.flatnonzero(counts == 0)
        if len(new):
            counts[new] = self.merge(data, heads[first[new]], ends[first[new]])
            if len(known) + len(new) > CACHE:
                known.clear()
            known.update(zip([names[i] for i in new.tolist()], counts[new].tolist(), strict=True))
        each = counts[which]
        if len(special):
            # the pieces of a special string: its first counts one, the others none
            inside = np.searchsorted(special, starts, side="right") - 1
            begun = special[np.maximum(inside, 0)]
            part = (inside >= 0) & (starts < begun + length[np.maximum(inside, 0)])
            each = np.where(part, starts == begun, each)
        return np.bincount(np.searchsorted(at, starts, side="right") - 1, each, len(offsets) - 1).astype(np.int64)


@cache
def counter(path: str) -> Counter:
    return Counter(path)


def count_tokens(docs: DataFrame, path: str | None = None, limit: int = LIMIT) -> DataFrame:
    """doc_id, n_bytes, n_tokens and over_limit of each whole text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokens = counter(path or default_path(VOCABULARY))
        for rows, offsets, data in text_chunks(batches):
            n = tokens.count(data, offsets)
            yield pa.RecordBatch.from_arrays([rows.column(0), pa.array(np.diff(offsets)), pa.array(n), pa.array(n > limit)], names=["doc_id", "n_bytes", "n_tokens", "over_limit"])

    return only(docs, "doc_id", "text").mapInArrow(run, "doc_id long, n_bytes long, n_tokens long, over_limit boolean")


def op10_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return count_tokens(spark.read.parquet(f"{sf_dir}/documents.parquet"))
