"""Token-id output (operator 2): a context-mixing range coder over ids in independently reset, checksummed blocks.

Texts become ids by the tokenizers library (each distinct piece of a word once; the rest comes from a cache), are
put into doc_id order by one range exchange, and are written as segments, one row of a Parquet container each. A segment
is an index (doc_ids, counts) and blocks of BLOCK ids. Every block starts from a blank model and carries the crc32 of its
ids, so blocks decode alone and damage stays local.

Model of a block. The probability of an id is a mixture of three predictions. Order 2 and order 1 each put theirs on one
id: the one seen last after the same two, or the same one, ids. Order 0 spreads its own over all ids, by the bit length
of the id, whose lower bits are equally likely (ids of a merge vocabulary fall in frequency with their rank); the
lengths' distribution in turn mixes an order-0 table with one of the last id's length, by weights that follow their recent
success. The weights of the three come from a table per confidence of the predictions. Counts take in every id; event
tables are made anew after 8 ids, then every 16 and after 128 every 128 ids, length tables after 16, 64, 128, 256 and then
every 512 ids.

Between two such moments the model of the encoder is a function of ids that it knows, so it works on all blocks of a
segment and all places of the period at once; only the range coder itself steps from id to id. The decoder steps with
all blocks as lanes. Arithmetic is in whole numbers only. An id is one interval out of 2^39.

Defined cases: null and empty texts are the end id alone; repeated rows are written each; rows are ordered by doc_id,
nulls first, then by text; very long texts span blocks; an empty table gives no segment and no row; extra columns are
ignored.
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .bpe import default_path
from .common import give_back, only, span_names, stored, text_chunks

VOCABULARY = "word_bpe_49k.json"
END = 1
BLOCK = 2048
LANES = 2048
MAGIC = b"ETK2"
CACHE = 1_300_000  # pieces that a worker keeps
_TABLE = 1 << 21  # slots for them
_HEAD = struct.Struct("<4sIIQII")  # magic, documents, blocks, ids, ids of a block, crc32 of these and of the index

_SLOTS = 512
_CLASSES = 17
_CONTEXTS = 10
_WIDE = 32  # columns of a row of running sums: 18 and padding, so that five halvings find a class
_BITS = 12
_ONE = 1 << _BITS
_LOWER = 15  # most lower bits of an id
_STEP = 24
_U = np.uint64
_LENGTH = np.array([int(i).bit_length() for i in range(1 << 16)], np.int32)
_CONTEXT = np.maximum(_LENGTH - 7, 0)
_PLAIN = np.maximum(np.arange(_CLASSES) - 1, 0).astype(_U)
_TOTAL = 2 * _BITS + _LOWER
_HIT = _U(_BITS + _LOWER)
_WORD, _FULL = _U(48), _U(1 << 48)


class _Mixture:
    """The lanes' adaptive tables; encoder and decoder feed them the same counts at the same moments."""

    def __init__(self, lanes: int):
        self.lanes = lanes
        self.events = np.ones((lanes * 8, 3), np.int32)
        self.order1 = np.ones((lanes, _CONTEXTS, _CLASSES), np.int32)
        self.share0 = np.full((lanes, _CLASSES), _ONE // _CLASSES, np.int32)
        self.share1 = np.full((lanes, _CONTEXTS, _CLASSES), _ONE // _CLASSES, np.int32)
        self.merit = np.zeros((2, lanes), np.int64)
        # two 16-bit halves each: where an event's or class's share begins and how long it is; the two inner borders of a row
        self.event_parts = np.zeros((lanes * 8, 3), np.uint32)
        self.event_borders = np.zeros(lanes * 8, np.uint32)
        self.class_parts = np.zeros((lanes * _CONTEXTS, _CLASSES), np.uint32)
        self.class_sums = np.full((lanes * _CONTEXTS, _WIDE), _ONE + 1, np.uint16)
        self.add_events(np.zeros(0, np.int64))
        self.add_classes(np.zeros(0, np.int64))

    def add_events(self, cells: np.ndarray) -> None:
        """cells: row x 3 + event of every id since the last time."""
        self.events += _STEP * np.bincount(cells, minlength=self.events.size).reshape(-1, 3).astype(np.int32)
        f = self.events * np.int32(_ONE - 3) // self.events.sum(1, keepdims=True, dtype=np.int32) + 1
        upto = np.cumsum(f[:, :2], 1).astype(np.uint32)
        self.event_borders = upto[:, 0] | upto[:, 1] << np.uint32(16)
        self.event_parts[:, 0] = upto[:, 0] << np.uint32(16)
        self.event_parts[:, 1] = upto[:, 0] | upto[:, 1] - upto[:, 0] << np.uint32(16)
        self.event_parts[:, 2] = upto[:, 1] | np.uint32(_ONE) - upto[:, 1] << np.uint32(16)

    def add_classes(self, cells: np.ndarray) -> None:
        """cells: (lane, context) x classes + class of every id since the last time that no prediction met. Order 0 and
        order 1 are mixed by the shares that they gave to these."""
        came = np.bincount(cells, minlength=self.order1.size).astype(np.int32).reshape(self.order1.shape)
        came *= _STEP
        self.order1 += came
        order0 = self.order1.sum(1, dtype=np.int32) - (_CONTEXTS - 1)
        self.merit >>= 1
        self.merit[0] += np.einsum("lk,lk->l", came.sum(1, dtype=np.int32), self.share0, dtype=np.int64)
        self.merit[1] += np.einsum("lck,lck->l", came, self.share1, dtype=np.int64)
        weight = (1 + 16 * self.merit // (1 + self.merit.sum(0))).astype(np.int32)
        self.share0 = order0 * np.int32(_ONE) // order0.sum(1, keepdims=True, dtype=np.int32)
        np.multiply(self.order1, _ONE, out=self.share1)
        self.share1 //= self.order1.sum(2, keepdims=True, dtype=np.int32)
        f = self.share1 * weight[1][:, None, None]
        f += (self.share0 * weight[0][:, None])[:, None]
        total = f.sum(2, keepdims=True, dtype=np.int32)
        f *= (_ONE - _CLASSES) // 2
        f //= total
        f *= 2
        f += 1
        self.class_sums[:, 0] = 0
        np.cumsum(f.reshape(-1, _CLASSES)[:, :-1], 1, out=self.class_sums[:, 1:_CLASSES], dtype=np.uint16)
        self.class_sums[:, _CLASSES] = _ONE
        wide = self.class_sums[:, : _CLASSES + 1].astype(np.uint32)
        np.bitwise_or(wide[:, :-1], wide[:, 1:] - wide[:, :-1] << np.uint32(16), out=self.class_parts)


def _slot1(last: np.ndarray) -> np.ndarray:
    """Slots of the contexts, in 16 bits with wrapping products."""
    return last * np.uint16(40503) >> np.uint16(7)


def _slot2(last: np.ndarray, before: np.ndarray) -> np.ndarray:
    return (last * np.uint16(40503) + before * np.uint16(30011) >> np.uint16(5)) & np.uint16(_SLOTS - 1)


def _periods(block: int) -> list[tuple[int, int]]:
    """Spans of places between two moments at which tables are made anew."""
    ends = [8, *range(16, 128, 16), *range(128, block, 128)]
    ends = [e for e in ends if e < block] + [block]
    return list(zip([0, *ends], ends, strict=False))


def _classes_due(place: int) -> bool:
    return place in (16, 64, 128, 256) or place % 512 == 0


def _seen_before(slot: np.ndarray, ids: np.ndarray, streaks: bool) -> tuple[np.ndarray, np.ndarray | None]:
    """For each place of each lane: the id that followed the slot's last use (0 without one), and how often in a row,
    up to 3, the slot has foretold right."""
    order = np.argsort(slot, axis=1, kind="stable")
    order += (np.arange(len(slot)) * slot.shape[1])[:, None]
    flat = order.ravel()
    slot, value = slot.ravel().take(flat), ids.ravel().take(flat)
    after = lambda x: np.concatenate([np.zeros(1, x.dtype), x[:-1]])
    same = np.concatenate([[False], slot[1:] == slot[:-1]])
    same[:: ids.shape[1]] = False
    earlier = after(value) * same
    out = np.empty_like(value)
    out[flat] = earlier
    if not streaks:
        return out.reshape(ids.shape), None
    met = same & after(value == earlier)  # the slot's last use was right
    unbroken, streak = met, met.astype(np.uint8)
    for _ in range(2):
        unbroken = met & after(unbroken)
        streak += unbroken
    trust = np.empty_like(streak)
    trust[flat] = streak
    return out.reshape(ids.shape), trust.reshape(ids.shape)


def _foretold(grid: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(event, row of the event table within the lane) of each id, by place and lane; 0: order 2 was right, 1: order 1 was, 2: neither."""
    event, row = np.empty(grid.shape[::-1], np.uint8), np.empty(grid.shape[::-1], np.uint8)
    for a in range(0, len(grid), 64):
        ids = grid[a : a + 64]
        last, before = np.zeros_like(ids), np.zeros_like(ids)
        last[:, 1:], before[:, 2:] = ids[:, :-1], ids[:, :-2]
        one, _ = _seen_before(_slot1(last), ids, False)
        two, trust = _seen_before(_slot2(last, before), ids, True)
        met = ids != two
        event[:, a : a + 64] = (met + (met & (ids != one)).astype(np.uint8)).T
        row[:, a : a + 64] = (2 * trust + (one == two)).T
    return event, row


def _lanes(n: int, block: int) -> np.ndarray:
    """Lengths of the blocks of n ids: all full but the last."""
    count = max(1, -(-n // block))
    out = np.full(count, block, np.int64)
    out[-1] = n - block * (count - 1)
    return out


def encode_blocks(ids: np.ndarray, block: int = BLOCK, together: int = 1024) -> list[bytes]:
    """The coded blocks of a run of ids, so many in step."""
    step = block * together
    return [coded for a in range(0, max(1, len(ids)), step) for coded in _encode_in_step(ids[a : a + step], block)]


def _encode_in_step(ids: np.ndarray, block: int) -> list[bytes]:
    length = _lanes(len(ids), block)
    lanes, steps = len(length), max(1, int(length[0]))
    grid = np.zeros(lanes * steps, np.uint16)
    grid[: len(ids)] = ids
    grid = grid.reshape(lanes, steps)
    event, row = _foretold(grid)
    grid = np.ascontiguousarray(grid.T)
    lane = np.arange(lanes)
    model = _Mixture(lanes)
    low, range_ = np.zeros(lanes, _U), np.full(lanes, 0xFFFFFFFFFFFFFFFF, _U)
    width = 3 * steps + 8
    out = np.zeros((lanes, width), np.int32)
    flat = out.ravel()
    at = lane * width + 1  # word 0 takes a carry out of the first
    classes: list[np.ndarray] = []
    last = np.zeros(lanes, np.uint16)
    rows, contexts = (lane * 24).astype(np.int32), (lane * _CONTEXTS).astype(np.int32)
    for a, b in _periods(steps):
        own, happened = grid[a:b], event[a:b]
        cell = rows + row[a:b] * np.uint8(3)
        cell += happened
        parts = model.event_parts.ravel().take(cell)
        share = (parts >> np.uint32(16)).astype(_U)
        begin, size = (parts & np.uint32(0xFFFF)).astype(_U) << _HIT, share << _HIT
        free = np.flatnonzero(happened.ravel() == 2)
        id_ = own.ravel().take(free)
        place = (contexts + _CONTEXT.take(np.concatenate([last[None], own[:-1]]))).ravel().take(free)
        last = own[-1]
        kind = _LENGTH.take(id_)
        place *= _CLASSES
        place += kind
        parts = model.class_parts.ravel().take(place)
        bits = _PLAIN.take(kind)
        part = share.ravel().take(free)
        among = (parts >> np.uint32(16)).astype(_U) << _U(_LOWER) - bits
        id_ = id_.astype(_U)
        id_ &= (_U(1) << bits) - _U(1)
        id_ *= among
        id_ += (parts & np.uint32(0xFFFF)).astype(_U) << _U(_LOWER)
        id_ *= part
        begin.ravel()[free] += id_
        size.ravel()[free] = part * among
        for t in range(b - a):
            m = lanes if a + t < length[-1] else lanes - 1
            if not m:
                break
            unit = range_[:m] >> _U(_TOTAL)
            add = unit * begin[t, :m]
            low[:m] += add
            range_[:m] = unit * size[t, :m]
            over = np.flatnonzero(low[:m] < add)
            if len(over):
                flat[at[over] - 1] += 1
            short = np.flatnonzero(range_ < _FULL)
            while len(short):
                here, rest, left = at.take(short), low.take(short), range_.take(short) << _U(16)
                flat[here] = rest >> _WORD
                here += 1
                at[short], low[short], range_[short] = here, rest << _U(16), left
                short = short[left < _FULL]
        if b == steps:
            break
        classes.append(place)
        model.add_events(cell.ravel())
        if _classes_due(b):
            model.add_classes(np.concatenate(classes))
            classes.clear()
    end = low + (_FULL - _U(1))  # one more word names a number in the range; what follows reads as zeros
    flat[at - 1] += end < low
    flat[at] = end >> _WORD
    size = at + 1 - lane * width
    for j in range(int(size.max()) - 1, 0, -1):
        out[:, j - 1] += out[:, j] >> 16
        out[:, j] &= 0xFFFF
    words = out.astype("<u2")
    return [words[i, 1 : size[i]].tobytes() for i in range(lanes)]


def decode_blocks(coded: list[bytes], n: int, block: int = BLOCK) -> np.ndarray:
    """The ids of the coded blocks."""
    length = _lanes(n, block)
    lanes, steps = len(length), max(1, int(length[0]))
    width = max(len(c) for c in coded) // 2 + 4
    words = np.zeros((lanes, width), np.uint16)
    for i, c in enumerate(coded):
        words[i, : len(c) // 2] = np.frombuffer(c, "<u2")
    words = np.ascontiguousarray(words.T)  # the lanes' next words lie close together
    model = _Mixture(lanes)
    code, range_ = np.zeros(lanes, _U), np.full(lanes, 0xFFFFFFFFFFFFFFFF, _U)
    for k in range(4):
        code = code << _U(16) | words[k]
    flat = words.ravel()
    lane = np.arange(lanes)
    at, end = 4 * lanes + lane, (width - 1) * lanes + lane
    near, far = np.zeros(lanes * _SLOTS, np.uint16), np.zeros(lanes * _SLOTS, np.uint32)  # far: id, then trust in two bits
    base, rows, contexts = lane * _SLOTS, lane * 8, (lane * _CONTEXTS).astype(np.int32)
    last, before = np.zeros(lanes, np.uint16), np.zeros(lanes, np.uint16)
    grid = np.zeros((steps, lanes), np.uint16)
    events: list[np.ndarray] = []
    classes: list[np.ndarray] = []
    for a, b in _periods(steps):
        event_borders, event_parts, class_sums = model.event_borders, model.event_parts.ravel(), model.class_sums.ravel()
        for t in range(a, b):
            m = lanes if t < length[-1] else lanes - 1
            if not m:
                break
            if m < len(last):
                last, before, base, rows, contexts = last[:m], before[:m], base[:m], rows[:m], contexts[:m]
            at1, at2 = _slot1(last).astype(np.int64), _slot2(last, before).astype(np.int64)
            at1 += base
            at2 += base
            one, two = near.take(at1), far.take(at2)
            sure = two & np.uint32(3)
            two = (two >> np.uint32(2)).astype(np.uint16)
            row = rows + (sure + sure + (one == two))
            unit = range_[:m] >> _U(_TOTAL)
            value = np.minimum(code[:m] // unit, _U((1 << _TOTAL) - 1))
            high, borders = (value >> _HIT).astype(np.uint16), event_borders.take(row)
            lower_border, upper_border = borders.astype(np.uint16), (borders >> np.uint32(16)).astype(np.uint16)
            miss, free = lower_border <= high, upper_border <= high
            row *= 3
            row += miss
            row += free
            events.append(row)
            parts = event_parts.take(row)
            share = (parts >> np.uint32(16)).astype(_U)
            begin, size = (parts & np.uint32(0xFFFF)).astype(_U) << _HIT, share << _HIT
            id_ = np.where(miss, one, two)
            free = np.flatnonzero(free)
            if len(free):
                part = share.take(free)
                rest = value.take(free) - begin.take(free)
                wanted = (rest // (part << _U(_LOWER))).astype(np.uint16)
                place = contexts.take(free) + _CONTEXT.take(last.take(free))
                cell = place * _WIDE
                for step in (16, 8, 4, 2, 1):
                    cell += (class_sums.take(cell + step) <= wanted) * np.int32(step)
                kind = cell - place * _WIDE
                first = class_sums.take(cell)
                bits = _PLAIN.take(kind)
                piece = part * ((class_sums.take(cell + 1) - first).astype(_U) << _U(_LOWER) - bits)
                skip = part * (first.astype(_U) << _U(_LOWER))
                lower = np.minimum((rest - skip) // piece, (_U(1) << bits) - _U(1))
                begin[free] += skip + piece * lower
                size[free] = piece
                id_[free] = ((_U(1) << bits | lower) * (kind > 0)).astype(np.uint16)
                classes.append(place * _CLASSES + kind)
            begin *= unit
            code[:m] -= begin
            size *= unit
            range_[:m] = size
            short = np.flatnonzero(range_ < _FULL)
            while len(short):
                here, left = at.take(short), range_.take(short) << _U(16)
                code[short] = code.take(short) << _U(16) | flat.take(np.minimum(here, end.take(short)))
                here += lanes
                at[short], range_[short] = here, left
                short = short[left < _FULL]
            grid[t, :m] = id_
            sure += sure < 3
            sure *= ~miss
            sure |= id_.astype(np.uint32) << np.uint32(2)
            near[at1] = id_
            far[at2] = sure
            before, last = last, id_
        if b == steps:
            break
        model.add_events(np.concatenate(events) if events else np.zeros(0, np.int64))
        events.clear()
        if _classes_due(b):
            model.add_classes(np.concatenate(classes) if classes else np.zeros(0, np.int64))
            classes.clear()
    return grid.T.ravel()[:n] if lanes == 1 or length[-1] == block else np.concatenate([grid[:, :-1].T.ravel(), grid[: length[-1], -1]])


def pack(doc_ids: list[int | None], counts: list[int], ids: np.ndarray, block: int = BLOCK) -> bytes:
    """One segment: header, doc_ids with a null mark, counts, then size, crc32 and words of every block."""
    coded = encode_blocks(ids, block)
    wide = ids.astype("<u4")
    index = [np.array([d is None for d in doc_ids], np.uint8).tobytes(), np.array([d or 0 for d in doc_ids], "<i8").tobytes(), np.array(counts, "<u4").tobytes()]
    index.append(np.array([[len(c), zlib.crc32(wide[i * block : (i + 1) * block].tobytes())] for i, c in enumerate(coded)], "<u4").tobytes())
    head = (MAGIC, len(doc_ids), len(coded), len(ids), block)
    crc = zlib.crc32(b"".join([_HEAD.pack(*head, 0), *index]))
    return b"".join([_HEAD.pack(*head, crc), *index, *coded])


def unpack(segment: bytes) -> tuple[list[int | None], np.ndarray, np.ndarray]:
    """(doc_ids, counts, ids) of a segment; raises if the checksum of its head or of a block fails."""
    magic, docs, blocks, n, block, crc = _HEAD.unpack_from(segment)
    at = _HEAD.size
    if magic != MAGIC or zlib.crc32(segment[at : at + 13 * docs + 8 * blocks], zlib.crc32(_HEAD.pack(magic, docs, blocks, n, block, 0))) != crc:
        raise ValueError("not a token segment, or its head is damaged")
    null = np.frombuffer(segment, np.uint8, docs, at)
    doc_ids = np.frombuffer(segment, "<i8", docs, at + docs).tolist()
    counts = np.frombuffer(segment, "<u4", docs, at + 9 * docs).astype(np.int64)
    at += 13 * docs
    index = np.frombuffer(segment, "<u4", 2 * blocks, at).reshape(-1, 2)
    at += 8 * blocks
    coded = []
    for size, _ in index.tolist():
        coded.append(segment[at : at + size])
        at += size
    ids = decode_blocks(coded, n, block).astype("<u4")
    for i, (_, crc) in enumerate(index.tolist()):
        if zlib.crc32(ids[i * block : (i + 1) * block].tobytes()) != crc:
            raise ValueError(f"block {i} is damaged")
    return [None if z else d for z, d in zip(null.tolist(), doc_ids, strict=True)], counts, ids


def _byte_kinds() -> np.ndarray:
    """0 blank, 1 letter, 2 digit, 3 other, 4 apostrophe, 5 part of a longer character."""
    kind = np.full(256, 3, np.uint8)
    kind[[9, 10, 11, 12, 13, 32]] = 0
    kind[[*range(65, 91), *range(97, 123)]] = 1
    kind[48:58] = 2
    kind[39] = 4
    kind[128:] = 5
    return kind


_KIND = _byte_kinds()
_FOLD = np.arange(256, dtype=np.uint8)
_FOLD[65:91] += 32
#: 1 where a piece begins, by the kinds of two neighbouring bytes: after a blank, and inside a word where the library's
#: pattern has a border whatever stands around: behind a letter or digit, before a digit, between a sign and a letter.
_BEGINS = np.zeros((6, 6), np.uint8)
_BEGINS[0, 1:] = 1
_BEGINS[1, [2, 3, 4]] = 1
_BEGINS[2, [1, 2, 3, 4]] = 1
_BEGINS[3, [1, 2]] = 1
_BEGINS[4, 2] = 1
_BEGINS[1:, 0] = 2  # a word ends


class WordEncoder:
    """Ids of whole texts: the library sees each distinct piece of a word once.

    Words are cut where the library's pattern has a border in any context; pieces of ASCII are folded to lower case as the
    library does, so that few are distinct. New pieces go to the library joined by blanks where each is sure to be one
    match of the pattern (the id of a match's end is marked in the vocabulary), else joined by a special token. A word
    that holds a special token stays whole. Short pieces are known by their bytes, longer ones by a 128-bit digest.
    """

    def __init__(self, path: str):
        import os

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        specials = sorted((i, t.content) for i, t in self.library.get_added_tokens_decoder().items())
        self.specials = [content for _, content in specials]
        self.shortest = min(map(len, self.specials))
        self.joint_id, self.joint = specials[0]
        vocabulary = self.library.get_vocab()
        self.ends = np.zeros(max(vocabulary.values()) + 1, bool)
        self.ends[[i for token, i in vocabulary.items() if token.endswith("</w>")]] = True
        self.forget()

    def forget(self) -> None:
        self.key, self.check = np.zeros(_TABLE, np.uint64), np.zeros(_TABLE, np.uint64)
        self.at, self.size = np.zeros(_TABLE, np.int32), np.zeros(_TABLE, np.int32)
        self.again = np.zeros(_TABLE, bool)
        self.pool, self.filled, self.count = np.zeros(1 << 16, np.uint16), 0, 0

    def find(self, values: np.ndarray) -> np.ndarray:
        """Slot of each known piece, -1 of the others, by linear probing for all at once."""
        probe = (values >> np.uint64(43)).astype(np.int64)
        key = self.key.take(probe)
        slots = np.where(key == values, probe, -1)
        todo = np.flatnonzero((key != values) & (key != 0))
        probe = probe[todo]
        while len(todo):
            probe = probe + 1 & _TABLE - 1
            key = self.key[probe]
            hit = key == values[todo]
            slots[todo[hit]] = probe[hit]
            on = ~hit & (key != 0)
            todo, probe = todo[on], probe[on]
        return slots

    def add(self, values: np.ndarray, check: np.ndarray, size: np.ndarray, ids: np.ndarray) -> None:
        """Enter new, different pieces; of those that meet in a free slot one takes it and the others probe on."""
        at = self.filled + np.cumsum(size) - size
        if self.filled + len(ids) > len(self.pool):
            self.pool = np.concatenate([self.pool[: self.filled], np.zeros(self.filled + 2 * len(ids), np.uint16)])
        self.pool[self.filled : self.filled + len(ids)] = ids
        self.filled, self.count = self.filled + len(ids), self.count + len(values)
        todo, probe = np.arange(len(values)), (values >> np.uint64(43)).astype(np.int64)
        while len(todo):
            free = self.key[probe] == 0
            self.key[probe[free]] = values[todo[free]]
            won = self.key[probe] == values[todo]
            slot, word = probe[won], todo[won]
            self.check[slot], self.at[slot], self.size[slot], self.again[slot] = check[word], at[word], size[word], False
            todo, probe = todo[~won], probe[~won] + 1 & _TABLE - 1

    def make_room(self, n: int) -> None:
        """When n more pieces do not fit, only pieces that were met again stay (none, if these are over half)."""
        if self.count + n <= CACHE:
            return
        kept = np.flatnonzero(self.again)
        key, check, at, size, pool = self.key[kept], self.check[kept], self.at[kept].astype(np.int64), self.size[kept].astype(np.int64), self.pool
        self.forget()
        if len(kept) <= CACHE // 2:
            upto = np.cumsum(size) - size
            self.add(key, check, size, pool[np.repeat(at - upto, size) + np.arange(size.sum())])

    def _joined(self, words: list[str], joint: str) -> np.ndarray:
        return np.array(self.library.encode_batch_fast([joint.join(words)], add_special_tokens=False)[0].ids, np.int64)

    def _is_plain(self, word: str) -> bool:
        """One match of the pattern, whatever its neighbours: letters alone, or ASCII (then it is cut) without apostrophe."""
        return word.isalpha() or (word.isascii() and "'" not in word and (len(word) < self.shortest or not self._special(word)))

    def _special(self, word: str) -> bool:
        return any(s in word for s in self.specials)

    def encode_words(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all words, number of each)."""
        every, sizes = [np.zeros(0, np.int64)], np.zeros(len(words), np.int64)
        for a in range(0, len(words), 5000):
            part = words[a : a + 5000]
            plain = np.fromiter(map(self._is_plain, part), bool, len(part))
            one = np.flatnonzero(plain)
            flat = self._joined([part[i] for i in one], " ") if len(one) else np.zeros(0, np.int64)
            ends = np.flatnonzero(self.ends[flat]) + 1
            if len(ends) != len(one) or (len(ends) and ends[-1] != len(flat)):
                one, ends, flat = one[:0], ends[:0], flat[:0]
                plain[:] = False
            starts, size = np.zeros(len(part), np.int64), np.zeros(len(part), np.int64)
            starts[one], size[one] = np.concatenate([[0], ends[:-1]])[: len(ends)], np.diff(ends, prepend=0)
            rest = np.flatnonzero(~plain)
            others = [part[i] for i in rest]
            if any(map(self._special, others)):
                each = [self.library.encode(w, add_special_tokens=False).ids for w in others]
                more, size[rest] = np.array([i for x in each for i in x], np.int64), [len(x) for x in each]
            elif others:
                more = self._joined(others, self.joint)
                marks = np.concatenate([[-1], np.flatnonzero(more == self.joint_id), [len(more)]])
                size[rest] = np.diff(marks) - 1
                more = more[more != self.joint_id]
            else:
                more = flat[:0]
            starts[rest] = len(flat) + np.cumsum(size[rest]) - size[rest]
            upto = np.cumsum(size) - size
            every.append(np.concatenate([flat, more])[np.repeat(starts - upto, size) + np.arange(size.sum())])
            sizes[a : a + len(part)] = size
        return np.concatenate(every).astype(np.uint16), sizes

    def pieces(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(start, end, bytes to read them from) of the pieces of all rows. Capitals of ASCII are folded unless a character
        from U+0300 on follows, which could be a mark that composes with them."""
        kind = _KIND.take(data)
        marks = np.empty(len(data), np.uint8)
        marks[1:] = _BEGINS.ravel().take(kind[:-1] * np.uint8(6) + kind[1:])
        heads = np.concatenate([[0], offsets[:-1][offsets[:-1] < len(data)]])
        marks[heads] = np.where(kind[heads] == 0, 2, 1)
        raw, held = data.tobytes(), [(0, 0)]
        for special in self.specials:
            at = raw.find(special.encode())
            while at >= 0:  # the whole word around a special token is one piece
                row = np.searchsorted(offsets, at, side="right")
                a, b = at, at
                while a > offsets[row - 1] and kind[a - 1]:
                    a -= 1
                while b < offsets[row] and kind[b]:
                    b += 1
                marks[a + 1 : b] = 0
                held.append((a, b))
                at = raw.find(special.encode(), max(b, at + 1))
        borders = np.flatnonzero(marks)
        starts = np.flatnonzero(marks[borders] == 1)
        s, e = borders[starts], np.append(borders[1:], len(data))[starts]
        text = _FOLD.take(data)
        marked = np.flatnonzero(data[1:] >= 0xCC)
        text[marked] = data[marked]
        for a, b in held:
            text[a:b] = data[a:b]
        return s, e, text

    def encode(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all rows, number of each row)."""
        none = np.zeros(0, np.uint16), np.zeros(len(offsets) - 1, np.int64)
        if not len(data):
            return none
        s, e, text = self.pieces(data, offsets)
        if not len(s):
            return none
        code, check = span_names(text, s, e)
        slots = self.find(code)
        hit = slots >= 0
        known = slots[hit]
        if (self.check[known] != check[hit]).any():
            raise RuntimeError("piece names collide")
        at, size = np.zeros(len(s), np.int64), np.zeros(len(s), np.int64)
        at[hit], size[hit] = self.at[known], self.size[known]
        self.again[known] = True
        new = np.flatnonzero(~hit)
        pool = self.pool
        if len(new):
            values, first, which = np.unique(code[new], return_index=True, return_inverse=True)
            first = new[first]
            if (check[first][which] != check[new]).any():
                raise RuntimeError("piece names collide")
            raw = text.tobytes()
            ids, count = self.encode_words([raw[a:b].decode() for a, b in zip(s[first].tolist(), e[first].tolist(), strict=True)])
            size[new] = count[which]
            at[new] = (self.filled + np.cumsum(count) - count)[which]
            if self.count + len(first) > CACHE:
                pool = np.concatenate([pool[: self.filled], ids])
                self.make_room(len(first))
            if self.count + len(first) <= CACHE:  # a single text may hold more pieces than the cache
                grown = pool is self.pool
                self.add(values, check[first], count, ids)
                pool = self.pool if grown else pool
        upto = np.concatenate([[0], np.cumsum(size)])
        row = np.searchsorted(s, offsets)
        return pool[np.repeat(at - upto[:-1], size) + np.arange(upto[-1])], np.diff(upto[row])


@cache
def word_encoder(path: str) -> WordEncoder:
    return WordEncoder(path)


def segments(docs: DataFrame, path: str | None = None, end: int | None = END, block: int = BLOCK, lanes: int = LANES) -> DataFrame:
    """file int, segment int, n_ids long, data binary: the ids of all texts in doc_id order."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        encoder = word_encoder(path or default_path(VOCABULARY))
        doc_ids: list[int | None] = []
        counts: list[int] = []
        held: list[np.ndarray] = []
        total = number = 0

        def flush() -> pa.RecordBatch:
            nonlocal total, number
            out = pack(doc_ids, counts, np.concatenate(held) if held else np.zeros(0, np.uint16), block)
            batch = pa.RecordBatch.from_arrays([pa.array([TaskContext.get().partitionId()], pa.int32()), pa.array([number], pa.int32()), pa.array([total], pa.int64()), pa.array([out], pa.binary())], names=["file", "segment", "n_ids", "data"])
            doc_ids.clear()
            counts.clear()
            held.clear()
            total, number = 0, number + 1
            return batch

        for rows, offsets, data in text_chunks(batches):
            ids, size = encoder.encode(data, offsets)
            if end is not None:
                ids = np.insert(ids, np.cumsum(size), end)
                size = size + 1
            doc_ids += rows.column(0).to_pylist()
            counts += size.tolist()
            held.append(ids)
            total += len(ids)
            if total >= block * lanes:
                yield flush()
        if doc_ids:
            yield flush()
        give_back()

    ordered = only(docs, "doc_id", "text").repartitionByRange("doc_id").sortWithinPartitions("doc_id", F.xxhash64("text"))
    return ordered.mapInArrow(run, "file int, segment int, n_ids long, data binary")


def read_segments(files: DataFrame) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of every document in written segments. One total a file goes to the driver."""
    totals = files.groupBy("file").agg(F.sum("n_ids").alias("n")).orderBy("file").collect()
    begin, upto = {}, 0
    for r in totals:
        begin[r["file"]] = upto
        upto += r["n"]
    earlier = files.select("file", "segment", "n_ids").alias("a").join(files.select(F.col("file").alias("f"), F.col("segment").alias("s"), F.col("n_ids").alias("n")), (F.col("file") == F.col("f")) & (F.col("s") < F.col("segment")), "left")
    inside = earlier.groupBy("file", "segment").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("inside"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for r in range(batch.num_rows):
                file, inner, data = (batch.column(c)[r].as_py() for c in range(3))
                doc_ids, counts, ids = unpack(data)
                ends = np.cumsum(counts)
                crc = [zlib.crc32(ids[a:b].tobytes()) for a, b in zip((ends - counts).tolist(), ends.tolist(), strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array(doc_ids, pa.int64()), pa.array(begin[file] + inner + ends - counts), pa.array(counts), pa.array(crc, pa.int64())], names=["doc_id", "start", "n_tokens", "ids_crc32"])
        give_back()

    return files.join(inside, ["file", "segment"]).select("file", "inside", "data").mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long")


def write_tokens(docs: DataFrame, path: str | None = None) -> DataFrame:
    """The written segments, as a table in the shared folder."""
    return stored(segments(docs, path), "tokens")


def op2_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read_segments(write_tokens(spark.read.parquet(f"{sf_dir}/documents.parquet")))
