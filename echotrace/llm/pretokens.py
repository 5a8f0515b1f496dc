"""Pre-tokenisation without a regex engine: class codes of code points, then scans that find the slice borders.

Every code point is a letter (L), number (N), blank (S) or other (O). A text falls into runs of one class; the state a
scan carries is the start of the current run, and the transition of a code point is either "keep" or "start here", so
composing transitions is a running maximum, which is associative and needs no loop over code points. The slices of the
public pattern follow from runs: a blank run of two or more gives up its last blank; a last blank that is U+0020 joins
the run after it; a lone apostrophe at a slice start takes a contraction from the letters after it.
"""

from __future__ import annotations

import unicodedata
from functools import cache

import numpy as np

OTHER, LETTER, NUMBER, BLANK = range(4)
#: The contractions of the pattern, without their apostrophe.
SHORT_ENDINGS = "stmd"
LONG_ENDINGS = ("re", "ve", "ll")


@cache
def classes() -> np.ndarray:
    """Class of each code point."""
    out = np.zeros(0x110000, np.uint8)
    kinds = [unicodedata.category(chr(c))[0] for c in range(0x110000)]
    kinds_array = np.frombuffer("".join(kinds).encode(), np.uint8)
    out[kinds_array == ord("L")] = LETTER
    out[kinds_array == ord("N")] = NUMBER
    out[[c for c in range(0x3001) if chr(c).isspace() and not 0x1C <= c <= 0x1F]] = BLANK
    return out


def code_points(data: np.ndarray, offsets: np.ndarray) -> tuple[str, np.ndarray, np.ndarray]:
    """(text, its code points, offsets of the rows in code points) of concatenated UTF-8 rows."""
    text = data.tobytes().decode("utf-8")
    points = np.frombuffer(text.encode("utf-32-le"), np.uint32)
    if len(points) == len(data):
        return text, points, offsets
    heads = np.concatenate([[0], np.cumsum((data & 0xC0) != 0x80)])
    return text, points, heads[offsets]


def slice_starts(points: np.ndarray, borders: np.ndarray) -> np.ndarray:
    """Positions where slices begin; `borders` are positions where a text begins (no slice reaches over them)."""
    n = len(points)
    if not n:
        return np.zeros(0, np.int64)
    kind = classes()[points]
    text_start = np.zeros(n + 3, bool)
    text_start[borders[borders < n]] = True
    text_start[0] = True
    text_start[n:] = True
    run_start = text_start.copy()
    run_start[1:n] |= kind[1:] != kind[:-1]
    begins = run_start[:n].copy()

    position = np.arange(n)
    after_blank = run_start[1:n] & ~text_start[1:n] & (kind[:-1] == BLANK)  # index i: a run starts at i + 1 after a blank at i
    last = np.flatnonzero(after_blank)
    begins[last] = True
    begins[last[points[last] == 32] + 1] = False

    apostrophe = np.flatnonzero((points == 39) & begins & run_start[1 : n + 1] & ~text_start[1 : n + 1])
    apostrophe = apostrophe[kind[np.minimum(apostrophe + 1, n - 1)] == LETTER]
    if len(apostrophe):
        # where the slice of each position begins so far: the scan's state
        started = np.maximum.accumulate(np.where(begins, position, 0))
        apostrophe = apostrophe[started[apostrophe] == apostrophe]
        first = points[apostrophe + 1]
        second = np.where(text_start[apostrophe + 2], 0, points[np.minimum(apostrophe + 2, n - 1)])
        short = np.isin(first, [ord(c) for c in SHORT_ENDINGS])
        long = np.zeros(len(apostrophe), bool)
        for a, b in LONG_ENDINGS:
            long |= (first == ord(a)) & (second == ord(b))
        begins[apostrophe[short | long] + 1] = False
        for at in (apostrophe[short] + 2, apostrophe[long & ~short] + 3):
            at = at[at < n]
            begins[at] = True
    return np.flatnonzero(begins)
