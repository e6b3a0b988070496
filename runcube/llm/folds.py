"""Texts cut into folded lines, and folded lines into chunks, for whole Arrow batches at once.

A folded line ends at each newline and, inside a line, wherever a hash of two
neighbouring words falls below a threshold (one word in ``fold``), so a passage
is folded alike wherever it stands, also in the middle of a longer line. A
folded line's hash is made of its words; the rolling hash at a folded line is
made of its own hash and the one before. A chunk ends where the rolling hash is
the least among ``reach`` neighbours on both sides, which needs no knowledge of
what stands farther away: boundaries inside a passage are the same in every
document that holds it, but for a few lines at its edges. A chunk has at least
two folded lines; a text of one folded line has no chunk.

Words are stretches of bytes other than blanks (space, tab to carriage return).
Chunks follow on and together are the whole text, blanks included. Short texts
are worked off together; a long one alone, in arrays of some 30 to 60 times its
bytes (measured at 10 MB).
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa

FOLD, REACH, SLICE = 2, 2, 1 << 18
# The multipliers of the splitmix64 generator.
_A, _B, _C = (np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xBF58476D1CE4E5B9, 0x94D049BB133111EB))
_ALL = (1 << 64) - 1


def mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ x >> np.uint64(30)) * _B
    x = (x ^ x >> np.uint64(27)) * _C
    return x ^ x >> np.uint64(31)


@dataclass
class Chunks:
    """One entry for each chunk of some texts: its text, bytes from the first text's start, words, folded lines and key."""

    doc: np.ndarray
    start: np.ndarray
    end: np.ndarray
    words: np.ndarray
    lines: np.ndarray
    high: np.ndarray
    low: np.ndarray

    def bodies(self, data: np.ndarray) -> pa.Array:
        """The bytes of each chunk; no bound of another chunk lies inside one."""
        bounds = np.union1d(self.start, self.end).astype(np.int32)
        pieces = pa.Array.from_buffers(pa.binary(), len(bounds) - 1, [None, pa.py_buffer(bounds), pa.py_buffer(np.ascontiguousarray(data))])
        return pieces.take(pa.array(np.searchsorted(bounds, self.start)))


def _changes(of: np.ndarray) -> np.ndarray:
    """Where a value differs from the one before; true at the first."""
    out = np.ones(len(of), bool)
    out[1:] = of[1:] != of[:-1]
    return out


def _before(of: np.ndarray, first: np.ndarray) -> np.ndarray:
    """The value before each, 0 where there is none."""
    out = np.zeros_like(of)
    out[1:] = of[:-1]
    out[first] = 0
    return out


def cut(data: np.ndarray, ends: np.ndarray, fold: int = FOLD, reach: int = REACH) -> Chunks:
    """data: the bytes of some texts one after the other; ends: where each ends."""
    padded = np.concatenate([data, np.zeros(8, np.uint8)])
    blank = (data == 32) | ((data >= 9) & (data <= 13))
    joint = ends[(ends > 0) & (ends < len(data))]
    opens, closes = ~blank, ~blank
    opens[1:] &= blank[:-1]
    closes[:-1] &= blank[1:]
    opens[joint] |= ~blank[joint]  # a text's end is a word's end
    closes[joint - 1] |= ~blank[joint - 1]
    at, last = np.flatnonzero(opens), np.flatnonzero(closes) + 1
    none = np.empty(0, np.int64)
    if not len(at):
        return Chunks(*[none] * 7)
    doc = np.searchsorted(ends, at, "right")
    first = _changes(doc)

    # Words: their first and last eight bytes and their length, then the blanks that follow.
    eight = np.ndarray((len(data) + 1,), "<u8", padded, strides=(1,))
    size = last - at
    head = eight[at] & np.uint64(_ALL) >> (np.uint64(64) - np.minimum(size, 8).astype(np.uint64) * np.uint64(8))
    tail = np.where(size > 8, eight[np.maximum(last - 8, 0)], np.uint64(0))
    word = mix(mix(head * _A + size.astype(np.uint64)) ^ tail)
    to = np.minimum(np.append(at[1:], len(data)), ends[doc])  # where the blanks after a word end
    gap = mix(word + (to - last).astype(np.uint64) * _C + padded[last].astype(np.uint64) * (to > last))

    # Folded lines.
    stop = mix(word * _A + _before(word, first)) < np.uint64(_ALL // fold)
    stop[:-1] |= first[1:]
    stop[-1] = True
    newline = np.flatnonzero(data == 10)
    owner = np.searchsorted(at, newline, "right") - 1
    stop[owner[(owner >= 0) & (newline < to[np.maximum(owner, 0)])]] = True
    after = np.flatnonzero(stop) + 1
    begin = np.append(0, after[:-1])
    place = (np.arange(len(at)) - np.repeat(begin, after - begin)).astype(np.uint64)
    line = np.add.reduceat(mix(word + place * _A), begin)
    own = doc[begin]
    rolling = mix(line * _A + _before(line, _changes(own)))

    # Chunks: the least rolling hash among its neighbours, the leftmost of equals; two lines at least on either side.
    n = np.arange(len(line))
    final = np.searchsorted(own, own, "right") - 1
    ends_here = (n > np.searchsorted(own, own, "left")) & (n < final - 1)
    for k in range(1, reach + 1):
        apart = own[k:] != own[:-k]
        ends_here[k:] &= apart | (rolling[k:] < rolling[:-k])
        ends_here[:-k] &= apart | (rolling[:-k] <= rolling[k:])
    ends_here |= n == final
    tail_line = np.flatnonzero(ends_here)
    lines = np.diff(tail_line, prepend=-1)
    word_after = after[tail_line]
    word_first = np.append(0, word_after[:-1])
    place = (np.arange(len(at)) - np.repeat(word_first, word_after - word_first)).astype(np.uint64)
    key = mix(gap + place * _A)
    text = own[tail_line]
    end = to[word_after - 1]
    start = np.where(_changes(text), np.append(0, ends)[text], np.append(0, end[:-1]))
    found = Chunks(text, start, end, word_after - word_first, lines, np.add.reduceat(key, word_first).view(np.int64), np.add.reduceat(mix(key ^ _C), word_first).view(np.int64))
    several = lines > 1
    return found if several.all() else Chunks(*(x[several] for x in vars(found).values()))


def slices(texts: pa.Array):
    """(first row, bytes, ends) of neighbouring texts of about SLICE bytes together; a null text counts as empty."""
    texts = texts.cast(pa.large_binary()).fill_null(b"")
    off = np.frombuffer(texts.buffers()[1], np.int64)[texts.offset:texts.offset + len(texts) + 1]
    data = np.frombuffer(texts.buffers()[2] or b"", np.uint8)
    row = 0
    while row < len(texts):
        to = max(row + 1, int(np.searchsorted(off, off[row] + SLICE, "right")) - 1)
        yield row, data[off[row]:off[to]], off[row + 1:to + 1] - off[row]
        row = to
