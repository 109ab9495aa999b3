"""Word and shingle hashing of whole Arrow text columns in numpy, without a Python object per word.

A word's hash is multilinear: the sum, modulo 2^64, of its bytes' random values times random odd factors of their places
in the word. The sums come from one running sum over the column. Unlike powers of a base, independent factors have no
structure that words can cancel. Memory is bounded by the segment (256 KB of text at a time) and the group of rows (a few
MB), except that one text's own words are held together.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash

SHINGLE = 5
SEGMENT, GROUP = 1 << 18, 1 << 21
_STEP, _MIX, _SHIFT = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xD6E8FEB86659FD93), np.uint64(32)
_LOWER = np.array([b + 32 if 65 <= b <= 90 else b for b in range(256)], dtype=np.uint8)
_VALUES = np.array([xxhash.xxh3_64_intdigest(bytes([b])) for b in range(256)], dtype=np.uint64)[_LOWER]
#: Cut at ASCII white space.
BLANK = np.isin(np.arange(256), [32, 9, 10, 11, 12, 13])
#: Cut at every ASCII byte that is neither letter nor digit.
PLAIN = np.array([b < 128 and not chr(b).isalnum() for b in range(256)])
_factors: list[np.ndarray] = []


def factors(n: int) -> np.ndarray:
    """Random odd factors of the first n places of a word."""
    if not _factors or len(_factors[0]) < n:
        places = np.arange(1, max(n, SEGMENT + 4096) + 1, dtype=np.uint64)
        _factors[:] = [mixed(mixed(places * _STEP) + _MIX) | np.uint64(1)]
    return _factors[0]


def segment_words(data: np.ndarray, breaks: np.ndarray, cut: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Start and hash of each word of data; no word crosses a position of breaks."""
    inside = ~cut[data]
    edge = np.zeros(len(data) + 1, dtype=bool)
    edge[breaks] = True
    edge[0] = edge[-1] = True
    before = np.concatenate(([False], inside[:-1]))
    after = np.concatenate((inside[1:], [False]))
    starts = np.flatnonzero(inside & (edge[:-1] | ~before))
    ends = np.flatnonzero(inside & (edge[1:] | ~after)) + 1
    if not len(starts):
        return starts, np.zeros(0, dtype=np.uint64)
    began = np.zeros(len(data), dtype=np.int64)
    began[starts] = starts
    place = np.arange(len(data)) - np.maximum.accumulate(began)
    total = np.concatenate((np.zeros(1, dtype=np.uint64), np.cumsum(_VALUES[data] * factors(len(data))[place], dtype=np.uint64)))
    return starts, total[ends] - total[starts]


def unit_words(data: np.ndarray, offsets: np.ndarray, cut: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all words of data, and where each unit's words begin (one entry more than units)."""
    starts, hashes, at, end = [], [], int(offsets[0]), int(offsets[-1])
    while at < end:
        to = min(end, at + SEGMENT)
        if to < end and to not in offsets[np.searchsorted(offsets, [to])]:
            blank = np.flatnonzero(cut[data[at:to]])
            first = int(np.searchsorted(offsets, at, "right"))
            unit = int(offsets[np.searchsorted(offsets, to, "right") - 1])
            if len(blank):
                to = max(at + int(blank[-1]) + 1, unit)
            elif unit > at:
                to = unit
            else:  # one word longer than a segment
                after = np.flatnonzero(cut[data[to : int(offsets[first])]])
                to = to + int(after[0]) if len(after) else int(offsets[first])
        breaks = offsets[np.searchsorted(offsets, at) : np.searchsorted(offsets, to, "right")] - at
        s, h = segment_words(data[at:to], breaks, cut)
        starts.append(s + at)
        hashes.append(h)
        at = to
    if not starts:
        return np.zeros(0, dtype=np.uint64), np.zeros(len(offsets), dtype=np.int64)
    return np.concatenate(hashes), np.searchsorted(np.concatenate(starts), offsets)


def groups(column: pa.Array, lines: bool = False) -> Iterator[tuple[int, np.ndarray, np.ndarray, np.ndarray]]:
    """Row ranges of a text column of a few MB: (first row, bytes, unit offsets, first unit of each row).

    Units are rows, or the lines of rows."""
    n = len(column)
    if not n:
        return
    kind = np.int64 if pa.types.is_large_string(column.type) else np.int32
    offsets = np.frombuffer(column.buffers()[1], dtype=kind)[column.offset : column.offset + n + 1].astype(np.int64)
    text = column.buffers()[2]
    data = np.frombuffer(text, dtype=np.uint8) if text is not None and text.size else np.zeros(0, dtype=np.uint8)
    row = 0
    while row < n:
        last = max(row + 1, int(np.searchsorted(offsets, offsets[row] + GROUP, "right")) - 1)
        bytes_, rows = data[offsets[row] : offsets[last]], offsets[row : last + 1] - offsets[row]
        if not lines:
            yield row, bytes_, rows, np.arange(last - row + 1)
        else:
            after = np.flatnonzero(bytes_ == 10) + 1
            owner = np.searchsorted(rows, after - 1, "right")  # 1-based row of each line end
            units = np.insert(rows[:-1], owner, after)
            extra = np.bincount(owner - 1, minlength=last - row) if len(after) else np.zeros(last - row, dtype=np.int64)
            yield row, bytes_, np.append(units, rows[-1]), np.concatenate(([0], np.cumsum(extra + 1)))
        row = last


def mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> _SHIFT)) * _MIX
    x = (x ^ (x >> _SHIFT)) * _MIX
    return x ^ (x >> _SHIFT)


def grams(hashes: np.ndarray, n: int = SHINGLE) -> np.ndarray:
    """Hash of every run of n words; of the whole sequence, if it is shorter; nothing, if it is empty."""
    if not len(hashes):
        return hashes
    n = min(n, len(hashes))
    hashes = mixed(hashes)
    out = hashes[: len(hashes) - n + 1] + np.uint64(n)
    for k in range(1, n):
        out = out * _STEP + hashes[k : len(hashes) - n + 1 + k]
    return mixed(out)


def unit_grams(words: np.ndarray, at: np.ndarray, n: int = SHINGLE) -> Iterator[np.ndarray]:
    """Shingles of each unit, in order and with repeats."""
    every = grams(words, n) if len(words) >= n else words[:0]
    for a, b in zip(at[:-1].tolist(), at[1:].tolist()):
        yield every[a : b - n + 1] if b - a >= n else grams(words[a:b], n)


def distinct(values: np.ndarray) -> np.ndarray:
    """Sorted, without repeats."""
    values = np.sort(values)
    return values[np.concatenate(([True], values[1:] != values[:-1]))] if len(values) else values


def counted(values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct values and how often each occurs."""
    values = np.sort(values)
    first = np.flatnonzero(np.concatenate(([True], values[1:] != values[:-1]))) if len(values) else np.zeros(0, dtype=np.int64)
    return values[first], np.diff(np.append(first, len(values)))


def text_words(text: str, cut: np.ndarray = PLAIN) -> np.ndarray:
    data = np.frombuffer(text.encode("utf-8", "surrogatepass"), dtype=np.uint8)
    return unit_words(data, np.array([0, len(data)]), cut)[0]


def set_key(values: np.ndarray) -> int:
    """Signed 64-bit key of a sorted set."""
    return int(np.uint64(xxhash.xxh3_64_intdigest(values.tobytes())).astype(np.int64))


def shared(a: np.ndarray, b: np.ndarray) -> int:
    """Size of the intersection of two sorted sets: the smaller one's values are binary-probed in the other."""
    if len(a) > len(b):
        a, b = b, a
    if not len(a):
        return 0
    at = np.searchsorted(b, a)
    at[at == len(b)] = 0
    return int(np.count_nonzero(b[at] == a))
