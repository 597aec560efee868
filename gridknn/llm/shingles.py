"""Word shingles of whole Arrow text columns as 64-bit hashes, without a Python object a word.

A word is a run of bytes other than white space; A-Z are read as a-z.  Word hashes come from one running sum over a stretch of bytes
(a random number for each byte value times a power of an odd base): the difference at a word's two ends, divided by the power at its
start, depends on the word alone.  A shingle's hash is a sum of its words' hashes, each with an odd multiplier for its place, mixed.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import xxhash

#: Bytes whose running sum is held at a time, and bytes of text that are cut into shingles at a time.
STRETCH, SLICE = 1 << 19, 1 << 21
BASE = 0x9E3779B97F4A7C15
#: An odd multiplier for each place of a shingle.
PLACES = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x27D4EB2F165667C5, 0x85EBCA77C2B2AE63], dtype=np.uint64)

SPACE = np.zeros(256, bool)
SPACE[[0x20, *range(0x09, 0x0E)]] = True


def mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(33))) * np.uint64(0xFF51AFD7ED558CCD)
    h = (h ^ (h >> np.uint64(33))) * np.uint64(0xC4CEB9FE1A85EC53)
    return h ^ (h >> np.uint64(33))


LETTER = mix(np.array([(c + 32 if 65 <= c <= 90 else c) + 1 for c in range(256)], dtype=np.uint64))


@lru_cache(maxsize=1)
def _powers() -> tuple[np.ndarray, np.ndarray]:
    def upto(base: int) -> np.ndarray:
        p = np.full(STRETCH + 1, base, np.uint64)
        p[0] = 1
        return np.cumprod(p)

    return upto(BASE), upto(pow(BASE, -1, 1 << 64))


def word_hashes(text: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all words of a byte array cut into rows at ``offsets``, and the number of the first word of each row (and the end)."""
    solid = ~SPACE[text]
    begins = solid.copy()
    begins[1:] &= ~solid[:-1]
    # A row's first byte begins a word, its last one ends it.
    first = offsets[:-1][np.diff(offsets) > 0]
    begins[first] = solid[first]
    stops = solid.copy()
    stops[:-1] &= ~solid[1:]
    last = offsets[1:][np.diff(offsets) > 0] - 1
    stops[last] = solid[last]
    at, end = np.flatnonzero(begins), np.flatnonzero(stops) + 1
    out = np.empty(len(at), np.uint64)
    up, down = _powers()
    i = 0
    while i < len(at):
        # Words that end within a stretch; a word longer than that is hashed alone.
        j = int(np.searchsorted(end, at[i] + STRETCH, side="right"))
        if j <= i:
            out[i] = xxhash.xxh3_64_intdigest(np.where((text[at[i] : end[i]] >= 65) & (text[at[i] : end[i]] <= 90), text[at[i] : end[i]] + 32, text[at[i] : end[i]]).astype(np.uint8).tobytes())
            i += 1
            continue
        low, high = at[i], end[j - 1]
        total = np.zeros(high - low + 1, np.uint64)
        np.cumsum(LETTER[text[low:high]] * up[: high - low], out=total[1:])
        out[i:j] = (total[end[i:j] - low] - total[at[i:j] - low]) * down[at[i:j] - low]
        i = j
    return mix(out ^ (end - at).astype(np.uint64)), np.searchsorted(at, offsets)


def _place(i: int) -> np.uint64:
    return PLACES[i % len(PLACES)] + np.uint64(2 * (i // len(PLACES)))


def shingle_sets(texts: pa.Array, size: int) -> Iterator[tuple[int, list[np.ndarray]]]:
    """The distinct shingles of every row, sorted, for slices of rows of bounded length: (first row, sets).  Null is empty."""
    texts = texts.cast(pa.large_string())
    raw = texts.buffers()[2]
    offsets = np.frombuffer(texts.buffers()[1], np.int64, len(texts) + 1, texts.offset * 8)
    data = np.frombuffer(raw, np.uint8) if raw is not None else np.zeros(0, np.uint8)
    row = 0
    while row < len(texts):
        stop = max(row + 1, int(np.searchsorted(offsets, offsets[row] + SLICE, side="right")) - 1)
        cuts = offsets[row : stop + 1]
        yield row, _sets_of(data[cuts[0] : cuts[-1]], cuts - cuts[0], size)
        row = stop


def _sets_of(text: np.ndarray, offsets: np.ndarray, size: int) -> list[np.ndarray]:
    if not len(text):
        return [np.zeros(0, np.uint64)] * (len(offsets) - 1)
    words, first = word_hashes(text, offsets)
    full = np.full(max(0, len(words) - size + 1), size, np.uint64)
    for i in range(size if len(full) else 0):
        full += words[i : i + len(full)] * _place(i)
    full = mix(full)
    out = []
    for a, b in zip(first[:-1].tolist(), first[1:].tolist(), strict=True):
        if b - a >= size:
            h = np.sort(full[a : b - size + 1])
            same = h[1:] == h[:-1]
            out.append(h[np.concatenate(([True], ~same))] if same.any() else h)
        elif b > a:
            out.append(mix((words[a:b] * np.array([_place(i) for i in range(b - a)])).sum(keepdims=True) + np.uint64(b - a)))
        else:
            out.append(np.zeros(0, np.uint64))
    return out
