"""Vectorised text kernels on raw UTF-8 buffers: word bounds, word and window hashes."""

from __future__ import annotations

import hashlib

import numpy as np

_M1, _M2, _STEP = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB), np.uint64(0x9E3779B97F4A7C15)
_MASKS = np.array([(1 << (8 * i)) - 1 for i in range(8)] + [(1 << 64) - 1], dtype=np.uint64)
#: Words longer than this are hashed one by one.
LONG_WORD = 256


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser."""
    x = x ^ (x >> np.uint64(30))
    x *= _M1
    x ^= x >> np.uint64(27)
    x *= _M2
    x ^= x >> np.uint64(31)
    return x


def lower_ascii(data: np.ndarray) -> np.ndarray:
    return np.where((data >= 65) & (data <= 90), data | np.uint8(32), data)


def word_bounds(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends (in bytes) of the words ``[^\\x20\\x09-\\x0D]+`` of all rows, and where in
    these arrays each row begins (one entry more than rows). White space is ASCII, so bytes will do."""
    if not len(data):
        none = np.zeros(0, np.int64)
        return none, none, np.zeros(len(offsets), np.int64)
    word = ~((data == 32) | ((data >= 9) & (data <= 13)))
    first, last = word.copy(), word.copy()
    first[1:] &= ~word[:-1]
    last[:-1] &= ~word[1:]
    inner = offsets[(offsets > 0) & (offsets < len(data))]
    first[inner] = word[inner]
    last[inner - 1] = word[inner - 1]
    starts, ends = np.flatnonzero(first), np.flatnonzero(last) + 1
    return starts, ends, np.searchsorted(starts, offsets)


def word_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A 64-bit hash of each word, from eight bytes at a time."""
    if not len(starts):
        return np.zeros(0, np.uint64)
    padded = np.concatenate([data, np.zeros(8, np.uint8)])
    eight = np.ndarray((len(data) + 1,), np.dtype("<u8"), padded, strides=(1,))
    length = ends - starts
    out = mix((eight[starts] & _MASKS[np.minimum(length, 8)]) + length.astype(np.uint64) * _STEP)
    at = np.flatnonzero((length > 8) & (length <= LONG_WORD))
    done = 8
    while len(at):
        left = length[at] - done
        out[at] = mix((out[at] * _M2) ^ (eight[starts[at] + done] & _MASKS[np.minimum(left, 8)]))
        at, done = at[left > 8], done + 8
    for i in np.flatnonzero(length > LONG_WORD):
        out[i] = int.from_bytes(hashlib.blake2b(data[starts[i] : ends[i]].tobytes(), digest_size=8).digest(), "little")
    return out


def runs_hash(words: np.ndarray, width: int, seed: int = 0) -> np.ndarray:
    """A 64-bit hash of every run of ``width`` consecutive words, by doubling; runs that cross rows
    are included and left to the caller."""
    n = len(words) - width + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    salt = np.uint64((seed * 0x632BE59BD9B4E019 + 0x1234567) & 0xFFFFFFFFFFFFFFFF)
    level, size, out, done = mix(words + salt), 1, None, 0
    while True:
        if width & size:
            part = level[done : done + n]
            out = part.copy() if out is None else mix((out * _STEP) ^ part)
            done += size
        if size * 2 > width:
            return out
        level = mix((level[:-size] * _M1) ^ level[size:])
        size *= 2


def windows_of_rows(first: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Start positions (in words) of the windows that lie within one row, and the row of each."""
    counts = np.maximum(np.diff(first) - width + 1, 0)
    rows = np.repeat(np.arange(len(counts)), counts)
    before = np.concatenate([[0], np.cumsum(counts)[:-1]]) if len(counts) else np.zeros(0, np.int64)
    return np.arange(int(counts.sum())) - before[rows] + first[:-1][rows], rows
