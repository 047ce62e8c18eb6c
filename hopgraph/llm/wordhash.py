"""64-bit hashes of words and of word windows, for many texts at once in numpy.

Words are runs of bytes other than 0x20 and 0x09-0x0D. A word's hash is a polynomial over mapped bytes
modulo 2^64, taken from one running sum over the whole buffer and then mixed, so no loop runs over words.
"""

from __future__ import annotations

import numpy as np

SEPARATOR = np.zeros(256, dtype=bool)
SEPARATOR[[9, 10, 11, 12, 13, 32]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
_P, _Q = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xD6E8FEB86659FD93)  # odd, so invertible modulo 2^64
#: Bytes hashed at once: some ten arrays of eight times as much are held meanwhile.
BLOCK = 1 << 18


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit words that spreads every bit (the public splitmix finalizer)."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


_BYTES = mix((np.arange(256, dtype=np.uint64) + np.uint64(1)) * _P)
_powers: list[np.ndarray] = []


def _power_tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    if not _powers or _powers[0].size < n:
        size = max(n, BLOCK + 65536)
        inverse = np.uint64(pow(int(_P), -1, 1 << 64))
        _powers[:] = [np.concatenate([[np.uint64(1)], np.multiply.accumulate(np.full(size - 1, f, dtype=np.uint64))]) for f in (_P, inverse)]
    return _powers[0][:n], _powers[1][:n]


def _buffer_words(data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes and first bytes of the words of a buffer that ends with a separator."""
    sep = SEPARATOR[data]
    before = np.concatenate([[True], sep[:-1]])
    starts, ends = np.flatnonzero(~sep & before), np.flatnonzero(sep & ~before)
    power, inverse = _power_tables(data.size)
    run = np.concatenate([[np.uint64(0)], np.cumsum(_BYTES[data] * power)])
    return mix((run[ends] - run[starts]) * inverse[starts]), starts


def words(texts: list[bytes], lower: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """Word hashes of all texts in order, and the number of words of each text."""
    hashes, counts = [np.empty(0, dtype=np.uint64)], np.zeros(len(texts), dtype=np.int64)
    at = 0
    while at < len(texts):
        end, size = at, 0
        while end < len(texts) and (end == at or size + len(texts[end]) < BLOCK):
            size += len(texts[end]) + 1
            end += 1
        if size > 2 * BLOCK:  # one very long text, block by block, each cut at a separator
            whole = np.frombuffer(texts[at] + b"\n", dtype=np.uint8)
            first = 0
            while first < whole.size:
                last = min(first + BLOCK, whole.size)
                while last < whole.size and not SEPARATOR[whole[last - 1]]:
                    ahead = np.flatnonzero(SEPARATOR[whole[last : last + 4096]])
                    last = last + int(ahead[0]) + 1 if ahead.size else min(last + 4096, whole.size)
                h, _ = _buffer_words(LOWER[whole[first:last]] if lower else whole[first:last])
                hashes.append(h)
                counts[at] += h.size
                first = last
        else:
            data = np.frombuffer(b"\n".join(texts[at:end]) + b"\n", dtype=np.uint8)
            h, starts = _buffer_words(LOWER[data] if lower else data)
            firsts = np.cumsum([0] + [len(t) + 1 for t in texts[at:end]])
            hashes.append(h)
            counts[at:end] = np.diff(np.searchsorted(starts, firsts))
        at = end
    return np.concatenate(hashes), counts


def windows(hashes: np.ndarray, size: int) -> np.ndarray:
    """The hash of each run of `size` words."""
    if hashes.size < size:
        return np.empty(0, dtype=np.uint64)
    total = np.zeros(hashes.size - size + 1, dtype=np.uint64)
    for k in range(size):
        total = total * _Q + hashes[k : k + total.size]
    return mix(total + np.uint64(size))
