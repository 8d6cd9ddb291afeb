"""Word shingles and MinHash signatures of many texts at once, with numpy."""

from __future__ import annotations

import math

import numpy as np
import xxhash

_STEP = np.uint64(0xD6E8FEB86659FD93)
_OTHER = np.uint64(0x9E3779B97F4A7C15)
_IS_SPACE = np.zeros(256, bool)
_IS_SPACE[[32, 9, 10, 11, 12, 13]] = True
#: First so many bytes of an eight-byte number, lowest first.
_HEAD = np.array([(1 << (8 * k)) - 1 for k in range(8)] + [(1 << 64) - 1], np.uint64)
#: Longer words are hashed one by one.
MOST_BYTES = 256


def mix(x: np.ndarray) -> np.ndarray:
    with np.errstate(over="ignore"):
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        return x ^ (x >> np.uint64(31))


def word_hashes(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hash of every word (a run of anything but ASCII white space), and the number of words of each text.

    Words are read eight bytes at a time, each number mixed into the hash of those before it.
    """
    raw = [t.encode() for t in texts]
    data = np.frombuffer(b" ".join(raw) + b" " * 9, np.uint8)
    ends = np.cumsum(np.fromiter((len(b) + 1 for b in raw), np.int64, len(raw)))
    edge = np.flatnonzero(np.diff(_IS_SPACE[data], prepend=True))
    first, size = edge[::2], edge[1::2] - edge[::2]
    eights = np.ndarray(len(data) - 7, "<u8", data, strides=(1,))
    h = size.astype(np.uint64)
    own, k = np.flatnonzero(size <= MOST_BYTES), 0
    while own.size:
        h[own] = mix(h[own] ^ (eights[first[own] + k] & _HEAD[np.minimum(size[own] - k, 8)]))
        k += 8
        own = own[size[own] > k]
    for i in np.flatnonzero(size > MOST_BYTES).tolist():
        h[i] = xxhash.xxh3_64_intdigest(data[first[i] : first[i] + size[i]].tobytes())
    return h, np.diff(np.searchsorted(first, ends), prepend=0)


def shingle_sets(texts: list[str], width: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingle hashes of all texts, sorted inside a text, and the number of each text.

    A text of one to ``width - 1`` words has one shingle, all its words; one without a word has none.
    """
    h, n = word_hashes(texts)
    stop = np.cumsum(n)
    size = np.maximum(n - width + 1, (n > 0).astype(np.int64))
    owner = np.repeat(np.arange(len(texts)), size)
    at = np.repeat(stop - n - (np.cumsum(size) - size), size) + np.arange(len(owner))
    s = np.zeros(len(owner), np.uint64)
    padded = np.append(h, np.zeros(width, np.uint64))
    with np.errstate(over="ignore"):
        for i in range(width):
            s = s * _STEP + np.where(at + i < stop[owner], padded[at + i] + np.uint64(i + 1), np.uint64(0))
    s = mix(s)
    order = np.lexsort((s, owner))
    s, owner = s[order], owner[order]
    keep = np.ones(len(s), bool)
    keep[1:] = (s[1:] != s[:-1]) | (owner[1:] != owner[:-1])
    return s[keep], np.bincount(owner[keep], minlength=len(texts)).astype(np.int64)


def choose_bands(threshold: float, recall: float, most_hashes: int = 160) -> tuple[int, int]:
    """Bands and rows with the most rows (fewest false candidates) that find a pair at the threshold with this chance."""
    best = None
    for rows in range(1, 33):
        bands = math.ceil(math.log(1 - recall) / math.log(1 - threshold**rows)) if threshold < 1 else 1
        if bands * rows <= most_hashes:
            best = (bands, rows)
    if best is None:
        raise ValueError("no choice of bands reaches this recall with so few hashes")
    return best


def _parameters(k: int) -> tuple[np.ndarray, np.ndarray]:
    seq = mix(np.arange(1, 2 * k + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))
    return seq[:k] | np.uint64(1), seq[k:]


def band_hashes(sets: np.ndarray, sizes: np.ndarray, bands: int, rows: int) -> np.ndarray:
    """One 64-bit hash per text and band; texts must have a shingle each."""
    starts = np.cumsum(sizes) - sizes
    a, b = _parameters(bands * rows)
    out = np.zeros((len(sizes), bands), np.uint64)
    with np.errstate(over="ignore"):
        for j in range(bands):
            x = np.full(len(sizes), np.uint64(j))
            for i in range(j * rows, (j + 1) * rows):
                x = x * _STEP + np.minimum.reduceat((sets * a[i] + b[i]) >> np.uint64(32), starts)
            out[:, j] = mix(x)
    return out


def set_keys(sets: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two 64-bit sums that name a set of shingles; texts must have a shingle each."""
    starts = np.cumsum(sizes) - sizes
    with np.errstate(over="ignore"):
        return np.add.reduceat(mix(sets ^ _STEP), starts), np.add.reduceat(mix(sets + _OTHER), starts)
