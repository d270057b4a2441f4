"""Hashes of words and word windows, vectorised over a batch of texts.

Words are maximal runs of bytes other than space and 9..13 of the UTF-8 text, which are exactly the
words of the decoded text. Two independent 64-bit hashes are kept where 128 bits are needed.
"""

from __future__ import annotations

from hashlib import blake2b

import numpy as np

_GAP = np.zeros(256, bool)
_GAP[[32, 9, 10, 11, 12, 13]] = True
_RNG = np.random.Generator(np.random.Philox(20240607))
_BYTE = _RNG.integers(0, 2**64, (2, 256), np.uint64)
_BASE = [np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)]
LONG_WORD = 64


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser of 64-bit values, in place."""
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def hash_words(texts: list[str], lanes: int = 1) -> tuple[list[np.ndarray], np.ndarray]:
    """(one hash array per lane over all words of all texts, word offsets of the texts: len(texts) + 1)."""
    raw = [t.encode("utf-8", "surrogatepass") for t in texts]
    buf = np.frombuffer(b" ".join([*raw, b""]), np.uint8)
    word = np.r_[False, ~_GAP[buf], False]
    edge = np.flatnonzero(word[1:] != word[:-1])
    starts, ends = edge[::2], edge[1::2]
    text_starts = np.cumsum([0, *(len(r) + 1 for r in raw)])
    offsets = np.searchsorted(starts, text_starts, side="left")
    size = ends - starts
    order = np.argsort(-np.minimum(size, LONG_WORD + 1), kind="stable")
    at, sizes = starts[order], size[order]
    many = np.cumsum(np.bincount(np.minimum(size, LONG_WORD + 1), minlength=LONG_WORD + 2)[::-1])[::-1]  # words of at least k bytes
    out = []
    for lane in range(lanes):
        h = sizes.astype(np.uint64)
        for k in range(LONG_WORD):
            n = many[k + 1]
            if not n:
                break
            h[:n] = h[:n] * _BASE[lane] + _BYTE[lane][buf[at[:n] + k]]
        for k in range(many[LONG_WORD + 1]):
            digest = blake2b(buf[at[k] : at[k] + sizes[k]].tobytes(), digest_size=8, person=bytes([lane])).digest()
            h[k] = int.from_bytes(digest, "little")
        placed = np.empty_like(h)
        placed[order] = mix(h)
        out.append(placed)
    return out, offsets


def windows(hashes: np.ndarray, width: int, lane: int = 0) -> np.ndarray:
    """Hash of each run of ``width`` consecutive word hashes; empty if there are fewer."""
    n = len(hashes) - width + 1
    if n <= 0:
        return np.empty(0, np.uint64)
    h = np.full(n, width, np.uint64)
    for k in range(width):
        h *= _BASE[lane]
        h += hashes[k : k + n]
    return mix(h)


def long_windows(hashes: np.ndarray, width: int, lane: int = 0) -> np.ndarray:
    """As :func:`windows` by doubling, for wide windows: fewer passes over the data."""
    n = len(hashes) - width + 1
    if n <= 0:
        return np.empty(0, np.uint64)
    total, done, part, span = np.full(n, width, np.uint64), 0, hashes, 1
    left = width
    while left:
        if left & 1:
            total = total * _BASE[lane] + part[done : done + n]
            done += span
        left >>= 1
        if left:
            part = mix(part[:-span] * _BASE[lane] + part[span:])
            span *= 2
    return mix(total)


def shingles(words: np.ndarray, width: int) -> np.ndarray:
    """Sorted distinct window hashes of one text; a shorter text has one shingle of all its words."""
    if not len(words):
        return np.empty(0, np.uint64)
    return np.unique(windows(words, min(width, len(words))))
