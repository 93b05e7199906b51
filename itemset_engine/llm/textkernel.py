"""Vectorised text kernels on UTF-8 buffers: word bounds, word hashes, shingle sets.

All functions work on one slice of texts laid end to end (``data``) with ``offs`` marking where each
text begins; no Python object is made per word.
"""

from __future__ import annotations

import numpy as np

U = np.uint64
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
#: Bytes that separate words under ``[^\x20\x09-\x0D]+``.
SPACES = np.zeros(256, bool)
SPACES[[9, 10, 11, 12, 13, 32]] = True
#: Bytes that separate words under ``[^\x00-\x2F\x3A-\x60\x7B-\x7F]+`` (text already lower-cased).
NON_ALNUM = np.zeros(256, bool)
NON_ALNUM[:128] = True
NON_ALNUM[48:58] = False
NON_ALNUM[97:123] = False

_BASE = 0x9E3779B97F4A7C15
_TABLE = np.random.default_rng(20240607).integers(1, 2**63 - 1, 256, dtype=np.int64).astype(U) * U(2) + U(1)
_POWERS: dict[str, np.ndarray] = {"up": np.ones(1, U), "down": np.ones(1, U)}


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_POWERS["up"]) < n:
        size = 1 << int(n - 1).bit_length()
        for key, base in (("up", _BASE), ("down", pow(_BASE, -1, 2**64))):
            p = np.full(size, base, U)
            p[0] = 1
            _POWERS[key] = np.cumprod(p, dtype=U)
    return _POWERS["up"], _POWERS["down"]


def mix(h: np.ndarray) -> np.ndarray:
    """Finish a 64-bit hash so that every bit depends on every input bit."""
    h = (h ^ (h >> U(30))) * U(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> U(27))) * U(0x94D049BB133111EB)
    return h ^ (h >> U(31))


def word_bounds(data: np.ndarray, offs: np.ndarray, seps: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start and end byte of every word, and for each text the index of its first word (one more at the end)."""
    n = len(data)
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(offs), np.int64)
    inside = ~seps[data]
    first = inside.copy()
    first[1:] &= ~inside[:-1]
    last = inside.copy()
    last[:-1] &= ~inside[1:]
    begins = offs[:-1][offs[1:] > offs[:-1]]
    first[begins] |= inside[begins]
    ends = offs[1:][offs[1:] > offs[:-1]] - 1
    last[ends] |= inside[ends]
    start, end = np.flatnonzero(first), np.flatnonzero(last) + 1
    return start, end, np.searchsorted(start, offs)


def word_hashes(data: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """64-bit hash of each word's bytes: a polynomial over random byte codes, from one running sum."""
    up, down = _powers(len(data) + 1)
    total = np.zeros(len(data) + 1, U)
    np.cumsum(_TABLE[data] * up[: len(data)], dtype=U, out=total[1:])
    return mix((total[end] - total[start]) * down[start] + (end - start).astype(U))


def windows(h: np.ndarray, width: int) -> np.ndarray:
    """Hash of every run of ``width`` consecutive entries of ``h``."""
    m = len(h) - width + 1
    if m <= 0:
        return np.zeros(0, U)
    out = h[:m].copy()
    for k in range(1, width):
        out = out * U(0xC2B2AE3D27D4EB4F) + (h[k : k + m] ^ (out >> U(29)))
    return mix(out)


def whole(h: np.ndarray) -> np.uint64:
    """Order-sensitive hash of a whole (short) sequence, apart from those of ``windows``."""
    x = 0x27D4EB2F165667C5 + len(h)
    for v in h.tolist():
        x = ((x ^ v) * 0x9FB21C651E98DF25 + 0x632BE59BD9B4E019) & (2**64 - 1)
        x ^= x >> 29
    return mix(np.array([x], U))[0]


def shingle_sets(data: np.ndarray, offs: np.ndarray, width: int) -> list[np.ndarray]:
    """Sorted distinct shingle hashes of each text (A-Z lower-cased, white-space words).

    A text of fewer words than ``width``, but not none, has its whole sequence as the only shingle.
    """
    data = LOWER[data]
    start, end, first = word_bounds(data, offs, SPACES)
    h = word_hashes(data, start, end)
    grams = windows(h, width)
    out = []
    for a, b in zip(first[:-1].tolist(), first[1:].tolist(), strict=True):
        if b - a >= width:
            out.append(np.unique(grams[a : b - width + 1]))
        elif b > a:
            out.append(np.array([whole(h[a:b])], U))
        else:
            out.append(np.zeros(0, U))
    return out


def set_key(s: np.ndarray) -> int:
    """Signed 64-bit key of a shingle set; equal sets have equal keys."""
    if not len(s):
        return 0
    a = np.add.reduce(mix(s * U(0x9E3779B97F4A7C15) + U(len(s))), dtype=U)
    return int(mix(np.array([a ^ np.bitwise_xor.reduce(mix(s + U(77)))], U)).view(np.int64)[0])
