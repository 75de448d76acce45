"""Vectorised text kernels: word and shingle hashes of a batch of texts.

All hashes are 64-bit and independent of process, batch and platform.
"""

from __future__ import annotations

import numpy as np

_U = np.uint64
_GOLDEN = _U(0x9E3779B97F4A7C15)


def mix(x: np.ndarray) -> np.ndarray:
    """Bijective finaliser: spreads every input bit over the word."""
    x = x ^ (x >> _U(30))
    x = x * _U(0xBF58476D1CE4E5B9)
    x ^= x >> _U(27)
    x *= _U(0x94D049BB133111EB)
    x ^= x >> _U(31)
    return x


def seeded(n: int, seed: int) -> np.ndarray:
    with np.errstate(over="ignore"):
        return mix(np.arange(1, n + 1, dtype=_U) * _GOLDEN + _U(seed))


BYTE_CODE = seeded(256, 11)
_POWERS = np.empty(0, dtype=_U)


def _powers(n: int) -> np.ndarray:
    global _POWERS
    if len(_POWERS) < n:
        base = _U(0xD6E8FEB86659FD93)
        _POWERS = np.multiply.accumulate(np.full(max(n, 4096), base, dtype=_U))
    return _POWERS


#: The ASCII white space that ends a word.
SPACES = (9, 10, 11, 12, 13, 32)


def separators(extra: bytes = b"") -> np.ndarray:
    sep = np.zeros(256, dtype=bool)
    sep[list(SPACES) + list(extra)] = True
    return sep


WHITE = separators()


def words(texts: list[str], sep: np.ndarray = WHITE, lower: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the words of all texts, in order, and the first word's index of each text (n + 1 bounds).

    Texts are laid in one byte buffer, split by a byte that is always a separator.
    """
    raw = [t.encode("utf-8", "surrogatepass") for t in texts]
    data = np.frombuffer(b"\n".join(raw) + b"\n", dtype=np.uint8)
    ends = np.cumsum(np.fromiter((len(r) + 1 for r in raw), dtype=np.int64, count=len(raw)))
    if lower:
        upper = (data >= 65) & (data <= 90)
        data = data + upper.astype(np.uint8) * np.uint8(32)
    is_sep = sep[data]
    inside = ~is_sep
    begins = inside.copy()
    begins[1:] &= is_sep[:-1]
    starts = np.flatnonzero(begins)
    bounds = np.concatenate([[0], np.searchsorted(starts, ends, side="left")]).astype(np.int64)
    if not len(starts):
        return np.empty(0, dtype=_U), bounds
    stops = np.flatnonzero(is_sep[1:] & inside[:-1]) + 1
    lengths = stops - starts
    at = np.flatnonzero(inside)
    first = np.concatenate([[0], np.cumsum(lengths)[:-1]])
    position = np.arange(len(at)) - np.repeat(first, lengths)
    with np.errstate(over="ignore"):
        terms = BYTE_CODE[data[at]] * _powers(int(lengths.max()))[position]
        return mix(np.add.reduceat(terms, first) + lengths.astype(_U) * _GOLDEN), bounds


def shingles(hashes: np.ndarray, bounds: np.ndarray, width: int) -> list[np.ndarray]:
    """Sorted distinct hashes of runs of ``width`` words of each text; a shorter text with words is one run."""
    out = []
    with np.errstate(over="ignore"):
        n = len(hashes)
        if n >= width:
            whole = np.zeros(n - width + 1, dtype=_U)
            for k in range(width):
                whole = whole * _U(0xFF51AFD7ED558CCD) + hashes[k : n - width + 1 + k]
                whole ^= whole >> _U(32)
            whole = mix(whole)
        for a, b in zip(bounds[:-1], bounds[1:], strict=True):
            if b - a >= width:
                out.append(np.unique(whole[a : b - width + 1]))
            elif b > a:
                short = np.full(1, b - a, dtype=_U)
                for h in hashes[a:b]:
                    short = mix(short * _U(0xFF51AFD7ED558CCD) + h)
                out.append(short)
            else:
                out.append(np.empty(0, dtype=_U))
    return out
