"""Word n-grams of whole texts as 64-bit hashes, in numpy, for a batch of texts at once."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

_P = np.uint64(0x9E3779B97F4A7C15 | 1)
_P_INVERSE = np.uint64(pow(int(_P), -1, 1 << 64))


def normalised(text: Column) -> Column:
    """Lower-case words of letters and numbers with single spaces between them; empty for null."""
    return F.trim(F.regexp_replace(F.lower(F.coalesce(text, F.lit(""))), r"[^\p{L}\p{N}]+", " "))


_POWERS: list[np.ndarray] = [np.ones(1, np.uint64), np.ones(1, np.uint64)]


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_POWERS[0]) < n:
        size = max(n, 1 << 16)
        for i, base in enumerate((_P, _P_INVERSE)):
            out = np.full(size, base)
            out[0] = 1
            _POWERS[i] = np.multiply.accumulate(out)
    return _POWERS[0][:n], _POWERS[1][:n]


def mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def gram_set(words: str | None, n: int = 5) -> np.ndarray:
    """Sorted distinct hashes of the word n-grams of a normalised text; a text of fewer words is one n-gram.

    An n-gram is the stretch of the text from its first word to its last; its hash is the difference of two
    running polynomial hashes, shifted to the text's start.
    """
    if not words:
        return np.zeros(0, np.uint64)
    raw = np.frombuffer(words.encode(), np.uint8)
    up, down = _powers(len(raw))
    running = np.concatenate([np.zeros(1, np.uint64), np.add.accumulate((raw.astype(np.uint64) + np.uint64(1)) * up)])
    space = np.flatnonzero(raw == 32)
    starts, ends = np.concatenate([[0], space + 1]), np.concatenate([space, [len(raw)]])
    k = max(1, len(starts) - n + 1)
    first, last = starts[:k], ends[min(n, len(ends)) - 1 :][:k]
    return np.unique(mix((running[last] - running[first]) * down[first] + (last - first).astype(np.uint64)))


def band_hashes(grams: np.ndarray, bands: int, rows: int, seed: int = 1) -> np.ndarray:
    """MinHash signature of one set, folded to one 64-bit hash for each band."""
    a, b = _coefficients(bands * rows, seed)
    low = (grams >> np.uint64(20)).astype(np.uint32)
    smallest = np.empty(bands * rows, np.uint32)
    for i in range(0, len(a), 32):
        step = low[:, None] if len(low) < 20_000 else None
        if step is not None:
            smallest[i : i + 32] = (step * a[None, i : i + 32] + b[None, i : i + 32]).min(axis=0)
        else:
            smallest[i : i + 32] = [(low * x + y).min() for x, y in zip(a[i : i + 32], b[i : i + 32], strict=True)]
    out = np.zeros(bands, np.uint64)
    for row in smallest.reshape(bands, rows).T:
        out = mix(out * np.uint64(31) + row.astype(np.uint64) + np.uint64(0x632BE59BD9B4E019))
    return out


def _coefficients(n: int, seed: int) -> tuple[np.ndarray, np.ndarray]:
    if (n, seed) not in _KNOWN:
        x = mix(np.arange(1, 2 * n + 1, dtype=np.uint64) + np.uint64(seed * 1_000_003))
        _KNOWN[n, seed] = ((x[:n] >> np.uint64(32)).astype(np.uint32) | np.uint32(1), (x[n:] >> np.uint64(32)).astype(np.uint32))
    return _KNOWN[n, seed]


_KNOWN: dict = {}


def bands_for(similarity: float, recall: float, rows: int) -> int:
    """Fewest bands of ``rows`` rows by which a pair of this similarity meets with this probability."""
    return int(np.ceil(np.log(1 - recall) / np.log(1 - similarity**rows)))
