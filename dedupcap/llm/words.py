"""Word and shingle hashes of whole texts, as NumPy arrays.

Words are the runs of ``[^\\x20\\x09-\\x0D]`` (the bytes that ``bytes.split``
leaves). Hashes have 64 bits and are the same in every process.
"""

from __future__ import annotations

import numpy as np
import xxhash

_KEEP = 1 << 17  # words whose hash a worker remembers
_A, _B, _C = (np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9))
_S1, _S2, _S3 = (np.uint64(x) for x in (29, 32, 31))


class _Hashes(dict):
    def __missing__(self, word: bytes) -> int:
        if len(self) >= _KEEP:
            self.clear()
        h = xxhash.xxh3_64_intdigest(word)
        if len(word) <= 64:
            self[word] = h
        return h


_HASHES = _Hashes()


def split_words(text: str | None, lower: bool = False) -> list[bytes]:
    """Words of a text as UTF-8; ``lower`` changes A-Z alone."""
    if not text:
        return []
    raw = text.encode("utf-8", "surrogatepass")
    return (raw.lower() if lower else raw).split()


def word_hashes(words: list[bytes]) -> np.ndarray:
    return np.fromiter(map(_HASHES.__getitem__, words), np.uint64, len(words))


def mixed(h: np.ndarray) -> np.ndarray:
    """Scramble 64-bit values (any change flips about half of the bits)."""
    with np.errstate(over="ignore"):
        h = (h ^ (h >> _S2)) * _A
        h = (h ^ (h >> _S1)) * _B
        return h ^ (h >> _S3)


def windows(h: np.ndarray, width: int) -> np.ndarray:
    """One hash for each run of ``width`` values, in order."""
    n = len(h) - width + 1
    if n <= 0:
        return np.empty(0, np.uint64)
    with np.errstate(over="ignore"):
        out = h[:n] * _A
        for k in range(1, width):
            out = (out ^ (out >> _S2)) * _B + h[k : k + n]
    return mixed(out)


def shingle_set(text: str | None, width: int) -> np.ndarray:
    """Sorted distinct shingles of ``width`` words; a shorter text is one shingle."""
    h = word_hashes(split_words(text, lower=True))
    if len(h) == 0:
        return np.empty(0, np.uint64)
    return np.unique(windows(h, min(width, len(h))))
