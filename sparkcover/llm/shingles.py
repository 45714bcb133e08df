"""Words and hashed word shingles of whole texts, for one task at a time."""

from __future__ import annotations

import numpy as np
import xxhash

WORDS = 5
# Odd multipliers that mix hashes; any odd numbers do.
MIX = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F], np.uint64)


def finish(h: np.ndarray) -> np.ndarray:
    """Spread the bits of 64-bit values."""
    h = (h ^ (h >> np.uint64(33))) * np.uint64(0xFF51AFD7ED558CCD)
    h = (h ^ (h >> np.uint64(33))) * np.uint64(0xC4CEB9FE1A85EC53)
    return h ^ (h >> np.uint64(33))


def split_words(text: str | None, lower: bool) -> list[bytes]:
    """The words [^\\x20\\x09-\\x0D]+ in UTF-8; ``lower`` maps A-Z only."""
    raw = (text or "").encode("utf-8", "surrogatepass")
    return (raw.lower() if lower else raw).split()


def hash_words(words: list[bytes]) -> np.ndarray:
    return np.fromiter(map(xxhash.xxh3_64_intdigest, words), np.uint64, len(words))


def word_hashes(text: str | None, lower: bool) -> np.ndarray:
    """64-bit hash of each word."""
    return hash_words(split_words(text, lower))


def _join(left: np.ndarray, right: np.ndarray, salt: int) -> np.ndarray:
    """Hash of two neighbouring runs from their hashes."""
    h = left ^ (left >> np.uint64(29))
    h *= MIX[0]
    h += right * MIX[1]
    h += np.uint64(salt)
    return h


def runs(words: np.ndarray, length: int) -> np.ndarray:
    """Hash of each run of ``length`` consecutive words, by doubling: log(length) passes."""
    n = len(words) - length + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    part, size, out, done = words, 1, None, 0
    while True:
        if length & size:
            piece = part[done : done + n]
            out = piece if out is None else _join(out, piece, size + 64)
            done += size
        if 2 * size > length:
            return finish(out)
        part = _join(part[: len(part) - size], part[size:], size)
        size *= 2


def shingle_set(text: str | None) -> np.ndarray:
    """Sorted distinct shingle hashes; a text of fewer words has its whole sequence as its only one."""
    words = word_hashes(text, True)
    if not len(words):
        return words
    every = runs(words, min(WORDS, len(words))) + np.uint64(min(WORDS, len(words)) % WORDS)
    every.sort()  # quicker than numpy's unique, which hashes
    return every[np.concatenate([[True], every[1:] != every[:-1]])]
