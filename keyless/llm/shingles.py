"""Sets of word shingles as sorted 64-bit hashes.

Words are runs of bytes other than space and 0x09 to 0x0D, A-Z lower-cased.  Two different shingles of one
document share a hash with a probability of about 2^-64.
"""

from __future__ import annotations

import numpy as np
import xxhash

WORDS_HELD = 100_000
MIX = (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F, 0xE7037ED1A0B428DB, 0x8EBC6AF09C88C6E3, 0x589965CC75374CC3)


class WordHashes(dict):
    """Hashes of words; what is kept is bounded."""

    def __missing__(self, word: bytes) -> int:
        value = xxhash.xxh64_intdigest(word)
        if len(self) < WORDS_HELD:
            self[word] = value
        return value


def mix(x: np.ndarray, seed: int = 0) -> np.ndarray:
    with np.errstate(over="ignore"):
        x = (x ^ np.uint64(seed * 0x9E3779B97F4A7C15 & (2**64 - 1))) * np.uint64(0xFF51AFD7ED558CCD)
        x ^= x >> np.uint64(32)
        x *= np.uint64(0xC4CEB9FE1A85EC53)
        return x ^ (x >> np.uint64(29))


def shingle_sets(texts: list[bytes | None], width: int, held: WordHashes) -> list[np.ndarray]:
    """Distinct shingles of every text, sorted; a text of fewer words than the width is one shingle of all its words."""
    split = [t.lower().split() if t else [] for t in texts]
    words = [w for s in split for w in s]
    h = np.fromiter(map(held.__getitem__, words), np.uint64, len(words))
    with np.errstate(over="ignore"):
        n = max(0, len(h) - width + 1)
        sums = np.zeros(n, np.uint64)
        for k in range(width):
            sums += h[k : k + n] * np.uint64(MIX[k % len(MIX)] + 2 * (k // len(MIX)))
        sums = mix(sums)
    out, at = [], 0
    for s in split:
        if not s:
            out.append(np.zeros(0, np.uint64))
        elif len(s) < width:
            out.append(np.array([xxhash.xxh64_intdigest(b" ".join(s), seed=width)], np.uint64))
        else:
            out.append(np.unique(sums[at : at + len(s) - width + 1]))
        at += len(s)
    return out
