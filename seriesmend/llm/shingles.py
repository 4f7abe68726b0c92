"""Word shingles as 64-bit hashes. Words are runs of bytes other than blank and \\x09-\\x0D, A-Z lower-cased."""

from __future__ import annotations

import numpy as np
import xxhash

#: Odd multipliers, one for each place of a shingle (fixed values).
PLACES = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F, 0xE7037ED1A0B428DB, 0x8EBC6AF09C88C6E3, 0x589965CC75374CC3], np.uint64)


def words_of(text: bytes) -> list[bytes]:
    return text.lower().split()  # bytes: ASCII letters and ASCII white space only


def mix(x: np.ndarray) -> np.ndarray:
    with np.errstate(over="ignore"):
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def shingle_hashes(texts: list[bytes], n: int = 5) -> list[np.ndarray]:
    """For each text the hash of each n-word shingle, in order, with repeats; of fewer words, one of all."""
    split = [words_of(x) for x in texts]
    counts = np.fromiter(map(len, split), np.int64, len(split))
    words = np.fromiter((h for x in split for h in map(xxhash.xxh3_64_intdigest, x)), np.uint64, int(counts.sum()))
    whole = max(len(words) - n + 1, 0)
    sums = np.zeros(whole, np.uint64)
    with np.errstate(over="ignore"):
        for j in range(n):
            sums += mix(words[j : j + whole] + np.uint64(j)) * PLACES[j]
    sums = mix(sums)
    out, at = [], 0
    for x, k in zip(split, counts.tolist()):
        if k >= n:
            out.append(sums[at : at + k - n + 1])
        elif k:
            out.append(np.array([xxhash.xxh3_64_intdigest(b" ".join(x), seed=k)], np.uint64))
        else:
            out.append(np.zeros(0, np.uint64))
        at += k
    return out


def shingles(text: bytes, n: int = 5) -> set[bytes]:
    """The distinct n-word shingles of a text in their own words; of fewer words, one of all."""
    words = words_of(text)
    return {b" ".join(words[i : i + n]) for i in range(max(len(words) - n, 0) + 1)} if words else set()
