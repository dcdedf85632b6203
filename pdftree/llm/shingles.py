"""Sets of hashed word 5-shingles, computed with numpy over whole texts."""

from __future__ import annotations

import numpy as np
import xxhash

U = np.uint64
#: Odd multipliers of the five positions of a shingle.
POSITION = [U(m) for m in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F)]


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser."""
    x = x ^ (x >> U(33))
    x = x * U(0xFF51AFD7ED558CCD)
    x = x ^ (x >> U(29))
    x = x * U(0xC4CEB9FE1A85EC53)
    return x ^ (x >> U(32))


def order_key(tokens: np.ndarray, order: int) -> np.ndarray:
    """Place of each token under the order-th random total order."""
    return mix(tokens ^ U((order + 1) * 0x9E3779B97F4A7C15 & (2**64 - 1)))


def shingle_set(text: str | None, width: int = 5) -> np.ndarray:
    """Sorted distinct 64-bit hashes; A-Z lower-cased, words split at ASCII white space.

    Fewer words than width: the whole sequence is one shingle. No words: the empty set.
    """
    words = text.encode("utf-8", "surrogatepass").lower().split() if text else []
    n = len(words)
    if not n:
        return np.empty(0, U)
    h = np.fromiter(map(xxhash.xxh3_64_intdigest, words), U, n)
    if n < width:
        return np.array([xxhash.xxh3_64_intdigest(h.tobytes(), seed=n)], U)
    total = np.zeros(n - width + 1, U)
    for i in range(width):
        total += h[i : n - width + 1 + i] * POSITION[i]
    return np.unique(mix(total))


def signature(s: np.ndarray) -> int:
    """64 bits that name a set, as a signed integer."""
    x = xxhash.xxh3_64_intdigest(s.tobytes())
    return x - (1 << 64) if x >> 63 else x


def parities(s: np.ndarray, words: int = 4) -> np.ndarray:
    """For 64 * words bins of tokens, whether each holds an odd number: two sets differ in no more bins than in tokens."""
    bins = np.bincount((s >> U(20)).astype(np.int64) & (64 * words - 1), minlength=64 * words) & 1
    return np.packbits(bins.astype(np.uint8), bitorder="little").view(np.int64)


def prefix_length(n, percent: int = 80):
    """Tokens of a set of n that any partner with Jaccard >= percent must share one of, under any order."""
    return n - (percent * n + 99) // 100 + 1


def farthest(n, percent: int = 80):
    """Tokens in which a set of n and any partner with Jaccard >= percent differ at most."""
    return (n + n * 100 // percent) * (100 - percent) // (100 + percent)


def is_heavy(s: np.ndarray, heavy: np.ndarray, bits: int) -> np.ndarray:
    return heavy[(s >> U(64 - bits)).astype(np.int64)].astype(bool)


def prefix(s: np.ndarray, order: int, heavy: np.ndarray, bits: int, percent: int = 80) -> np.ndarray:
    """The first tokens of s under an order that puts heavy buckets last."""
    k = prefix_length(len(s), percent)
    if k >= len(s):
        return s
    key = order_key(s, order) >> U(1)
    key |= is_heavy(s, heavy, bits).astype(U) << U(63)
    return s[np.argpartition(key, k - 1)[:k]]
