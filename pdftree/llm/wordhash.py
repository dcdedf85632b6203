"""Hashes of all words, and of their first bytes, of many texts at once with numpy."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

from pdftree.llm.shingles import U, mix

#: Digits, a-z and every byte of a non-ASCII character are parts of words; capitals are lowered.
TO_WORDS = bytes(c + 32 if 65 <= c <= 90 else c if 48 <= c <= 57 or 97 <= c <= 122 or c >= 128 else 32 for c in range(256))
_ODD = 0x9E3779B97F4A7C15
_INVERSE = pow(_ODD, -1, 1 << 64)
_BYTE = mix(np.arange(1, 257, dtype=U)) | U(1)


def chunks(texts: list[str | None], size: int = 1 << 20) -> Iterator[tuple[int, int, bytes, np.ndarray]]:
    """(first text, number of texts, joined bytes, where each begins), of about size bytes."""
    first, parts, held = 0, [], 0
    for i, text in enumerate(texts):
        parts.append(text.encode("utf-8", "surrogatepass").translate(TO_WORDS) if text else b"")
        held += len(parts[-1]) + 1
        if held >= size or i == len(texts) - 1:
            yield first, len(parts), b" ".join(parts) + b" ", np.cumsum([0] + [len(p) + 1 for p in parts[:-1]])
            first, parts, held = i + 1, [], 0


def word_features(joined: bytes, begins: np.ndarray, prefixes: tuple[int, ...] = (4, 5, 6)) -> tuple[np.ndarray, np.ndarray]:
    """(text index, 64-bit hash) of every word and of its first 4, 5 and 6 bytes if it is longer."""
    raw = np.frombuffer(joined, np.uint8)
    edge = np.flatnonzero(np.diff(np.concatenate(([False], raw != 32)).astype(np.int8)))
    start, end = edge[0::2], edge[1::2]
    if not len(start):
        return np.empty(0, np.int64), np.empty(0, U)
    power = np.full(len(raw) + 1, U(_ODD))
    power[0] = 1
    np.multiply.accumulate(power, out=power)
    total = np.zeros(len(raw) + 1, U)
    np.cumsum(_BYTE[raw] * power[:-1], out=total[1:])
    back = np.full(len(raw) + 1, U(_INVERSE))
    back[0] = 1
    np.multiply.accumulate(back, out=back)
    doc = np.searchsorted(begins, start, side="right") - 1
    docs, hashes = [doc], [mix((total[end] - total[start]) * back[start])]
    for k in prefixes:
        longer = end - start > k
        s = start[longer]
        docs.append(doc[longer])
        hashes.append(mix((total[s + k] - total[s]) * back[s] ^ U(k)))
    return np.concatenate(docs), np.concatenate(hashes)
