"""Hashed words and character n-grams of many texts at once, by numpy over their joined bytes.

A text is its UTF-8 bytes with each run of white-space bytes seen as a word boundary.  Words and
the n-grams inside a word (with its boundaries, as blanks) are hashed into buckets.  The hash of a
text's features depends on that text alone, not on its neighbours in the batch.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

BLANK = 32
_SPACE = np.zeros(256, dtype=bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_TO_BLANK = bytes(32 if _SPACE[i] else i for i in range(256))
BASE = np.uint32(0x01000193)
WORD_POWERS = np.cumprod(np.concatenate([[1], np.full(255, 0x9E3779B1)]).astype(np.uint32), dtype=np.uint32)  # longer words: powers repeat


def mixed(h: np.ndarray, salt: int, buckets: int) -> np.ndarray:
    """Bucket numbers from 32-bit hashes; ``buckets`` is a power of two."""
    h = (h ^ np.uint32(salt)) * np.uint32(0x85EBCA6B)
    h ^= h >> np.uint32(15)
    h *= np.uint32(0xC2B2AE35)
    h ^= h >> np.uint32(13)
    return (h & np.uint32(buckets - 1)).astype(np.int32)


def chunks(texts: list[str | None], most: int = 1 << 21) -> Iterator[tuple[int, int, list[bytes]]]:
    """(first, end, bytes) of runs of texts of about ``most`` bytes."""
    lo, size, part = 0, 0, []
    for i, t in enumerate(texts):
        part.append((t or "").encode("utf-8", "replace"))
        size += len(part[-1])
        if size >= most:
            yield lo, i + 1, part
            lo, size, part = i + 1, 0, []
    if part:
        yield lo, len(texts), part


def features(part: list[bytes], buckets: int, sizes: tuple[int, ...] = (3, 4)) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(bounds, bucket) arrays, one pair for the words and one for each n-gram size.

    Features of text i are ``bucket[bounds[i]:bounds[i + 1]]``.
    """
    joined = b"  ".join([b"", *part, b""]).translate(_TO_BLANK)
    buf = np.frombuffer(joined, dtype=np.uint8)
    edges = np.concatenate([[0], np.cumsum([2 + len(p) for p in part]) + 1])  # a text begins at the second blank before it
    blank = buf == BLANK
    turns = np.flatnonzero(blank[1:] != blank[:-1]) + 1
    starts, stops = turns[::2], turns[1::2]
    if len(starts):
        lengths = stops - starts
        at = np.flatnonzero(~blank)
        firsts = np.cumsum(lengths) - lengths
        place = np.arange(len(at)) - np.repeat(firsts, lengths)
        words = np.add.reduceat((buf[at].astype(np.uint32) + np.uint32(1)) * WORD_POWERS[place & 255], firsts, dtype=np.uint32)
        bounds = np.searchsorted(starts, edges)
        yield bounds, mixed(words, 0x51ED, buckets)
    wide = buf.astype(np.uint32)
    for n in sizes:
        many = len(buf) - n + 1
        if many <= 0:
            continue
        h = wide[:many] * BASE
        for k in range(1, n):
            h += wide[k : many + k]
            if k < n - 1:
                h *= BASE
        ok = ~blank[1 : many + 1]
        for k in range(2, n - 1):
            ok &= ~blank[k : many + k]
        at = np.flatnonzero(ok)
        yield np.searchsorted(at, edges), mixed(h[at], 0xA511 * n, buckets)


def sums(part: list[bytes], tables: np.ndarray, **options) -> tuple[np.ndarray, np.ndarray]:
    """Sum of the tables' values over each text's features (texts x tables), and their number."""
    total, number = np.zeros((len(part), tables.shape[0])), np.zeros(len(part), dtype=np.int64)
    for bounds, bucket in features(part, tables.shape[1], **options):
        many = np.diff(bounds)
        number += many
        some = np.flatnonzero(many)
        if len(some):
            for k, table in enumerate(tables):
                total[some, k] += np.add.reduceat(table[bucket], bounds[:-1][some], dtype=np.float64)
    return total, number


def counted(part: list[bytes], buckets: int, **options) -> list[tuple[np.ndarray, np.ndarray]]:
    """Distinct buckets and their counts for each text."""
    pairs = list(features(part, buckets, **options))
    out = []
    for i in range(len(part)):
        own = [b[bounds[i] : bounds[i + 1]] for bounds, b in pairs]
        ids, counts = np.unique(np.concatenate(own), return_counts=True) if own else (np.zeros(0, np.int32), np.zeros(0, np.int64))
        out.append((ids.astype(np.int32), counts.astype(np.int32)))
    return out
