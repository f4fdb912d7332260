"""Hashed indicator features of whole texts, for the linear models."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa

from .blocks import Block, blocks, run_hashes, span_hashes, word_spans
from .linear import Rows

WIDTH = 1 << 17

#: Classes of bytes: small letters with all beyond ASCII, capital letters, digits, blanks, line ends; others are of their own.
KIND = np.arange(256, dtype=np.uint8)
KIND[[*range(97, 123), *range(128, 256)]] = 97
KIND[65:91] = 65
KIND[48:58] = 48
KIND[[9, 11, 12, 13, 32]] = 32
IS_LETTER = np.array([65 <= b <= 90 or 97 <= b <= 122 or b >= 128 for b in range(256)])
IS_SOLID = np.array([b not in (9, 10, 11, 12, 13, 32) for b in range(256)])
LOWER = np.array([b + 32 if 65 <= b <= 90 else b for b in range(256)], np.uint8)


def _mix(x: np.ndarray, kind: int) -> np.ndarray:
    x = (x + np.uint64(kind)) * np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return (x * np.uint64(0xD6E8FEB86659FD93)) >> np.uint64(64 - 17)


def _grams(codes: np.ndarray, row: np.ndarray, most: int, kind: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Runs of 1 to ``most`` codes within a row, hashed, with their rows."""
    for n in range(1, most + 1):
        h = run_hashes(codes.astype(np.uint64) + np.uint64(1), n)
        if len(h):
            same = row[: len(h)] == row[n - 1 :]
            yield _mix(h[same], kind + n), row[: len(h)][same]


def shape_features(block: Block) -> list[tuple[np.ndarray, np.ndarray]]:
    """N-grams of byte classes with repeats drawn together, and n-grams of which of the four words before are the same word."""
    out: list[tuple[np.ndarray, np.ndarray]] = []
    data = block.data
    if not len(data):
        return out
    row = np.repeat(np.arange(block.hi - block.lo), np.diff(block.offsets))
    kind = KIND[data]
    new = np.r_[True, (kind[1:] != kind[:-1]) | (row[1:] != row[:-1])]
    out += _grams(kind[new], row[new], 5, 10)
    starts, ends, first = word_spans(block, IS_SOLID)
    words = span_hashes(LOWER[data], starts, ends)
    row = np.repeat(np.arange(len(first) - 1), np.diff(first))
    again = np.zeros(len(words), np.uint64)
    for k in range(1, 5):
        if len(words) > k:
            again[k:] |= ((words[k:] == words[:-k]) & (row[k:] == row[:-k])).astype(np.uint64) << np.uint64(k - 1)
    out += _grams(again, row, 4, 20)
    long = np.minimum((ends - starts) // 4, 15)
    out += _grams(long, row, 2, 30)
    return out


def word_features(block: Block) -> list[tuple[np.ndarray, np.ndarray]]:
    """Lower-cased words and their beginnings of four to seven bytes."""
    low = Block(block.lo, block.hi, LOWER[block.data], block.offsets)
    starts, ends, first = word_spans(low, IS_LETTER)
    row = np.repeat(np.arange(len(first) - 1), np.diff(first))
    if not len(starts):
        return []
    out = [(_mix(span_hashes(low.data, starts, ends), 40), row)]
    for n in (4, 5, 6, 7):
        some = ends - starts >= n
        out.append((_mix(span_hashes(low.data, starts[some], starts[some] + n), 40 + n), row[some]))
    return out


_seen = np.zeros(WIDTH, np.int64)


def rows_of(column: pa.Array, kind: Callable[[Block], list[tuple[np.ndarray, np.ndarray]]]) -> Iterator[tuple[int, int, Rows]]:
    """(first row, row after the last, features) by block; each feature once a row."""
    for block in blocks(column, 1 << 20):
        found = kind(block)
        n = block.hi - block.lo
        index = np.concatenate([x.astype(np.int64) for x, _ in found]) if found else np.zeros(0, np.int64)
        row = np.concatenate([r for _, r in found]) if found else np.zeros(0, np.int64)
        order = np.argsort(row, kind="stable")
        index, ends = index[order], np.searchsorted(row[order], np.arange(n + 1))
        parts = []
        for a, b in zip(ends[:-1].tolist(), ends[1:].tolist(), strict=True):
            own = index[a:b]
            at = np.arange(b - a)
            _seen[own] = at
            parts.append(own[_seen[own] == at])
        yield block.lo, block.hi, Rows(np.concatenate(parts) if parts else index, np.r_[0, np.cumsum([len(p) for p in parts])].astype(np.int64), np.zeros((n, 0)))
