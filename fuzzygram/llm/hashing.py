"""Tokens of many texts at once: boundaries from byte classes, 64-bit token hashes from one running sum of a polynomial hash."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

_MIX = np.uint64(0x9E3779B97F4A7C15)
_MIX2 = np.uint64(0xD6E8FEB86659FD93)
_BASE = 0x2545F4914F6CDD1D  # odd: it has an inverse modulo 2^64
#: Bytes that are hashed together; texts beyond it are cut at white space (or anywhere, if they have none).
BLOCK = 1 << 18
_POWERS: list[np.ndarray] = []

SPACE, WORD, MARK = 0, 1, 2
CLASS = np.full(256, MARK, np.uint8)
CLASS[[0x20, *range(0x09, 0x0E)]] = SPACE
CLASS[[*range(0x30, 0x3A), *range(0x41, 0x5B), *range(0x61, 0x7B), *range(0x80, 0x100)]] = WORD


def mixed(h: np.ndarray) -> np.ndarray:
    """Spread a hash over all its bits."""
    h = (h ^ (h >> np.uint64(32))) * _MIX
    return (h ^ (h >> np.uint64(29))) * _MIX2 ^ (h >> np.uint64(32))


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if not _POWERS or len(_POWERS[0]) < n:
        fresh = []
        for base in (_BASE, pow(_BASE, -1, 1 << 64)):
            steps = np.full(max(n, BLOCK + 4096), base, np.uint64)
            steps[0] = 1
            fresh.append(np.multiply.accumulate(steps))
        _POWERS[:] = fresh
    return _POWERS[0], _POWERS[1]


def tokens(data: bytes, marks: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(starts, ends, hashes) of the maximal runs of word bytes, and of marks too if asked."""
    raw = np.frombuffer(data, np.uint8)
    kind = CLASS[raw]
    if not marks:
        kind = kind & 1
    change = np.flatnonzero(kind[1:] != kind[:-1]) + 1
    starts = np.concatenate([[0], change]) if len(raw) else np.zeros(0, np.int64)
    ends = np.concatenate([change, [len(raw)]]) if len(raw) else starts
    real = kind[starts] != SPACE
    starts, ends = starts[real], ends[real]
    power, inverse = _powers(len(raw) + 1)
    sums = np.zeros(len(raw) + 1, np.uint64)
    np.cumsum((raw.astype(np.uint64) + np.uint64(1)) * power[: len(raw)], out=sums[1:])
    return starts, ends, mixed((sums[ends] - sums[starts]) * inverse[starts])


def blocks(texts: list[bytes]) -> Iterator[tuple[bytes, np.ndarray, np.ndarray]]:
    """(data, rows, offsets): texts joined by line ends into blocks; ``rows[i]`` is the text that starts at ``offsets[i]``. A long text spans several blocks."""
    held: list[bytes] = []
    rows: list[int] = []
    offsets: list[int] = []
    size = 0
    for row, text in enumerate(texts):
        at = 0
        while True:
            cut = len(text)
            if cut - at > BLOCK:
                cut = at + BLOCK
                cut = max(text.rfind(b" ", at, cut), text.rfind(b"\n", at, cut)) + 1 or cut
                cut = cut if cut > at else at + BLOCK
            if size and size + cut - at > BLOCK:
                yield b"\n".join(held), np.array(rows), np.array(offsets)
                held, rows, offsets, size = [], [], [], 0
            held.append(text[at:cut])
            rows.append(row)
            offsets.append(size)
            size += cut - at + 1
            at = cut
            if at >= len(text):
                break
    if held:
        yield b"\n".join(held), np.array(rows), np.array(offsets)
