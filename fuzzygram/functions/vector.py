"""Decomposition, damage and loss vectors of whole batches of strings as arrays.

A batch is one array of code points. Windows of any length hash from one running sum of a polynomial; a dictionary is a sorted array of such hashes for each length, and every hit is
compared character by character. Grams, damage and both loss vectors of all strings then come from searches and running maxima: no loop over strings or positions.
"""

from __future__ import annotations

from functools import cached_property

import numpy as np
import pyarrow as pa

_BASE = 0x2545F4914F6CDD1D  # odd: it has an inverse modulo 2^64
_POWERS = [np.ones(1, np.uint64), np.ones(1, np.uint64)]
_FAR = np.int64(1) << 40
_MARKED = 20
_SCATTER = np.uint64(0x9E3779B97F4A7C15)
_NO_KEY = np.uint64(0)  # no packed window is 0
#: Characters of a window that is one number.
PACKED = 8


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_POWERS[0]) < n:
        size, fresh = max(n, 1 << 16), []
        for base in (_BASE, pow(_BASE, -1, 1 << 64)):
            steps = np.full(size, base, np.uint64)
            steps[0] = 1
            fresh.append(np.multiply.accumulate(steps))
        if size > 1 << 22:
            return fresh[0], fresh[1]
        _POWERS[:] = fresh
    return _POWERS[0], _POWERS[1]


def code_points(strings: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """(code points of all strings, the place where each begins and the end)."""
    joined = "".join(strings).encode("utf-32-le", "surrogatepass")
    return np.frombuffer(joined, np.uint32), np.concatenate([[0], np.cumsum(np.fromiter(map(len, strings), np.int64, len(strings)))])


class Windows:
    """Hashes of the windows at (places, length). Windows of up to ``PACKED`` characters of one byte also have their characters packed into one number, which needs no comparison."""

    def __init__(self, codes: np.ndarray):
        self.codes = codes

    @cached_property
    def _sums(self) -> tuple[np.ndarray, np.ndarray]:
        power, inverse = _powers(len(self.codes) + 1)
        sums = np.zeros(len(self.codes) + 1, np.uint64)
        np.cumsum((self.codes.astype(np.uint64) + np.uint64(1)) * power[: len(self.codes)], out=sums[1:])
        return sums, inverse

    def __call__(self, at: np.ndarray, n: int) -> np.ndarray:
        sums, inverse = self._sums
        return (sums[at + n] - sums[at]) * inverse[at]

    @cached_property
    def packed(self) -> np.ndarray | None:
        """The ``PACKED`` characters from each place on as a number; None where a character is 0 or takes more than a byte."""
        if not len(self.codes) or self.codes.min() == 0 or self.codes.max() > 255:
            return None
        padded = np.zeros(len(self.codes) + PACKED, np.uint8)
        padded[: len(self.codes)] = self.codes
        return np.ascontiguousarray(np.lib.stride_tricks.sliding_window_view(padded, PACKED)[:-1]).view("<u8").ravel()


def window_hashes(codes: np.ndarray) -> Windows:
    """A function from (places, length) to hashes of the windows there."""
    return Windows(codes)


class _Buckets:
    """Where each of some distinct numbers is, by the first bits of a product."""

    def __init__(self, keys: np.ndarray, slots: np.ndarray):
        bits = min(_MARKED, max(4, len(keys).bit_length() + 2))
        self.shift = np.uint64(64 - bits)
        at = (keys * _SCATTER) >> self.shift
        order = np.argsort(at, kind="stable")
        self.size = np.bincount(at.astype(np.int64), minlength=1 << bits).astype(np.int32)
        self.start = (np.cumsum(self.size) - self.size).astype(np.int32)
        self.keys, self.slots, self.most = np.append(keys[order], _NO_KEY), slots[order], int(self.size.max())

    def find(self, keys: np.ndarray) -> np.ndarray:
        """Slots of the numbers, -1 for others."""
        at = ((keys * _SCATTER) >> self.shift).astype(np.int64)
        spot = self.start[at]  # of an empty bucket it is another bucket's, whose numbers differ
        out, same = np.full(len(keys), -1), np.flatnonzero(self.keys[spot] == keys)
        out[same] = self.slots[spot[same]]
        if self.most > 1:
            rest = np.flatnonzero((out < 0) & (self.size[at] > 1))
            for step in range(1, self.most):
                rest = rest[self.size[at[rest]] > step]
                hit = self.keys[spot[rest] + step] == keys[rest]
                out[rest[hit]] = self.slots[spot[rest[hit]] + step]
                rest = rest[~hit]
        return out


class StringSet:
    """Strings by length: sorted hashes and the characters behind them."""

    def __init__(self, strings):
        self.by_length: dict[int, tuple[np.ndarray, np.ndarray]] = {}
        self._packed: dict[int, _Buckets] = {}
        self._marks: dict[int, np.ndarray] = {}
        groups: dict[int, list[str]] = {}
        for s in strings:
            groups.setdefault(len(s), []).append(s)
        for n, own in sorted(groups.items()):
            codes, _ = code_points(own)
            h = window_hashes(codes)(np.arange(len(own)) * n, n)
            order = np.argsort(h)
            self.by_length[n] = (h[order], codes.reshape(-1, n)[order])
            if len(np.unique(h)) < len(own):
                raise ValueError("two strings of a dictionary have one hash")

    def packed(self, n: int) -> _Buckets:
        """Those strings of ``n`` characters that can be packed."""
        if n not in self._packed:
            letters = self.by_length[n][1]
            able = np.flatnonzero(((letters > 0) & (letters < 256)).all(axis=1))
            keys = np.zeros(len(able), np.uint64)
            for i in range(n):
                keys |= letters[able, i].astype(np.uint64) << np.uint64(8 * i)
            self._packed[n] = _Buckets(keys, able)
        return self._packed[n]

    def marks(self, n: int) -> np.ndarray:
        """Which first bits of hashes occur."""
        if n not in self._marks:
            self._marks[n] = np.zeros(1 << _MARKED, bool)
            self._marks[n][self.by_length[n][0] >> np.uint64(64 - _MARKED)] = True
        return self._marks[n]

    def spots(self, codes: np.ndarray, hashed: Windows, at: np.ndarray, n: int) -> np.ndarray:
        """Where each window of ``n`` characters is among the set's strings of that length, -1 for none."""
        if n not in self.by_length or not len(at):
            return np.full(len(at), -1)
        if n <= PACKED and hashed.packed is not None:
            return self.packed(n).find(hashed.packed[at] & np.uint64((1 << 8 * n) - 1))
        known, letters = self.by_length[n]
        h, out = hashed(at, n), np.full(len(at), -1)
        some = np.flatnonzero(self.marks(n)[h >> np.uint64(64 - _MARKED)])  # most windows of longer grams end here
        spot = np.minimum(np.searchsorted(known, h[some]), len(known) - 1)
        same = known[spot] == h[some]
        some, spot = some[same], spot[same]
        same = (codes[at[some][:, None] + np.arange(n)] == letters[spot]).all(axis=1)
        out[some[same]] = spot[same]
        return out

    def hits(self, codes: np.ndarray, hashed: Windows, at: np.ndarray, n: int) -> np.ndarray:
        """Which of the windows of ``n`` characters are in the set."""
        return self.spots(codes, hashed, at, n) >= 0


class Batch:
    """Strings of a batch under a dictionary. Places are counted from the batch's first character."""

    def __init__(self, strings: list[str], dictionary):
        self.strings, self.dictionary = strings, dictionary
        self.codes, self.offsets = code_points(strings)
        self.length = np.diff(self.offsets)
        self.owner = np.repeat(np.arange(len(strings)), self.length)
        self.begin, self.end = self.offsets[self.owner], self.offsets[self.owner + 1]
        self.hashed = window_hashes(self.codes)

    def _deepest(self, known: StringSet, room: np.ndarray, begins) -> np.ndarray:
        """The longest known window of each place, up to ``q_max - 1`` characters and the place's room; ``begins`` makes a window's begin from (places, length). All shorter windows of a known one there are known."""
        span, out = self.dictionary.q_max - 1, np.zeros(len(self.codes), np.int64)
        middle = min(span, max(1, self.dictionary.q_min))
        todo, up = np.arange(len(self.codes)), None
        for n in range(middle, 0, -1):
            able = room[todo] >= n
            hit = np.zeros(len(todo), bool)
            hit[able] = known.hits(self.codes, self.hashed, begins(todo[able], n), n)
            out[todo[hit]] = n
            up, todo = (todo[hit] if up is None else up), todo[~hit]
        for n in range(middle + 1, span + 1):
            up = up[room[up] >= n]
            up = up[known.hits(self.codes, self.hashed, begins(up, n), n)]
            out[up] = n
        return out

    @cached_property
    def ahead(self) -> np.ndarray:
        """The longest proper prefix of a gram that begins at each place."""
        return self._deepest(self.dictionary.prefix_set, self.end - np.arange(len(self.codes)), lambda at, n: at)

    @cached_property
    def grams(self) -> tuple[np.ndarray, np.ndarray]:
        """(places, lengths) of the longest matches that no earlier match of their string covers."""
        at = np.arange(len(self.codes))
        room = self.end - at
        longest = np.where(room >= self.dictionary.q_min, self.dictionary.q_min, 0)
        for n in sorted(self.dictionary.gram_set.by_length):
            able = np.flatnonzero((self.ahead >= n - 1) & (room >= n))
            longest[able[self.dictionary.gram_set.hits(self.codes, self.hashed, able, n)]] = n
        starts = np.flatnonzero(longest)
        ends = starts + longest[starts]
        # Ends of earlier strings never pass the begin of a later one, so one running maximum serves all.
        kept = ends > np.concatenate([[-1], np.maximum.accumulate(ends)[:-1]]) if len(ends) else np.zeros(0, bool)
        return starts[kept], longest[starts][kept]

    @cached_property
    def counts(self) -> np.ndarray:
        """Grams of each string."""
        return np.bincount(self.owner[self.grams[0]], minlength=len(self.strings)).astype(np.int64)

    def damage(self, sides: str = "both") -> tuple[np.ndarray, np.ndarray]:
        """(most grams destroyed by edits at each place, 1-based start of the last gram before it that they leave alone, 0 for none)."""
        starts, size = self.grams
        at = np.arange(len(self.codes))
        # Starts and last characters both ascend, so counts up to a place are running sums.
        begun, over = np.zeros(len(at) + 1, np.int64), np.zeros(len(at) + 1, np.int64)
        begun[starts + 1], over[starts + size] = 1, 1
        begun, over = begun.cumsum(), over.cumsum()
        span = self.dictionary.q_max - 1
        first, last = over[:-1], begun[1:]
        low, before_end = at.copy(), np.minimum(self.ahead, self.end - at - 1)
        for n in range(1, span + 1):
            hit = np.flatnonzero(before_end[:-n] >= n)
            low[hit + n] = hit
        first = np.minimum(first, begun[low])
        if sides == "both":
            high, inside = at.copy(), np.minimum(self._deepest(self.dictionary.suffix_set, at - self.begin + 1, lambda at, n: at - n + 1), at - self.begin)
            for n in range(1, span + 1):
                hit = np.flatnonzero(inside[n:] >= n)
                high[hit] = hit + n
            last = np.maximum(last, over[high + 1])
        before = np.where(first > 0, starts[np.maximum(first - 1, 0)] if len(starts) else 0, -1)
        return np.maximum(0, last - first), np.where(before >= self.begin, before - self.begin + 1, 0)

    def loss_topk(self, damage: np.ndarray, k_max: int) -> np.ndarray:
        """Sums of the 0 .. k_max largest damages of each string."""
        order = np.lexsort((-damage, self.owner))
        rank = np.arange(len(damage)) - self.begin[order] if len(damage) else np.zeros(0, np.int64)
        out = np.zeros((len(self.strings), k_max + 1), np.int64)
        for k in range(1, k_max + 1):
            out[:, k] = out[:, k - 1]
            own = order[rank == k - 1]
            out[self.owner[own], k] += damage[own]
        return out

    def loss_dp(self, damage: np.ndarray, reach: np.ndarray, k_max: int) -> np.ndarray:
        """Worst losses of 0 .. k_max edits of each string, by the dynamic programme over places."""
        out = np.zeros((len(self.strings), k_max + 1), np.int64)
        whole = self.length > 0
        before = np.zeros(len(damage), np.int64)
        for k in range(1, k_max + 1):
            earlier = np.where(reach > 0, before[self.begin + np.maximum(reach, 1) - 1], 0) if len(damage) else before
            before = np.maximum.accumulate(damage + earlier + self.owner * _FAR) - self.owner * _FAR
            out[whole, k] = before[self.offsets[1:][whole] - 1]
        return out

    def texts(self, places: np.ndarray, sizes: np.ndarray) -> pa.Array:
        """The substrings there, as an Arrow array."""
        width = 1 + (self.codes >= 0x80).astype(np.int64) + (self.codes >= 0x800) + (self.codes >= 0x10000)
        spot = np.concatenate([[0], np.cumsum(width)])
        raw = np.frombuffer("".join(self.strings).encode("utf-8", "surrogatepass"), np.uint8)
        a, n = spot[places], spot[places + sizes] - spot[places]
        ends = np.concatenate([[0], np.cumsum(n)])
        flat = np.repeat(a - ends[:-1], n) + np.arange(ends[-1])
        return pa.StringArray.from_buffers(len(places), pa.py_buffer(ends.astype(np.int32)), pa.py_buffer(raw[flat]))

    def numbered(self, places: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        """A number for each of the substrings there, the same for the same substring."""
        if self.hashed.packed is not None and sizes.max(initial=0) <= PACKED:
            masks = np.array([(1 << 8 * n) - 1 for n in range(PACKED + 1)], np.uint64)
            return self.hashed.packed[places] & masks[sizes]
        return self.texts(places, sizes).dictionary_encode().indices.to_numpy().astype(np.uint64)

    def bits(self) -> np.ndarray:
        """The characters of each string as 64 bits, as ``filters.char_bits`` has them."""
        out = np.ones(len(self.strings), np.uint64)
        some = np.flatnonzero(self.length)
        if len(some):
            out[some] = np.bitwise_or.reduceat(np.uint64(1) << (self.codes % np.uint32(64)).astype(np.uint64), self.offsets[some])
        return out.view(np.int64)

    def gram_column(self, kept: np.ndarray | None = None) -> pa.Array:
        """list<struct<pos, gram>>: each string's grams, or the kept ones of them."""
        starts, size = self.grams if kept is None else (x[kept] for x in self.grams)
        counts = np.bincount(self.owner[starts], minlength=len(self.strings))
        place = pa.array((starts - self.begin[starts] + 1).astype(np.int32))
        rows = pa.StructArray.from_arrays([place, self.texts(starts, size)], names=["pos", "gram"])
        return pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(counts)]).astype(np.int32)), rows)

    def by_string(self, values: np.ndarray) -> pa.Array:
        """list<int> from a value for each place."""
        return pa.ListArray.from_arrays(pa.array(self.offsets.astype(np.int32)), pa.array(values.astype(np.int32)))


def rows_of(matrix: np.ndarray) -> pa.Array:
    """list<int> from a row for each string."""
    return pa.ListArray.from_arrays(pa.array((np.arange(len(matrix) + 1) * matrix.shape[1]).astype(np.int32)), pa.array(matrix.astype(np.int32).ravel()))
