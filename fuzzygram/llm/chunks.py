"""Cutting text where a byte-level BPE with the usual split pattern cuts it anyway.

A single space between two characters that are not white space always starts a new pre-token, so the pieces between such spaces
encode independently, and equal pieces encode equally. Encoders keep the encodings of pieces in memory, by the text after the space.
"""

from __future__ import annotations

import re
from collections.abc import Callable

_BESIDE_WHITE = re.compile(r" \s|\s ").search
_OTHER_WHITE = [chr(c) for c in range(0x3001) if chr(c).isspace() and chr(c) not in " \n"]


def _white_beside_space(text: str) -> bool:
    """Whether a space stands beside white space; plain substring searches for the usual characters, a pattern where others occur."""
    if "  " in text or " \n" in text or "\n " in text:
        return True
    return any(c in text for c in _OTHER_WHITE) and _BESIDE_WHITE(text) is not None


def safe_pieces(text: str) -> tuple[str, list[str]]:
    """(head, rest): the text is the head followed by each of the rest with a space before it, and they encode independently."""
    raw = text.split(" ")
    if len(raw) == 1 or not _white_beside_space(text):
        return raw[0], raw[1:]
    out = [raw[0]]
    open_end = not raw[0] or raw[0][-1].isspace()
    for piece in raw[1:]:
        if not piece or open_end or piece[0].isspace():
            out[-1] += " " + piece
        else:
            out.append(piece)
        open_end = not piece or piece[-1].isspace()
    return out[0], out[1:]


class PieceEncoder:
    """Whole-text encoding by pieces, as ids packed into bytes.

    ``encode_many`` maps pieces to such bytes; about ``limit`` pieces are kept, none longer than ``LONGEST`` characters, which bounds the memory. When there
    are more, the pieces of the next few calls are marked, and then all others go.
    """

    MARKING = 8
    LONGEST = 48

    def __init__(self, encode_many: Callable[[list[str]], list[bytes]], limit: int):
        self._encode_many, self._limit = encode_many, limit
        self._kept: dict[str, bytes] = {}
        self._marked: set[str] = set()
        self._calls = 0

    def _tidy(self, needed: set[str]) -> None:
        """Mark a batch's distinct pieces, or let all go that no batch has marked."""
        if self._calls < self.MARKING:
            self._marked.update([p for p in needed if len(p) <= self.LONGEST])
            self._calls += 1
        else:
            self._kept = {p: self._kept[p] for p in self._marked if p in self._kept} if len(self._marked) < self._limit else {}
            self._marked, self._calls = set(), 0

    def encode(self, texts: list[str]) -> list[bytes]:
        """Ids of whole texts."""
        cut = [safe_pieces(t) for t in texts]
        # One look-up in the large table for each distinct piece of the batch; all occurrences use a small table that stays in the CPU's cache.
        needed = set().union(*(rest for _, rest in cut))
        if len(self._kept) > self._limit:
            self._tidy(needed)
        local = dict(zip(needed, map(self._kept.get, needed), strict=True))
        new = [p for p, ids in local.items() if ids is None]
        found = self._encode_many([*(" " + p for p in new), *(head for head, _ in cut)])
        local.update(zip(new, found, strict=False))
        self._kept.update((p, ids) for p, ids in zip(new, found, strict=False) if len(p) <= self.LONGEST)
        ids_of = local.__getitem__
        return [head + b"".join(map(ids_of, rest)) for head, (_, rest) in zip(found[len(new) :], cut, strict=True)]
