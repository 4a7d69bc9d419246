"""Hashed words of texts: slots for the two text classifiers, and 64-bit hashes with their places for shingles
and passages."""

from __future__ import annotations

import re
import zlib

import numpy as np

from .common import Powers, spread

_SPACE = np.zeros(256, bool)
_SPACE[[0x20, *range(0x09, 0x0E)]] = True
_SEGMENT = 1 << 16
_POW: list[Powers] = []
_WORD = re.compile(r"[^\W_]+")


class HashedWords:
    """Each word of a whole text as the slots of the word itself and of its 4- and 5-letter beginnings.

    The cache is bounded; slots depend on the word alone, so they agree between all processes.
    """

    def __init__(self, slots: int, most: int = 300_000):
        self.slots, self.most, self.known = slots, most, {}

    def _slots(self, w: str) -> bytes:
        s = [zlib.crc32(f"{tag}:{x}".encode()) % self.slots for tag, x in (("w", w), ("4", w[:4]), ("5", w[:5]))]
        return np.array(s, np.int32).tobytes()

    def of(self, text: str | None) -> np.ndarray:
        """(words, 3) slots."""
        found, known = _WORD.findall((text or "").lower()), self.known
        try:
            raw = b"".join(map(known.__getitem__, found))
        except KeyError:
            if len(known) > self.most:
                known.clear()
            for w in set(found):
                if w not in known:
                    known[w] = self._slots(w)
            raw = b"".join(map(known.__getitem__, found))
        return np.frombuffer(raw, np.int32).reshape(-1, 3)


def word_places(data: bytes, letters: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A 64-bit hash for each run of bytes that are not ASCII white space, and where each begins. ``letters`` has a
    random number for each byte. Long texts are hashed segment by segment."""
    if not _POW:
        _POW.append(Powers(0x9E3779B97F4A7C15 | 1, 4 * _SEGMENT))
    out, starts, at = [], [], 0
    while at < len(data):
        end = min(len(data), at + _SEGMENT)
        while end < len(data) and data[end] not in b" \t\n\x0b\x0c\r":  # cut at white space only
            end += 1
        b = np.frombuffer(data, np.uint8, end - at, at)
        if len(b) >= len(_POW[0].up):
            _POW[0] = Powers(0x9E3779B97F4A7C15 | 1, 2 * len(b))
        p = _POW[0]
        edge = np.flatnonzero(np.diff(np.concatenate([[True], _SPACE[b], [True]]).astype(np.int8)))
        sums = np.zeros(len(b) + 1, np.uint64)
        np.cumsum(letters[b] * p.up[: len(b)], out=sums[1:])
        s, e = edge[::2], edge[1::2]
        out.append((sums[e] - sums[s]) * p.down[s] + (e - s).astype(np.uint64))
        starts.append(s + at)
        at = end
    if not out:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    return spread(np.concatenate(out)), np.concatenate(starts)
