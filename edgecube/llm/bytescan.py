"""Words of many texts at once, as arrays: where they start and end, and a 64-bit hash of each."""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np

BLOCK = 1 << 20
_BASE = 0x9E3779B97F4A7C15 | 1
_MIX = np.uint64(0xBF58476D1CE4E5B9)


class Scanner:
    """Tables for hashing words, ``BLOCK`` bytes at a time; one for each task."""

    def __init__(self, n: int = BLOCK + 1):
        self._grow(n)
        low = np.arange(256)
        low[65:91] += 32
        self.number = np.random.default_rng(7).integers(1, 1 << 63, 256, dtype=np.uint64)[low]
        pair = np.arange(1 << 16, dtype="<u2").view(np.uint8).reshape(-1, 2)
        self.pair = self.number[pair[:, 0]] + self.number[pair[:, 1]] * np.uint64(_BASE)
        self.word = np.zeros(256, bool)
        for a, b in ((48, 58), (97, 123), (65, 91), (128, 256)):
            self.word[a:b] = True
        self.mark = self.word.tobytes()

    def _grow(self, n: int) -> None:
        self.down = np.full(n, pow(_BASE, -1, 1 << 64), np.uint64)
        self.up_pair = np.full((n + 1) // 2, _BASE * _BASE % (1 << 64), np.uint64)
        for x in (self.down, self.up_pair):
            x[0] = 1
            np.cumprod(x, out=x)

    def words(self, raw: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(start, hash) of the words: runs of letters, digits and bytes over 127, ASCII lower-cased."""
        if len(raw) <= BLOCK:
            return self._words(raw)
        starts, hashes, a = [], [], 0
        while a < len(raw):
            z = min(a + BLOCK, len(raw))
            if z < len(raw):  # between words: the last gap of the piece, or the first after it
                gap = np.flatnonzero(~self.word[raw[a:z]])
                z = a + int(gap[-1]) + 1 if len(gap) else z
                while not len(gap) and z < len(raw):
                    gap = np.flatnonzero(~self.word[raw[z : z + BLOCK]])
                    z = z + int(gap[0]) + 1 if len(gap) else min(z + BLOCK, len(raw))
            if z - a >= len(self.down):
                self._grow(z - a + 1)
            start, h = self._words(raw[a:z])
            starts.append(start + a)
            hashes.append(h)
            a = z
        return np.concatenate(starts), np.concatenate(hashes)

    def _words(self, raw: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        if not len(raw):
            return np.zeros(0, np.int64), np.zeros(0, np.uint64)
        w = np.frombuffer(b"\0" + raw.tobytes().translate(self.mark) + b"\0", bool)
        edge = np.flatnonzero(w[1:] != w[:-1])
        # sums up to each pair of bytes; an edge inside a pair adds the byte before it
        half = len(raw) // 2
        total = np.zeros(half + 1, np.uint64)
        np.cumsum(self.pair[raw[: 2 * half].view("<u2")] * self.up_pair[:half], out=total[1:])
        upto = total[edge >> 1]
        odd = np.flatnonzero(edge & 1)
        last = edge[odd] - 1
        upto[odd] += self.number[raw[last]] * self.up_pair[last >> 1]
        start = edge[::2]
        h = (upto[1::2] - upto[::2]) * self.down[start]
        h ^= h >> np.uint64(29)
        h *= _MIX
        h ^= h >> np.uint64(32)
        return start, h


def blocks(texts: Iterable[str | None]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Whole texts, up to ``BLOCK`` bytes of them together; a longer one is a block of its own.

    Yields ``(raw, first)``: ``first`` holds rows (text index, offset in the block).
    """
    held, at, size = [], [], 0
    for i, t in enumerate(texts):
        b = ("" if t is None else t).encode("utf-8", "surrogatepass")
        if held and size + len(b) + 1 > BLOCK:
            yield np.frombuffer(b"\n".join(held), np.uint8), np.array(at)
            held, at, size = [], [], 0
        at.append((i, size))
        held.append(b)
        size += len(b) + 1
    if held:
        yield np.frombuffer(b"\n".join(held), np.uint8), np.array(at)


def owners(start: np.ndarray, first: np.ndarray) -> np.ndarray:
    """The row of ``first`` each word is in; words before its first row's offset do not occur."""
    edge = np.append(np.searchsorted(start, first[:, 1]), len(start))
    return np.repeat(np.arange(len(first)), np.diff(edge))


def words(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
    """(hash, text index) of all words of the texts, in order."""
    hashes, owner, scan = [np.zeros(0, np.uint64)], [np.zeros(0, np.int64)], Scanner()
    for raw, first in blocks(texts):
        start, h = scan.words(raw)
        hashes.append(h)
        owner.append(first[np.searchsorted(first[:, 1], start, "right") - 1, 0])
    return np.concatenate(hashes), np.concatenate(owner)
