"""Word shingles as sorted arrays of 64-bit hashes, and parity sketches of them."""

from __future__ import annotations

import re

import numpy as np
import xxhash

#: Multipliers of the 64-bit mixing steps (public splitmix constants), sketch size.
M1, M2, STEP = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB), np.uint64(0x9E3779B97F4A7C15)
SKETCH_BITS = 1024
CHUNK = 1 << 18
#: Words longer than this are hashed on their own, the others by sums of powers.
LONG_WORD = 64
_SPACE = re.compile(rb"[\x20\x09-\x0D]")


def mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * M1
    x = (x ^ (x >> np.uint64(27))) * M2
    return x ^ (x >> np.uint64(31))


def _powers(base: int, n: int) -> np.ndarray:
    out = np.full(n, np.uint64(base))
    out[0] = 1
    return np.multiply.accumulate(out)


class WordHashes:
    """Hashes the words of a text at once: a word's is the sum of its bytes' codes times powers, shifted to its start and mixed."""

    BASE = 0x9E3779B97F4A7C15

    def __init__(self):
        room = CHUNK + (1 << 16)
        self.up, self.down = _powers(self.BASE, room), _powers(pow(self.BASE, -1, 1 << 64), room)
        self.codes = mix((np.arange(256, dtype=np.uint64) + np.uint64(1)) * STEP)
        self.codes[65:91] = self.codes[97:123]  # A-Z count as a-z
        self.space = np.zeros(256, bool)
        self.space[[9, 10, 11, 12, 13, 32]] = True

    def piece(self, text: bytes) -> np.ndarray:
        b = np.frombuffer(text, np.uint8)
        gap = np.concatenate([[True], self.space[b], [True]])
        edge = np.flatnonzero(gap[1:] != gap[:-1])
        s, e = edge[::2], edge[1::2]
        if not len(s):
            return np.empty(0, np.uint64)
        total = np.concatenate([[np.uint64(0)], np.cumsum(self.codes[b] * self.up[: len(b)], dtype=np.uint64)])
        n = e - s
        h = mix((total[e] - total[s]) * self.down[s] + n.astype(np.uint64) * STEP)
        for j in np.flatnonzero(n > LONG_WORD):
            h[j] = xxhash.xxh3_64_intdigest(text[s[j] : e[j]].lower())
        return h

    def __call__(self, text: bytes) -> np.ndarray:
        """Hashes of the words, A-Z lower-cased, cut at [\\x20\\x09-\\x0D]; a long text goes by in pieces that end at white space."""
        if len(text) <= CHUNK:
            return self.piece(text)
        parts, at = [], 0
        while at < len(text):
            gap = _SPACE.search(text, at + CHUNK)
            end = gap.start() if gap else len(text)
            if end - at > len(self.up):  # a huge word: first what stands before it, then the word alone
                before = max(text.rfind(c, at, at + CHUNK) for c in b" \t\n\x0b\x0c\r")
                if before <= at:
                    start = at + (before == at)
                    parts.append(np.array([xxhash.xxh3_64_intdigest(text[start:end].lower())], np.uint64))
                    at = end
                    continue
                end = before
            parts.append(self.piece(text[at:end]))
            at = end
        return np.concatenate(parts)


def shingle_set(text: bytes | None, width: int, words: WordHashes) -> np.ndarray:
    """Sorted distinct hashes; fewer words than width make one shingle of them all, no words none."""
    w = words(text or b"")
    if not len(w):
        return w
    width = min(width, len(w))
    n = len(w) - width + 1
    x = np.full(n, STEP ^ np.uint64(width))
    for j in range(width):
        x *= M1
        x += w[j : j + n]
    x = mix(x)
    x.sort()
    return x[np.concatenate([[True], x[1:] != x[:-1]])]


def parity(h: np.ndarray) -> bytes:
    """Bit i says whether an odd number of members hash to i. The sketches of two sets differ in no more bits than the sets differ in members.

    A large set has a longer sketch; XOR of its halves gives the next shorter one.
    """
    bits = SKETCH_BITS
    while 2 * bits < len(h):
        bits *= 2
    return np.packbits((np.bincount((mix(h + STEP) & np.uint64(bits - 1)).astype(np.int64), minlength=bits) & 1).astype(np.uint8)).tobytes()


def folded(sketch: bytes) -> bytes:
    """The shortest form of a sketch."""
    x = np.frombuffer(sketch, np.uint64)
    while len(x) * 64 > SKETCH_BITS:
        half = len(x) // 2
        x = x[:half] ^ x[half:]
    return x.tobytes()


def differing_bits(x: bytes, y: bytes) -> int:
    if len(x) != len(y):
        x, y = (x, y) if len(x) > len(y) else (y, x)
        long = np.frombuffer(x, np.uint64)
        while len(long) * 8 > len(y):
            half = len(long) // 2
            long = long[:half] ^ long[half:]
        return int(np.bitwise_count(long ^ np.frombuffer(y, np.uint64)).sum())
    return int(np.bitwise_count(np.frombuffer(x, np.uint64) ^ np.frombuffer(y, np.uint64)).sum())
