"""Vectorised word hashing: one pass of numpy over the bytes of many texts, no Python step a word."""

from __future__ import annotations

import numpy as np

U = np.uint64
_BASE = 0x9E3779B97F4A7C15 | 1
_INVERSE = pow(_BASE, -1, 1 << 64)
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
SPACES = np.zeros(256, bool)
SPACES[[9, 10, 11, 12, 13, 32]] = True
#: Everything in ASCII that is neither letter nor digit parts words; other bytes belong to words.
MARKS = np.ones(256, bool)
MARKS[128:] = MARKS[48:58] = MARKS[97:123] = MARKS[65:91] = False
_powers: dict[int, np.ndarray] = {}


def _power_table(base: int, n: int) -> np.ndarray:
    have = _powers.get(base)
    if have is None or len(have) < n:
        grown = np.full(max(n, 1 << 19) + 1, base, U)
        grown[0] = 1
        _powers[base] = have = np.multiply.accumulate(grown)
    return have


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser of 64 bits."""
    x = x ^ (x >> U(30))
    x = x * U(0xBF58476D1CE4E5B9)
    x = x ^ (x >> U(27))
    x = x * U(0x94D049BB133111EB)
    return x ^ (x >> U(31))


class Words:
    """The words of some texts: hash, text number, and place (in bytes of `buffer`, and of the own text)."""

    def __init__(self, texts: list[str], parted_by: np.ndarray = SPACES):
        raw = [t.encode("utf-8", "replace") for t in texts]
        self.buffer = b"\n".join(raw) + b"\n"
        self.text_start = np.concatenate([[0], np.cumsum([len(r) + 1 for r in raw])]).astype(np.int64)
        a = _LOWER[np.frombuffer(self.buffer, np.uint8)]
        inside = np.zeros(len(a) + 2, np.int8)
        inside[1:-1] = ~parted_by[a]
        edge = np.diff(inside)
        self.start, self.end = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
        sums = np.zeros(len(a) + 1, U)
        with np.errstate(over="ignore"):
            np.cumsum((a.astype(U) + U(1)) * _power_table(_BASE, len(a))[: len(a)], out=sums[1:])
            self.hash = mix((sums[self.end] - sums[self.start]) * _power_table(_INVERSE, len(a))[self.start])
        #: words of text i are first[i]:first[i + 1]
        self.first = np.searchsorted(self.start, self.text_start)
        self.text = np.repeat(np.arange(len(texts)), np.diff(self.first))

    def shingles(self, size: int) -> tuple[np.ndarray, np.ndarray]:
        """Hash of each run of `size` words of one text, and the number of its first word."""
        n = len(self.hash) - size + 1
        if n <= 0:
            return np.zeros(0, U), np.zeros(0, np.int64)
        with np.errstate(over="ignore"):
            h = self.hash[:n].copy()
            for k in range(1, size):
                h = h * U(_BASE) + self.hash[k : k + n]
        at = np.flatnonzero(self.text[:n] == self.text[size - 1 :])
        return mix(h[at]), at


#: +1 where a byte's bit is set and -1 where not, most significant bit first.
SIGNS = np.unpackbits(np.arange(256, dtype=np.uint8)[:, None], axis=1).astype(np.float64) * 2 - 1


def votes(hashes: np.ndarray, owner: np.ndarray, owners: int, weights: np.ndarray | None = None) -> np.ndarray:
    """Signed votes on the 64 bits of each owner. Counting byte values first costs 8 steps a hash in place of 64."""
    out = np.empty((owners, 8, 8))
    octets = hashes.astype(">u8").view(np.uint8).reshape(-1, 8)
    base = owner.astype(np.int64) * 256
    for k in range(8):
        out[:, k] = np.bincount(base + octets[:, k], weights, owners * 256).reshape(owners, 256) @ SIGNS
    return out.reshape(owners, 64)


def pack_bits(on: np.ndarray) -> np.ndarray:
    """64 booleans a row, most significant first, as unsigned 64-bit integers."""
    return np.packbits(on, axis=1).view(">u8").ravel().astype(U)


def hex16(x: np.ndarray) -> list[str]:
    return [f"{v:016x}" for v in x.tolist()]
