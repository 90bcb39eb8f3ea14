"""Words of many texts at once: byte tables find them, prefix sums hash them and every run of them.

A hash of a run is a sum of h[i] * B**i (mod 2**64) over it, shifted to exponent 0 and mixed, so a run
of any length costs one subtraction and one product."""

from __future__ import annotations

import numpy as np

U = np.uint64


def _mix(x: np.ndarray, k: int = 0x9E3779B97F4A7C15) -> np.ndarray:
    with np.errstate(over="ignore"):
        x = x ^ (x >> U(31))
        x = x * U(k)
        x = x ^ (x >> U(29))
        x = x * U(0xBF58476D1CE4E5B9)
        return x ^ (x >> U(32))


_SPACE = [0x20, *range(0x09, 0x0E)]
#: True where a byte belongs to a word.
NON_SPACE = ~np.isin(np.arange(256), _SPACE)
ALNUM = np.array([b >= 0x80 or chr(b).isalnum() for b in range(256)])
#: A-Z to a-z, other bytes as they are.
LOWER = np.array([b + 32 if 65 <= b <= 90 else b for b in range(256)], np.uint8)
SAME = np.arange(256, dtype=np.uint8)
_VALUE = _mix(np.arange(1, 257, dtype=U))
_BASE, _BASE2, _RUN, _RUN2 = 0x5851F42D4C957F2D, 0xD1342543DE82EF95, 0x2545F4914F6CDD1D, 0xDA942042E4DD58B5
_powers: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def powers(base: int, n: int) -> tuple[np.ndarray, np.ndarray]:
    """base**i and base**-i (mod 2**64) for i < n, kept from call to call."""
    if base not in _powers or len(_powers[base][0]) < n:
        n = 1 << max(12, (n - 1).bit_length())
        both = []
        for b in (base, pow(base, -1, 1 << 64)):
            p = np.full(n, b, U)
            p[0] = 1
            both.append(np.multiply.accumulate(p))
        _powers[base] = tuple(both)
    return _powers[base]


def _sums(values: np.ndarray, base: int) -> np.ndarray:
    out = np.zeros(len(values) + 1, U)
    np.cumsum(values * powers(base, len(values) + 1)[0][: len(values)], out=out[1:])
    return out


class Words:
    """start, end: byte spans; first: index of each text's first word (one more than texts); hash: of each word."""

    def __init__(self, buf: np.ndarray, offs: np.ndarray, word: np.ndarray = NON_SPACE, fold: np.ndarray = SAME, twice: bool = False):
        n = len(buf)
        inside = word[buf]
        opens = inside.copy()
        opens[1:] &= ~inside[:-1]
        at = offs[:-1][offs[:-1] < n]
        opens[at] = inside[at]
        closes = inside.copy()
        closes[:-1] &= ~inside[1:]
        last = offs[1:][offs[1:] > 0] - 1
        closes[last] = inside[last]
        self.start, self.end = np.flatnonzero(opens), np.flatnonzero(closes) + 1
        self.first = np.searchsorted(self.start, offs)
        self.buf, self.fold = buf, fold
        value = _VALUE[fold][buf]
        self.hash = self._spans(value, _BASE)
        self.hash2 = self._spans(value, _BASE2) if twice else None
        self._cum: dict[int, np.ndarray] = {}

    def _spans(self, value: np.ndarray, base: int) -> np.ndarray:
        c = _sums(value, base)
        return _mix((c[self.end] - c[self.start]) * powers(base, len(value) + 1)[1][self.start])

    def __len__(self) -> int:
        return len(self.start)

    def counts(self) -> np.ndarray:
        return np.diff(self.first)

    def text_of(self) -> np.ndarray:
        """Index of the text of each word."""
        return np.repeat(np.arange(len(self.first) - 1), self.counts())

    def runs(self, at: np.ndarray, n, second: bool = False) -> np.ndarray:
        """Hashes of the n words from each of the word indexes at (n: a number or one for each)."""
        base = _RUN2 if second else _RUN
        if base not in self._cum:
            self._cum[base] = _sums(self.hash2 if second and self.hash2 is not None else self.hash, base)
        c = self._cum[base]
        return _mix((c[at + n] - c[at]) * powers(base, len(c))[1][at])

    def window_starts(self, n: int) -> np.ndarray:
        """Word indexes from which n words lie in one text."""
        room = self.counts() - n + 1
        room = np.maximum(room, 0)
        total = int(room.sum())
        return np.repeat(self.first[:-1] - np.concatenate([[0], np.cumsum(room)[:-1]]), room) + np.arange(total)

    def bytes_of(self, i: int, n: int = 1) -> bytes:
        """Words i to i+n, folded, joined by single spaces."""
        return b" ".join(self.fold[self.buf[self.start[j] : self.end[j]]].tobytes() for j in range(i, i + n))


def hash_words(words: list[bytes]) -> np.ndarray:
    """Hashes of given words, as Words makes them; no word may hold a separator."""
    data = b" ".join(words)
    offs = np.concatenate([[0], np.cumsum([len(w) + 1 for w in words])]).astype(np.int64)
    offs[-1] = len(data)
    return Words(np.frombuffer(data, np.uint8), offs).hash


def signed(h: np.ndarray) -> np.ndarray:
    return h.view(np.int64)
