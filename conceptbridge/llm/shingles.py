"""Sets of hashed word shingles of whole texts, vectorised over a text's bytes."""

from __future__ import annotations

import numpy as np

WIDTH = 5
_M1, _M2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
_BASE = np.uint64(0x9E3779B97F4A7C15)
_STEP = 0xD1342543DE82EF95  # odd, so it has an inverse modulo 2**64


def mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * _M1
    x = (x ^ (x >> np.uint64(27))) * _M2
    return x ^ (x >> np.uint64(31))


#: A random word for each byte, A-Z as a-z; spaces get none.
_BYTE = mixed((np.arange(256, dtype=np.uint64) + np.uint64(1)) * _BASE)
_BYTE[65:91] = _BYTE[97:123]
_IS_SPACE = np.zeros(256, bool)
_IS_SPACE[[9, 10, 11, 12, 13, 32]] = True
_powers: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def _power_tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    size = 1 << max(16, n.bit_length())
    if size not in _powers:
        _powers.clear()
        with np.errstate(over="ignore"):
            _powers[size] = tuple(np.concatenate(([np.uint64(1)], np.cumprod(np.full(size - 1, s & (2**64 - 1), np.uint64)))) for s in (_STEP, pow(_STEP, -1, 2**64)))
    return _powers[size]


def word_hashes(body: bytes) -> np.ndarray:
    """A 64-bit hash of each lower-cased word: a polynomial over its bytes, from one running sum."""
    raw = np.frombuffer(body, np.uint8)
    if not len(raw):
        return np.zeros(0, np.uint64)
    space = _IS_SPACE[raw]
    edge = np.diff(np.concatenate(([True], space, [True])).astype(np.int8))
    starts, ends = np.flatnonzero(edge == -1), np.flatnonzero(edge == 1)
    up, down = _power_tables(len(raw))
    sums = np.zeros(len(raw) + 1, np.uint64)
    np.cumsum(_BYTE[raw] * up[: len(raw)], out=sums[1:])
    return mixed((sums[ends] - sums[starts]) * down[starts] + (ends - starts).astype(np.uint64))


def shingle_set(text: str | None, width: int = WIDTH) -> np.ndarray:
    """Distinct hashes of the text's word shingles, sorted; all words as one if there are fewer."""
    words = word_hashes((text or "").encode("utf-8", "surrogatepass"))
    if not len(words):
        return words
    width = min(width, len(words))
    acc = np.zeros(len(words) - width + 1, np.uint64)
    for k in range(width):
        acc = mixed(acc * _BASE + words[k : k + len(acc)])
    acc += np.uint64(width)
    acc.sort()
    return acc[np.concatenate(([True], acc[1:] != acc[:-1]))]
