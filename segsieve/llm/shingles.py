"""Sets of hashed word shingles, made with numpy over the bytes of a text."""

from __future__ import annotations

import numpy as np

#: Words of a shingle; bytes that are hashed at once.
WIDTH = 3
STRETCH = 1 << 20

_U = np.uint64
_BASE = _U(0x9E3779B97F4A7C15)
_INVERSE = _U(pow(0x9E3779B97F4A7C15, -1, 1 << 64))
_PLACES = (_U(0xD6E8FEB86659FD93), _U(0xA0761D6478BD642F), _U(0xE7037ED1A0B428DB))
_LOWER = bytes(b + 32 if 65 <= b <= 90 else 32 if b in (9, 10, 11, 12, 13) else b for b in range(256))
_POWERS: list[np.ndarray] = [np.ones(1, _U), np.ones(1, _U)]


def mixed(x: np.ndarray, seed: int = 0) -> np.ndarray:
    """A bijection of 64-bit numbers that scatters them."""
    x = x + _U(seed * 0x9E3779B97F4A7C15 % (1 << 64))
    x = (x ^ (x >> _U(30))) * _U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> _U(27))) * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_POWERS[0]) < n:
        size = max(n, 4096, 2 * len(_POWERS[0]))
        for k, base in enumerate((_BASE, _INVERSE)):
            row = np.full(size, base, _U)
            row[0] = 1
            _POWERS[k] = np.multiply.accumulate(row)
    return _POWERS[0], _POWERS[1]


def _hashes(text: bytes) -> np.ndarray:
    """A hash of each word of a lower-cased text with plain spaces."""
    x = np.frombuffer(text, np.uint8)
    edge = np.diff(np.concatenate([[0], (x != 32).view(np.int8), [0]]))
    start, end = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
    up, down = _powers(len(x) + 1)
    total = np.concatenate([np.zeros(1, _U), np.cumsum((x.astype(_U) + _U(1)) * up[: len(x)], dtype=_U)])
    return mixed((total[end] - total[start]) * down[start] + (end - start).astype(_U) * _PLACES[0])


def word_hashes(raw: bytes) -> np.ndarray:
    text = raw.translate(_LOWER)
    if len(text) <= STRETCH:
        return _hashes(text)
    parts, at = [], 0
    while at < len(text):
        cut = text.find(b" ", at + STRETCH)
        cut = len(text) if cut < 0 else cut
        parts.append(_hashes(text[at:cut]))
        at = cut
    return np.concatenate(parts)


def shingles(raw: bytes, width: int = WIDTH, distinct: bool = True) -> np.ndarray:
    """Hashes, increasing and distinct unless asked otherwise, of runs of `width` words; of the whole sequence if it is shorter; none without words."""
    h = word_hashes(raw)
    n = min(width, len(h))
    if not n:
        return np.zeros(0, _U)
    total = np.full(len(h) - n + 1, _U(n))
    for k in range(n):
        total = mixed(total + h[k : len(h) - n + 1 + k] * _PLACES[k % len(_PLACES)], k)
    return np.unique(total) if distinct else total


def set_key(tokens: np.ndarray) -> tuple[int, int]:
    """Two signed 64-bit hashes of a set."""
    a = mixed(np.array([mixed(tokens, 11).sum(dtype=_U)]) + _U(len(tokens)), 12)
    b = mixed(np.array([np.bitwise_xor.reduce(mixed(tokens, 13))]) if len(tokens) else np.zeros(1, _U), 14)
    return int(a.view(np.int64)[0]), int(b.view(np.int64)[0])
