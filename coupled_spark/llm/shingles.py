"""Word shingles of many texts at once, as sorted 64-bit hashes, in numpy."""

from __future__ import annotations

import numpy as np

_rng = np.random.default_rng(20240101)
_BYTE = _rng.integers(1, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_BYTE[65:91] = _BYTE[97:123]  # A-Z count as a-z
_BASE = 0x9E3779B97F4A7C15
_MULTIPLIERS = _rng.integers(1, 1 << 63, 64, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_BLANK = np.zeros(256, dtype=bool)
_BLANK[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
_powers: list[np.ndarray] = [np.ones(1, dtype=np.uint64), np.ones(1, dtype=np.uint64)]


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection that spreads 64-bit values (the finalizer of a public generator)."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _power_tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the base and of its inverse modulo 2^64."""
    if len(_powers[0]) < n:
        size = 1 << (n - 1).bit_length()
        for slot, base in enumerate((_BASE, pow(_BASE, -1, 1 << 64))):
            table = np.full(size, np.uint64(base), dtype=np.uint64)
            table[0] = 1
            _powers[slot] = np.cumprod(table, dtype=np.uint64)
    return _powers[0], _powers[1]


def word_hashes(docs: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Hash of every word of every text, and where each text's words begin (one more at the end)."""
    data = np.frombuffer(b"\n".join(docs) + b"\n", dtype=np.uint8)
    up, down = _power_tables(len(data) + 1)
    blank = _BLANK[data]
    before = np.empty_like(blank)
    before[0] = True
    before[1:] = blank[:-1]
    starts = np.flatnonzero(~blank & before)
    ends = np.flatnonzero(blank & ~before)
    total = np.zeros(len(data) + 1, dtype=np.uint64)
    np.cumsum(_BYTE[data] * up[: len(data)], dtype=np.uint64, out=total[1:])
    hashes = mix((total[ends] - total[starts]) * down[starts])
    bounds = np.cumsum([0] + [len(d) + 1 for d in docs])
    return hashes, np.searchsorted(starts, bounds)


def shingle_sets(docs: list[bytes], size: int) -> list[np.ndarray]:
    """The distinct shingles of each text, sorted; a text of fewer words has its whole sequence as one."""
    words, first = word_hashes(docs)
    n = len(words)
    joined = np.zeros(max(0, n - size + 1), dtype=np.uint64)
    for k in range(size):
        joined += words[k : n - size + 1 + k] * _MULTIPLIERS[k] if len(joined) else 0
    joined = mix(joined)
    out = []
    for lo, hi in zip(first[:-1], first[1:], strict=True):
        if hi - lo >= size:
            out.append(np.unique(joined[lo : hi - size + 1]))
        elif hi > lo:
            few = (words[lo:hi] * _MULTIPLIERS[: hi - lo]).sum(dtype=np.uint64, keepdims=True)
            out.append(mix(few + _MULTIPLIERS[32 + hi - lo]))
        else:
            out.append(np.zeros(0, dtype=np.uint64))
    return out


def set_digest(s: np.ndarray) -> tuple[int, int]:
    """128 bits that stand for a set, as two signed numbers."""
    a, b = mix(s ^ _MULTIPLIERS[60]).sum(dtype=np.uint64), mix(s * _MULTIPLIERS[61]).sum(dtype=np.uint64)
    return int(np.int64(a.view(np.int64))), int(np.int64(b.view(np.int64)))
