"""Stable 64-bit hashes of words, and of windows of consecutive words, over numpy arrays."""

from __future__ import annotations

import numpy as np
from xxhash import xxh64_intdigest

_M1, _M2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
_S30, _S27, _S31 = np.uint64(30), np.uint64(27), np.uint64(31)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit numbers that spreads every input bit over all output bits."""
    x = (x ^ (x >> _S30)) * _M1
    x = (x ^ (x >> _S27)) * _M2
    return x ^ (x >> _S31)


def word_codes(words: list[bytes]) -> np.ndarray:
    return np.fromiter(map(xxh64_intdigest, words), np.uint64, len(words))


#: Two odd multipliers for sequence hashes; the second gives an independent hash where 128 bits are wanted.
BASES = (0x9E3779B97F4A7C15, 0xD1342543DE82EF95)


def window_hashes(codes: np.ndarray, width: int, base: int = BASES[0]) -> np.ndarray:
    """A hash of each run of ``width`` codes, built by doubling: O(log width) passes over the array."""
    n = len(codes) - width + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    with np.errstate(over="ignore"):
        power, have, done = np.uint64(base), codes, 1
        acc, used = None, 0
        left = width
        while left:
            if left & 1:
                part = have[used : used + n]
                acc = part * np.uint64(1) if acc is None else acc * power + part
                used += done
            left >>= 1
            if left:
                have = have[: len(have) - done] * power + have[done:]
                power, done = power * power, done * 2
        return mix(acc)
