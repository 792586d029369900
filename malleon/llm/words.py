"""Hashes of words and of runs of words, as arrays."""

from __future__ import annotations

import numpy as np
import xxhash

from malleon.llm.pieces import PieceCache

#: Odd numbers by which rolling hashes are multiplied.
FACTOR, OTHER_FACTOR = 0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit numbers that spreads their bits."""
    x = (x ^ (x >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(29))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(32))


def rolled(h: np.ndarray, width: int, factor: int) -> np.ndarray:
    """A polynomial hash of each `width` consecutive numbers, by doubling."""
    n = len(h) - width + 1
    out, have, done = None, h, 0
    span, power = 1, factor
    while True:
        if width & span:
            piece = have[done : done + n]
            out = piece.copy() if out is None else out * np.uint64(power) + piece
            done += span
        if 2 * span > width:
            return out
        have = have[: len(have) - span] * np.uint64(power) + have[span:]
        span, power = 2 * span, power * power % (1 << 64)


class HashedWords:
    """The words of a text in UTF-8 and their hashes, from a bounded cache."""

    def __init__(self):
        self.cache = PieceCache(xxhash.xxh3_64_intdigest, cap=100_000)

    def __call__(self, text: bytes) -> tuple[list[bytes], np.ndarray]:
        words = text.split()  # bytes split at the six ASCII white space characters only
        return words, np.fromiter(map(self.cache.__getitem__, words), np.uint64, len(words))
