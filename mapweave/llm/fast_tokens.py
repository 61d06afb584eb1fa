"""Words of a text as hashes, by array operations on its code points: no work per word in Python.

A token is a run of word characters (letters, digits, underscore and the like, as \\w) or a run of other characters
that aren't white space. A token's hash depends on its characters and length alone."""

from __future__ import annotations

import functools
import re

import numpy as np

SPACE, WORD, OTHER = 0, 1, 2
_LONGEST = 1 << 16


@functools.cache
def _classes() -> np.ndarray:
    """Class of every code point."""
    table = np.full(0x110000, OTHER, np.uint8)
    for low in range(0, 0x110000, 0x10000):
        chars = "".join(chr(c) for c in range(low, low + 0x10000) if not 0xD800 <= c < 0xE000)
        for pattern, value in ((r"\w+", WORD), (r"\s+", SPACE)):
            for run in re.finditer(pattern, chars):
                codes = np.frombuffer(run.group().encode("utf-32-le"), "<u4")
                table[codes] = value
    return table


@functools.cache
def _powers() -> np.ndarray:
    with np.errstate(over="ignore"):
        return np.cumprod(np.full(_LONGEST, 0x9E3779B97F4A7C15, np.uint64), dtype=np.uint64)


def mix(x: np.ndarray) -> np.ndarray:
    """Spreads 64-bit numbers."""
    x = x ^ (x >> np.uint64(32))
    x = x * np.uint64(0xD6E8FEB86659FD93)
    x = x ^ (x >> np.uint64(29))
    return x * np.uint64(0x7FB5D329728EA185)


class Tokens:
    """Code points of a text with the places of its tokens."""

    __slots__ = ("codes", "starts", "sizes", "hashes")

    def __init__(self, text: str, others: bool):
        self.codes = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), "<u4")
        kind = _classes()[self.codes]
        edge = np.flatnonzero(kind[1:] != kind[:-1]) + 1 if len(kind) else np.zeros(0, np.int64)
        bounds = np.concatenate([[0], edge, [len(kind)]]) if len(kind) else np.zeros(1, np.int64)
        starts, ends = bounds[:-1], bounds[1:]
        of = kind[starts]
        wanted = of != SPACE if others else of == WORD
        self.starts, self.sizes = starts[wanted], (ends - starts)[wanted]
        if not len(self.starts):
            self.hashes = np.zeros(0, np.uint64)
            return
        # sums over all runs, then the wanted ones: reduceat needs consecutive starts
        at = np.arange(len(kind)) - np.repeat(starts, ends - starts)
        if len(kind) > _LONGEST:
            at &= _LONGEST - 1
        sums = np.add.reduceat((self.codes.astype(np.uint64) + np.uint64(7)) * _powers()[at], starts)[wanted]
        self.hashes = mix(sums + self.sizes.astype(np.uint64) * np.uint64(0xC2B2AE3D27D4EB4F))


def word_hashes(text: str | None) -> np.ndarray:
    """64-bit hashes of the lower-cased words."""
    return Tokens((text or "").lower(), False).hashes


def token_hashes(text: str | None) -> np.ndarray:
    """64-bit hashes of words and runs of other characters, case kept."""
    return Tokens(text or "", True).hashes
