"""The perfect binary Golay code of length 23 as a fuzzy hash.

Every 23-bit word lies within distance 3 of exactly one codeword, whose 12
message bits are the word's index. The near indices of a word are the indices of
all words within distance 1 of it: one where the word is within 2 of its
codeword, six otherwise. Words at distance 1 or less share an index: the own
index of either is among the near indices of the other."""

from __future__ import annotations

from functools import lru_cache
from itertools import combinations

import numpy as np

LENGTH, MESSAGE = 23, 12
#: Fixed value: a generator polynomial of the code, bit i the coefficient of x^i.
GENERATOR = 0xAE3
CHECKS = LENGTH - MESSAGE


def _remainder(word: int) -> int:
    for k in range(LENGTH - 1, CHECKS - 1, -1):
        if word >> k & 1:
            word ^= GENERATOR << (k - CHECKS)
    return word


@lru_cache(1)
def _tables() -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Syndromes of single bits; errors by syndrome; syndromes of 12-bit halves."""
    bit = np.array([_remainder(1 << k) for k in range(LENGTH)], np.int64)
    errors = np.zeros(1 << CHECKS, np.int64)
    for n in (1, 2, 3):
        for places in combinations(range(LENGTH), n):
            errors[np.bitwise_xor.reduce(bit[list(places)])] = sum(1 << p for p in places)
    halves = np.zeros((2, 1 << 12), np.int64)
    for k in range(LENGTH):
        half = halves[k // 12]
        half[(np.arange(1 << 12) >> (k % 12)) & 1 == 1] ^= bit[k]
    return bit, errors, halves


def syndromes(words: np.ndarray) -> np.ndarray:
    _, _, halves = _tables()
    return halves[0][words & 0xFFF] ^ halves[1][words >> 12]


def index(words: np.ndarray) -> np.ndarray:
    """Index (12 bits) of the codeword next to each word."""
    words = np.asarray(words, np.int64)
    return (words ^ _tables()[1][syndromes(words)]) >> CHECKS


def near_indices(words: np.ndarray) -> np.ndarray:
    """Array (n, 6) of the near indices of each word; fewer than six are filled
    up by repeating the first."""
    words = np.asarray(words, np.int64)
    bit, errors, _ = _tables()
    s = syndromes(words)
    flips = np.append(0, 1 << np.arange(LENGTH))
    of_flip = np.append(0, bit)
    all_of = np.sort(((words[:, None] ^ flips) ^ errors[s[:, None] ^ of_flip]) >> CHECKS, axis=1)
    new = np.ones(all_of.shape, bool)
    new[:, 1:] = all_of[:, 1:] != all_of[:, :-1]
    out = np.repeat(all_of[:, :1], 6, axis=1)
    row, col = np.nonzero(new)
    out[row, (np.cumsum(new, axis=1) - 1)[row, col]] = all_of[row, col]
    return out
