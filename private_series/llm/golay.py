"""The perfect binary Golay code of length 23: 4096 codewords, every word within 3 of exactly one.

Two words at distance 2 or less have a word within 1 of both, whose codeword is within 4 of both.
So lists of the codewords within 4 (5.3 on average) of such words always meet.
"""

from __future__ import annotations

from functools import cache
from itertools import combinations

import numpy as np

LENGTH, CHECKS = 23, 11
#: Fixed value: the generator polynomial x^11 + x^10 + x^6 + x^5 + x^4 + x^2 + 1.
GENERATOR = 0b110001110101


@cache
def _bit_syndromes() -> np.ndarray:
    out = []
    for k in range(LENGTH):
        r = 1 << k
        for top in range(LENGTH - 1, CHECKS - 1, -1):
            if r >> top & 1:
                r ^= GENERATOR << (top - CHECKS)
        out.append(r)
    return np.array(out, np.int64)


def syndrome(words: np.ndarray) -> np.ndarray:
    """Remainder of each word by the generator; 0 for codewords."""
    out = np.zeros(len(words), np.int64)
    for k, s in enumerate(_bit_syndromes()):
        out ^= np.where(words >> k & 1, s, 0)
    return out


@cache
def _patterns() -> tuple[np.ndarray, np.ndarray]:
    """By syndrome: the error patterns of weight 4 or less, and how many there are."""
    lists: list[list[int]] = [[] for _ in range(1 << CHECKS)]
    for weight in range(5):
        for bits in combinations(range(LENGTH), weight):
            s = 0
            for k in bits:
                s ^= int(_bit_syndromes()[k])
            lists[s].append(sum(1 << k for k in bits))
    n = np.array([len(x) for x in lists])
    table = np.zeros((len(lists), n.max()), np.int64)
    for k, x in enumerate(lists):
        table[k, : len(x)] = x
    return table, n


def near_codewords(words: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(row of words, codeword index of 12 bits) for all codewords within 4 of each word."""
    table, n = _patterns()
    s = syndrome(words)
    found = words[:, None] ^ table[s]
    real = np.arange(table.shape[1])[None, :] < n[s][:, None]
    return np.nonzero(real)[0], found[real] >> CHECKS
