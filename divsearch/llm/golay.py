"""The perfect binary Golay code of length 23, as numpy lookup tables.

Every 23-bit word lies within distance 3 of exactly one of 4,096 codewords, whose
number is the word's index.  The codewords within distance 4 of a word are its
own and, if that is 3 away, five more.  Two words at distance 2 have a common
neighbour at distance 1 from both; the index of that neighbour is within distance
4 of both, so their index lists always meet.
"""

from __future__ import annotations

from functools import lru_cache
from itertools import combinations

import numpy as np

#: Generator polynomial of the code, and its length (fixed values).
GENERATOR = 0b101011100011
LENGTH = 23


@lru_cache(maxsize=1)
def index_table() -> np.ndarray:
    """index_table()[w]: the number of the codeword nearest to the 23-bit word w."""
    numbers = np.arange(4096, dtype=np.int64)
    words = np.zeros(4096, dtype=np.int64)
    for bit in range(12):
        words ^= np.where(numbers >> bit & 1, GENERATOR << bit, 0)
    errors = [0]
    for weight in (1, 2, 3):
        errors += [sum(1 << i for i in at) for at in combinations(range(LENGTH), weight)]
    table = np.empty(1 << LENGTH, dtype=np.int16)
    for e in errors:
        table[words ^ e] = numbers
    return table


def index_lists(words: np.ndarray, bits: int) -> np.ndarray:
    """(n, bits + 1) sorted indices of the words and of all their one-bit flips, with
    repeats as -1.  Only the lower ``bits`` bits of a word are in use."""
    flips = np.concatenate([[0], 1 << np.arange(bits)])
    lists = np.sort(index_table()[words[:, None] ^ flips[None, :]].astype(np.int64), axis=1)
    lists[:, 1:][lists[:, 1:] == lists[:, :-1]] = -1
    return lists
