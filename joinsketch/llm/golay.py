"""Fuzzy keys of 64-bit fingerprints from the perfect binary Golay code of length 23.

Every 23-bit word lies within 3 bits of exactly one codeword. Words that differ in one bit share that codeword,
unless both lie exactly 3 bits from theirs; then each one's codeword is 4 bits from the other word. So a word at
distance 3 gets the indices of its codeword and of the five codewords at distance 4, other words get one index, and
for words at most one bit apart the first index of either is among the indices of the other.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np

LENGTH, DATA = 23, 12
#: Fixed value: the generator polynomial of the code, x^11 + x^9 + x^7 + x^6 + x^5 + x + 1.
GENERATOR = 0b101011100011
#: First bit and width of the segments of a fingerprint.
SEGMENTS = ((0, 23), (23, 23), (46, 18))
HALF = 9


def _remainder(word: int) -> int:
    for shift in range(LENGTH - 1, LENGTH - DATA - 1, -1):
        if word >> shift & 1:
            word ^= GENERATOR << (shift - (LENGTH - DATA))
    return word


def _tables() -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Syndromes of the upper data bits; per syndrome the errors that lead to near codewords, and their number."""
    parity = LENGTH - DATA
    high = np.array([_remainder(d << parity) for d in range(1 << DATA)], np.int64)
    bit = [_remainder(1 << i) for i in range(LENGTH)]
    near: list[list[int]] = [[] for _ in range(1 << parity)]
    for weight in range(5):
        for places in combinations(range(LENGTH), weight):
            syndrome = error = 0
            for p in places:
                syndrome ^= bit[p]
                error |= 1 << p
            if weight < 4 or near[syndrome][0].bit_count() == 3:
                near[syndrome].append(error)
    errors = np.zeros((1 << parity, max(map(len, near))), np.int64)
    for s, e in enumerate(near):
        errors[s, : len(e)] = e
    return high, errors, np.array([len(e) for e in near])


_HIGH, _ERRORS, _NUMBER = _tables()


def indices(words: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(indices, number): per 23-bit word its codeword indices in columns, the nearest first, and how many count."""
    parity = LENGTH - DATA
    syndrome = _HIGH[words >> parity] ^ (words & ((1 << parity) - 1))
    return (words[:, None] ^ _ERRORS[syndrome]) >> parity, _NUMBER[syndrome]


def keys(prints: np.ndarray, space: int = 0) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, key, home) of fingerprints (uint64): two that differ in 3 bits at most share a key that is home for one.

    Of three segments one is equal and another has one error at most, or each has exactly one error; in the latter
    case one half of the last segment is equal. Both ways a key holds exact bits of one segment and codeword
    indices of others, at least 30 bits in all. home marks the keys from nearest codewords only. space tells key
    spaces of several fingerprints apart.
    """
    part = [((prints >> np.uint64(at)) & np.uint64((1 << width) - 1)).astype(np.int64) for at, width in SEGMENTS]
    index = [indices(p) for p in part]
    n = len(prints)
    rows, found, home = [], [], []

    def add(kind: int, exact: np.ndarray, *segments: int) -> None:
        shape = [index[s][0].shape[1] for s in segments]
        key, live, first = exact[(...,) + (None,) * len(segments)], np.ones((n, *shape), bool), np.ones((n, *shape), bool)
        for axis, s in enumerate(segments):
            spread = tuple(slice(None) if a in (0, axis + 1) else None for a in range(len(segments) + 1))
            place = np.arange(shape[axis])[None, :]
            key = key << DATA | index[s][0][spread]
            live &= (place < index[s][1][:, None])[spread]
            first &= np.broadcast_to(place == 0, (n, shape[axis]))[spread]
        at = np.nonzero(live)
        rows.append(at[0])
        found.append(key[at] | (np.int64(8 * space + kind) << 48))
        home.append(first[at])

    for kind, (x, y) in enumerate(((0, 1), (0, 2), (1, 0), (1, 2), (2, 0), (2, 1))):
        add(kind, part[x], y)
    add(6, part[2] & ((1 << HALF) - 1), 0, 1)
    add(7, part[2] >> HALF, 0, 1)
    return np.concatenate(rows), np.concatenate(found), np.concatenate(home)
