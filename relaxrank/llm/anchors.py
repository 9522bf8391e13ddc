"""Grouping keys under which any two equal long strings meet.

The key of a string of ``length`` bytes is the least hash among its grams, so it depends on the string alone. Over a
text the key changes only every few hundred bytes; consecutive starts with one key are a run. Two places that hold the
same ``length`` bytes always lie in runs of one key, and nothing else has to be compared.
"""

from __future__ import annotations

import numpy as np

GRAM = 128
_MULTIPLIER = 0x9E3779B97F4A7C15 | 1


def _powers(base: int, n: int) -> np.ndarray:
    out = np.full(n, base, dtype=np.uint64)
    if n:
        out[0] = 1
    return np.multiply.accumulate(out, dtype=np.uint64)


def _byte_codes() -> np.ndarray:
    z = np.arange(1, 257, dtype=np.uint64) * np.uint64(0xD1342543DE82EF95)
    z ^= z >> np.uint64(29)
    z *= np.uint64(0xBF58476D1CE4E5B9)
    return z ^ (z >> np.uint64(32))


_CODES = _byte_codes()
_TABLES: dict[int, tuple[np.ndarray, np.ndarray]] = {}
#: Texts are hashed in slices of this many bytes, and runs are cut at this many starts: bounded memory for any text.
SLICE, LONGEST_RUN = 1 << 20, 4096


def _tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    size = max(1 << 14, 1 << (n - 1).bit_length())
    if size not in _TABLES:
        _TABLES.clear()
        _TABLES[size] = (_powers(_MULTIPLIER, size), _powers(pow(_MULTIPLIER, -1, 1 << 64), size))
    return next(iter(_TABLES.values()))


def gram_hashes(data: np.ndarray, gram: int = GRAM) -> np.ndarray:
    """64-bit hash of each run of ``gram`` bytes of ``data`` (uint8)."""
    n = len(data)
    if n < gram:
        return np.empty(0, dtype=np.uint64)
    powers, inverse = _tables(n)
    total = np.empty(n + 1, dtype=np.uint64)
    total[0] = 0
    np.cumsum(_CODES[data] * powers[:n], dtype=np.uint64, out=total[1:])
    out = total[gram:] - total[: n - gram + 1]
    out *= inverse[: len(out)]
    out ^= out >> np.uint64(32)
    out *= np.uint64(0xFF51AFD7ED558CCD)
    out ^= out >> np.uint64(29)
    return out


def least_grams(data: np.ndarray, gram: int, key: int) -> np.ndarray:
    """Where grams with the hash ``key`` (a signed long) start in ``data``."""
    return np.flatnonzero(gram_hashes(data, gram).view(np.int64) == key)


def _sliding_least(values: np.ndarray, width: int) -> np.ndarray:
    """The least of each ``width`` consecutive values, by doubling."""
    have = 1
    while have * 2 <= width:
        values = np.minimum(values[: len(values) - have], values[have:])
        have *= 2
    rest = width - have
    return np.minimum(values[: len(values) - rest], values[rest:]) if rest else values


def _slice_runs(data: np.ndarray, length: int, gram: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    hashes, width = gram_hashes(data, gram), length - gram + 1
    keys = _sliding_least(hashes, width)
    first = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]]))
    count = np.diff(np.concatenate([first, [len(keys)]]))
    if count.max() > LONGEST_RUN:
        pieces = -(-count // LONGEST_RUN)
        which = np.repeat(np.arange(len(first)), pieces)
        nth = np.arange(len(which)) - np.repeat(np.cumsum(pieces) - pieces, pieces)
        first, count = first[which] + nth * LONGEST_RUN, np.minimum(LONGEST_RUN, count[which] - nth * LONGEST_RUN)
    key = keys[first]
    ends = (first + count + width - 1).tolist()
    ties = np.array([np.count_nonzero(hashes[a:b] == k) > 1 for a, b, k in zip(first.tolist(), ends, key, strict=True)], dtype=bool)
    return first, count, key, ties


def runs(data: np.ndarray, length: int, gram: int = GRAM) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(first start, number of starts, key, ties) of each run of ``data``; none where it is shorter than ``length``.

    ``ties``: the least gram occurs more than once in the run's bytes, so strings may repeat within the run itself.
    """
    n = len(data)
    if n < length:
        none = np.empty(0, dtype=np.int64)
        return none, none, none.astype(np.uint64), none.astype(bool)
    parts = []
    for lo in range(0, n - length + 1, SLICE - length + 1):  # each string lies whole in one slice
        first, *rest = _slice_runs(data[lo : lo + SLICE], length, gram)
        parts.append((first + lo, *rest))
    return tuple(np.concatenate(c) for c in zip(*parts, strict=True))
