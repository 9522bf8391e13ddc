"""Two-stage suffix sorting of many short strings, and the common prefixes of neighbours.

Only suffixes that are smaller than their successors are sorted directly. All others follow by going through the
buckets of equal first bytes in order: when a bucket is complete, the suffixes one byte longer than its members, where
they are larger than those, take their places in the buckets of their own first bytes, in the order in which they are
met. Order is by the first ``depth`` bytes; suffixes that agree in all of these stand together.
"""

from __future__ import annotations

import numpy as np


class Texts:
    """Strings laid end to end. ``owned[i]`` suffixes of string i, from its first byte on, are to be sorted."""

    def __init__(self, strings: list[bytes], owned: list[int]):
        self.data = b"".join(strings)
        size = np.array([len(s) for s in strings], dtype=np.int64)
        self.end = np.cumsum(size)
        self.begin = self.end - size
        self.owned = np.array(owned, dtype=np.int64)
        self.bytes = np.frombuffer(self.data, np.uint8)

    def smaller_than_next(self) -> np.ndarray:
        """Whether each suffix is smaller than its successor; the last one of a string is larger than the empty one."""
        n = len(self.bytes)
        step = np.zeros(n, dtype=np.int8)
        step[:-1] = np.sign(self.bytes[1:].astype(np.int16) - self.bytes[:-1])
        step[self.end - 1] = -1
        telling = np.flatnonzero(step)  # equal neighbours are judged by the next unequal pair
        return step[telling[np.searchsorted(telling, np.arange(n))]] > 0

    def words(self) -> np.ndarray:
        """Eight bytes from each position on, as one big-endian number."""
        padded = np.concatenate([self.bytes, np.zeros(8, dtype=np.uint8)])
        return np.ndarray((len(self.bytes),), dtype=">u8", buffer=padded.tobytes(), strides=(1,)).astype(np.uint64)


def _direct(texts: Texts, words: np.ndarray, at: np.ndarray, stop: np.ndarray, depth: int) -> np.ndarray:
    """Positions ``at`` in the order of their first ``depth`` bytes, each read up to ``stop``."""
    ahead = np.minimum(at + 8, len(words) - 1)
    order = np.lexsort((words[ahead], words[at]))
    at, stop, a, b = at[order], stop[order], words[at[order]], words[ahead[order]]
    tied = np.concatenate([[False], (a[1:] == a[:-1]) & (b[1:] == b[:-1]), [False]])
    # near a string's end the words reach into the next one: those few are compared in full with their neighbours
    short = at + 16 > stop
    if short.any():
        sixteen = texts.data
        whole = sorted(range(len(at)), key=lambda k: sixteen[at[k] : min(at[k] + depth, stop[k])])
        return at[whole]
    first = np.flatnonzero(~tied[:-1] & tied[1:])
    last = np.flatnonzero(tied[:-1] & ~tied[1:])
    data, out = texts.data, at.tolist()
    ends = np.minimum(at + depth, stop).tolist()
    for lo, hi in zip(first.tolist(), last.tolist(), strict=True):
        group = sorted((data[out[k] : ends[k]], out[k]) for k in range(lo, hi + 1))
        out[lo : hi + 1] = [g[1] for g in group]
    return np.array(out, dtype=np.int64)


def suffix_order(texts: Texts, depth: int, words: np.ndarray | None = None) -> np.ndarray:
    """Owned suffix positions in order of their first ``depth`` bytes."""
    words = texts.words() if words is None else words
    n = len(texts.bytes)
    smaller = texts.smaller_than_next()
    # from each string's last owned suffix on to the next directly sorted one, or to the string's end
    nxt = np.flatnonzero(smaller)
    place = np.searchsorted(nxt, texts.begin + texts.owned - 1)
    last = np.where(place < len(nxt), nxt[np.minimum(place, len(nxt) - 1)] if len(nxt) else n, n)
    last = np.minimum(last, texts.end - 1)
    used = np.zeros(n + 1, dtype=np.int32)
    np.add.at(used, texts.begin, 1)
    np.add.at(used, last + 1, -1)
    used = np.cumsum(used[:-1]) > 0
    string = np.repeat(np.arange(len(texts.end)), texts.end - texts.begin)
    stop = texts.end[string]
    direct = np.flatnonzero(used & smaller)
    sorted_direct = _direct(texts, words, direct, stop[direct], depth)
    lead = texts.bytes[sorted_direct]
    edges = np.searchsorted(lead, np.arange(257))
    starts_string = np.zeros(n + 1, dtype=bool)
    starts_string[texts.begin] = True
    waiting: list[list[np.ndarray]] = [[] for _ in range(256)]

    at_end = texts.end[last == texts.end - 1] - 1
    at_end = at_end[~smaller[at_end] & used[at_end]]
    for c in np.unique(texts.bytes[at_end]).tolist():
        waiting[c].append(at_end[texts.bytes[at_end] == c])
    parts = []
    for c in range(256):
        larger = np.concatenate(waiting[c]) if waiting[c] else np.empty(0, dtype=np.int64)
        wave = larger
        while len(wave):  # larger suffixes that start with the same byte twice
            before = wave[~starts_string[wave]] - 1
            wave = before[used[before] & ~smaller[before] & (texts.bytes[before] == c)]
            if len(wave):
                larger = np.concatenate([larger, wave])
        own = np.concatenate([larger, sorted_direct[edges[c] : edges[c + 1]]])
        waiting[c] = []
        if len(own):
            before = own[~starts_string[own]] - 1
            before = before[used[before] & ~smaller[before] & (texts.bytes[before] > c)]
            if len(before):
                heads = texts.bytes[before]
                order = np.argsort(heads, kind="stable")
                cuts = np.searchsorted(heads[order], np.arange(257))
                for h in np.unique(heads).tolist():
                    waiting[h].append(before[order[cuts[h] : cuts[h + 1]]])
            parts.append(own)
    order = np.concatenate(parts) if parts else np.empty(0, dtype=np.int64)
    return order[order - texts.begin[string[order]] < texts.owned[string[order]]]


def neighbour_prefixes(texts: Texts, order: np.ndarray, depth: int, words: np.ndarray) -> np.ndarray:
    """Common prefix of each suffix with the one before it in ``order``, at most ``depth`` bytes. Owned suffixes have
    ``depth`` bytes before their string's end."""
    out = np.zeros(len(order), dtype=np.int64)
    active = np.arange(1, len(order))
    for off in range(0, depth, 8):
        if not len(active):
            break
        i, j = order[active] + off, order[active - 1] + off
        differ = words[i] ^ words[j]
        same = differ == 0
        stopped = active[~same]
        # leading zero bits of the difference, through its exponent
        top = np.frexp((differ[~same] >> np.uint64(11)).astype(np.float64))[1] + 11
        top = np.where(differ[~same] >> np.uint64(11) == 0, np.frexp(differ[~same].astype(np.float64))[1], top)
        out[stopped] = np.minimum(off + (64 - top) // 8, depth)
        out[active[same]] = min(off + 8, depth)
        active = active[same]
    return out


def repeated_starts(strings: list[bytes], owned: list[int], depth: int) -> list[np.ndarray]:
    """For each string, which of its owned starts begin ``depth`` bytes that also start elsewhere among the owned ones."""
    if not strings:
        return []
    texts = Texts(strings, owned)
    words = texts.words()
    order = suffix_order(texts, depth, words)
    long = neighbour_prefixes(texts, order, depth, words) >= depth
    mark = np.zeros(len(texts.bytes), dtype=bool)
    mark[order[long]] = True
    mark[order[np.flatnonzero(long) - 1]] = True
    return [mark[b : b + k] for b, k in zip(texts.begin.tolist(), owned, strict=True)]
