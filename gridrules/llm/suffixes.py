"""Suffix arrays by induced sorting, written over whole buckets of an array at a time.

Suffixes are classified as smaller (S) or larger (L) than their right neighbour.  The leftmost S suffixes
(LMS) are sorted by inducing once from text order; equal LMS substrings get equal names, and the string of names
is sorted by the same function, recursively, until all names are unique or ``depth`` characters are told apart.  One
step of an induction costs a fixed time for each symbol, so a string of over ``MOST_NAMES`` names is sorted by pairs
of names, pairs of pairs and so on instead.  A second induction orders every suffix linearly.  One step of the induction handles all
entries of a bucket that are known by then, so its number of steps is the number of symbols plus the
longest run of one symbol, not the length of the text.
"""

from __future__ import annotations

import numpy as np


def types(text: np.ndarray) -> np.ndarray:
    """True where the suffix is smaller than its right neighbour; the last (sentinel) is S."""
    n = len(text)
    s = np.ones(n, dtype=bool)
    if n > 1:
        change = np.flatnonzero(text[:-1] != text[1:])
        upward = text[change] < text[change + 1]
        ends = np.r_[change, n - 1]
        s = np.repeat(np.r_[upward, True], np.diff(np.r_[-1, ends]))
    return s


def _ranks(sorted_keys: np.ndarray) -> np.ndarray:
    """Position of each entry within its run of equal keys."""
    first = np.flatnonzero(np.r_[True, sorted_keys[1:] != sorted_keys[:-1]])
    return np.arange(len(sorted_keys)) - np.repeat(first, np.diff(np.r_[first, len(sorted_keys)]))


def induced(text: np.ndarray, s: np.ndarray, lms: np.ndarray, symbols: int) -> np.ndarray:
    """The suffix array that follows from the order in which ``lms`` lists the LMS suffixes."""
    count = np.bincount(text, minlength=symbols)
    end = np.cumsum(count)
    begin = end - count
    order = np.full(len(text), -1, dtype=np.int64)
    own = text[lms]
    seeds = lms[np.argsort(own, kind="stable")]
    seed_count = np.bincount(own, minlength=symbols)
    seed_begin = np.cumsum(seed_count) - seed_count
    head = begin.copy()

    def put(known: np.ndarray, small: bool) -> None:
        before = known - 1
        before = before[before >= 0]
        before = before[s[before] == small]
        if not len(before):
            return
        keys = text[before]
        at = np.argsort(keys, kind="stable")
        before, keys = before[at], keys[at]
        if small:
            order[tail[keys] - 1 - _ranks(keys)] = before
            tail[:] -= np.bincount(keys, minlength=symbols)
        else:
            order[head[keys] + _ranks(keys)] = before
            head[:] += np.bincount(keys, minlength=symbols)

    present = np.flatnonzero(count)
    for c in present:
        low = begin[c]
        while low < head[c]:
            high = head[c]
            put(order[low:high], False)
            low = high
        if seed_count[c]:
            put(seeds[seed_begin[c] : seed_begin[c] + seed_count[c]], False)
    tail = end.copy()
    # The sentinel is an S suffix that no later suffix induces.
    order[tail[text[-1]] - 1] = len(text) - 1
    tail[text[-1]] -= 1
    for c in present[::-1]:
        high = end[c]
        while tail[c] < high:
            low = tail[c]
            put(order[low:high][::-1], True)
            high = low
        put(order[begin[c] : head[c]][::-1], True)
    return order


def _names(text: np.ndarray, ordered: np.ndarray, length: np.ndarray) -> np.ndarray:
    """Names of LMS substrings listed in sorted order: equal substrings share one."""
    a, b = ordered[:-1], ordered[1:]
    same = length[a] == length[b]
    live = np.flatnonzero(same)
    step = 0
    while len(live):
        differs = text[a[live] + step] != text[b[live] + step]
        same[live[differs]] = False
        live = live[~differs]
        step += 1
        live = live[length[a[live]] > step]
    return np.cumsum(np.r_[0, ~same])


MOST_NAMES = 1024


def _sorted_names(names: np.ndarray, depth: int | None) -> np.ndarray:
    """Positions in the order of the suffixes of ``names``, of which ``depth`` must be told apart."""
    if not len(names) or names.max() + 1 == len(names) or depth is not None and depth <= 1:
        return np.argsort(names, kind="stable")
    if names.max() < MOST_NAMES:
        return suffix_array(np.r_[names + 1, 0], depth)[1:]
    told = 1
    while names.max() + 1 < len(names) and (depth is None or told < depth):
        pair = names * (len(names) + 1) + np.r_[names[told:] + 1, np.zeros(min(told, len(names)), dtype=np.int64)]
        names = np.unique(pair, return_inverse=True)[1]
        told *= 2
    return np.argsort(names, kind="stable")


def suffix_array(text: np.ndarray, depth: int | None = None) -> np.ndarray:
    """Positions of ``text`` in the order of their suffixes.

    ``text`` holds small non-negative integers and ends with a 0 that occurs nowhere else.  With ``depth``
    suffixes that agree in that many symbols may come in any order.  An empty text gives an empty array.
    """
    n = len(text)
    if n < 2:
        return np.arange(n)
    text = text.astype(np.int64)
    symbols = int(text.max()) + 1
    s = types(text)
    lms = np.flatnonzero(s[1:] & ~s[:-1]) + 1
    order = induced(text, s, lms, symbols)
    is_lms = np.zeros(n, dtype=bool)
    is_lms[lms] = True
    ordered = order[is_lms[order]]
    length = np.zeros(n, dtype=np.int64)
    length[lms] = np.diff(np.r_[lms, n - 1]) + 1
    name = np.zeros(n, dtype=np.int64)
    name[ordered] = _names(text, ordered, length)
    # In text order; each name covers two symbols at least.
    by_name = _sorted_names(name[lms], None if depth is None else -(-depth // 2) + 1)
    return induced(text, s, lms[by_name], symbols)


def permuted_common_prefixes(text: np.ndarray, order: np.ndarray, most: int) -> np.ndarray:
    """For every position, in text order, the symbols (at most ``most``) it shares with its predecessor in ``order``."""
    n = len(text)
    found = np.zeros(n, dtype=np.int64)
    if n < 2:
        return found
    wide = np.zeros(n + most + 8, dtype=np.uint8)
    wide[:n] = text
    words = np.ndarray(len(wide) - 7, dtype="<u8", buffer=wide, strides=(1,))
    a, b = order[:-1], order[1:]
    live = np.arange(n - 1)
    for step in range(0, most, 8):
        differ = words[a[live] + step] ^ words[b[live] + step]
        low = differ & (~differ + np.uint64(1))
        bytes_same = np.where(differ == 0, 8, np.log2(low.astype(np.float64) + (differ == 0)).astype(np.int64) // 8)
        reach = np.minimum(n - np.maximum(a[live], b[live]), most)
        found[b[live]] = np.minimum(step + bytes_same, reach)
        live = live[differ == 0]
    return found
