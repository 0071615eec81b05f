"""Suffix arrays by induced sorting, in numpy.

Suffixes are classified as smaller (S) or larger (L) than their right neighbour. The leftmost S suffixes (LMS) are sorted by one round of
induction, their substrings are named, and if names repeat, the string of names is sorted in turn; a second round of induction from
the sorted LMS suffixes gives the array. A bucket is worked through in waves instead of entry by entry: all entries of a bucket that are
known induce their left neighbours at once, in the order of a stable sort. The string of names is sorted by recursion while its alphabet has at most
``RECURSE`` characters; a larger alphabet has a bucket for every few entries, where waves do not pay, and is sorted by rank doubling.
"""

from __future__ import annotations

import numpy as np

#: Alphabet of names up to which they are sorted by recursion.
RECURSE = 2048


def smaller(s: np.ndarray) -> np.ndarray:
    """Whether each suffix is of type S; the last character is the unique smallest."""
    n = len(s)
    unequal = np.empty(n, bool)
    unequal[:-1], unequal[-1] = s[:-1] != s[1:], True
    # the next place where a character differs from its right neighbour decides
    place = np.where(unequal, np.arange(n), n - 1)
    place = np.minimum.accumulate(place[::-1])[::-1]
    rises = np.empty(n, bool)
    rises[:-1], rises[-1] = s[:-1] < s[1:], True
    return rises[place]


def dealt(chars: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Stable order by character, and each entry's rank among those with its character, in that order."""
    order = np.argsort(chars, kind="stable")
    c = chars[order]
    first = np.flatnonzero(np.r_[True, c[1:] != c[:-1]])
    rank = np.arange(len(c)) - np.repeat(first, np.diff(np.r_[first, len(c)]))
    return order, c, rank


def induce(s: np.ndarray, is_s: np.ndarray, sorted_lms: np.ndarray, kinds: int) -> np.ndarray:
    n = len(s)
    count = np.bincount(s, minlength=kinds)
    if kinds <= 1 << 16:
        s = s.astype(np.uint16)  # numpy sorts these by radix
    ends = np.cumsum(count)
    heads = ends - count
    sa = np.full(n, -1, np.int64)
    # larger suffixes: buckets from the left; each has larger suffixes first, then its LMS suffixes
    lms_chars = s[sorted_lms]
    lms_at = np.searchsorted(lms_chars, np.arange(kinds + 1))
    fill = heads.copy()

    def place(found: np.ndarray) -> None:
        order, c, rank = dealt(s[found])
        sa[fill[c] + rank] = found[order]
        np.add.at(fill, *np.unique(c, return_counts=True))

    for c in range(kinds):
        done = heads[c]
        while done < fill[c]:
            wave = sa[done : fill[c]]
            done = fill[c]
            left = wave[wave > 0] - 1
            left = left[~is_s[left]]
            if len(left):
                place(left)
        own = sorted_lms[lms_at[c] : lms_at[c + 1]]
        left = own[own > 0] - 1
        if len(left):
            place(left)
    stop = fill.copy()  # where the larger suffixes of a bucket end
    tail = ends.copy()
    sa[0] = n - 1  # the last character's suffix

    def place_right(found: np.ndarray) -> None:
        order, c, rank = dealt(s[found])
        sa[tail[c] - 1 - rank] = found[order]
        np.subtract.at(tail, *np.unique(c, return_counts=True))

    tail[s[n - 1]] = heads[s[n - 1]] if count[s[n - 1]] == 1 else tail[s[n - 1]]
    for c in range(kinds - 1, -1, -1):
        done = ends[c]
        while done > tail[c] and s[n - 1] != c:
            wave = sa[tail[c] : done][::-1]
            done = tail[c]
            left = wave[wave > 0] - 1
            left = left[is_s[left]]
            if len(left):
                place_right(left)
        wave = sa[heads[c] : stop[c]][::-1]
        left = wave[wave > 0] - 1
        left = left[is_s[left]]
        if len(left):
            place_right(left)
    return sa


def rank_doubling(names: np.ndarray) -> np.ndarray:
    """Order of the suffixes of a string of names whose last is unique and smallest."""
    n, width = len(names), 1
    order = np.argsort(names, kind="stable")
    rank, slots = np.empty(n, np.int64), np.arange(n)  # a suffix's rank is the first slot of its group
    key = names[order]
    while True:
        fresh = np.r_[True, key[1:] != key[:-1]]
        first = np.maximum.accumulate(np.where(fresh, slots, 0))
        rank[order[slots]] = first
        # groups of one suffix have their place
        several = ~(fresh & np.r_[fresh[1:], True])
        slots = slots[several]
        if not len(slots) or width >= n:
            return order
        own = order[slots]
        after = own + width
        key = rank[own] * (n + 2) + np.where(after < n, rank[np.minimum(after, n - 1)] + 1, 0)
        inner = np.argsort(key)  # equal keys get an equal rank, whatever their order
        order[slots], key = own[inner], key[inner]
        width *= 2


def suffix_array(s: np.ndarray, kinds: int) -> np.ndarray:
    """Suffix array of ``s`` (integers from 0 to kinds - 1; the last is 0 and occurs once)."""
    n = len(s)
    if n <= 2:
        return np.arange(n)[::-1].copy()
    is_s = smaller(s)
    lms = np.flatnonzero(is_s[1:] & ~is_s[:-1]) + 1
    order = induce(s, is_s, lms[np.argsort(s[lms].astype(np.uint16 if kinds <= 1 << 16 else s.dtype), kind="stable")], kinds)
    is_lms = np.zeros(n, bool)
    is_lms[lms] = True
    by_substring = order[is_lms[order]]
    # names: equal for equal substrings up to the next LMS character
    number = np.empty(n, np.int64)
    number[lms] = np.arange(len(lms))
    place = number[by_substring]
    length = np.minimum(np.r_[lms, n - 1][place + 1] + 1, n) - by_substring
    name = np.cumsum(np.r_[0, ~equal_substrings(s, by_substring, length)])
    if name[-1] == len(lms) - 1:
        sorted_lms = by_substring
    else:
        names = np.empty(len(lms), np.int64)
        names[place] = name
        found = int(name[-1]) + 1
        sorted_lms = lms[suffix_array(names, found) if found <= RECURSE else rank_doubling(names)]
    return induce(s, is_s, sorted_lms, kinds)


def equal_substrings(s: np.ndarray, starts: np.ndarray, length: np.ndarray) -> np.ndarray:
    """Whether each substring equals the one before it in the list; character by character for those that are equal so far."""
    out = length[1:] == length[:-1]
    left, depth = np.flatnonzero(out), 0
    while len(left):
        same = s[starts[left + 1] + depth] == s[starts[left] + depth]
        out[left[~same]] = False
        depth += 1
        left = left[same & (length[left] > depth)]
    return out


def capped_common_prefixes(s: np.ndarray, sa: np.ndarray, most: int) -> np.ndarray:
    """Length, up to ``most``, of the common prefix of each suffix (in the order of the text) with the one before it in the array.

    Four characters below 65,536 are compared at a time. The last character occurs once, so that no comparison passes it.
    """
    n = len(s)
    padded = np.concatenate([s, np.zeros(4, s.dtype)]).astype(np.uint64)
    four = padded[:n] | padded[1 : n + 1] << np.uint64(16) | padded[2 : n + 2] << np.uint64(32) | padded[3 : n + 3] << np.uint64(48)
    out = np.zeros(n, np.int64)
    here, there, depth = sa[1:], sa[:-1], 0
    while len(here):
        width = min(4, most - depth)
        same = four[here + depth] == four[there + depth] if width == 4 else np.zeros(len(here), bool)
        a, b = here[~same], there[~same]
        reach = np.full(len(a), depth)
        equal = np.ones(len(a), bool)
        for k in range(min(width, 3)):
            equal &= padded[a + depth + k] == padded[b + depth + k]
            reach += equal
        out[a] = reach
        here, there, depth = here[same], there[same], depth + 4
        if depth >= most:
            out[here] = most
            break
    return out
