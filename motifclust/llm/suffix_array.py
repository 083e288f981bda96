"""Suffix arrays by induced sorting, in numpy.

Suffixes are classified as smaller or larger than their right neighbour; the
leftmost-smaller ones cut the text into substrings, which are sorted, named and
sorted again by recursion; the other suffixes follow by two induction scans. A
scan moves whole waves of a bucket at once: what a wave induces into later
buckets keeps its order, so a wave is one stable sort by character. Where names
are many (the recursion) buckets are tiny and plain loops take over.

Where only a bounded number of bytes counts, ``sort_to_depth`` gives the same order up
to that depth: ranks by 8 bytes are doubled, and a round ranks only the suffixes that a
later round asks for.
"""

from __future__ import annotations

import numpy as np

#: Alphabets up to this size are induced bucket by bucket in waves.
WAVE_ALPHABET = 1024


def _types(text: np.ndarray) -> np.ndarray:
    """True for suffixes smaller than the next one (the last, the sentinel, counts as smaller)."""
    n = len(text)
    small = np.zeros(n, bool)
    small[-1] = True
    if n == 1:
        return small
    step = np.sign(text[1:].astype(np.int64) - text[:-1])
    at = np.flatnonzero(step)  # the last is before the unique sentinel, so every run of equals is decided by a later step
    nearest = at[np.searchsorted(at, np.arange(n - 1))]
    small[:-1] = step[nearest] > 0
    return small


def _induce_waves(text: np.ndarray, small: np.ndarray, lms: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """Suffix array from the leftmost-smaller suffixes ``lms`` in the order given."""
    n, ends = len(text), np.cumsum(sizes)
    starts = ends - sizes
    sa = np.full(n, -1, np.int64)
    by_char = np.argsort(text[lms], kind="stable")
    ordered, chars = lms[by_char], text[lms][by_char]
    cut = np.searchsorted(chars, np.arange(len(sizes) + 1))

    def spread(wave: np.ndarray, larger: bool, heads: np.ndarray, own: int) -> np.ndarray:
        """Place the left neighbours of ``wave`` that have the wanted type; returns those of bucket ``own``."""
        left = wave[wave > 0] - 1
        left = left[small[left] != larger]
        if not len(left):
            return left
        c = text[left]
        order = np.argsort(c, kind="stable")
        left, c = left[order], c[order]
        first = np.concatenate([[True], c[1:] != c[:-1]])
        begin = np.flatnonzero(first)
        count = np.diff(np.append(begin, len(c)))
        rank = np.arange(len(c)) - np.repeat(begin, count)
        if larger:
            sa[heads[c] + rank] = left
            heads[c[begin]] += count
        else:
            sa[heads[c] - 1 - rank] = left
            heads[c[begin]] -= count
        return left[c == own]

    heads = starts.copy()
    for b in range(len(sizes)):
        if sizes[b]:
            wave = sa[starts[b] : heads[b]].copy()
            while len(wave):
                wave = spread(wave, True, heads, b)
            wave = ordered[cut[b] : cut[b + 1]]
            if len(wave):
                spread(wave, True, heads, b)
    filled = heads.copy()  # larger suffixes lie in [start, filled) of each bucket
    tails = ends.copy()
    for b in range(len(sizes) - 1, -1, -1):
        if sizes[b]:
            wave = sa[tails[b] : ends[b]][::-1].copy()
            while len(wave):
                wave = spread(wave, False, tails, b)
            wave = sa[starts[b] : filled[b]][::-1].copy()
            if len(wave):
                spread(wave, False, tails, b)
    sa[0] = n - 1  # the sentinel
    return sa


def _induce_loops(text: np.ndarray, small: np.ndarray, lms: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    t, s = text.tolist(), small.tolist()
    ends = np.cumsum(sizes)
    heads, tails = (ends - sizes).tolist(), ends.tolist()
    sa = [-1] * len(t)
    at = ends.tolist()
    for j in reversed(lms.tolist()):
        at[t[j]] -= 1
        sa[at[t[j]]] = j
    for i in range(len(sa)):
        j = sa[i] - 1
        if j >= 0 and not s[j]:
            c = t[j]
            sa[heads[c]] = j
            heads[c] += 1
    for i in range(len(sa) - 1, -1, -1):
        j = sa[i] - 1
        if j >= 0 and s[j]:
            c = t[j]
            tails[c] -= 1
            sa[tails[c]] = j
    sa[0] = len(t) - 1  # the sentinel
    return np.array(sa, np.int64)


def _names(text: np.ndarray, order: np.ndarray, lms: np.ndarray) -> np.ndarray:
    """Names of the leftmost-smaller substrings, equal ones alike, in the sorted ``order``."""
    length = np.ones(len(text), np.int64)
    length[lms[:-1]] = np.diff(lms) + 1
    a, b = order[:-1], order[1:]
    same = length[a] == length[b]
    idx = np.flatnonzero(same)
    k = 0
    while len(idx):  # one more character of all pairs still undecided
        idx = idx[length[a[idx]] > k]
        if not len(idx):
            break
        differ = text[a[idx] + k] != text[b[idx] + k]
        same[idx[differ]] = False
        idx = idx[~differ]
        k += 1
    return np.concatenate([[0], np.cumsum(~same)])


def sort_suffixes(text: np.ndarray, alphabet: int) -> np.ndarray:
    """Suffix array of ``text`` (integers below ``alphabet``); the last must be the unique smallest."""
    n = len(text)
    if n == 1:
        return np.zeros(1, np.int64)
    text = text.astype(np.int64, copy=False)
    small = _types(text)
    lms = np.flatnonzero(small[1:] & ~small[:-1]) + 1
    sizes = np.bincount(text, minlength=alphabet)
    induce = _induce_waves if alphabet <= WAVE_ALPHABET else _induce_loops
    if len(lms) == 1:
        return induce(text, small, lms, sizes)
    is_lms = np.zeros(n, bool)
    is_lms[lms] = True
    rough = induce(text, small, lms, sizes)
    order = rough[is_lms[rough]]
    names = _names(text, order, lms)
    if names[-1] + 1 < len(lms):
        reduced = np.zeros(n, np.int64)
        reduced[order] = names
        order = lms[sort_suffixes(reduced[lms], int(names[-1]) + 1)]
    return induce(text, small, order, sizes)


def permuted_prefixes(data: np.ndarray, sa: np.ndarray, room: np.ndarray, most: int) -> np.ndarray:
    """For each suffix, in text order: bytes (up to ``most``) that it shares with its predecessor in ``sa``.

    ``room[i]`` is what is left of the piece that holds position i; a prefix never
    reaches beyond it. Pairs are compared eight bytes at a time, all at once.
    """
    n = len(data)
    before = np.full(n, -1, np.int64)
    before[sa[1:]] = sa[:-1]
    out = np.zeros(n, np.int64)
    padded = np.concatenate([data.astype(np.uint8), np.zeros(8, np.uint8)])
    wide = np.ndarray((n + 1,), "<u8", padded, strides=(1,))
    at = np.flatnonzero(before >= 0)
    cap = np.minimum(np.minimum(room[at], room[before[at]]), most)
    k = 0
    while len(at):
        live = cap > k
        at, cap = at[live], cap[live]
        x = wide[at + k] ^ wide[before[at] + k]
        differ = x != 0
        low = x[differ] & (~x[differ] + np.uint64(1))  # the lowest bit that differs tells the first byte
        out[at[differ]] = np.minimum(k + (np.log2(low.astype(np.float64)).astype(np.int64) >> 3), cap[differ])
        at, cap = at[~differ], cap[~differ]
        k += 8
        out[at] = np.minimum(k, cap)
    return out


def sort_to_depth(data: np.ndarray, room: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray]:
    """Suffixes that have ``depth`` bytes in their piece, ordered by these bytes, and a number for each that equal bytes share.

    ``data`` are bytes, ``room[i]`` is what is left of the piece that holds position i.
    """
    first = min(8, depth)
    depths = [first]
    while depths[-1] < depth:
        depths.append(min(2 * depths[-1], depth))
    asked = [np.flatnonzero(room >= depth)]
    for m, k in zip(depths[:0:-1], depths[-2::-1], strict=True):
        mark = np.zeros(len(data), bool)
        mark[asked[-1]] = mark[asked[-1] + (m - k)] = True
        asked.append(np.flatnonzero(mark))
    at = asked.pop()
    padded = np.concatenate([data.astype(np.uint8), np.zeros(8, np.uint8)])
    key = np.ndarray((len(data),), ">u8", padded, strides=(1,))[at].astype(np.uint64) >> np.uint64(64 - 8 * first)
    rank = np.zeros(len(data), np.uint64)
    for m, k in zip([*depths[1:], 0], depths, strict=True):
        order = np.argsort(key)
        ordered = key[order]
        number = np.cumsum(np.concatenate([[0], ordered[1:] != ordered[:-1]])) if len(at) else np.zeros(0, np.int64)
        if m:
            rank[at[order]] = number.astype(np.uint64)
            at = asked.pop()
            key = rank[at] << np.uint64(32) | rank[at + (m - k)]
    return at[order], number
