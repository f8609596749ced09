"""Suffix arrays by induced sorting at all levels of the recursion, in numpy: whole bucket waves where they are few."""

from __future__ import annotations

import numpy as np

WAVE_COST = 40  # a wave takes about the time of so many single suffixes


def _induce(text: np.ndarray, is_s: np.ndarray, lms: np.ndarray, heads: np.ndarray, tails: np.ndarray) -> np.ndarray:
    """Order of all suffixes that follows from the given order of the leftmost-smaller ones.

    Larger-type suffixes are placed going up through the buckets, smaller-type ones going down. Entries of
    a bucket whose predecessor belongs to the same bucket form the next wave of it.
    """
    n, sigma = len(text), len(heads)
    order = np.full(n, -1, np.int32)
    chars = text[lms]
    by_char = np.argsort(chars, kind="stable")
    counts = np.bincount(chars, minlength=sigma)
    seeds = np.split(lms[by_char], np.cumsum(counts)[:-1])

    def put(found: np.ndarray, edge: np.ndarray, step: int) -> None:
        c = text[found]
        rank = np.argsort(c, kind="stable")
        c, found = c[rank], found[rank]
        first = np.flatnonzero(np.diff(c, prepend=-1))
        sizes = np.diff(np.append(first, len(c)))
        within = np.arange(len(c)) - np.repeat(first, sizes)
        order[edge[c] + step * within] = found
        edge[c[first]] += step * sizes

    used = np.flatnonzero(tails - heads)
    edge = heads.copy()
    for c in used.tolist():
        out, begin = [], heads[c]
        while begin < edge[c]:  # waves of this bucket
            wave = order[begin : edge[c]]
            begin = edge[c]
            prior = wave[wave > 0] - 1
            prior = prior[~is_s[prior]]
            same = text[prior] == c
            own = prior[same]
            order[edge[c] : edge[c] + len(own)] = own
            edge[c] += len(own)
            out.append(prior[~same])
        if len(seeds[c]):
            prior = seeds[c][seeds[c] > 0] - 1
            out.append(prior[~is_s[prior]])
        found = np.concatenate(out) if out else np.zeros(0, np.int64)
        if len(found):
            put(found, edge, 1)
    larger = edge  # end of each bucket's larger-type part
    edge = tails - 1
    for c in used[::-1].tolist():
        out, begin = [], tails[c] - 1
        while begin > edge[c]:
            wave = order[edge[c] + 1 : begin + 1][::-1]
            begin = edge[c]
            prior = wave[wave > 0] - 1
            prior = prior[is_s[prior]]
            same = text[prior] == c
            own = prior[same]
            order[edge[c] - len(own) + 1 : edge[c] + 1] = own[::-1]
            edge[c] -= len(own)
            out.append(prior[~same])
        part = order[heads[c] : larger[c]][::-1]
        prior = part[part > 0] - 1
        out.append(prior[is_s[prior]])
        found = np.concatenate(out)
        if len(found):
            put(found, edge, -1)
    order[0] = n - 1  # the end mark is the least suffix
    return order


def _induce_singly(text: np.ndarray, is_s: np.ndarray, lms: np.ndarray, heads: np.ndarray, tails: np.ndarray) -> np.ndarray:
    """The same order as `_induce`, a suffix at a time: for strings whose waves would be many and small."""
    out = np.full(len(text), -1, np.int32)
    order, letter, smaller = memoryview(out), memoryview(text), is_s.tobytes()
    edge = tails.tolist()
    for at in lms[::-1].tolist():
        edge[letter[at]] -= 1
        order[edge[letter[at]]] = at
    edge = heads.tolist()
    for place in range(len(text)):
        at = order[place] - 1
        if at >= 0 and not smaller[at]:
            order[edge[letter[at]]] = at
            edge[letter[at]] += 1
    edge = tails.tolist()
    for place in range(len(text) - 1, -1, -1):
        at = order[place] - 1
        if at >= 0 and smaller[at]:
            edge[letter[at]] -= 1
            order[edge[letter[at]]] = at
    return out


def _few_waves(text: np.ndarray, sigma: int) -> bool:
    """Whether whole waves pay off: a bucket has as many waves as the longest run of its letter."""
    begins = np.flatnonzero(np.diff(text, prepend=-1))
    longest = np.zeros(sigma, np.int64)
    np.maximum.at(longest, text[begins], np.diff(np.append(begins, len(text))))
    return int(longest.sum()) * WAVE_COST < len(text)


def suffix_array(text: np.ndarray) -> np.ndarray:
    """Suffix array of small non-negative integers; the end mark is added here and left out of the result."""
    n = len(text)
    if n < 2:
        return np.arange(n)
    full = np.zeros(n + 1, np.int32)
    full[:n] = text
    full[:n] += 1
    step = np.diff(full)
    # smaller type: less than the next suffix; equal letters take the type of what follows
    is_s = np.zeros(n + 1, bool)
    is_s[n] = True
    decided = np.append(np.sign(step).astype(np.int8), np.int8(1))
    nearest = np.where(decided != 0, np.arange(n + 1, dtype=np.int32), np.int32(n + 1))
    nearest = np.minimum.accumulate(nearest[::-1])[::-1]
    is_s = decided[nearest] > 0
    lms = np.flatnonzero(is_s[1:] & ~is_s[:-1]) + 1
    counts = np.bincount(full)
    tails = np.cumsum(counts)
    heads = tails - counts
    induce = _induce if _few_waves(full, len(counts)) else _induce_singly
    order = induce(full, is_s, lms, heads, tails)
    if len(lms) > 1:
        marked = np.zeros(n + 1, bool)
        marked[lms] = True
        ranked = order[marked[order]]
        follow = np.zeros(n + 1, np.int32)
        follow[lms[:-1]] = lms[1:]
        follow[lms[-1]] = lms[-1]
        length = follow[ranked] - ranked + 1
        # equal neighbours get the same name: same length and the same letters
        live = np.flatnonzero((length[1:] == length[:-1]) & (ranked[1:] != n) & (ranked[:-1] != n))
        k, same = 0, np.zeros(len(ranked) - 1, bool)
        while len(live):
            live = live[full[ranked[live] + k] == full[ranked[live + 1] + k]]
            k += 1
            done = length[live] <= k
            same[live[done]] = True
            live = live[~done]
        names = np.empty(n + 1, np.int32)
        names[ranked] = np.concatenate([[0], np.cumsum(~same)])
        reduced = names[lms]
        if len(same) and same.any():
            sub = suffix_array(reduced)
        else:
            sub = np.argsort(reduced, kind="stable")
        order = induce(full, is_s, lms[sub], heads, tails)
    return order[1:]


def prefixes_reach(data: np.ndarray, order: np.ndarray, length: int) -> np.ndarray:
    """For each place of the suffix array: do its suffix and the one before share at least `length` bytes?

    Computed in text order (permuted common prefixes, clipped at `length`) by words of eight bytes.
    """
    if length < 8:
        raise ValueError("length must be at least 8")
    n = len(data)
    padded = np.zeros(n + length + 8, np.uint64)
    padded[:n] = data
    word = padded[: n + length].copy()
    for k in range(1, 8):
        word |= padded[k : k + n + length] << np.uint64(8 * k)
    before = np.full(n, -1, np.int32)
    before[order[1:]] = order[:-1]
    at = np.arange(n)
    live = at[(before >= 0) & (at + length <= n)]
    live = live[before[live] + length <= n]
    steps = [*range(0, max(1, length - 7), 8)]
    if steps[-1] + 8 < length:
        steps.append(length - 8)
    for k in steps:
        live = live[word[live + k] == word[before[live] + k]]
    reach = np.zeros(n, bool)
    reach[live] = True
    return reach[order]
