"""Suffix arrays by induced sorting and permuted common prefixes, in numpy.

Over bytes induction runs character by character: all suffixes of one bucket are handled at once, those that they
induce into the same bucket form the next wave. So the number of numpy calls depends on the alphabet, not on the text.
The leftmost-smaller substrings are named and the string of their names is sorted in the same way, level after level,
until all names differ.
"""

from __future__ import annotations

import numpy as np

#: Symbols up to which induction takes whole buckets at once. Reduced strings have more.
WIDE = 300


def _types(s: np.ndarray) -> np.ndarray:
    """True where a suffix is smaller than the next one. The last symbol is a sentinel and counts as smaller."""
    n = len(s)
    rises, changes = s[1:] > s[:-1], s[1:] != s[:-1]
    # the next place where the symbol changes decides for a run of equals
    at = np.minimum.accumulate(np.where(changes, np.arange(n - 1), n - 1)[::-1])[::-1]
    return np.r_[np.r_[rises, True][at], True]


def _places(n: int) -> type:
    """Type of the positions of a string: half as wide where that is enough, so that more of them stay in the cache."""
    return np.int32 if n < 1 << 31 else np.int64


def _place(sa: np.ndarray, slots: np.ndarray, chars: np.ndarray, suffixes: np.ndarray, way: int) -> None:
    """Append suffixes to the buckets of their characters, forwards or backwards, in their order."""
    order = np.argsort(chars, kind="stable")
    counts = np.bincount(chars, minlength=len(slots))
    firsts = np.cumsum(counts) - counts
    sa[(slots - way * firsts)[chars[order]] + np.arange(0, way * len(order), way)] = suffixes[order]
    slots += way * counts


def _induce(s: np.ndarray, smaller: np.ndarray, lms: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Suffixes in order, given their leftmost-smaller ones in order."""
    n, ends = len(s), np.cumsum(counts)
    starts = ends - counts
    sa = np.empty(n, _places(n))
    heads = starts.copy()
    # what is induced before place 0 is looked up at the end, at the sentinel: neither way takes it
    larger, rising = ~smaller, smaller.copy()
    rising[-1] = False
    of_lms = s[lms]
    lms_first, lms_last = np.searchsorted(of_lms, np.arange(len(counts)), "left"), np.searchsorted(of_lms, np.arange(len(counts)), "right")
    used = np.flatnonzero(counts)
    for c in used:
        done = starts[c]
        while done < heads[c]:
            wave = sa[done : heads[c]]
            done = heads[c]
            before = wave - 1
            before = before[larger[before]]
            if len(before):
                _place(sa, heads, s[before], before, 1)
        chosen = lms[lms_first[c] : lms_last[c]]
        before = chosen - 1
        if len(before):
            _place(sa, heads, s[before], before, 1)
    tails = ends - 1
    for c in used[::-1]:
        done = ends[c] - 1
        while done > tails[c]:
            wave = sa[tails[c] + 1 : done + 1][::-1]
            done = tails[c]
            before = wave - 1
            before = before[rising[before]]
            if len(before):
                _place(sa, tails, s[before], before, -1)
        wave = sa[starts[c] : heads[c]][::-1]
        before = wave - 1
        before = before[rising[before]]
        if len(before):
            _place(sa, tails, s[before], before, -1)
        if c == s[n - 1]:
            sa[starts[c]] = n - 1  # the sentinel is alone in its bucket and induced by nothing
    return sa


def _order(major: np.ndarray, minor: np.ndarray) -> np.ndarray:
    """Order by two whole numbers, as one sort of plain numbers where 63 bits hold both: several times faster."""
    bits = int(minor.max()).bit_length()
    if int(major.max()).bit_length() + bits > 63:
        return np.lexsort((minor, major))
    return np.argsort(major << np.int64(bits) | minor)


def _dense(sorted_values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where a new value begins, and the numbers of the different values in turn."""
    new = np.r_[True, sorted_values[1:] != sorted_values[:-1]]
    return new, np.cumsum(new) - 1


def _follow(code: np.ndarray, at: np.ndarray, stop: np.ndarray, last: np.ndarray | None) -> np.ndarray:
    """Order of the strings code[at:stop + 1], which are free of prefixes of one another, equal ones by `last`.

    As many codes as 63 bits hold make one key. Only strings that are still equal and go on are sorted again, by the
    next codes, so the work is that of the first sort and a little more.
    """
    base = int(code.max()) + 2
    width = next(w for w in range(62, 0, -1) if base**w < 1 << 63)
    shifted = code + 1

    def key(start: np.ndarray, end: np.ndarray) -> np.ndarray:
        out, left = shifted[start], end - start  # the first code is there
        for j in range(1, width):
            out *= base
            out += np.where(left >= j, shifted[np.minimum(start + j, end)], 0)
        return out

    first = key(at, stop)
    order = np.argsort(first)
    new, number = _dense(first[order])
    rank = np.empty(len(at), np.int64)
    rank[order] = np.flatnonzero(new)[number]
    sizes = np.bincount(rank, minlength=len(at))
    active, step = np.flatnonzero(sizes[rank] > 1), width
    while len(active):
        going = at[active] + step <= stop[active]
        done = active[~going]
        if last is not None and len(done):  # equal to the end: what follows the string decides
            placed = done[_order(rank[done], last[done])]
            head, number = _dense(rank[placed])
            rank[placed] += np.arange(len(placed)) - np.flatnonzero(head)[number]
        active = active[going]
        if not len(active):
            break
        following = key(at[active] + step, stop[active])
        order = np.argsort(following)
        active, following = active[order], _dense(following[order])[1]
        order = _order(rank[active], following)
        active, following = active[order], following[order]
        head, number = _dense(rank[active])
        new = head | np.r_[True, following[1:] != following[:-1]]
        group, own = np.flatnonzero(head)[number], np.cumsum(new) - 1
        rank[active] += np.flatnonzero(new)[own] - group
        active, step = active[(np.bincount(own) > 1)[own]], step + width
    return rank


def _induce_sorted(s: np.ndarray, smaller: np.ndarray, lms: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """The same for a large alphabet, whose buckets are too small for array calls: the order that the two scans give.

    A larger suffix is the falling run to the next leftmost-smaller one, and that one's place; a smaller suffix is the
    rising run to the next larger one, and that one's place. Of one symbol, larger suffixes come first.
    """
    n = len(s)
    code = 2 * s.astype(np.int64) + smaller
    place = np.zeros(n, np.int64)
    place[lms] = np.arange(len(lms))
    sa, ends = np.empty(n, np.int64), np.cumsum(counts)
    for rising in (False, True):
        own = np.flatnonzero(smaller[:-1] == rising)
        stop = np.minimum.accumulate(np.where(smaller == rising, n, np.arange(n))[::-1])[::-1][own]
        rank = _follow(code, own, stop, place[stop])
        place[own] = rank
        order = np.empty(len(own), np.int64)
        order[rank] = own
        symbols = s[order]
        sizes = np.bincount(symbols, minlength=len(counts))
        inside = np.arange(len(order)) - (np.cumsum(sizes) - sizes)[symbols]
        sa[(ends[symbols] - sizes[symbols] if rising else (ends - counts)[symbols]) + inside] = order
    sa[0] = n - 1
    return sa


def _induced(s: np.ndarray, smaller: np.ndarray, lms: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """By whole buckets where the alphabet is small, by runs where it is large: the order is the same."""
    return (_induce if len(counts) <= WIDE else _induce_sorted)(s, smaller, lms, counts)


def _words(padded: np.ndarray, n: int, step: int) -> np.ndarray:
    """The eight bytes at each of n places `step` bytes apart, as one number; `padded` reaches that far."""
    words = np.empty(n, "<u8")
    for k in range(0, 8, step):
        part = words[k // step :: 8 // step]
        part[:] = np.frombuffer(padded, "<u8", len(part), k)
    return words


def _names(s: np.ndarray, smaller: np.ndarray, lms: np.ndarray, counts: np.ndarray, following: np.ndarray) -> np.ndarray:
    """Names of the leftmost-smaller substrings in their order: they are sorted by induction from their first symbols,
    and neighbours compared."""
    is_lms = np.zeros(len(s), bool)
    is_lms[lms] = True
    rough = _induce(s, smaller, lms[np.argsort(s[lms], kind="stable")], counts)
    rough = rough[is_lms[rough]]
    length = following[rough] - rough
    same = np.r_[False, length[1:] == length[:-1]]
    same[:2] = False if len(same) > 1 else same[:2]
    four = np.zeros(len(s) + 6, np.int16)  # symbols of a small alphabet, compared four at a time
    four[: len(s)] = s
    words = _words(four.view(np.uint8), len(s), 2)
    active, at = np.flatnonzero(same), 0
    while len(active):
        left = np.minimum(length[active] + 1 - at, 4)
        x = (words[rough[active] + at] ^ words[rough[active - 1] + at]) << (np.uint64(64) - (16 * left).astype(np.uint64))
        same[active[x != 0]] = False
        at += 4
        active = active[(x == 0) & (length[active] >= at)]
    names = np.empty(len(s), np.int64)
    names[rough] = np.cumsum(~same) - 1
    return names[lms]


def _sorted_lms(s: np.ndarray, smaller: np.ndarray, lms: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """The leftmost-smaller suffixes in order: their substrings are induced, named, and the names sorted in turn."""
    following = np.full(len(s), len(s) - 1)
    following[lms[:-1]] = lms[1:]
    names = np.empty(len(s), np.int64)
    if len(counts) <= WIDE:
        names[lms] = _names(s, smaller, lms, counts, following)
    else:
        rank = _follow(2 * s.astype(np.int64) + smaller, lms, following[lms], None)
        names[lms] = (np.cumsum(np.bincount(rank, minlength=len(rank)) > 0) - 1)[rank]
    reduced = names[lms]
    if int(reduced.max()) == len(lms) - 1:
        ordered = np.empty(len(lms), np.int64)
        ordered[reduced] = lms
        return ordered
    return lms[_sort(reduced)]


def _sort(s: np.ndarray) -> np.ndarray:
    """Suffix array of a string whose last symbol is its only least one."""
    if len(s) < 3:
        return np.arange(len(s))[::-1].copy()
    smaller = _types(s)
    lms = np.flatnonzero(smaller[1:] & ~smaller[:-1]) + 1
    counts = np.bincount(s)
    return _induced(s, smaller, _sorted_lms(s, smaller, lms, counts), counts)


def suffix_array(text: np.ndarray) -> np.ndarray:
    """Start positions of the suffixes of a byte or symbol string, in lexicographic order."""
    s = np.zeros(len(text) + 1, np.int16 if text.dtype == np.uint8 else np.int64)
    s[:-1] = text
    s[:-1] += 1
    return _sort(s)[1:]


def permuted_prefixes(text: np.ndarray, sa: np.ndarray) -> np.ndarray:
    """For each position, the length of the prefix that its suffix shares with the one before it in `sa`.

    Compared directly only where the preceding characters differ; elsewhere the value is one less than on the left.
    """
    n = len(text)
    if not n:
        return np.empty(0, np.int64)
    own = np.arange(n, dtype=_places(n))
    previous = np.full(n, -1, own.dtype)
    previous[sa[1:]] = sa[:-1]
    direct = previous <= 0
    direct[0] = True
    direct[1:] |= text[:-1] != text[previous[1:] - 1]
    asked = np.flatnonzero(direct & (previous >= 0))
    shared = np.zeros(n, own.dtype)
    if text.dtype == np.uint8:
        step, padded = 8, np.zeros(n + 16, np.uint8)
        padded[:n] = text
        source = _words(padded, n + 8, 1)
    else:
        step, source = 1, text
    active, left, right = asked, asked, previous[asked]
    room = n - np.maximum(left, right)
    at = 0
    while len(active):
        x = source[left] ^ source[right]
        more = (x == 0) & (room > at + step)
        if step == 8:
            with np.errstate(over="ignore"):
                same = np.bitwise_count((x & (~x + np.uint64(1))) - np.uint64(1)) >> 3
        else:
            same = x == 0
        shared[active] = np.minimum(at + same.astype(np.int64), room)
        at += step
        active, left, right, room = active[more], left[more] + step, right[more] + step, room[more]
    # where a shared prefix ends never goes back
    return np.maximum(np.maximum.accumulate(np.where(direct, own + shared, 0)) - own, 0)
