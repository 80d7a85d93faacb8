"""Suffix arrays with common-prefix lengths over many short texts at once, by prefix doubling in numpy.

Only suffixes that tie with another one are sorted on: most suffixes of natural text part after a few symbols.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np


@dataclass
class TiedSuffixes:
    """Suffixes that share at least min_len symbols with another, in suffix-array order.

    start: positions; lcp: common prefix with the one before (0 where a new group of at least min_len begins).
    """

    start: np.ndarray
    lcp: np.ndarray


def tied_suffixes(symbols: np.ndarray, first: np.ndarray, end: np.ndarray, min_len: int, depth: int = 1, short: np.ndarray | None = None) -> TiedSuffixes:
    """symbols: integers to compare one by one; first: an integer key of the first `depth` symbols from each position
    in their order (equal keys, equal symbols); end: where each position's text ends, exclusive; short: where fewer than
    `depth` are left, with a key of what is left that comes before all that begin with it. min_len >= depth.
    Keys may hold more than the symbols (say, the document), which then parts equal suffixes.
    """
    n = len(symbols)
    if n >= 1 << 30:
        raise ValueError("too many symbols at once")
    none = TiedSuffixes(np.empty(0, np.int64), np.empty(0, np.int64))
    if n < 2:
        return none
    live = np.argsort(first)
    key = first[live]
    new = np.r_[True, key[1:] != key[:-1]]
    if short is not None:
        new |= short[live] | np.r_[False, short[live][:-1]]
    head = np.maximum.accumulate(np.where(new, np.arange(n), 0))
    rank = np.empty(n, np.int64)
    rank[live] = head
    tied = ~(new & np.r_[new[1:], True])
    live = live[tied]
    levels, h, kept = [], depth, None
    while True:
        if kept is None and 2 * h > min_len:
            kept, group = live, rank[live]
        if not len(live):
            break
        if kept is not None:
            levels.append((h, rank.copy()))
        after = live + h
        inside = after < end[live]
        second = np.where(inside, rank[np.minimum(after, n - 1)], -1 - live)
        own = rank[live]
        order = np.argsort((own << 32) + (second + n + 1))
        live, own, second = live[order], own[order], second[order]
        new = np.r_[True, (own[1:] != own[:-1]) | (second[1:] != second[:-1])]
        old = np.r_[True, own[1:] != own[:-1]]
        place = np.arange(len(live))
        base = np.maximum.accumulate(np.where(old, place, 0))
        head = np.maximum.accumulate(np.where(new, place, 0))
        rank[live] = own + head - base
        live = live[~(new & np.r_[new[1:], True])]
        h *= 2
    if kept is None or not len(kept):
        return none
    order = np.lexsort((rank[kept], group))
    start, group = kept[order], group[order]
    a, b = start[:-1], start[1:]
    lcp = np.zeros(len(start), np.int64)
    pair = np.flatnonzero(group[1:] == group[:-1])
    a, b = a[pair], b[pair]
    common = np.zeros(len(pair), np.int64)
    for size, ranks in reversed(levels):
        x, y = a + common, b + common
        ok = (x < end[a]) & (y < end[b])
        ok &= ranks[np.minimum(x, n - 1)] == ranks[np.minimum(y, n - 1)]
        common[ok] += size
    # What the levels leave is shorter than the first of them: step by step.
    going = np.arange(len(pair))
    while len(going):
        x, y = a[going] + common[going], b[going] + common[going]
        ok = (x < end[a[going]]) & (y < end[b[going]])
        ok &= symbols[np.minimum(x, n - 1)] == symbols[np.minimum(y, n - 1)]
        going = going[ok]
        common[going] += 1
    common[common < min_len] = 0
    lcp[pair + 1] = common
    alone = (lcp == 0) & np.r_[lcp[1:] == 0, True]
    return TiedSuffixes(start[~alone], lcp[~alone])


def groups_of(found: TiedSuffixes) -> np.ndarray:
    """The group, from 0, of each suffix: all that share min_len symbols or more."""
    return np.cumsum(found.lcp == 0) - 1


def covered(found: TiedSuffixes, n: int) -> np.ndarray:
    """Which of n symbols lie in a repeat: the union of the spans of all common-prefix intervals."""
    longest = np.maximum(found.lcp, np.r_[found.lcp[1:], 0]) if len(found.lcp) else found.lcp
    edge = np.zeros(n + 1, np.int64)
    np.add.at(edge, found.start, 1)
    np.add.at(edge, found.start + longest, -1)
    return np.cumsum(edge[:-1]) > 0


def repeat_intervals(found: TiedSuffixes, left: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(length, first place, place after the last) of each maximal repeat, as intervals of found.start.

    A stack runs over the common-prefix lengths and closes the intervals of the suffix array's interval tree; an
    interval is a maximal repeat if its occurrences differ in the symbol on their left (left: that symbol, -1 - position
    where a text begins, so that a beginning differs from all else). Runs of suffixes whose common prefix and left symbol stay
    the same are one step of the stack.
    """
    n = len(found.start)
    if not n:
        return tuple(np.empty(0, np.int64) for _ in range(3))
    own = left[found.start]
    # Where the length or the symbol changes; in between, the top of the stack would stay as it is.
    keep = np.r_[True, (found.lcp[1:] != found.lcp[:-1]) | (own[1:] != own[:-1])]
    at = np.flatnonzero(keep)
    lengths, begins, ends = [], [], []
    size, first, symbol = [], [], []  # the open intervals: length, first place, the one left symbol or None once they differ
    previous = int(own[0])
    for i, low, mine in zip([*at[1:].tolist(), n], [*found.lcp[at[1:]].tolist(), 0], [*own[at[1:]].tolist(), 0], strict=True):
        begin, seen = i - 1, previous
        while size and size[-1] > low:
            length, begin, held = size.pop(), first.pop(), symbol.pop()
            if held is None or held != seen:
                seen = None
                lengths.append(length)
                begins.append(begin)
                ends.append(i)
            else:
                seen = held
        if low:
            if size and size[-1] == low:
                if symbol[-1] != seen:
                    symbol[-1] = None
            else:
                size.append(low)
                first.append(begin)
                symbol.append(seen)
        previous = mine
    return tuple(np.array(x, np.int64) for x in (lengths, begins, ends))


def maximal_repeats(found: TiedSuffixes, left: np.ndarray) -> list[tuple[int, np.ndarray]]:
    """(length, starts of all occurrences) of each maximal repeat."""
    return [(length, found.start[a:b]) for length, a, b in zip(*(x.tolist() for x in repeat_intervals(found, left)), strict=True)]


def later_occurrences(found: TiedSuffixes, left: np.ndarray, rank: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(start, length): of each maximal repeat, the occurrences that are not its first, each told by the longest such repeat alone.

    rank: the order of positions; positions of equal rank are one place. In the interval tree a position is the first of its own
    suffix and of the intervals around it, up to one whose first is another: there it is later, and in all beyond. So each
    position is told at most once, however deep the intervals are nested. An interval whose occurrences all have one symbol on
    their left tells nothing: the repeat that begins one symbol earlier has the same occurrences, and covers it.
    """
    n = len(found.start)
    own, order = left[found.start].tolist(), rank[found.start].tolist()
    starts, lengths = [], []
    size, symbol, first, losers = [], [], [], []  # the open intervals: length, the one left symbol or None, the place of the first, who is later here

    for i, low in enumerate([*found.lcp[1:].tolist(), 0]) if n else ():
        seen, best = own[i], i
        while size and size[-1] >= low and size[-1]:
            # What is closed so far is a child of the interval on top.
            if symbol[-1] != seen:
                symbol[-1] = None
            top = first[-1]
            if order[best] > order[top]:
                losers[-1].append(best)
            else:
                if order[top] > order[best]:
                    losers[-1].append(top)
                first[-1] = best
            if size[-1] == low:
                break
            length, seen, best, late = size.pop(), symbol.pop(), first.pop(), losers.pop()
            if seen is None:
                starts += late
                lengths += [length] * len(late)
        else:
            if low:
                size.append(low)
                symbol.append(seen)
                first.append(best)
                losers.append([])
    return found.start[np.array(starts, np.int64)], np.array(lengths, np.int64)
