"""Suffix arrays by linear grouping, for many independent texts at once.

Phase one keeps suffixes in groups ordered by a common prefix and takes the groups from the highest down. Every suffix of the
group at hand finds, through previous-smaller pointers, the nearest suffix to its left in a lower group; suffixes found equally
often leave their group together for a new one right above it, whose prefix is longer by that many copies of the group's own.
At the end a group holds the suffixes with one longest Lyndon prefix. Phase two walks the final order from the lowest
suffix up and hands each suffix's left neighbours, along the same pointers, the next free place in their groups. Nothing is
renamed and nothing recurs.

The texts of a batch take each step together, as one numpy operation over all of them.
"""

from __future__ import annotations

import numpy as np

from graftwork.llm.common import ragged


def suffix_arrays(symbols: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """Positions in suffix order, text by text: text t is symbols[bounds[t]:bounds[t+1]] and its end is below all symbols."""
    n = len(symbols)
    if not n:
        return np.empty(0, np.int64)
    first, last = np.asarray(bounds[:-1], np.int64), np.asarray(bounds[1:], np.int64)
    first, last = first[last > first], last[last > first]
    text = np.repeat(np.arange(len(first)), last - first)
    # One place in front of each text belongs to no group, so that pointers stop there.
    first, last = first + np.arange(1, len(first) + 1), last + np.arange(1, len(last) + 1)
    place = np.arange(n) + text + 1
    key = text * (int(symbols.max()) + 1) + symbols
    by = np.argsort(key)
    key = key[by]
    heads = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
    count = np.diff(np.append(heads, n))
    size, slot, left, order = (np.zeros(n + len(first), np.int64) for _ in range(4))
    group = np.full(n + len(first), -1)
    order[place] = place[by]
    group[place[by]] = np.repeat(place[heads], count)
    size[place[heads]] = count
    slot[place[by]] = place
    _group_down(order, group, size, slot, left, first, last)
    out = _place_up(group, left, first, last)[place]
    return out - text - 1


def _lengths(heads: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(start, length) of the runs that begin at the true places; the first one is true."""
    start = heads.nonzero()[0]
    length = np.empty_like(start)
    np.subtract(start[1:], start[:-1], out=length[:-1])
    length[-1] = len(heads) - start[-1]
    return start, length


def _group_down(order, group, size, slot, left, first, last) -> None:
    chosen, rank = np.zeros(len(order), bool), np.zeros(len(order), np.int64)
    low, top = first.copy(), last.copy()
    while len(top):
        head = group[order[top - 1]]
        members = order[ragged(head, top - head)]
        open_, oh, at = members, head.repeat(top - head), members - 1
        left[members] = at
        while True:
            jump = (group[at] >= oh).nonzero()[0]
            if not len(jump):
                break
            open_, oh, at = open_[jump], oh[jump], left[at[jump]]
            left[open_] = at
        found = left[members]
        found = found[group[found] >= 0]
        if len(found):
            number = np.arange(len(found))
            rank[found] = number  # the last of equal pointers stands for all
            own = rank[found]
            times = np.bincount(own, minlength=len(found))
            pick = (own == number).nonzero()[0]
            where, times = found[pick], times[pick]
            old = group[where]
            by = (old * (int(times.max()) + 1) + times).argsort()
            where, times, old = where[by], times[by], old[by]
            run = np.ones(len(old), bool)
            run[1:] = old[1:] != old[:-1]
            at, count = _lengths(run)
            tail = old[at] + size[old[at]] - count
            place = ragged(tail, count)
            chosen[where] = True
            moved = order[place]
            moved = moved[~chosen[moved]]
            free = slot[where]
            free = free[free < tail.repeat(count)]
            chosen[where] = False
            order[free], slot[moved] = moved, free
            order[place], slot[where] = where, place
            size[old[at]] -= count
            new = run.copy()
            new[1:] |= times[1:] != times[:-1]
            k, length = _lengths(new)
            group[where] = place[k].repeat(length)
            size[place[k]] = length
        more = head > low
        low, top = low[more], head[more]


def _place_up(group, left, first, last) -> np.ndarray:
    out, done, free = np.zeros(len(group), np.int64), np.zeros(len(group), bool), np.arange(len(group))
    done[first - 1] = True
    stop, at = last, first
    source = last  # the empty suffix behind each text comes before all others
    while True:
        j = source - 1
        while True:
            j = j[~done[j]]
            if not len(j):
                break
            g = group[j]
            out[free[g]] = j
            free[g] += 1
            done[j] = True
            j = left[j]
        live = at < stop
        if not live.any():
            return out
        stop, at = stop[live], at[live]
        source = out[at]
        at = at + 1
