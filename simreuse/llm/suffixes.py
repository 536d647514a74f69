"""Suffix arrays by linear grouping: of one string, and of many strings in step.

Every suffix starts in the group of its first symbol; groups are final from the greatest down. While a group is
processed, each of its suffixes points to the nearest suffix before it that lies in a smaller group, and the suffixes
pointed at take over the group's word: they leave their group for a new one just above it, the more copies they take
the higher. Then every suffix lies in the group of its longest Lyndon prefix, and one pass in ascending order writes
each suffix behind those of its group as soon as what follows its prefix has been written. Nothing is renamed and
nothing recurs.

``suffix_array`` takes one string and a step for each suffix. ``suffix_arrays`` runs the same steps on many strings at
once: in each step every string processes its greatest group that is left, so a step is a few array operations over
all strings. Strings of more than ``LONG`` symbols, which would go on when the others are done, go one by one.
"""

from __future__ import annotations

import numpy as np

I = np.int32  # what the tables of a batch hold; places are looked up by 64-bit numbers
LONG = 3000


def _spread(first: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """The numbers first .. first + size - 1 of every range, one after another."""
    total = int(sizes.sum())
    out = np.arange(total)
    out += np.repeat(first - (np.cumsum(sizes) - sizes), sizes)
    return out


def _sorted(keys: np.ndarray, numbers: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Pairs in ascending order; both parts are nonnegative and fit 31 bits."""
    both = keys.astype(np.int64) << 32 | numbers
    both.sort()
    return both >> 32, both & 0xFFFFFFFF


def suffix_arrays(symbols: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """The suffixes of every string, in ascending order, string after string.

    ``symbols`` holds the strings one after another, ``ends`` their offsets. Each string ends with its least symbol,
    which may also stand elsewhere in it.
    """
    sizes = np.diff(ends)
    long = sizes > LONG
    if not long.any():
        return _in_step(symbols, ends)
    out = np.empty(len(symbols), I)
    for i in np.flatnonzero(long):
        out[ends[i] : ends[i + 1]] = suffix_array(symbols[ends[i] : ends[i + 1]]) + ends[i]
    rest = np.flatnonzero(~long)
    if len(rest):
        at = _spread(ends[rest], sizes[rest])
        out[at] = at[_in_step(symbols[at], np.concatenate([[0], np.cumsum(sizes[rest])]))]
    return out


def _in_step(symbols: np.ndarray, ends: np.ndarray) -> np.ndarray:
    n, base = len(symbols), ends[:-1].astype(np.int64)
    sizes = np.diff(ends)
    if not n:
        return np.zeros(0, I)
    string = np.repeat(np.arange(len(sizes), dtype=np.int64), sizes)
    ranked, sa = _sorted(string * (int(symbols.max()) + 1) + symbols, np.arange(n))
    begins = np.flatnonzero(np.concatenate([[True], ranked[1:] != ranked[:-1]]))
    of = np.diff(np.append(begins, n))
    group, place, last = np.empty(n + 1, I), np.empty(n, I), np.zeros(n, I)
    group[sa] = np.repeat(begins, of)
    group[n] = -1  # what a pointer to nothing leads to
    place[sa] = np.arange(n, dtype=I)
    last[begins] = begins + of - 1
    before, after = np.arange(-1, n - 1, dtype=I), np.arange(1, n + 1, dtype=I)
    before[base], after[base + sizes - 1] = n, n
    moved_now = np.zeros(n, bool)

    sa = sa.astype(I)
    live, tops = base.copy(), base + sizes - 1
    while len(live):
        lows = group[sa[tops]].astype(np.int64)
        counts = tops - lows + 1
        if counts.max() == 1:
            members, floor = sa[tops].astype(np.int64), lows
        else:
            members, floor = sa[_spread(lows, counts)].astype(np.int64), np.repeat(lows, counts)
        p = before[members].astype(np.int64)
        while True:
            inside = group[p] >= floor
            if not inside.any():
                break
            # Members point past each other by jumps that double, since all of them move at once.
            at = np.flatnonzero(inside)
            p[at] = before[p[at]]
            before[members[at]] = p[at]
        before[members] = p
        real = np.flatnonzero(p < n)
        if len(real):
            p, members = p[real], members[real]
            p, members = _sorted(p, members)
            final = np.append(np.flatnonzero(p[1:] != p[:-1]), len(p) - 1)
            taker, copies = p[final], np.diff(final, prepend=-1)
            after[taker] = after[members[final]]
            # Takers go to the end of their group, those with more copies higher.
            home = group[taker].astype(np.int64)
            order = np.argsort(home * (n + 1) + copies)
            taker, copies, home = taker[order], copies[order], home[order]
            newhome = np.concatenate([[True], home[1:] != home[:-1]])
            head = np.flatnonzero(newhome)
            n_of = np.diff(np.append(head, len(home)))
            tail = last[home[head]] - n_of + 1
            target = _spread(tail, n_of)
            moved_now[taker] = True
            sitting = sa[target]
            sitting = sitting[~moved_now[sitting]]
            moved_now[taker] = False
            if len(sitting):
                was = place[taker]
                free = was[was < np.repeat(tail, n_of)]
                sa[free], place[sitting] = sitting, free
            sa[target], place[taker] = taker, target
            last[home[head]] = tail - 1
            fresh = np.flatnonzero(newhome | np.concatenate([[True], copies[1:] != copies[:-1]]))
            each = np.diff(np.append(fresh, len(home)))
            start = target[fresh]
            group[taker] = np.repeat(start, each)
            last[start] = start + each - 1
        tops = lows - 1
        left = tops >= live
        if not left.all():
            live, tops = live[left], tops[left]

    # Suffixes by what follows their Lyndon prefix; of those that follow one suffix, no two share a group.
    _, order = _sorted(after, np.arange(n))
    bounds = np.concatenate([[0], np.cumsum(np.bincount(after, minlength=n + 1))])
    out, filled = np.empty(n, I), group[:n].copy()  # filled: by suffix's group, kept at the group's start
    next_of = np.arange(n, dtype=I)
    out[base] = base + sizes - 1
    next_of[filled[base + sizes - 1]] += 1
    by_size = np.argsort(-sizes, kind="stable")
    base, sizes = base[by_size], sizes[by_size]
    longest, alive = int(sizes[0]), len(base)
    for t in range(longest):
        while alive and sizes[alive - 1] <= t:
            alive -= 1
        at = out[base[:alive] + t].astype(np.int64)
        lo = bounds[at]
        many = bounds[at + 1] - lo
        # A string's last suffix, whose prefix ends with the string, was written first.
        child = order[_spread(lo, many)]
        g = filled[child].astype(np.int64)
        out[next_of[g]] = child
        next_of[g] += 1
    return out


def suffix_array(symbols: np.ndarray) -> np.ndarray:
    """The starts of all suffixes of nonnegative integers in ascending order; an end sorts before any symbol."""
    n = len(symbols)
    if not n:
        return np.zeros(0, np.int64)
    order = np.argsort(symbols, kind="stable")
    ranked = np.asarray(symbols)[order]
    new = np.concatenate([[True], ranked[1:] != ranked[:-1]])
    first = np.flatnonzero(new)[np.cumsum(new) - 1]
    group = np.empty(n, np.int64)
    group[order] = first
    place = np.empty(n, np.int64)
    place[order] = np.arange(n)
    last = np.zeros(n, np.int64)
    last[first] = np.arange(n)  # the last assignment to a group's start is its end
    sa, group, place, last = order.tolist(), group.tolist(), place.tolist(), last.tolist()
    before, after = list(range(-1, n - 1)), list(range(1, n + 1))

    end = n - 1
    while end >= 0:
        start = group[sa[end]]
        taken: dict[int, list[int]] = {}  # suffix that is pointed at -> copies, end of the last copy
        for i in sorted(sa[start : end + 1]) if end > start else (sa[end],):
            p = before[i]
            while p >= 0 and group[p] >= start:
                p = before[p]
            before[i] = p
            if p >= 0:
                got = taken.get(p)
                if got is None:
                    taken[p] = [1, after[i]]
                else:
                    got[0] += 1
                    got[1] = after[i]
        if taken:
            by_copies: dict[int, list[int]] = {}
            for p, (copies, stop) in taken.items():
                after[p] = stop
                by_copies.setdefault(copies, []).append(p)
            for copies in sorted(by_copies, reverse=True):
                moved: dict[int, int] = {}
                for p in by_copies[copies]:
                    g = group[p]
                    tail, here = last[g], place[p]
                    other = sa[tail]
                    sa[here], place[other] = other, here
                    sa[tail], place[p] = p, tail
                    last[g] = tail - 1
                    moved[g] = moved.get(g, 0) + 1
                fresh = {g: last[g] + 1 for g in moved}
                for p in by_copies[copies]:
                    group[p] = fresh[group[p]]
                for g, m in moved.items():
                    last[fresh[g]] = fresh[g] + m - 1
        end = start - 1

    # Suffixes by what follows their Lyndon prefix.
    head, link = [-1] * (n + 1), [-1] * n
    for i in range(n):
        a = after[i]
        link[i] = head[a]
        head[a] = i
    out, filled = [0] * n, list(range(n))
    free = group  # the start of a suffix's group
    p = head[n]
    while p >= 0:
        g = free[p]
        out[filled[g]] = p
        filled[g] += 1
        p = link[p]
    for at in range(n):
        p = head[out[at]]
        while p >= 0:
            g = free[p]
            out[filled[g]] = p
            filled[g] += 1
            p = link[p]
    return np.array(out, np.int64)
