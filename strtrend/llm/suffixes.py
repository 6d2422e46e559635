"""Suffix arrays by linear grouping.

Suffixes start in groups of their first symbol. Groups are processed from the highest to the lowest; each suffix of a group
looks up its nearest earlier suffix of a lower group (the previous-smaller pointer), and the suffixes so pointed at move behind
the rest of their own group, further the more suffixes of the group point at them. In the end a group holds the suffixes with
one and the same longest Lyndon prefix. The order within groups then comes from one pass over the array that is being
filled: a suffix, once placed, places the suffixes on the pointer chain before it. Nothing is renamed and nothing recurses."""

from __future__ import annotations

from collections.abc import Sequence


def suffix_array(symbols: Sequence[int]) -> list[int]:
    """Starts of the suffixes of symbols in order; an end that is shorter is smaller."""
    n = len(symbols)
    if n == 0:
        return []
    # a sentinel below all symbols ends the string
    alphabet = sorted(set(symbols))
    number = {c: i + 1 for i, c in enumerate(alphabet)}
    group = [number[c] for c in symbols]
    group.append(0)
    members: list[list[int]] = [[] for _ in range(len(alphabet) + 1)]
    for i, g in enumerate(group):
        members[g].append(i)
    above = [*range(1, len(members)), -1]  # linked list of groups in order
    below = list(range(-1, len(members) - 1))
    prev = [-1] * (n + 1)
    done = bytearray(n + 1)
    points = [0] * (n + 1)
    g = len(members) - 1
    while g > 0:
        own = [i for i in members[g] if group[i] == g]
        own.sort()
        members[g] = own
        aim: list[int] = []
        for i in own:
            j = i - 1
            while j >= 0:
                if group[j] == g:
                    j = prev[j]
                    break
                if not done[j]:
                    break
                j = prev[j]
            prev[i] = j
            if j >= 0:
                if not points[j]:
                    aim.append(j)
                points[j] += 1
        for i in own:
            done[i] = 1
        if aim:
            most = max(map(points.__getitem__, aim))
            by_count: list[list[int]] = [[] for _ in range(most + 1)]
            for j in aim:
                by_count[points[j]].append(j)
                points[j] = 0
            for level in range(most, 0, -1):
                fresh: dict[int, int] = {}
                for j in by_count[level]:
                    home = group[j]
                    new = fresh.get(home)
                    if new is None:
                        new = fresh[home] = len(members)
                        members.append([])
                        up = above[home]
                        above.append(up)
                        below.append(home)
                        above[home] = new
                        below[up] = new  # a group that is pointed at is never the last
                    group[j] = new
                    members[new].append(j)
        g = below[g]
    free = [0] * len(members)
    size = [0] * len(members)
    for x in group:
        size[x] += 1
    g, at = 0, 0
    while g >= 0:
        free[g] = at
        at += size[g]
        g = above[g]
    out = [-1] * (n + 1)
    out[0] = n
    placed = bytearray(n + 1)
    placed[n] = 1
    for k in range(n + 1):
        j = out[k] - 1
        while j >= 0 and not placed[j]:
            placed[j] = 1
            x = group[j]
            out[free[x]] = j
            free[x] += 1
            j = prev[j]
    return out[1:]
