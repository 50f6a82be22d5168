"""Linear suffix sorting by grouping (no recursion, no renaming).

First part: suffixes are grouped by their first symbol, and groups are handled from the largest down. For each suffix
of the group in hand, the nearest smaller suffix to its left (its previous smaller one) has a prefix that ends exactly
there, so that prefix grows by the group's own; suffixes whose prefix grows leave their group for a new one just above
it, those that grow by more copies higher. When all groups are handled, each holds the suffixes that share their longest
Lyndon prefix, and groups are in order.

Second part: order within groups. Suffixes are emitted from the smallest on, starting from the empty one. When suffix i is
emitted, every suffix whose Lyndon prefix ends at i (found by walking previous-smaller pointers from i - 1) takes the next
free place of its own group.
"""

from __future__ import annotations


def suffix_array(text: bytes | list[int]) -> list[int]:
    """Starts of the suffixes of ``text`` in order; every suffix is smaller than its own extensions."""
    n = len(text)
    if not n:
        return []
    members: list[list[int]] = []
    group = [0] * n
    ids: dict[int, int] = {}
    for i, c in enumerate(text):
        g = ids.get(c)
        if g is None:
            g = ids[c] = len(members)
            members.append([])
        members[g].append(i)
        group[i] = g
    below, above = [-1] * len(members), [-1] * len(members)  # neighbours of each group in the order
    ranked = sorted(ids)
    for lower, upper in zip(ranked, ranked[1:]):
        below[ids[upper]], above[ids[lower]] = ids[lower], ids[upper]
    previous = [-2] * n  # -2: not handled yet; -1: no smaller suffix to the left
    final: list[list[int]] = []
    g = ids[ranked[-1]]
    while g >= 0:
        own = [i for i in members[g] if group[i] == g]  # those that have left are still listed
        if own:
            final.append(own)
            grown: dict[tuple[int, int], list[int]] = {}
            last, times = -1, 0
            for i in own:
                j = i - 1
                while j >= 0 and previous[j] != -2:
                    j = previous[j]
                previous[i] = j
                if j == last:
                    times += 1
                else:
                    if last >= 0:
                        grown.setdefault((group[last], times), []).append(last)
                    last, times = j, 1
            if last >= 0:
                grown.setdefault((group[last], times), []).append(last)
            for old, t in sorted(grown, key=lambda x: -x[1]):  # each goes right above the old one, so those of fewer copies end up lower
                fresh, upper = len(members), above[old]
                members.append(grown[old, t])
                for j in grown[old, t]:
                    group[j] = fresh
                below.append(old)
                above.append(upper)
                above[old] = fresh
                if upper >= 0:
                    below[upper] = fresh
        g = below[g]
    order, free, place = [0] * n, [], [0] * n
    taken = 0
    for rank, own in enumerate(reversed(final)):
        free.append(taken)
        taken += len(own)
        for i in own:
            place[i] = rank
    i, stop = n, -1
    for k in range(-1, n):
        if k >= 0:
            i = order[k]
            stop = previous[i]
        j = i - 1
        while j != stop:
            order[free[place[j]]] = j
            free[place[j]] += 1
            j = previous[j]
    return order
