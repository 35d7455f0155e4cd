"""Serial versions on Python lists, one step at a time, that the engine's results are held against."""

from __future__ import annotations

Row = tuple[int, frozenset, frozenset]  # tid, ordinary items, sensitive items


def degree_ok(rows: list[Row], p: int) -> bool:
    counts: dict[int, int] = {}
    for _, _, sens in rows:
        for s in sens:
            counts[s] = counts.get(s, 0) + 1
    return all(c * p <= len(rows) for c in counts.values())


def distance(a: Row, b: Row) -> int:
    return len(a[1] ^ b[1])


def nearest_groups(rows: list[Row], p: int) -> dict[int, int]:
    """tid -> group, by searching the next nearest anew for every member."""
    left = sorted(rows)
    group: dict[int, int] = {}
    for seed in [r for r in left if r[2]]:
        if seed[0] in group:
            continue
        members = [seed]
        while len(members) < p:
            fits = [r for r in left if r not in members and all(not r[2] & m[2] for m in members)]
            if not fits:
                break
            members.append(min(fits, key=lambda r: (distance(r, seed), r[0])))
        rest = [r for r in left if r not in members]
        if len(members) == p and degree_ok(rest, p):
            left = rest
            group.update({m[0]: seed[0] for m in members})
    return {r[0]: group.get(r[0], -1) for r in rows}


def window_groups(rows: list[Row], p: int, alpha: int) -> dict[int, int]:
    """The same with candidates from around the seed in the given sequence."""
    left = list(rows)
    group: dict[int, int] = {}
    for seed in [r for r in rows if r[2]]:
        if seed[0] in group:
            continue
        at = left.index(seed)
        before, after = left[:at][::-1], left[at + 1 :]
        used, found, n = set(seed[2]), [], [0, 0]
        lists = [before, after]
        turn = 0
        while any(lists[i] and n[i] < alpha * p for i in (0, 1)):
            i = turn % 2
            turn += 1
            if not lists[i] or n[i] >= alpha * p:
                continue
            r = lists[i].pop(0)
            if not used & r[2]:
                used |= r[2]
                found.append(r)
                n[i] += 1
        members = [seed, *sorted(found, key=lambda r: (distance(r, seed), r[0]))[: p - 1]]
        rest = [r for r in left if r not in members]
        if len(members) == p and degree_ok(rest, p):
            left = rest
            group.update({m[0]: seed[0] for m in members})
    return {r[0]: group.get(r[0], -1) for r in rows}
