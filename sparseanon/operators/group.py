"""Greedy forming of groups around sensitive baskets, under a ledger of what remains.

A group holds a sensitive basket (the seed) and p-1 others, none of which share
a sensitive item. It is committed only if the baskets then left over could still
be grouped, that is if no sensitive item has more than one in p of them. What is
never grouped forms one residual group.
"""

from __future__ import annotations

from bisect import bisect_left, bisect_right
from collections.abc import Iterator, Sequence

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..store import written
from .order import with_position

ASSIGNMENT = "tid long, group_id long, kind string"


class Ledger:
    """Remaining baskets and remaining occurrences of each sensitive item."""

    def __init__(self, counts: dict[int, int], remaining: int, p: int) -> None:
        self.counts, self.remaining, self.p = dict(counts), remaining, p

    def try_commit(self, sensitive: list[Sequence[int]]) -> bool:
        """Takes a group, given by its members' sensitive items, off the books if the rest stays groupable."""
        taken: dict[int, int] = {}
        for items in sensitive:
            for s in items:
                taken[s] = taken.get(s, 0) + 1
        rest = self.remaining - len(sensitive)
        if any((n - taken.get(s, 0)) * self.p > rest for s, n in self.counts.items()):
            return False
        for s, n in taken.items():
            self.counts[s] -= n
        self.remaining = rest
        return True


def pick(candidates: Iterator[tuple[tuple, int, frozenset]], seed_items: frozenset, k: int) -> list[int]:
    """The first ``k`` candidates, in the order given, that conflict neither with the seed nor with those picked before.

    One sorted pass gives what repeated searches for the next nearest would:
    a candidate that conflicts once conflicts for good."""
    taken, used = [], set(seed_items)
    for _, which, items in candidates:
        if len(taken) == k:
            break
        if used.isdisjoint(items):
            taken.append(which)
            used |= items
    return taken


#: Rows a seed looks at one by one before it is told the next ones that don't conflict.
ONE_BY_ONE = 32


class Far:
    """The rows that remain, found by their sensitive items: what a seed meets behind a long run of conflicting rows."""

    def __init__(self, held: list[frozenset], gone: np.ndarray) -> None:
        n = len(held)
        self.rows: dict[frozenset, list[int]] = {}
        for i, h in enumerate(held):
            self.rows.setdefault(h, []).append(i)
        # per row: itself or, once it is gone, the next (before: the last) of the same items
        self.after, self.before = list(range(n + 1)), list(range(-1, n))
        self.held, self.place = held, [0] * n
        for rows in self.rows.values():
            for k, i in enumerate(rows):
                self.place[i] = k
        self.live = [0] + [i & -i for i in range(1, n + 1)]
        for i in np.flatnonzero(gone).tolist():
            self.take(i)

    def take(self, i: int) -> None:
        rows, k = self.rows[self.held[i]], self.place[i]
        self.after[i] = rows[k + 1] if k + 1 < len(rows) else len(self.held)
        self.before[i + 1] = rows[k - 1] if k else -1
        i += 1
        while i < len(self.live):
            self.live[i] -= 1
            i += i & -i

    def up_to(self, i: int) -> int:
        """How many of the rows to ``i`` remain."""
        i, n = i + 1, 0
        while i > 0:
            n += self.live[i]
            i -= i & -i
        return n

    def next(self, side: int, at: int, used: set) -> int:
        """The nearest row from ``at`` on, on that side, that has none of the items used; out of range if there is none."""
        best = -1 if side == 0 else len(self.held)
        for items, rows in self.rows.items():
            if used.isdisjoint(items):
                k = bisect_right(rows, at) - 1 if side == 0 else bisect_left(rows, at)
                if side == 0 and k >= 0:
                    best = max(best, self._end(self.before, rows[k], 1))
                elif side == 1 and k < len(rows):
                    best = min(best, self._end(self.after, rows[k], 0))
        return best

    @staticmethod
    def _end(to: list[int], i: int, shift: int) -> int:
        end = i
        while to[end + shift] != end:
            end = to[end + shift]
            if end < 0:
                break
        while i != end:
            to[i + shift], i = end, to[i + shift]
        return end


def window_groups(
    tids: Sequence[int], qids: list[np.ndarray], sens: list[tuple], p: int, alpha: int = 1, on_reject: str = "continue", scan: str = "outward", borrow: bool = False
) -> tuple[np.ndarray, np.ndarray]:
    """(group_id, whether seeded) of rows in sequence order; group_id is the seed's tid.

    Each seed looks at up to alpha*p rows before and as many after it that
    conflict neither with it nor with each other, and takes the p-1 nearest.
    """
    n = len(tids)
    group, seeded = np.full(n, -1, np.int64), np.zeros(n, bool)  # a tid may be negative
    back, ahead = np.arange(-1, n - 1), np.arange(1, n + 1)
    items = [set(q.tolist()) for q in qids]
    held = [frozenset(s) for s in sens]
    counts: dict[int, int] = {}
    for s in sens:
        for x in s:
            counts[x] = counts.get(x, 0) + 1
    ledger = Ledger(counts, n, p)
    reach = alpha * p
    far: Far | None = None
    for t in [i for i in range(n) if sens[i]]:
        if seeded[t]:
            continue
        used = set(held[t])
        sides = [int(back[t]), int(ahead[t])]
        room = [reach, reach]
        found: list[int] = []
        turn = 0
        while (room[0] > 0 and sides[0] >= 0) or (room[1] > 0 and sides[1] < n):
            if turn >= ONE_BY_ONE + 4 * reach and not borrow:
                far = far or Far(held, seeded)
                # a side's rows are looked at in turn with the other's: the k-th on the left before the k-th on the right
                ends = [far.next(k, sides[k], used) if room[k] > 0 else (-1, n)[k] for k in (0, 1)]
                steps = [far.up_to(t) - far.up_to(ends[0] - 1) if ends[0] >= 0 else np.inf, far.up_to(ends[1]) - far.up_to(t) + 1 if ends[1] < n else np.inf]
                side = int(steps[1] < steps[0]) if scan == "outward" or ends[0] < 0 else 0
                at = ends[side]
                if not 0 <= at < n:
                    break
                sides[side] = int(back[at] if side == 0 else ahead[at])
                used |= held[at]
                found.append(at)
                room[side] -= 1
                continue
            side = turn % 2 if scan == "outward" else (0 if room[0] > 0 and sides[0] >= 0 else 1)
            turn += 1
            if room[side] <= 0 or not 0 <= sides[side] < n:
                if borrow and room[side] > 0:
                    room[1 - side] += room[side]
                    room[side] = 0
                continue
            at = sides[side]
            sides[side] = int(back[at] if side == 0 else ahead[at])
            if used.isdisjoint(held[at]):
                used |= held[at]
                found.append(at)
                room[side] -= 1
        mine = items[t]
        ranked = sorted(found, key=lambda i: (len(mine) + len(items[i]) - 2 * len(mine & items[i]), tids[i]))[: p - 1]
        members = [t, *ranked]
        if len(members) == p and ledger.try_commit([sens[i] for i in members]):
            for i in members:
                group[i], seeded[i] = tids[t], True
                if far:
                    far.take(i)
                b, a = int(back[i]), int(ahead[i])
                if b >= 0:
                    ahead[b] = a
                if a < n:
                    back[a] = b
        elif on_reject == "stop":
            break
    return group, seeded


def _block_runner(p: int, alpha: int, on_reject: str, scan: str):
    def run(rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values("pos")
        group, seeded = window_groups(rows["tid"].tolist(), list(rows["qid"]), [tuple(x) for x in rows["sens"]], p, alpha, on_reject, scan)
        residual = -1 - int(rows["block"].iloc[0])
        return pd.DataFrame({"tid": rows["tid"], "group_id": np.where(seeded, group, residual), "kind": np.where(seeded, "seeded", "residual")})

    return run


def block_plan(ordered: DataFrame, p: int, block_rows: int) -> list[tuple[int, int]]:
    """(first block, block it is merged into) so that every merged block can be grouped by itself.

    Blocks are runs of ``block_rows`` positions. The driver sees sizes and
    sensitive counts of blocks only. Neighbours are merged from the left until
    no sensitive item has over one in p; an unfit tail joins its left neighbours.
    """
    block = F.floor(F.col("pos") / block_rows).cast("long").alias("block")
    sizes = dict(ordered.groupBy(block).count().collect())
    hist: dict[int, dict[int, int]] = {}
    for r in ordered.select(block, F.explode("sens").alias("s")).groupBy("block", "s").count().collect():
        hist.setdefault(r["block"], {})[r["s"]] = r["count"]
    merged: list[tuple[list[int], int, dict[int, int]]] = []

    def fits(n: int, h: dict[int, int]) -> bool:
        return all(c * p <= n for c in h.values())

    def add(a: dict[int, int], b: dict[int, int]) -> dict[int, int]:
        return {s: a.get(s, 0) + b.get(s, 0) for s in {*a, *b}}

    open_ids: list[int] = []
    n, h = 0, {}
    for b in sorted(sizes):
        open_ids, n, h = [*open_ids, b], n + sizes[b], add(h, hist.get(b, {}))
        if fits(n, h):
            merged.append((open_ids, n, h))
            open_ids, n, h = [], 0, {}
    while open_ids and merged and not fits(n, h):
        ids, m, g = merged.pop()
        open_ids, n, h = ids + open_ids, n + m, add(h, g)
    if open_ids:
        if not fits(n, h):
            raise ValueError(f"no partitioning of degree {p}: a sensitive item is too frequent")
        merged.append((open_ids, n, h))
    return [(b, ids[0]) for ids, _, _ in merged for b in ids]


def group_window(
    ordered: DataFrame, p: int, alpha: int = 1, mode: str = "blocks", block_rows: int = 50_000, on_reject: str = "continue", scan: str = "outward", pool_residual: bool = False
) -> DataFrame:
    """Assignment (tid, group_id, kind) by the window pass over ``ordered`` (tid, qid, sens, pos).

    ``mode="single"`` runs one pass over the whole sequence in one task, as the
    method is defined. ``"blocks"`` runs the pass in blocks of positions in
    parallel: each block can be grouped by itself, so the degree of the whole is
    still p; only groups across block borders differ. Residual groups have the
    ids -1 minus the block, or all -1 with ``pool_residual``.
    """
    if mode == "single":
        block_plan(ordered, p, 1 << 40)  # refuses what can't be grouped
        rows = ordered.withColumn("block", F.lit(0).cast("long"))
    else:
        plan = ordered.sparkSession.createDataFrame(block_plan(ordered, p, block_rows) or [(0, 0)], "own long, block long")
        rows = ordered.withColumn("own", F.floor(F.col("pos") / block_rows)).join(F.broadcast(plan), "own")
    rows = rows.select("block", "pos", "tid", "qid", "sens")
    out = rows.groupBy("block").applyInPandas(_block_runner(p, alpha, on_reject, scan), ASSIGNMENT)
    if pool_residual:
        out = out.withColumn("group_id", F.when(F.col("kind") == "residual", F.lit(-1)).otherwise(F.col("group_id")))
    return out


def chunked(ordered: DataFrame, p: int) -> DataFrame:
    """Successive rows of an order in groups of p, blind to sensitive items; the last group may be larger."""
    n = ordered.count()
    groups = max(1, n // p)
    return ordered.select("tid", F.least(F.floor(F.col("pos") / p), F.lit(groups - 1)).cast("long").alias("group_id"), F.lit("seeded").alias("kind"))


def single_group(baskets: DataFrame) -> DataFrame:
    return baskets.select("tid", F.lit(-1).cast("long").alias("group_id"), F.lit("residual").alias("kind"))


def deal_permute(baskets: DataFrame, p: int, seed: int = 0) -> DataFrame:
    """Groups of about p baskets with distinct sensitive items, blind to ordinary items.

    Baskets are ordered by the support of their rarest sensitive item (most
    frequent first, non-sensitive last), the item and a seeded hash, and dealt
    round-robin to floor(n/p) groups, so that a basket's item comes to a group once if it
    has at most that many baskets. Groups that baskets with several items spoil are pooled into one;
    if that too is spoilt, all baskets are one group.
    """
    n = baskets.count()
    groups = max(1, n // p)
    support = baskets.select(F.explode("sens").alias("s")).groupBy("s").agg(F.count(F.lit(1)).alias("f"))
    first = F.element_at("sens", 1)
    keyed = baskets.withColumn("s", F.when(F.size("sens") > 0, first)).join(F.broadcast(support), "s", "left")
    hashed = keyed.select(
        "tid", "sens", (-F.coalesce("f", F.lit(0))).alias("k1"), F.coalesce("s", F.lit(1 << 30)).alias("k2"), F.md5(F.concat(F.lit(f"{seed}:"), F.col("tid").cast("string"))).alias("k3")
    )
    dealt = with_position(hashed, ["k1", "k2", "k3"]).select("tid", "sens", F.pmod("pos", F.lit(groups)).alias("group_id"))
    dealt = written(dealt, "dealt")
    size = dealt.groupBy("group_id").agg(F.count(F.lit(1)).alias("size"))
    most = dealt.select("group_id", F.explode("sens").alias("s")).groupBy("group_id", "s").count().groupBy("group_id").agg(F.max("count").alias("f"))
    bad = most.join(size, "group_id").where(F.col("f") * p > F.col("size")).select("group_id").withColumn("bad", F.lit(True))
    out = dealt.join(bad, "group_id", "left").withColumn("g", F.when(F.col("bad"), F.lit(-1)).otherwise(F.col("group_id")))
    pooled = out.where("bad").select(F.explode("sens").alias("s")).groupBy("s").count().agg(F.max("count")).first()[0] or 0
    if pooled * p > out.where("bad").count():
        return single_group(baskets)
    return out.select("tid", F.col("g").alias("group_id"), F.when(F.col("bad"), F.lit("residual")).otherwise(F.lit("seeded")).alias("kind"))
