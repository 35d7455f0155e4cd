"""Mixing of sources to target weights by Pfair scheduling.

Each source's documents are cut into blocks. With weights that sum to one, the
j-th block of a source of weight w may be placed from slot floor((j-1)/w) on and
must be placed before slot ceil(j/w); of the blocks that may be placed, the one
with the earliest deadline takes the next slot. Every block meets its deadline,
so that at any slot each source is less than one block from its target. When a
source runs out, the weights of the others are scaled up and counting begins
anew. Every document is placed exactly once.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator
from itertools import count, islice
from math import gcd, sqrt

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .store import written

BLOCK_DOCS = 64
#: Default weights add up to about this.
WEIGHT_SUM = 10_000
#: Documents of a bucket in which a source's documents are numbered.
BUCKET_DOCS = 256
#: Sources up to this number (under 100 bytes each) are broadcast; more are joined by shuffle.
MOST_BROADCAST = 100_000


def _first_slots(weights: dict[str, int]) -> Iterator[str]:
    """The source of each slot, from the start of a phase on, in which all of these have blocks."""
    total = sum(weights.values())
    placed = dict.fromkeys(weights, 0)
    ready: list[tuple[int, str]] = []
    waiting = [(0, s) for s in sorted(weights)]
    heapq.heapify(waiting)
    for slot in count():
        while waiting and waiting[0][0] <= slot:
            _, s = heapq.heappop(waiting)
            heapq.heappush(ready, (-(-(placed[s] + 1) * total // weights[s]), s))
        _, s = heapq.heappop(ready)
        yield s
        placed[s] += 1
        heapq.heappush(waiting, (placed[s] * total // weights[s], s))


def schedule(blocks: dict[str, int], weights: dict[str, int]) -> Iterator[tuple[int, str, int, int, int, int]]:
    """(slot, source, block, times, slot step, block step): a block's slot, which repeats ``times`` times at those steps.

    A phase lasts until a source runs out. After as many slots as the weights add up to,
    every source has as many blocks as its weight, and the phase starts over: such a period
    is worked out once and repeated as long as all sources last.
    """
    left = {s: n for s, n in blocks.items() if n}
    done, slot = dict.fromkeys(left, 0), 0
    while left:
        divisor = gcd(*(weights[s] for s in left))
        own = {s: weights[s] // divisor for s in left}
        period = sum(own.values())
        times = min((n - 1) // own[s] for s, n in left.items())
        for repeats, last in [(times, False)] * bool(times) + [(1, True)]:
            placed = dict.fromkeys(left, 0)
            for k, s in enumerate(islice(_first_slots(own), period)):
                yield slot + k, s, done[s] + placed[s], repeats, period, own[s]
                placed[s] += 1
                if last and placed[s] == left[s]:
                    break
            for s, n in placed.items():
                done[s] += n * repeats
                left[s] -= n * repeats
            slot += (k + 1) * repeats
        left = {s: n for s, n in left.items() if n}


def interleaved(blocks: dict[str, int], weights: dict[str, int]) -> Iterator[tuple[str, int]]:
    """(source, block from 0) for each slot. ``blocks``: how many each source has; ``weights``: positive whole numbers."""
    every = [(slot + i * gap, s, block + i * step) for slot, s, block, times, gap, step in schedule(blocks, weights) for i in range(times)]
    for _, s, block in sorted(every):
        yield s, block


def default_weights(sizes: dict[str, int]) -> dict[str, int]:
    """Weights that flatten the sources: by the root of their numbers of documents."""
    total = sum(map(sqrt, sizes.values())) or 1.0
    return {s: max(1, round(WEIGHT_SUM * sqrt(n) / total)) for s, n in sizes.items()}


SLOTS = "s string, block long, slot long, times long, gap long, step long"


def _scheduler(weights: dict[str, int] | None, block_docs: int):
    def slots(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        sizes = {s: int(n) for rows in batches for s, n in zip(rows["s"], rows["n"], strict=True)}
        given = default_weights(sizes) if weights is None else {s: int(weights.get(s[1:] if s[0] == "=" else None, 1)) for s in sizes}
        blocks = {s: -(-n // block_docs) for s, n in sizes.items()}
        every = ((s, block, slot, times, gap, step) for slot, s, block, times, gap, step in schedule(blocks, given))
        while part := list(islice(every, 50_000)):
            yield pd.DataFrame(part, columns=[x.split()[0] for x in SLOTS.split(", ")])

    return slots


def mixed(docs: DataFrame, weights: dict[str, int] | None = None, block_docs: int = BLOCK_DOCS, source: str = "source") -> DataFrame:
    """``docs`` with slot, block (of its source, from 0) and position (gapless, from 0): the mixed order.

    Within a source the order is by hash of doc_id. ``weights`` maps sources to
    positive whole numbers; a source it lacks weighs 1; without it, the root of
    the sources' sizes is used. Null sources are one source. Repeated rows and null doc_ids
    are placed one after the other. One task works out the order of the sources' blocks, a
    period of the weights at a time, from the sources' sizes alone; repeating the periods and
    placing documents is dealt over all. Columns named slot, block and position are replaced.
    """
    if weights is not None and any(int(w) <= 0 for w in weights.values()):
        raise ValueError("weights must be positive")
    names = [c for c in docs.columns if c not in ("slot", "block", "position")]
    key = F.coalesce(F.concat(F.lit("="), F.col(source).cast("string")), F.lit("null"))
    sizes = written(docs.groupBy(key.alias("s")).agg(F.count(F.lit(1)).alias("n")), "sources")
    few = F.broadcast(sizes) if sizes.count() <= MOST_BROADCAST else sizes
    n_buckets = F.greatest(F.lit(1), F.floor(F.col("n") / BUCKET_DOCS))
    rows = docs.select(*names, key.alias("s"), F.xxhash64("doc_id", key).alias("_h")).join(few, "s").withColumn("_b", F.pmod("_h", n_buckets))
    sized = written(rows.groupBy("s", "_b").agg(F.count(F.lit(1)).alias("m")), "mixsizes")
    based = _with_base(sized, "s", "_b", "m", "_base")
    index = F.col("_base") + F.row_number().over(Window.partitionBy("s", "_b").orderBy("_h", "doc_id")) - 1
    numbered = rows.join(based.select("s", "_b", "_base"), ["s", "_b"]).withColumn("_i", index).withColumn("block", F.floor(F.col("_i") / block_docs))
    plan = written(sizes.coalesce(1).mapInPandas(_scheduler(weights, block_docs), SLOTS), "schedule")
    at = F.explode(F.sequence(F.lit(0).cast("long"), F.col("times") - 1))
    slots = plan.repartition("s", "block").select("s", "block", "slot", "gap", "step", at.alias("i")).select(
        "s", (F.col("block") + F.col("i") * F.col("step")).alias("block"), (F.col("slot") + F.col("i") * F.col("gap")).alias("slot")
    )
    full = slots.join(few, "s").withColumn("m", F.least(F.lit(block_docs), F.col("n") - F.col("block") * block_docs))
    filled = written(full.select("s", "block", "slot", "m").withColumn("all", F.lit(0)), "slots")
    begins = _with_base(filled, "all", "slot", "m", "_begin").select("s", "block", "slot", "_begin")
    placed = numbered.join(begins, ["s", "block"])
    return placed.select(*names, "slot", "block", (F.col("_begin") + F.pmod("_i", F.lit(block_docs))).alias("position"))


def _with_base(table: DataFrame, key: str, order: str, amount: str, name: str, step: int = 1024) -> DataFrame:
    """``table`` with the sum of ``amount`` over the rows of the same key before it.

    Sums are taken within steps of the order and over the steps' totals, so that no task sorts all rows of a key.
    """
    stepped = table.withColumn("_step", F.floor(F.col(order) / step))
    before = Window.rowsBetween(Window.unboundedPreceding, -1)
    totals = stepped.groupBy(key, "_step").agg(F.sum(amount).alias("_total"))
    bases = totals.select(key, "_step", F.coalesce(F.sum("_total").over(before.partitionBy(key).orderBy("_step")), F.lit(0)).alias("_steps"))
    inner = F.coalesce(F.sum(amount).over(before.partitionBy(key, "_step").orderBy(order)), F.lit(0))
    return stepped.withColumn("_inner", inner).join(bases, [key, "_step"]).withColumn(name, F.col("_steps") + F.col("_inner")).drop("_step", "_inner", "_steps")
