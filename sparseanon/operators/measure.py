"""Privacy, error, re-identification, bandwidth and clustering measures."""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce
from hashlib import md5
from itertools import combinations
from math import comb

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..store import written


def group_degree(pub_sens: DataFrame) -> DataFrame:
    """(group_id, degree): group size over the frequency of its most frequent sensitive item; null without any."""
    return pub_sens.groupBy("group_id").agg(F.min(F.when(F.col("freq") > 0, F.col("group_size") / F.col("freq"))).alias("degree"))


def partition_degree(pub_sens: DataFrame) -> DataFrame:
    return group_degree(pub_sens).agg(F.round(F.min("degree"), 6).alias("degree"))


def breaches(pub_sens: DataFrame, p: int) -> DataFrame:
    """Groups and items whose association probability is over 1/p."""
    return pub_sens.where(F.col("freq") * p > F.col("group_size"))


def group_stats(assignment: DataFrame) -> DataFrame:
    sizes = assignment.groupBy("kind", "group_id").agg(F.count(F.lit(1)).alias("size"))
    return sizes.groupBy("kind").agg(F.count(F.lit(1)).alias("n_groups"), F.sum("size").alias("n_rows"), F.max("size").alias("max_size"))


def cell_of(qid: Column, items: list[int]) -> Column:
    """Which of the items a basket holds, as bits, the first item the lowest."""
    bits = [F.when(F.array_contains(qid, i), F.lit(1 << k)).otherwise(F.lit(0)) for k, i in enumerate(items)]
    return reduce(lambda a, b: a + b, bits, F.lit(0))


def pdfs(baskets: DataFrame, assignment: DataFrame, queries: list[tuple[int, int | None, list[int]]]) -> DataFrame:
    """(query_id, item_id, cell, act, est) for each query (id, sensitive item or None for all, ordinary items).

    act: share of the item's baskets in the cell. est: the same, with a group's
    count in the cell taken as frequency times matching rows over group size.
    Only cells that occur are made.
    """
    return pdfs_by(baskets, [assignment], queries).drop("of")


def pdfs_by(baskets: DataFrame, assignments: list[DataFrame], queries: list[tuple[int, int | None, list[int]]]) -> DataFrame:
    """``pdfs`` under each of the assignments, ``of`` being its place in the list: one pass over the baskets serves all.

    A basket carries its groups' frequencies over sizes, which its cells sum up. It is set against the queries that
    ask for one of its items, inside its task; cell 0 is what the other cells leave of all, so that no basket is multiplied by the queries.
    """
    spark = baskets.sparkSession
    placed = reduce(DataFrame.unionByName, [a.select("tid", "group_id", F.lit(i).alias("of")) for i, a in enumerate(assignments)])
    group = ["of", "group_id"]
    held = placed.join(baskets.select("tid", F.explode("sens").alias("item")), "tid").groupBy(*group, "item").agg(F.count(F.lit(1)).alias("freq"))
    sizes = placed.join(baskets.select("tid"), "tid").groupBy(*group).agg(F.count(F.lit(1)).alias("size"))
    freq = written(held.join(sizes, group), "freq")
    shares = freq.groupBy(*group).agg(F.collect_list(F.struct("of", "item", (F.col("freq") / F.col("size")).alias("share"))).alias("shares"))
    told = placed.join(shares, group).groupBy("tid").agg(F.flatten(F.collect_list("shares")).alias("told"))
    told = baskets.join(told, "tid").select("qid", F.transform("told", lambda x: x.withField("own", F.array_contains("sens", x["item"]).cast("int"))).alias("told"))
    part = ["of", "query_id", "item_id"]
    sums = [F.sum(c).alias(c) for c in ("a", "n", "e")]
    cells = "of int, query_id int, item_id int, cell int, a long, n long, e double"
    cells = written(told.mapInArrow(_cell_sums(queries), cells).groupBy(*part, "cell").agg(*sums), "cells")
    asked = spark.createDataFrame([(q, s) for q, s, _ in queries], "query_id int, want int")
    every = freq.groupBy("of", F.col("item").alias("item_id")).agg(F.sum("freq").alias("all"), F.sum("size").alias("rows"))
    every = every.join(F.broadcast(asked), F.col("want").isNull() | (F.col("want") == F.col("item_id"))).select(*part, "all", "rows")
    left = [(F.col(x) - F.coalesce(c, F.lit(0))).alias(c) for x, c in (("all", "a"), ("rows", "n"), ("all", "e"))]
    zero = every.join(cells.groupBy(*part).agg(*sums), part, "left").select(*part, F.lit(0).alias("cell"), *left).where("n > 0")
    both = cells.unionByName(zero).join(every.select(*part, "all"), part)
    return both.select(*part, "cell", (F.col("a") / F.col("all")).alias("act"), (F.col("e") / F.col("all")).alias("est"))


def _cell_sums(queries: list[tuple[int, int | None, list[int]]]):
    """Of rows (qid, told): their number, and what they hold and are told to hold, by query, sensitive item and cell other than 0."""
    ids = np.array([q for q, _, _ in queries], np.int64)
    want = np.array([-1 if s is None else s for _, s, _ in queries], np.int64)
    bits = sorted((i, at, 1 << k) for at, (_, _, items) in enumerate(queries) for k, i in enumerate(items))
    item, asks, bit = np.array(bits, np.int64).reshape(-1, 3).T
    items, first = np.unique(item, return_index=True)
    first = np.append(first, len(item))
    wide = 1 << max((len(x) for _, _, x in queries), default=0)

    def each(start: np.ndarray, n: np.ndarray) -> np.ndarray:
        """All places from each start on, ``n`` of them."""
        return np.arange(n.sum()) + np.repeat(start - np.cumsum(n) + n, n)

    def lengths(lists: pa.ListArray) -> np.ndarray:
        return lists.value_lengths().to_numpy(zero_copy_only=False).astype(np.int64)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            qid, told = batch.column("qid"), batch.column("told")
            flat = qid.flatten().to_numpy(zero_copy_only=False)
            at = np.searchsorted(items, flat)
            known = np.flatnonzero(np.append(items, -1)[at] == flat)
            at, row = at[known], np.repeat(np.arange(len(batch)), lengths(qid))[known]
            n = first[at + 1] - first[at]
            ask = each(first[at], n)
            met, place = np.unique(np.repeat(row, n) * len(ids) + asks[ask], return_inverse=True)
            cell = np.bincount(place, bit[ask], len(met)).astype(np.int64)
            row, query = met // len(ids), met % len(ids)
            of, sensitive, share, own = (x.to_numpy(zero_copy_only=False) for x in told.flatten().flatten())
            n = lengths(told)
            entry = each((np.cumsum(n) - n)[row], n[row])
            query, cell = np.repeat(query, n[row]), np.repeat(cell, n[row])
            fits = (want[query] == -1) | (want[query] == sensitive[entry])
            entry, query, cell = entry[fits], query[fits], cell[fits]
            most = int(sensitive.max(initial=0)) + 1
            key = ((of[entry].astype(np.int64) * len(ids) + query) * most + sensitive[entry]) * wide + cell
            found, place = np.unique(key, return_inverse=True)
            sums = [np.bincount(place, x, len(found)) for x in (own[entry], np.ones(len(entry)), share[entry])]
            part = [found // wide // most // len(ids), ids[found // wide // most % len(ids)], found // wide % most, found % wide]
            columns = [pa.array(x.astype(np.int32)) for x in part] + [pa.array(x.astype(np.int64)) for x in sums[:2]] + [pa.array(sums[2])]
            yield pa.RecordBatch.from_arrays(columns, names=["of", "query_id", "item_id", "cell", "a", "n", "e"])

    return run


def kl(pdf: DataFrame) -> DataFrame:
    """(query_id, item_id, kl), by assignment if there are several: divergence of the estimated from the actual distribution, natural logarithm."""
    term = F.when(F.col("act") > 0, F.col("act") * F.log(F.col("act") / F.col("est"))).otherwise(0.0)
    return pdf.groupBy(*[c for c in pdf.columns if c == "of"], "query_id", "item_id").agg(F.sum(term).alias("kl"))


def reconstruction_error(baskets: DataFrame, assignment: DataFrame, items: list[int]) -> DataFrame:
    """(re): the divergence summed over all sensitive items."""
    return kl(pdfs(baskets, assignment, [(0, None, items)])).agg(F.round(F.sum("kl"), 6).alias("re"))


def group_counts(baskets: DataFrame, assignment: DataFrame, s: int, present: list[int], absent: list[int] = ()) -> DataFrame:
    """(group_id, a, b, size): sensitive occurrences, matching rows, rows; only groups with the item."""
    match = reduce(lambda x, y: x & y, [F.array_contains("qid", i) for i in present] + [~F.array_contains("qid", i) for i in absent], F.lit(True))
    joined = baskets.join(assignment.select("tid", "group_id"), "tid")
    counted = joined.groupBy("group_id").agg(
        F.sum(F.array_contains("sens", s).cast("long")).alias("a"), F.sum(match.cast("long")).alias("b"), F.count(F.lit(1)).alias("size"), F.sum((match & F.array_contains("sens", s)).cast("long")).alias("both")
    )
    return counted.where("a > 0")


def count_query(baskets: DataFrame, assignment: DataFrame, s: int, present: list[int], absent: list[int] = ()) -> DataFrame:
    """(actual, estimate, abs_error): baskets with the sensitive item and matching ordinary items."""
    g = group_counts(baskets, assignment, s, present, absent)
    out = g.agg(F.coalesce(F.sum("both"), F.lit(0)).alias("actual"), F.round(F.coalesce(F.sum(F.col("a") * F.col("b") / F.col("size")), F.lit(0.0)), 6).alias("estimate"))
    return out.withColumn("abs_error", F.round(F.abs(F.col("actual") - F.col("estimate")), 6))


def group_purity(baskets: DataFrame, assignment: DataFrame, s: int, present: list[int]) -> DataFrame:
    """(mean_gap): mean over groups with the item of rows that don't match, where any match."""
    g = group_counts(baskets, assignment, s, present).where("b > 0")
    return g.agg(F.round(F.avg(F.col("size") - F.col("b")), 6).alias("mean_gap"), F.count(F.lit(1)).alias("n_groups"))


def rule_confidence(baskets: DataFrame, assignment: DataFrame, s: int, present: list[int]) -> DataFrame:
    """Confidence of items => s and s => items, actual and estimated."""
    q = baskets.agg(F.sum(reduce(lambda x, y: x & y, [F.array_contains("qid", i) for i in present]).cast("long")).alias("n_q"), F.sum(F.array_contains("sens", s).cast("long")).alias("n_s"))
    both = count_query(baskets, assignment, s, present)
    return both.join(F.broadcast(q)).select(
        *[F.round(F.col(x) / F.col(y), 6).alias(f"{x}_{z}") for x in ("actual", "estimate") for y, z in (("n_q", "forward"), ("n_s", "backward"))]
    )


def qid_count(qids: DataFrame, present: list[int], absent: list[int] = ()) -> DataFrame:
    """(n): rows with the items; exact on published rows."""
    match = reduce(lambda x, y: x & y, [F.array_contains("qid", i) for i in present] + [~F.array_contains("qid", i) for i in absent], F.lit(True))
    return qids.where(match).agg(F.count(F.lit(1)).alias("n"))


#: Contents with up to this many subsets of a size list them; the longer ones are searched draw by draw.
MOST_SUBSETS = 3000
#: Bits of the filter of draws: so many for each, up to 2 to this power.
FILTER_BITS, MOST_BITS = 16, 28
#: Bits of a page of the filter, as ``bitmap_or_agg`` has them.
PAGE = 1 << 15
#: Numbers that a task gathers before it sorts them.
GATHERED = 1 << 22


def reidentified(cells: DataFrame, ks: tuple[int, ...] = (1, 2, 3, 4), seed: int = 1, short: str = "exclude") -> DataFrame:
    """(k, n_tested, n_unique, pct): baskets that alone hold k of their items, drawn by seeded hash.

    Baskets with under k items are left out, or tested with all they have
    (``short="use_all"``). A basket's draw for k holds that for k-1. ``cells`` is read twice and may repeat pairs.

    Baskets of equal contents are never alone: only contents of one basket draw. All distinct contents list
    their subsets of the draws' sizes in arrays; those that a filter of all draws lets through are counted.
    Contents with too many subsets are met by the draws through the draws' rarest items.
    """
    spark, widest = cells.sparkSession, max(ks)
    numbers = written(cells.select("item").distinct().withColumn("i", F.row_number().over(Window.orderBy("item"))), "numbers")
    items = numbers.orderBy("i").select(F.col("item").cast("binary").alias("item")).toArrow()["item"].combine_chunks()
    code = _Packed(len(items), widest)
    dealt = cells.select("tid", "item").join(numbers, "item").select("tid", "i").repartition("tid").sortWithinPartitions("tid")
    alike = dealt.mapInArrow(_contents, "held binary, tid long").groupBy("held").agg(F.count(F.lit(1)).alias("times"), F.max("tid").alias("tid"))
    drawn = "held binary, times long" + "".join(f", d{j} long" for j in range(code.words))
    contents = written(alike.mapInArrow(_drawn(code, widest, seed, spark.sparkContext.broadcast(items)), drawn), "contents")
    lengths = contents.groupBy((F.octet_length("held") / 4).cast("int").alias("n")).agg(F.sum("times"), F.count_if(F.col("times") == 1)).collect()
    sizes = range(1, widest + 1) if short == "use_all" else sorted(set(ks))
    longest = max((n for n, _, _ in lengths), default=0)
    most = {s: max((n for n in range(longest + 1) if comb(n, s) <= MOST_SUBSETS), default=0) for s in sizes}
    found = spark.createDataFrame([(0, 0, 0)], "size int, n long, whole long")
    asking = sum(alone for n, _, alone in lengths for s in sizes if s <= n)
    if asking:
        bits = min(max((FILTER_BITS * asking).bit_length(), PAGE.bit_length() - 1), MOST_BITS)
        pages = contents.where("times = 1").mapInArrow(_draw_pages(code, sizes, bits), "page int, bits binary").groupBy("page").agg(F.bitmap_or_agg("bits").alias("bits"))
        passes = np.zeros((1 << bits) // 8, np.uint8)
        for page, held in pages.toLocalIterator():
            passes.reshape(-1, PAGE // 8)[page] = np.frombuffer(held, np.uint8)
        words = [f"w{j}" for j in range(code.words)]
        counted = "size int, " + "".join(f"{w} long, " for w in words) + "c long, mark int"
        counts = contents.mapInArrow(_listed(code, most, bits, spark.sparkContext.broadcast(passes)), counted)
        for s in sizes:
            if longest > max(most[s], s - 1):
                counts = counts.unionByName(_by_long(contents, code, s, most[s]).mapInArrow(_packed_draws(code, s), counted))
        totals = counts.groupBy("size", *words).agg(F.sum("c").alias("c"), F.max("mark").alias("mark")).where("c = 1 and mark > 0")
        found = found.unionByName(totals.groupBy("size").agg(F.count(F.lit(1)).alias("n"), F.count_if(F.col("mark") == 2).alias("whole")))
    tested = [(at, k, sum(n for size, n, _ in lengths if size >= k or short == "use_all")) for at, k in enumerate(ks)]
    asked = spark.createDataFrame(tested, "at int, k int, n_tested long")
    # with use_all, draws are also shorter: those that are whole contents
    n = F.when(F.col("size") == F.col("k"), F.col("n")).when(F.lit(short == "use_all") & (F.col("size") < F.col("k")), F.col("whole"))
    out = F.broadcast(asked).crossJoin(found).groupBy("at", "k", "n_tested").agg(F.coalesce(F.sum(n), F.lit(0)).alias("n_unique"))
    return out.select("k", "n_tested", "n_unique", F.round(100 * F.col("n_unique") / F.nullif("n_tested", F.lit(0)), 6).alias("pct"))


class _Packed:
    """Lists of up to ``widest`` numbers from 1 to ``top`` as few 64-bit words; places that are not filled are 0."""

    def __init__(self, top: int, widest: int):
        self.bits = max(1, top.bit_length())
        self.per = min(63 // self.bits, widest)
        self.words = -(-widest // self.per)

    def pack(self, columns: np.ndarray, places: np.ndarray | None = None) -> list[np.ndarray]:
        """One array a word of the lists that are the matrix's columns; with ``places``, of the parts of each that a row of places tells."""
        out = []
        for j in range(self.words):
            word = None
            for at in range(j * self.per, min((j + 1) * self.per, len(columns) if places is None else places.shape[1])):
                one = (columns[at] if places is None else columns[places[:, at]]).astype(np.int64) << (at % self.per * self.bits)
                word = one if word is None else np.bitwise_or(word, one, out=word)
            out.append(np.zeros_like(out[0]) if word is None else word)
        return out

    def unpack(self, batch: pa.RecordBatch, k: int) -> np.ndarray:
        """The first ``k`` numbers of each row's words d0, d1, ... as a matrix."""
        words = [batch.column(f"d{j}").to_numpy() for j in range(self.words)]
        return np.stack([words[at // self.per] >> (at % self.per * self.bits) & ((1 << self.bits) - 1) for at in range(k)], -1)

    def slot(self, words: list[np.ndarray], bits: int) -> np.ndarray:
        """Places in a filter of 2^bits: the upper bits of products with odd numbers, modulo 2^64."""
        out = words[0].view(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
        for word in words[1:]:
            out ^= out >> np.uint64(32)
            out += word.view(np.uint64)
            out *= np.uint64(0xD1B54A32D192ED03)
        return (out >> np.uint64(64 - bits)).view(np.int64)


def _matrices(batch: pa.RecordBatch) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(rows, held) of each length: which rows hold so many numbers, and these as a matrix."""
    held = batch.column("held")
    n = pa.compute.binary_length(held).to_numpy(zero_copy_only=False).astype(np.int64) // 4
    flat = np.frombuffer(b"".join(held.to_pylist()), np.int32)
    start = np.cumsum(n) - n
    for size in np.unique(n):
        rows = np.flatnonzero(n == size)
        yield rows, flat[start[rows][:, None] + np.arange(size)]


def _contents(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of cells (tid, i) in the order of tids: each basket's distinct numbers, ascending, as the bytes of 32-bit integers."""

    def baskets(cells: list[tuple[np.ndarray, np.ndarray]]) -> pa.RecordBatch:
        tid, i = (np.concatenate(x) for x in zip(*cells, strict=True))
        start = np.flatnonzero(np.append(True, tid[1:] != tid[:-1]))
        row = np.repeat(np.arange(len(start)), np.diff(np.append(start, len(tid))))
        cell = np.unique(row << 32 | i)
        flat, row = (cell & 0xFFFFFFFF).astype(np.int32), cell >> 32
        offsets = np.searchsorted(row, np.arange(len(start) + 1)).astype(np.int64) * 4
        held = pa.LargeBinaryArray.from_buffers(pa.large_binary(), len(start), [None, pa.py_buffer(offsets), pa.py_buffer(flat)])
        return pa.RecordBatch.from_arrays([held.cast(pa.binary()), pa.array(tid[start])], names=["held", "tid"])

    left = []  # of one basket, which the next batch may carry on
    for batch in batches:
        if not len(batch):
            continue
        tid, i = batch.column("tid").to_numpy(), batch.column("i").to_numpy().astype(np.int64)
        cut = int(np.searchsorted(tid, tid[-1]))
        if cut or (left and left[0][0][0] != tid[0]):
            yield baskets([*left, (tid[:cut], i[:cut])])
            left = []
        left.append((tid[cut:], i[cut:]))
    if left:
        yield baskets(left)


def _drawn(code: _Packed, widest: int, seed: int, items):
    """Contents (held, times, tid) with the first numbers of those of one basket by the hash of seed, tid and item, packed in that order."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            times, tid = batch.column("times").to_numpy(), batch.column("tid").to_numpy()
            words = [np.zeros(len(batch), np.int64) for _ in range(code.words)]
            for rows, held in _matrices(batch):
                alone = times[rows] == 1
                rows, held = rows[alone], held[alone]
                if not len(rows):
                    continue
                names = iter(items.value.take(pa.array(held.reshape(-1) - 1)).to_pylist())
                heads = [f"{seed}:{t}:".encode() for t in tid[rows].tolist()]
                keys = b"".join([md5(head + next(names)).digest() for head in heads for _ in range(held.shape[1])])
                high, low = np.moveaxis(np.frombuffer(keys, ">u8").astype(np.uint64).reshape(*held.shape, 2), -1, 0)
                order = np.lexsort((held, low, high), axis=-1)[:, :widest]
                for word, own in zip(words, code.pack(np.take_along_axis(held, order, -1).T), strict=True):
                    word[rows] = own
            yield pa.RecordBatch.from_arrays([batch.column("held"), batch.column("times"), *map(pa.array, words)], names=["held", "times", *[f"d{j}" for j in range(code.words)]])

    return run


def _draw_pages(code: _Packed, sizes: range | list[int], bits: int):
    """The filter that has the bits of the contents' draws of all sizes, by pages."""

    def pages(slots: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
        slot = np.unique(np.concatenate(slots))
        byte, first = np.unique(slot >> 3, return_index=True)
        value = np.bitwise_or.reduceat(np.left_shift(1, slot & 7), first).astype(np.uint8)
        page, first = np.unique(byte // (PAGE // 8), return_index=True)
        for at in range(0, len(page), 256):
            ends = np.append(first, len(byte))[[at, min(at + 256, len(page))]]
            own = slice(*ends)
            full = np.zeros((len(page[at : at + 256]), PAGE // 8), np.uint8)
            full[np.searchsorted(page[at : at + 256], byte[own] // (PAGE // 8)), byte[own] % (PAGE // 8)] = value[own]
            yield pa.RecordBatch.from_arrays([pa.array(page[at : at + 256].astype(np.int32)), pa.array([x.tobytes() for x in full], pa.binary())], names=["page", "bits"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        slots, gathered = [], 0
        for batch in batches:
            n = pa.compute.binary_length(batch.column("held")).to_numpy(zero_copy_only=False) // 4
            drawn = code.unpack(batch, max(sizes))
            slots += [code.slot(code.pack(np.sort(drawn[n >= s, :s]).T), bits) for s in sizes]
            gathered += len(sizes) * len(batch)
            if gathered > GATHERED:
                yield from pages(slots)
                slots, gathered = [], 0
        if gathered:
            yield from pages(slots)

    return run


def _counted(size: int, words: list[np.ndarray], c: np.ndarray, mark: np.ndarray) -> pa.RecordBatch:
    columns = [np.full(len(c), size, np.int32), *words, c.astype(np.int64), mark.astype(np.int32)]
    return pa.RecordBatch.from_arrays([pa.array(x) for x in columns], names=["size", *[f"w{j}" for j in range(len(words))], "c", "mark"])


def _listed(code: _Packed, most: dict[int, int], bits: int, passes):
    """(size, words, c, mark) of the contents' subsets that the filter lets through: c baskets, 2 standing for more;
    mark 1 if the only basket of the contents draws it, 2 if that has nothing else. A task's equal subsets are one row where they fit a word."""

    def together(size: int, gathered: list[np.ndarray]) -> pa.RecordBatch:
        """Of words with two bits for the mark, 3 being that of several baskets."""
        told = np.sort(np.concatenate(gathered))
        first = np.flatnonzero(np.append(True, told[1:] >> 2 != told[:-1] >> 2))
        several = (np.diff(np.append(first, len(told))) > 1) | (told[first] & 3 == 3)
        word = told[first] >> 2
        rest = [np.zeros_like(word) for _ in range(code.words - 1)]
        return _counted(size, [word, *rest], np.where(several, 2, 1), np.where(several, 0, told[first] & 3))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        filled = passes.value
        gathered = {s: [] for s in most if s <= code.per and s * code.bits + 2 <= 63}
        waiting = dict.fromkeys(gathered, 0)
        for batch in batches:
            times, drawn = batch.column("times").to_numpy(), code.unpack(batch, max(most))
            for rows, held in _matrices(batch):
                n = held.shape[1]
                columns = np.ascontiguousarray(held.T, np.int64)
                for s in [s for s in most if s <= n <= most[s]]:
                    places = np.array(list(combinations(range(n), s)))
                    own = code.pack(np.sort(drawn[rows, :s]).T)
                    step = max(1, (1 << 20) // len(places))
                    for at in range(0, len(rows), step):
                        words = code.pack(columns[:, at : at + step], places)
                        slot = code.slot(words, bits)
                        hit = (filled[slot >> 3] >> (slot & 7).astype(np.uint8) & 1).astype(bool)
                        row = at + np.broadcast_to(np.arange(hit.shape[1]), hit.shape)[hit]
                        words = [w[hit] for w in words]
                        alone = times[rows[row]] == 1
                        mark = alone.copy()
                        for word, mine in zip(words, own, strict=True):
                            mark &= word == mine[row]
                        mark = mark.astype(np.int64) * (2 if n == s else 1)
                        if s in gathered:
                            gathered[s].append(words[0] << 2 | np.where(alone, mark, 3))
                            waiting[s] += len(row)
                            if waiting[s] > GATHERED:
                                yield together(s, gathered[s])
                                gathered[s], waiting[s] = [], 0
                        else:
                            yield _counted(s, words, np.where(alone, 1, 2), mark)
        yield from (together(s, x) for s, x in gathered.items() if x)

    return run


def _by_long(contents: DataFrame, code: _Packed, size: int, most: int) -> DataFrame:
    """(draw, c, mark): the draws of that size that contents of over ``most`` items hold, and those that such contents draw."""

    def lists(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            times, drawn = batch.column("times"), np.sort(code.unpack(batch, size)).astype(np.int32)
            for rows, held in _matrices(batch):
                if held.shape[1] >= size:
                    columns = [pa.array(list(held), pa.list_(pa.int32())), times.take(pa.array(rows)), pa.array(list(drawn[rows]), pa.list_(pa.int32()))]
                    yield pa.RecordBatch.from_arrays(columns, names=["held", "times", "draw"])

    told = written(contents.mapInArrow(lists, "held array<int>, times long, draw array<int>"), "told")
    long = told.where(F.size("held") > most)
    held = _held_by_long(long, told.where("times = 1").select("draw").distinct())
    own = long.where("times = 1").select("draw", F.lit(0).cast("long").alias("c"), F.when(F.size("held") == size, 2).otherwise(1).alias("mark"))
    return held.select("draw", F.col("times").alias("c"), F.lit(0).alias("mark")).unionByName(own)


def _packed_draws(code: _Packed, size: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            draw = batch.column("draw").flatten().to_numpy(zero_copy_only=False).reshape(-1, size)
            yield _counted(size, code.pack(draw.T), *[batch.column(c).to_numpy(zero_copy_only=False) for c in ("c", "mark")])

    return run


def _held_by_long(contents: DataFrame, asked: DataFrame) -> DataFrame:
    """(draw, times) of the contents that hold each draw, looked up under the draw's rarest item."""
    listed = contents.select(F.explode("held").alias("item"), "held", "times")
    support = listed.groupBy("item").agg(F.count(F.lit(1)).alias("support"))
    rarest = asked.select("draw", F.explode("draw").alias("item")).join(support, "item").groupBy("draw").agg(F.min_by("item", F.struct("support", "item")).alias("item"))
    return rarest.join(listed, "item").where(F.size(F.array_except("draw", "held")) == 0).select("draw", "times")


def bandwidth(entries: DataFrame) -> DataFrame:
    """(upper, lower, bandwidth, triangular) of a matrix given by the places (i, j) of its non-zeros."""
    up, low = F.greatest(F.max(F.col("j") - F.col("i")), F.lit(0)), F.greatest(F.max(F.col("i") - F.col("j")), F.lit(0))
    out = entries.agg(up.cast("long").alias("upper"), low.cast("long").alias("lower"))
    return out.select("upper", "lower", (F.col("upper") + F.col("lower") + 1).alias("bandwidth"), ((F.col("upper") == 0) | (F.col("lower") == 0)).alias("triangular"))


def graph_bandwidth(edges: DataFrame, order: DataFrame) -> DataFrame:
    """(bandwidth): the largest difference of positions over the edges (a, b)."""
    a, b = order.select(F.col("tid").alias("a"), F.col("pos").alias("pa")), order.select(F.col("tid").alias("b"), F.col("pos").alias("pb"))
    return edges.join(a, "a").join(b, "b").agg(F.coalesce(F.max(F.abs(F.col("pa") - F.col("pb"))), F.lit(0)).cast("long").alias("bandwidth"))


def overlap_bandwidth(cells: DataFrame, order: DataFrame) -> DataFrame:
    """(bandwidth): ``graph_bandwidth`` of the graph of baskets that share an item, without its edges.

    All baskets of an item are linked, so that the largest difference is one between an item's last and first basket.
    """
    reach = cells.join(order.select("tid", "pos"), "tid").groupBy("item").agg((F.max("pos") - F.min("pos")).alias("reach"))
    return reach.agg(F.coalesce(F.max("reach"), F.lit(0)).cast("long").alias("bandwidth"))


def generalized_share(pub_gen: DataFrame) -> DataFrame:
    """(columns, cells): share of a group's item columns that are generalized, and of held cells lost by it."""
    star = (F.col("state") == "*").cast("long")
    return pub_gen.agg(F.round(F.sum(star) / F.count(F.lit(1)), 6).alias("columns"), F.round(F.sum(star * F.col("c")) / F.sum("c"), 6).alias("cells"))


def distinct_l(pub_sens: DataFrame) -> DataFrame:
    """(l): the smallest number of distinct sensitive items in a group that has any."""
    return pub_sens.where("freq > 0").groupBy("group_id").agg(F.count(F.lit(1)).alias("l")).agg(F.min("l").alias("l"))


def k_of(assignment: DataFrame) -> DataFrame:
    return assignment.groupBy("group_id").agg(F.count(F.lit(1)).alias("k")).agg(F.min("k").alias("k"))


def cluster_accuracy(baskets: DataFrame, assignment: DataFrame | None, n_items: int, sensitive: list[int], k: int = 20, seed: int = 1) -> DataFrame:
    """(cosine): mean similarity of the original baskets to the centre of the cluster that their published row is in.

    A published row has its ordinary items' bits and, for each sensitive item, its group's share of it.
    Without an assignment the original rows are clustered. Baskets without items are left out.
    """
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.feature import CountVectorizerModel, VectorAssembler

    bits = CountVectorizerModel.from_vocabulary([str(i) for i in range(1, n_items + 1)], inputCol="ranks", outputCol="ordinary", binary=True) if n_items else None
    own = baskets.where(F.size("qid") + F.size("sens") > 0)
    if assignment is None:
        rows = own.select("*", *[F.array_contains("sens", s).cast("double").alias(f"share_{s}") for s in sensitive])
    else:
        joined = own.join(assignment.select("tid", "group_id"), "tid")
        shares = joined.groupBy("group_id").agg(*[F.avg(F.array_contains("sens", s).cast("double")).alias(f"share_{s}") for s in sensitive])
        rows = joined.join(shares, "group_id")
    rows = rows.where((F.size("qid") > 0) | F.greatest(F.lit(0.0), F.lit(0.0), *[F.col(f"share_{s}") for s in sensitive]).cast("boolean"))
    rows = bits.transform(rows.withColumn("ranks", F.col("qid").cast("array<string>"))) if bits else rows
    features = VectorAssembler(inputCols=["ordinary"] * bool(bits) + [f"share_{s}" for s in sensitive], outputCol="features").transform(rows)
    # the start depends on how the rows are dealt: the same for any plan above
    dealt = features.select("tid", "qid", "sens", "features").repartition("tid").sortWithinPartitions("tid")
    model = KMeans(k=k, seed=seed, distanceMeasure="cosine", maxIter=10).fit(dealt)
    centres = [(i, [float(x) for x in c]) for i, c in enumerate(model.clusterCenters())]
    centre = baskets.sparkSession.createDataFrame(centres, "prediction int, centre array<double>")  # k rows of as many numbers as items
    places = F.concat(F.col("qid"), F.filter(F.transform("sens", lambda s: F.array_position(F.lit(sensitive), s).cast("int") + n_items), lambda x: x > n_items))
    told = model.transform(dealt).join(F.broadcast(centre), "prediction").withColumn("places", places)
    dot = F.aggregate("places", F.lit(0.0), lambda total, i: total + F.element_at("centre", i))
    norm = F.sqrt(F.size("places") * F.aggregate("centre", F.lit(0.0), lambda total, x: total + x * x))
    return told.agg(F.avg(F.coalesce(dot / F.nullif(norm, F.lit(0.0)), F.lit(0.0))).alias("cosine"))
