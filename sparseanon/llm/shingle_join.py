"""Jaccard self-join of documents on word shingles by T-occurrence search.

A document is the set of its distinct shingles of five words, hashed to 64
bits. Two documents link if the intersection is at least three quarters of the
union; the result names each document's class: the smallest doc_id reachable
over links.

T-occurrence search asks, for a document of n shingles, for the documents that
stand on at least T = ceil(3n/4) of its inverted lists. DivideSkip sorts the
lists by length and sets the L longest aside: a partner must then stand on
T - L of the short ones. These are merged by a heap; whoever comes up often
enough is a candidate, and a binary search in sorted shingles tells on how
many of the long lists it stands. Dealt over a cluster:

1. *Equal sets* are one node. A set is named by 128 bits of sums over its hashes.
2. *Documents without a partner* go, by list lengths. First the shingles below
   2**63 are dealt into slices of the hash space as 32 more bits of the hash and
   a place in a block of documents: a document with a partner leaves at most
   n//4 of all its shingles without a second owner. Then all shingles of the
   documents left are dealt, and the true list lengths are told to their owners.
3. *Copies* are closed into classes before lists are merged in full, since the
   lists of a group of copies hold the whole group: each list stands for its
   first member, and documents that come up T - L times are tried.
   Then, over lists that still hold several classes, a member of another class is
   tried, the first in an order drawn anew each time, as long as that finds links.
4. *The rest*: lists that still hold several classes are merged with all their
   members, for pairs of members of different classes; the mates that come up most
   often are tried first, and what stays apart then is tried in full. Both of a pair have the
   list among their short ones: all documents order lists alike, so that two of
   n and m shingles with the t = 3(n+m)/7 of a link in common have s of these
   among the first n - t + s lists of the one and m - t + s of the other.
"""

from __future__ import annotations

import heapq
import math
import os
from collections.abc import Callable, Iterator
from itertools import count

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import bytescan
from .components import components
from .store import bounded_batches, buckets_for, dropped, giving_back, planned_bytes, written

WORDS = 5
SPACES = b" \t\n\v\f\r"
LOW_HALF = np.uint64(1 << 63)
#: Input for each slice of the hash space in the first count, and shingles for each slice later; a task holds one slice.
SLICE_BYTES, SLICE_SHINGLES = 8 << 20, 1 << 20
#: Shingles and documents that a task holds before it deals them out.
HELD_SHINGLES, HELD_DOCS = 400_000, 60_000
#: Nodes or rows up to this number (40 bytes each, about 100 as a hash table) are broadcast to pick their texts; more are joined by shuffle.
MOST_BROADCAST = 1_000_000
#: Weights of a probe against a merge step in DivideSkip's rule for the number of long lists: where lists
#: stand for one member, and where they are merged with all.
PROBE_WEIGHT, WHOLE_PROBE_WEIGHT = 0.1, 0.01
#: Rounds over first members, each under an order of its own, end when one adds no more than this share to the links.
WORTH_A_ROUND = 0.05
#: Before all candidates of the last step, so many that come up most often are tried for each node.
BEST = 4


class Shingler:
    """Sorted distinct shingle hashes of each text of a batch."""

    def __init__(self) -> None:
        self.hasher = bytescan.Hasher()
        self.lower = bytescan.ascii_lower_table()
        self.gap = bytescan.byte_class(SPACES)

    def sets(self, texts: pa.Array) -> Iterator[tuple[int, np.ndarray]]:
        for chunk in bytescan.chunks(texts):
            data = self.lower[chunk.data]
            begin, end = chunk.runs(~self.gap[data])
            words = self.hasher.load(data).of(begin, end)
            first = np.searchsorted(begin, chunk.starts)
            grams = bytescan.windows(words, WORDS)
            for i in range(chunk.hi - chunk.lo):
                a, b = int(first[i]), int(first[i + 1])
                if b - a >= WORDS:
                    found = np.unique(grams[a : b - WORDS + 1])
                elif b > a:
                    found = bytescan.windows(words[a:b], b - a) ^ np.uint64(b - a)
                else:
                    found = np.zeros(0, np.uint64)
                yield chunk.lo + i, found


def signature(shingles: np.ndarray) -> tuple[int, int]:
    """128 bits that name a set of hashes."""
    with np.errstate(over="ignore"):
        a = int(np.bitwise_xor.reduce(bytescan.mix64(shingles + np.uint64(1)), initial=np.uint64(len(shingles))))
        b = int(bytescan.mix64(shingles ^ np.uint64(0xA5A5A5A5A5A5A5A5)).sum(dtype=np.uint64))
    signed = lambda x: x - (1 << 64) if x >> 63 else x
    return signed(a), signed(b)


def least_overlap(n: int) -> int:
    """T: how many of a document's n shingles a partner has at least."""
    return -(-3 * n // 4)


def long_lists(t: int, longest: int, weight: float) -> int:
    """How many of the longest lists are probed instead of merged, for the threshold ``t``."""
    return min(t - 1, int(t / (weight * math.log2(max(longest, 2)) + 1)))


def merged(lists: list[np.ndarray], least: Callable[[int], int]) -> list[int]:
    """The members that stand on at least ``least(member)`` of the sorted lists, by a heap over the lists' heads."""
    out: list[int] = []
    current, count = None, 0
    for member in heapq.merge(*(x.tolist() for x in lists)):
        if member == current:
            count += 1
            continue
        if current is not None and count >= least(current):
            out.append(current)
        current, count = member, 1
    if current is not None and count >= least(current):
        out.append(current)
    return out


def _packed(columns: list[list[np.ndarray]]) -> list[pa.Array]:
    return [pa.array([x.tobytes() for x in c], pa.binary()) for c in columns]


def _joined(table: pa.Table, name: str, kind: type) -> np.ndarray:
    """The numbers of all rows of a column of bytes, one after the other."""
    return np.concatenate([np.frombuffer(x.as_buffer(), kind) for x in table[name]])


def _groups(sorted_keys: np.ndarray) -> np.ndarray:
    """Where each run of equal keys begins, and the end."""
    if not len(sorted_keys):
        return np.zeros(1, np.int64)
    return np.concatenate([[0], np.flatnonzero(sorted_keys[1:] != sorted_keys[:-1]) + 1, [len(sorted_keys)]])


FIRST = "kind string, doc_id long, text_key long, n_shingles long, n_low long, sig_a long, sig_b long, block long, place int, bucket int, owners binary, hashes binary"


def _first_pass(n_buckets: int):
    """One row for each document (kind set), and the lower half of the shingles, dealt (kind list).

    A block is what a task deals at once; owners are places in it. A set that the task has
    dealt is not dealt again: its rows have the place -1.
    """
    bits = n_buckets.bit_length() - 1
    schema = pa.schema([(x.split()[0], {"string": pa.string(), "long": pa.int64(), "int": pa.int32(), "binary": pa.binary()}[x.split()[1]]) for x in FIRST.split(", ")])

    def batch_of(n: int, given: dict) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([given[f.name].cast(f.type) if f.name in given else pa.nulls(n, f.type) for f in schema], schema=schema)

    def dealt(held: list[np.ndarray], block: int) -> pa.RecordBatch:
        hashes = np.concatenate(held)
        owner = np.repeat(np.arange(len(held), dtype=np.uint16), [len(x) for x in held])
        bucket = (hashes >> np.uint64(63 - bits)).astype(np.int32)
        order = np.argsort(bucket, kind="stable")
        bucket, owner = bucket[order], owner[order]
        short = (hashes[order] >> np.uint64(31 - bits)).astype(np.uint32)
        cut = _groups(bucket)
        spans = list(zip(cut[:-1], cut[1:], strict=True))
        owners, parts = _packed([[owner[a:b] for a, b in spans], [short[a:b] for a, b in spans]])
        return batch_of(len(spans), {
            "kind": pa.array(["list"] * len(spans)), "block": pa.array([block] * len(spans)), "bucket": pa.array(bucket[cut[:-1]]), "owners": owners, "hashes": parts,
        })

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tool = Shingler()
        seen: set[tuple[int, int]] = set()
        new_block = lambda: int.from_bytes(os.urandom(8), "big") >> 1
        block, held, size = new_block(), [], 0
        for batch in batches:
            ids = batch.column(0).cast(pa.int64())
            known = ids.is_valid().to_numpy(zero_copy_only=False)
            rows: list[tuple] = []
            for i, s in tool.sets(batch.column(1)):
                name = signature(s)
                low = s[: np.searchsorted(s, LOW_HALF)]
                place = -1
                if known[i] and len(low) and name not in seen:
                    if len(seen) >= 50_000:
                        seen.clear()
                    seen.add(name)
                    place = len(held)
                    held.append(low.copy())
                    size += len(low)
                rows.append((len(s), len(low), *name, block, place))
                if size > HELD_SHINGLES or len(held) >= HELD_DOCS:
                    yield dealt(held, block)
                    block, held, size = new_block(), [], 0
            if rows:
                names = ("n_shingles", "n_low", "sig_a", "sig_b", "block", "place")
                columns = {k: pa.array(v, pa.int64()) for k, v in zip(names, zip(*rows, strict=True), strict=True)}
                yield batch_of(len(rows), columns | {"kind": pa.array(["set"] * len(rows)), "doc_id": ids, "text_key": batch.column(2)})
        if held:
            yield dealt(held, block)

    return scan


def _repeated(table: pa.Table) -> pa.Table:
    """Of one slice, for each block: the places of its shingles that stand there more than once."""
    hashes, owners = _joined(table, "hashes", np.uint32), _joined(table, "owners", np.uint16)
    row = np.repeat(np.arange(len(table)), [len(x.as_buffer()) // 4 for x in table["hashes"]])
    order = np.argsort(hashes, kind="stable")
    same = hashes[order[1:]] == hashes[order[:-1]]
    twice = np.zeros(len(order), dtype=bool)
    twice[1:] |= same
    twice[:-1] |= same
    at = np.sort(order[twice])
    cut = np.searchsorted(row[at], np.arange(len(table) + 1))
    full = np.flatnonzero(np.diff(cut))
    return pa.table({"block": table["block"].combine_chunks().take(pa.array(full)), "places": _packed([[owners[at[cut[i] : cut[i + 1]]] for i in full]])[0]})


def _per_document(table: pa.Table) -> pa.Table:
    """Of one block: how many shingles of each document were told."""
    count = np.bincount(_joined(table, "places", np.uint16))
    place = np.flatnonzero(count)
    return pa.table({"block": pa.array([table["block"][0].as_py()] * len(place), pa.int64()), "place": pa.array(place, pa.int32()), "shared": pa.array(count[place], pa.int64())})


def possible(docs: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(sets, left): a row for each document with its set's name, and the nodes that may have a partner.

    ``sets``: doc_id, text_key, n_shingles, sig_a, sig_b; ``left``: node, doc_id (its smallest), sig_a, sig_b, n.
    """
    n_buckets = buckets_for(max(planned_bytes(docs), 1), SLICE_BYTES)
    rows = bounded_batches(docs).select(F.col("doc_id").cast("long").alias("doc_id"), "text", text_key(F.col("text")).alias("text_key"))
    first = written(rows.mapInArrow(giving_back(_first_pass(n_buckets)), FIRST), "shingles", by="kind")
    sets = written(first.where("kind = 'set'").select("doc_id", "text_key", "n_shingles", "n_low", "sig_a", "sig_b", "block", "place"), "names")
    shared = (
        first.where("kind = 'list'")
        .select("bucket", "block", "owners", "hashes")
        .groupBy("bucket")
        .applyInArrow(_repeated, "block long, places binary")
        .groupBy("block")
        .applyInArrow(_per_document, "block long, place int, shared long")
    )
    left = (
        sets.where("doc_id is not null and n_shingles > 0")
        .join(shared, ["block", "place"], "left")
        .groupBy("sig_a", "sig_b")
        .agg(F.min("doc_id").alias("doc_id"), F.first("n_shingles").alias("n"), F.first("n_low").alias("n_low"), F.max("shared").alias("shared"))
        .where(F.coalesce("shared", F.lit(0)) >= F.col("n_low") - F.floor(F.col("n") / 4))
        .select(F.monotonically_increasing_id().alias("node"), "doc_id", "sig_a", "sig_b", "n")
    )
    left = written(left, "left")
    dropped(first)
    return sets.select("doc_id", "text_key", "n_shingles", "sig_a", "sig_b"), left


DEALT = "bucket int, nodes binary, ns binary, sizes binary, hashes binary"


def _dealer(n_buckets: int):
    """All shingles of the nodes (node, n, sig_a, sig_b, text), dealt by the upper bits of their hashes."""
    shift = np.uint64(64 - (n_buckets.bit_length() - 1))

    def dealt(held: list[np.ndarray], nodes: list[tuple[int, int]]) -> pa.RecordBatch:
        named = np.array(nodes, dtype=np.int64)
        hashes = np.concatenate(held)
        owner = np.repeat(np.arange(len(held)), [len(x) for x in held])
        bucket = (hashes >> shift).astype(np.int32)
        order = np.argsort(bucket, kind="stable")
        bucket, owner, hashes = bucket[order], owner[order], hashes[order]
        cut = _groups(bucket)
        who, ns, sizes, parts = [], [], [], []
        for a, b in zip(cut[:-1], cut[1:], strict=True):
            at, count = np.unique(owner[a:b], return_counts=True)
            who.append(named[at, 0])
            ns.append(named[at, 1])
            sizes.append(count)
            parts.append(hashes[a:b])
        return pa.RecordBatch.from_arrays([pa.array(bucket[cut[:-1]], pa.int32()), *_packed([who, ns, sizes, parts])], names=["bucket", "nodes", "ns", "sizes", "hashes"])

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tool = Shingler()
        held, nodes, size = [], [], 0
        for batch in batches:
            node, n, a, b = (batch.column(i).to_pylist() for i in range(4))
            for i, s in tool.sets(batch.column(4)):
                if signature(s) != (a[i], b[i]):
                    continue
                held.append(s)
                nodes.append((node[i], n[i]))
                size += len(s)
                if size > HELD_SHINGLES:
                    yield dealt(held, nodes)
                    held, nodes, size = [], [], 0
        if held:
            yield dealt(held, nodes)

    return deal


def _lists(table: pa.Table) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Of one slice: node and n of each owner, and for each posting the hash and owner, by hash and owner."""
    nodes, ns = _joined(table, "nodes", np.int64), _joined(table, "ns", np.int64)
    unique, first, index = np.unique(nodes, return_index=True, return_inverse=True)
    owner = np.repeat(index, _joined(table, "sizes", np.int64))
    hashes = _joined(table, "hashes", np.uint64)
    order = np.lexsort((owner, hashes))
    owner, hashes = owner[order], hashes[order]
    fresh = np.ones(len(owner), dtype=bool)
    fresh[1:] = (hashes[1:] != hashes[:-1]) | (owner[1:] != owner[:-1])
    return unique, ns[first], hashes[fresh], owner[fresh]


TOLD = "part int, nodes binary, ns binary, sizes binary, hashes binary, lengths binary, firsts binary"


def _teller(n_parts: int):
    """Of one slice: the lists with several members, told to the members with their lengths and first members."""

    def tell(table: pa.Table) -> pa.Table:
        nodes, ns, hashes, owner = _lists(table)
        cut = _groups(hashes)
        length = np.repeat(np.diff(cut), np.diff(cut))
        leader = np.repeat(nodes[owner[cut[:-1]]], np.diff(cut))
        keep = length > 1
        hashes, owner, length, leader = hashes[keep], owner[keep], length[keep], leader[keep]
        part = (bytescan.mix64(nodes.astype(np.uint64)) & np.uint64(n_parts - 1)).astype(np.int32)
        order = np.lexsort((owner, part[owner]))
        hashes, owner, length, leader = hashes[order], owner[order], length[order].astype(np.int32), leader[order]
        ends = _groups(part[owner])
        columns: list[list[np.ndarray]] = [[] for _ in range(6)]
        for a, b in zip(ends[:-1], ends[1:], strict=True):
            at, count = np.unique(owner[a:b], return_counts=True)
            for column, x in zip(columns, (nodes[at], ns[at], count, hashes[a:b], length[a:b], leader[a:b]), strict=True):
                column.append(x)
        names = [x.split()[0] for x in TOLD.split(", ")]
        return pa.table([pa.array(part[owner[ends[:-1]]] if len(owner) else [], pa.int32()), *_packed(columns)], names=names)

    return tell


SETS = "node long, n long, least long, whole_least long, alone long, short binary, shared binary, firsts array<long>"


def _divided(table: pa.Table) -> pa.Table:
    """Of one part of the nodes: those that can reach T, their short lists, and the first members that stand on T - L of all.

    Only the two that stand on most are tried here; the later steps see the rest.
    """
    nodes, ns = _joined(table, "nodes", np.int64), _joined(table, "ns", np.int64)
    owner = np.repeat(nodes, _joined(table, "sizes", np.int64))
    n_of = np.repeat(ns, _joined(table, "sizes", np.int64))
    hashes, length, leader = _joined(table, "hashes", np.uint64), _joined(table, "lengths", np.int32), _joined(table, "firsts", np.int64)
    order = np.lexsort((hashes, length, owner))
    owner, n_of, hashes, length, leader = owner[order], n_of[order], hashes[order], length[order], leader[order]
    cut = _groups(owner)
    out: tuple[list, ...] = ([], [], [], [], [], [], [], [])
    for a, b in zip(cut[:-1].tolist(), cut[1:].tolist(), strict=True):
        n = int(n_of[a])
        t = least_overlap(n)
        if b - a < t:
            continue
        n_long, n_rest = (long_lists(t, int(length[b - 1]), w) for w in (PROBE_WEIGHT, WHOLE_PROBE_WEIGHT))
        short = slice(a, b - n_long)
        who, count = np.unique(leader[a:b], return_counts=True)
        often = (count >= t - n_long) & (who != owner[a])
        who = who[often][np.argsort(-count[often], kind="stable")[:2]]
        row = (int(owner[a]), n, t - n_long, t - n_rest, n - (b - a), hashes[short].tobytes(), np.sort(hashes[a:b]).tobytes(), who.tolist())
        for column, value in zip(out, row, strict=True):
            column.append(value)
    kinds = (*[pa.int64()] * 5, pa.binary(), pa.binary(), pa.list_(pa.int64()))
    return pa.table([pa.array(c, k) for c, k in zip(out, kinds, strict=True)], names=[x.split()[0] for x in SETS.split(", ")])


def candidate_sets(docs: DataFrame, left: DataFrame) -> tuple[DataFrame, int]:
    """(the nodes that reach T with shared shingles, the number of slices)."""
    size = left.agg(F.count(F.lit(1)).alias("nodes"), F.coalesce(F.sum("n"), F.lit(0)).alias("n")).first()
    n_buckets = buckets_for(size["n"], SLICE_SHINGLES)
    wanted = left.select("doc_id", "node", "n", "sig_a", "sig_b")
    if size["nodes"] <= MOST_BROADCAST:
        wanted = F.broadcast(wanted)
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(wanted, "doc_id").select("node", "n", "sig_a", "sig_b", "text")
    told = texts.mapInArrow(giving_back(_dealer(n_buckets)), DEALT).groupBy("bucket").applyInArrow(_teller(n_buckets), TOLD)
    return written(told.groupBy("part").applyInArrow(_divided, SETS), "sets"), n_buckets


@F.pandas_udf(T.BooleanType())
def _reaches(n_a: pd.Series, shared_a: pd.Series, n_b: pd.Series, shared_b: pd.Series) -> pd.Series:
    """Whether two documents link: the lists of the one with fewer, probed for the other by binary search."""
    out = np.zeros(len(n_a), dtype=bool)
    for i, (n, a, m, b) in enumerate(zip(n_a, shared_a, n_b, shared_b, strict=True)):
        a, b = np.frombuffer(a, np.uint64), np.frombuffer(b, np.uint64)
        if len(a) > len(b):
            a, b = b, a
        at = np.searchsorted(b, a)
        at[at == len(b)] = len(b) - 1
        both = int((b[at] == a).sum())
        out[i] = 100 * both >= 75 * (n + m - both)
    return pd.Series(out)


def _verified(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    a = sets.select(F.col("node").alias("a"), F.col("n").alias("n_a"), F.col("shared").alias("s_a"))
    b = sets.select(F.col("node").alias("b"), F.col("n").alias("n_b"), F.col("shared").alias("s_b"))
    return pairs.select("a", "b").join(a, "a").join(b, "b").where(_reaches("n_a", "s_a", "n_b", "s_b")).select("a", "b")


SHORT = "bucket int, nodes binary, ns binary, leasts binary, classes binary, sizes binary, hashes binary, places binary"


def _short_dealer(n_buckets: int):
    """The short lists of nodes (node, n, least, class, alone, short), dealt by the upper bits of their hashes.

    ``places``: the place of each in its document's order, in which shingles that nobody else has come first.
    """
    shift = np.uint64(64 - (n_buckets.bit_length() - 1))

    def dealt(held: list[np.ndarray], rows: list[tuple]) -> pa.RecordBatch:
        named = np.array(rows, dtype=np.int64)
        hashes = np.concatenate(held)
        owner = np.repeat(np.arange(len(held)), [len(x) for x in held])
        place = np.concatenate([np.arange(r[4], r[4] + len(x), dtype=np.int32) for r, x in zip(rows, held, strict=True)])
        bucket = (hashes >> shift).astype(np.int32)
        order = np.argsort(bucket, kind="stable")
        bucket, owner, hashes, place = bucket[order], owner[order], hashes[order], place[order]
        cut = _groups(bucket)
        columns: list[list[np.ndarray]] = [[] for _ in range(7)]
        for a, b in zip(cut[:-1], cut[1:], strict=True):
            at, count = np.unique(owner[a:b], return_counts=True)
            for column, x in zip(columns, (*named[at, :4].T.copy(), count, hashes[a:b], place[a:b]), strict=True):
                column.append(x)
        return pa.RecordBatch.from_arrays([pa.array(bucket[cut[:-1]], pa.int32()), *_packed(columns)], names=[x.split()[0] for x in SHORT.split(", ")])

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, rows, size = [], [], 0
        for batch in batches:
            numbers = zip(*(batch.column(i).to_pylist() for i in range(5)), strict=True)
            for row, short in zip(numbers, batch.column(5), strict=True):
                held.append(np.frombuffer(short.as_buffer(), np.uint64))
                rows.append(row)
                size += len(held[-1])
                if size > HELD_SHINGLES:
                    yield dealt(held, rows)
                    held, rows, size = [], [], 0
        if held:
            yield dealt(held, rows)

    return deal


OFFERED = "part int, nodes binary, sizes binary, offers binary, leasts binary"


def _within_reach(n: np.ndarray, least: np.ndarray, place: np.ndarray, m: int, s: int, at: int) -> np.ndarray:
    """Which members (sizes, T - L and places of the list as arrays) can link with one of size m and find it on this list."""
    t = -(-3 * (n + m) // 7)
    often = np.minimum(least, s)
    return (4 * np.minimum(n, m) >= 3 * np.maximum(n, m)) & (place < n - t + often) & (at < m - t + often)


def _offerer(n_parts: int, salt: int | None):
    """Of one slice: for each list that holds several classes, what its members are offered.

    That is the list's first member of the first class (of another, to members of the first), in an
    order of classes and nodes that ``salt`` gives, or, if it is None, all members of other classes
    that can be within reach, to one of both.
    """
    whole = salt is None
    drawn = lambda x: x if whole else bytescan.mix64(x.astype(np.uint64) + np.uint64(salt))

    def offers(table: pa.Table) -> pa.Table:
        nodes, first = np.unique(_joined(table, "nodes", np.int64), return_index=True)
        index = np.searchsorted(nodes, _joined(table, "nodes", np.int64))
        ns, least, kind = (_joined(table, x, np.int64)[first] for x in ("ns", "leasts", "classes"))
        owner = np.repeat(index, _joined(table, "sizes", np.int64))
        hashes, place = _joined(table, "hashes", np.uint64), _joined(table, "places", np.int32)
        order = np.lexsort((drawn(nodes)[owner], drawn(kind)[owner], hashes))
        owner, hashes, place = owner[order], hashes[order], place[order]
        cut = _groups(hashes)
        lo, hi = (kind[owner[cut[:-1]]], kind[owner[cut[1:] - 1]]) if len(owner) else (owner, owner)
        none = np.zeros(0, np.int64)
        to, offer = [none], [none]
        for g in np.flatnonzero(lo != hi).tolist():
            members, at = owner[cut[g] : cut[g + 1]], place[cut[g] : cut[g + 1]]
            of, n, s = kind[members], ns[members], least[members]
            if not whole:
                to.append(members)
                offer.append(np.where(of == of[0], members[np.argmax(of != of[0])], members[0]))
                continue
            starts = np.searchsorted(of, of)  # members are in order of their classes
            for i in range(int(starts[-1] > 0) and int(np.searchsorted(of, of[0], side="right")), len(members)):
                k = int(starts[i])
                mates = members[:k][_within_reach(n[:k], s[:k], at[:k], int(n[i]), int(s[i]), int(at[i]))]
                to.append(np.maximum(mates, members[i]))
                offer.append(np.minimum(mates, members[i]))
        to, offer = np.concatenate(to), np.concatenate(offer)
        often = np.minimum(least[to], least[offer])
        part = (bytescan.mix64(nodes.astype(np.uint64)) & np.uint64(n_parts - 1)).astype(np.int32)
        order = np.lexsort((to, part[to]))
        to, offer, often = to[order], offer[order], often[order].astype(np.int32)
        ends = _groups(part[to])
        columns: list[list[np.ndarray]] = [[] for _ in range(4)]
        for a, b in zip(ends[:-1], ends[1:], strict=True):
            at, count = np.unique(to[a:b], return_counts=True)
            for column, x in zip(columns, (nodes[at], count, nodes[offer[a:b]], often[a:b]), strict=True):
                column.append(x)
        names = [x.split()[0] for x in OFFERED.split(", ")]
        return pa.table([pa.array(part[to[ends[:-1]]] if len(to) else [], pa.int32()), *_packed(columns)], names=names)

    return offers


def _occurring(best: int | None):
    """Of one part of the nodes: (a, b) where b is offered to a by as many of the short lists as both need; the ``best`` only, if given."""

    def occurring(table: pa.Table) -> pa.Table:
        to = np.repeat(_joined(table, "nodes", np.int64), _joined(table, "sizes", np.int64))
        offer, least = _joined(table, "offers", np.int64), _joined(table, "leasts", np.int32)
        row = np.repeat(np.arange(len(table)), [len(x.as_buffer()) // 8 for x in table["offers"]])
        order = np.lexsort((offer, row, to))
        to, row, offer, least = to[order], row[order], offer[order], least[order]
        cut = _groups(to)
        a, b = [], []
        for x, y in zip(cut[:-1].tolist(), cut[1:].tolist(), strict=True):
            need = dict(zip(offer[x:y].tolist(), least[x:y].tolist(), strict=True))
            ends = _groups(row[x:y]) + x
            mates = merged([offer[i:j] for i, j in zip(ends[:-1], ends[1:], strict=True)], need.__getitem__)
            if best is not None and len(mates) > best:
                who, times = np.unique(offer[x:y], return_counts=True)
                often = dict(zip(who.tolist(), times.tolist(), strict=True))
                mates = heapq.nlargest(best, mates, key=often.__getitem__)
            a += [int(to[x])] * len(mates)
            b += mates
        return pa.table({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64())})

    return occurring


def links_of(sets: DataFrame, n_buckets: int) -> DataFrame:
    """Links between nodes that close every class: (a, b)."""
    tried = written(sets.select(F.col("node").alias("a"), F.explode("firsts").alias("b")), "tried")
    found = written(_verified(tried, sets), "found")

    def occurring(salt: int | None, best: int | None = None) -> DataFrame:
        placed = sets.join(components(found), "node", "left").select("node", "n", F.col("whole_least" if salt is None else "least").alias("least"), F.coalesce("component", "node").alias("class"), "alone", "short")
        offered = placed.mapInArrow(_short_dealer(n_buckets), SHORT).groupBy("bucket").applyInArrow(_offerer(n_buckets, salt), OFFERED)
        pairs = offered.groupBy("part").applyInArrow(_occurring(best), "a long, b long")
        return written(pairs.join(tried, ["a", "b"], "left_anti"), "occurring")

    for k in count(1):
        pairs = occurring(k)
        more = written(_verified(pairs, sets), "found")
        enough = more.count() <= WORTH_A_ROUND * found.count()
        tried, found = tried.union(pairs), found.union(more)
        if enough:
            break
    enough = False
    while not enough:
        pairs = occurring(None, BEST)
        more = written(_verified(pairs, sets), "found")
        enough = more.count() <= WORTH_A_ROUND * found.count()
        tried, found = tried.union(pairs), found.union(more)
    return found.union(_verified(occurring(None), sets))


def near_duplicates(docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles, component_id, text_key and class_key of every row of ``docs`` (doc_id, text).

    Null, empty and blank texts have no shingles and link with nothing. A text of
    one to four words is one shingle. A row without a doc_id gets its n_shingles,
    takes no part in links and has a null component_id. Repeated rows are all
    returned. Rows of one doc_id with different texts are different documents:
    each has the class of its text, and ``text_key`` (xxhash64 of the text, null as empty)
    tells them apart; ``class_key`` is the class itself, as two classes can have the same smallest
    doc_id. Other columns are ignored.
    """
    sets, left = possible(docs)
    label = components(links_of(*candidate_sets(docs, left)))
    named = left.join(label, "node").select("sig_a", "sig_b", "doc_id", "component")
    smallest = named.groupBy("component").agg(F.min("doc_id").alias("smallest"))
    of_set = written(named.join(smallest, "component").select("sig_a", "sig_b", "component", "smallest"), "classes")
    own = sets.where("doc_id is not null and n_shingles > 0").groupBy("sig_a", "sig_b").agg(F.min("doc_id").alias("own"))
    # written, so that the join below deals both sides anew and can split a set that many rows have
    classed = written(own.join(of_set, ["sig_a", "sig_b"], "left").select("sig_a", "sig_b", "component", F.coalesce("smallest", "own").alias("smallest")), "classed")
    belongs = F.col("doc_id").isNotNull() & (F.col("n_shingles") > 0)
    return sets.join(classed, ["sig_a", "sig_b"], "left").select(
        "doc_id",
        "n_shingles",
        F.when(belongs, F.col("smallest")).otherwise(F.col("doc_id")).alias("component_id"),
        "text_key",
        F.struct(F.coalesce("component", "sig_a").alias("a"), F.when(F.col("component").isNull(), F.col("sig_b")).alias("b")).alias("class_key"),
    )


def text_key(text: F.Column) -> F.Column:
    return F.xxhash64(F.coalesce(text, F.lit("")))


def one_of_each(docs: DataFrame) -> DataFrame:
    """``docs`` with one row of each class: that with the smallest doc_id, and of its texts that with the smallest key.

    Rows that belong to no class (no doc_id, no words) all stay. Of repeated rows one stays.
    """
    rows = written(near_duplicates(docs).where("doc_id is not null and n_shingles > 0").select("class_key", "doc_id", "text_key"), "rows")
    first = rows.groupBy("class_key").agg(F.min(F.struct("doc_id", "text_key")).alias("k")).select("k.doc_id", "k.text_key")
    placed = rows.groupBy("doc_id", "text_key").agg(F.count(F.lit(1)).alias("n")).join(first.withColumn("stays", F.lit(True)), ["doc_id", "text_key"], "left")
    odd = written(placed.where("stays is null or n > 1").select(F.col("doc_id").alias("_id"), F.col("text_key").alias("_key"), F.coalesce("stays", F.lit(False)).alias("_stays")), "odd")
    odd = F.broadcast(odd) if odd.count() <= MOST_BROADCAST else odd
    same = (F.col("doc_id").cast("long") == F.col("_id")) & (text_key(F.col("text")) == F.col("_key"))
    marked = docs.join(odd, same, "left")
    lone = marked.where("_id is null").select(*docs.columns)
    repeated = marked.where("_stays").dropDuplicates(["_id", "_key"]).select(*docs.columns)
    return lone.unionByName(repeated)
