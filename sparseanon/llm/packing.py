"""Best-fit packing of token pieces into sequences, certified by lower bounds.

Documents are encoded, ended by a separator id and cut into pieces that fit a
sequence. Runs of pieces, in the order in which they are read, are parts, and
each part is packed by best-fit decreasing. Dual-feasible functions give a lower
bound on the number of sequences a part needs; a part that meets its bound is
*certified* and done. Parts with a gap give up the pieces of their unfilled
sequences to pools of neighbouring parts, where best-fit decreasing runs again;
the new packing is taken if it needs fewer sequences. Rounds go on, each with
pools of what is still open, until one pool holds it all or a round saves
nothing. A pool has a bounded number of pieces, whatever the table's size.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .pretokens import Encoder
from .store import bounded_batches, giving_back, written

PART_PIECES = 4096
#: A pool holds about this many pieces at most.
POOL_PIECES = 32_768
PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long, place long"
PACKED = f"{PIECES}, part long, round int, bin long, offset long, fill long, gap long"


def best_fit_decreasing(sizes: np.ndarray, capacity: int) -> tuple[np.ndarray, np.ndarray]:
    """(bin, offset in the bin) of each size: largest first, each to the fullest bin that has room."""
    order = np.argsort(-sizes, kind="stable")
    bins, offsets = np.zeros(len(sizes), np.int64), np.zeros(len(sizes), np.int64)
    open_bins: list[list[int]] = [[] for _ in range(capacity + 1)]
    rooms, n = 0, 0  # bit r of rooms: some bin has r left
    for i, size in zip(order.tolist(), sizes[order].tolist(), strict=True):
        fitting = rooms >> size
        if fitting:
            room = size + (fitting & -fitting).bit_length() - 1
            stack = open_bins[room]
            b = stack.pop()
            if not stack:
                rooms &= ~(1 << room)
        else:
            room, b = capacity, n
            n += 1
        bins[i], offsets[i] = b, capacity - room
        left = room - size
        if left:
            open_bins[left].append(b)
            rooms |= 1 << left
    return bins, offsets


def lower_bound(sizes: np.ndarray, capacity: int) -> int:
    """Fewest bins that any packing of the sizes can have, by dual-feasible functions.

    Two families are tried: for each threshold up to half the capacity, sizes
    within it of the capacity count as a whole bin and sizes below it as nothing;
    and for k from 1 to 40, sizes are rounded down to k-ths of a bin unless
    (k+1) times the size is whole. Their compositions are tried too.
    """
    if not len(sizes):
        return 0
    count = np.bincount(sizes, minlength=capacity + 1)[: capacity + 1].astype(float)
    x = np.arange(capacity + 1)
    used = np.unique(sizes[sizes <= capacity // 2])
    thresholds = [0, *used.tolist(), *(used + 1).tolist()]
    best = 0.0
    rounded = [x / capacity]
    for k in range(1, 41):
        whole = (x * (k + 1)) % capacity == 0
        rounded.append(np.where(whole, x / capacity, (x * (k + 1) // capacity) / k))
    table = np.stack(rounded) * count
    tail, total = np.cumsum(table[:, ::-1], axis=1)[:, ::-1], np.cumsum(count[::-1])[::-1]
    for t in {t for t in thresholds if t <= capacity // 2}:
        high = capacity - t + 1  # sizes from here on take a bin
        above = total[high] if high <= capacity else 0.0
        middle = tail[:, t] - (tail[:, high] if high <= capacity else 0.0)
        best = max(best, above + float(middle.max()))
    return int(np.ceil(best - 1e-6))


def _encoded(ranks_path: str, json_path: str, capacity: int, end_id: int):
    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tool = Encoder(ranks_path, json_path)
        for batch in batches:
            ids, places = (batch.column(i).cast(pa.int64()).to_pylist() for i in (0, 2))
            out: tuple[list, ...] = ([], [], [], [], [], [])
            for doc_id, place, tokens in zip(ids, places, tool.ids(batch.column(1).to_pylist()), strict=True):
                raw = np.append(tokens, np.uint32(end_id)).astype("<u4").tobytes()
                n = len(raw) // 4
                pieces = -(-n // capacity)
                start = 0
                for k in range(pieces):
                    stop = n - (pieces - 1 - k) * capacity
                    row = (doc_id, k, start, stop - start, zlib.crc32(raw[4 * start : 4 * stop]), place)
                    for column, value in zip(out, row, strict=True):
                        column.append(value)
                    start = stop
            kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out, kinds, strict=True)], names=[x.split()[0] for x in PIECES.split(", ")])

    return giving_back(encode)


def token_pieces(docs: DataFrame, ranks_path: str, json_path: str, capacity: int = 1024, end_id: int = 2, place: Column | None = None) -> DataFrame:
    """The pieces of every document: all of ``capacity`` tokens but the first, which may be shorter.

    ``place`` is the document's place in an order that sequences shall follow; null without it.
    """
    place = (F.lit(None) if place is None else place).cast("long").alias("place")
    return bounded_batches(docs.select("doc_id", "text", place)).mapInArrow(_encoded(ranks_path, json_path, capacity, end_id), PIECES)


def _packer(capacity: int, round_no: int = 0):
    def pack(rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values(["length", "doc_id", "piece", "ids_crc32"], ascending=[False, True, True, True], kind="stable")
        sizes = rows["length"].to_numpy()
        bins, offsets = best_fit_decreasing(sizes, capacity)
        fill = np.bincount(bins, weights=sizes).astype(np.int64)
        gap = len(fill) - lower_bound(sizes, capacity)
        return rows.assign(bin=bins, offset=offsets, fill=fill[bins], gap=gap, round=round_no)[PACKED_NAMES]

    return pack


PACKED_NAMES = [x.split()[0] for x in PACKED.split(", ")]


def _repacker(capacity: int, round_no: int):
    pack = _packer(capacity, round_no)

    def repack(rows: pd.DataFrame) -> pd.DataFrame:
        before = len(rows[["part", "round", "bin"]].drop_duplicates())
        fresh = pack(rows.assign(part=rows["part"].min()))
        if fresh["bin"].max() + 1 < before:
            return fresh
        return rows.assign(gap=fresh["gap"].iloc[0] + before - fresh["bin"].max() - 1)[PACKED_NAMES]

    return repack


def _numbered(state: DataFrame) -> DataFrame:
    """``state`` with its parts numbered in order of their first places (then as they are). One row for each part is ordered."""
    first = state.groupBy("part").agg(F.min("place").alias("first"))
    numbers = first.select("part", (F.row_number().over(Window.orderBy("first", "part")) - 1).cast("long").alias("number"))
    return state.join(numbers, "part").withColumn("part", F.col("number")).select(*PACKED_NAMES)


def pack(pieces: DataFrame, capacity: int = 1024) -> DataFrame:
    """Adds sequence_id, offset, and what is known of each sequence's part: fill and gap.

    ``pieces``: see ``token_pieces``, each 1 to ``capacity`` long. ``gap`` is the number of sequences
    over the lower bound when the piece's part or pool was packed last; 0 certifies it.
    Sequences follow the places of the pieces, part by part. Repeated rows are separate pieces,
    and parts are runs of rows, so that no key, however frequent, makes a large part.
    An empty table gives an empty table.
    """
    held = written(pieces, "pieces")
    run = F.floor(F.monotonically_increasing_id() / PART_PIECES).alias("part")
    packed = written(held.select("*", run).groupBy("part").applyInPandas(_packer(capacity), PACKED), "packed")
    state = written(_numbered(packed), "numbered")
    open_piece = (F.col("gap") > 0) & (F.col("fill") < capacity)
    done, left = [state.where(~open_piece)], state.where(open_piece)
    sequences = F.count_distinct("part", "round", "bin").alias("n")
    before = left.agg(sequences).first()["n"]
    for k in range(1, 64):
        given = left.groupBy("part").agg(F.count(F.lit(1)).alias("n"))
        above = F.coalesce(F.sum("n").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
        pools = written(given.select("part", F.floor(above / POOL_PIECES).alias("pool")), "pools")
        span = pools.agg(F.count_distinct("pool").alias("pools"), F.count(F.lit(1)).alias("parts")).first()
        if span["parts"] < 2:
            break
        again = written(left.join(pools, "part").groupBy("pool").applyInPandas(_repacker(capacity, k), PACKED), f"repacked{k}")
        after = again.agg(sequences).first()["n"]
        done.append(again.where(~open_piece))
        left = again.where(open_piece)
        if span["pools"] == 1 or after >= before:
            break
        before = left.agg(sequences).first()["n"]
    out = left
    for table in done:
        out = out.unionByName(table)
    group = F.col("part") * 64 + F.col("round")
    return out.select("doc_id", "piece", "start", "length", "ids_crc32", (F.shiftleft(group, 17) + F.col("bin")).alias("sequence_id"), "offset", "fill", "gap")


def packed_documents(docs: DataFrame, ranks_path: str, json_path: str, capacity: int = 1024, end_id: int = 2, place: Column | None = None) -> DataFrame:
    """``pack`` of ``token_pieces``. A null or empty text is one piece of the end id alone; a null
    doc_id is kept; other columns are ignored."""
    return pack(token_pieces(docs, ranks_path, json_path, capacity, end_id, place), capacity)
