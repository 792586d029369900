"""Hierarchical residual packing of token pieces into sequences of a fixed length.

Every partition packs its own pieces by best fit, largest first. Bins that are
nearly full are done; the others become items of the next round, in which fewer
partitions each take the bins of several and pack them by best fit again, and so
on up a tree. A round's tasks never hold more than MOST_BINS bins. Where more stay
open than one task may hold, the root of the tree packs counts: bins of one fill are
all alike, so best fit over how many there are of each fill, a table of at most
`capacity` rows, is best fit over the bins; each then takes a place by its rank
among the bins of its fill.
"""

from __future__ import annotations

import zlib
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from malleon.llm.pieces import LibraryTokenizer
from malleon.llm.runtime import local_rows, once, ship, stash, text_of, tidy

CAPACITY, END_ID = 1024, 2
#: A bin with at most this share of its room left is done in any round but the last.
NEARLY_FULL = 1 / 128
FAN_IN = 8
#: Pieces that a task of the first round packs at a time, open bins that a task of a later round takes.
PIECES_HELD, MOST_BINS = 400_000, 16_000
#: Bins of a slice that are ranked together where counts are packed.
SLICE_BINS = 1_000_000


def best_fit(sizes: np.ndarray, capacity: int) -> tuple[np.ndarray, np.ndarray, list[int]]:
    """Best fit, largest first: the bin and the place of each item, and how full each bin gets.

    Open bins are kept by the room they have; a bit set of the rooms in use finds
    the smallest one that fits without a search.
    """
    where, place = np.empty(len(sizes), np.int64), np.empty(len(sizes), np.int64)
    by_room: list[list[int]] = [[] for _ in range(capacity + 1)]
    fill: list[int] = []
    rooms = 0
    for i in np.argsort(-sizes, kind="stable").tolist():
        size = int(sizes[i])
        fitting = rooms >> size
        if fitting:
            room = size + (fitting & -fitting).bit_length() - 1
            b = by_room[room].pop()
            if not by_room[room]:
                rooms ^= 1 << room
        else:
            room, b = capacity, len(fill)
            fill.append(0)
        where[i], place[i] = b, fill[b]
        fill[b] += size
        if room > size:
            by_room[room - size].append(b)
            rooms |= 1 << (room - size)
    return where, place, fill


def best_fit_of_counts(counts: dict[int, int], capacity: int) -> dict[int, list[tuple[int, int, int]]]:
    """Best fit, largest first, of counts[size] items of each size. For each size, runs (items, first bin, offset): the items of a run lie at one offset in as many bins, numbered on from the first."""
    by_room: dict[int, list[tuple[int, int]]] = {}  # room -> runs of bins (first, how many)
    out: dict[int, list[tuple[int, int, int]]] = {}
    made = 0
    for size in sorted(counts, reverse=True):
        left, runs = counts[size], out.setdefault(size, [])
        while left:
            room = min((r for r in by_room if r >= size), default=None)
            if room is None:
                first, n, room, made = made, left, capacity, made + left
                if 2 * size <= capacity:  # as many of these as fit share a bin
                    made -= left - -(-left // (capacity // size))
                    n = made - first
            else:
                first, n = by_room[room].pop()
                if n > left:
                    by_room[room].append((first + left, n - left))
                    n = left
                if not by_room[room]:
                    del by_room[room]
            runs.append((n, first, capacity - room))
            left -= n
            if room > size:
                by_room.setdefault(room - size, []).append((first, n))
    return out


def _merged_counts(bins: DataFrame, capacity: int, level: int, slice_bins: int) -> DataFrame:
    """bin, parent, shift, fill: all open bins packed together, by counts of fills. A fill of very many bins is ranked in slices."""
    total = bins.count()
    slices = max(1, -(-total // slice_bins))
    sliced = bins.withColumn("slice", F.pmod(F.xxhash64("bin", F.lit(level)), F.lit(slices)).cast("int"))
    cells = sliced.groupBy("fill", "slice").agg(F.count(F.lit(1)).alias("n")).orderBy("fill", "slice").collect()  # at most capacity * slices rows
    counts: dict[int, int] = {}
    before = []
    for c in cells:
        before.append((c.fill, c.slice, counts.get(c.fill, 0)))
        counts[c.fill] = counts.get(c.fill, 0) + c.n
    runs = []
    for size, parts in best_fit_of_counts(counts, capacity).items():
        below = 0
        for n, first, offset in parts:
            runs.append((size, below, below + n, first, offset))
            below += n
    spark = bins.sparkSession
    ranked = sliced.join(F.broadcast(local_rows(spark, before, "fill long, slice int, before long")), ["fill", "slice"])
    rank = F.row_number().over(Window.partitionBy("fill", "slice").orderBy("bin")).cast("long") - 1 + F.col("before")
    ranked = ranked.withColumn("rank", rank)
    ranges = local_rows(spark, runs, "fill long, lo long, hi long, first long, offset long")
    placed = ranked.join(F.broadcast(ranges), "fill").where("rank >= lo AND rank < hi")
    parent = F.lit(level << 58) + F.col("first") + F.col("rank") - F.col("lo")
    return placed.select("bin", parent.alias("parent"), F.col("offset").alias("shift"), "fill")


def tokenised_pieces(df: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text", capacity: int = CAPACITY, end_id: int = END_ID) -> DataFrame:
    """id, piece, start, length, ids_crc32 of every piece; a document of more than capacity ids is cut, its first piece takes the rest of the division."""
    ship(df.sparkSession)
    source = df.select(F.col(id_col).alias("id"), text_of(text_col).alias("text"))
    return source.mapInArrow(tidy(_cutter(path, capacity, end_id), LibraryTokenizer), f"id {source.schema['id'].dataType.simpleString()}, {_PIECE}")


_PIECE = "piece int, start long, length long, ids_crc32 long"


def _cutter(path: str, capacity: int, end_id: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Gives the pieces of rows (id, text)."""
    end = np.array([end_id], "<u4").tobytes()

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokenizer = once(LibraryTokenizer, path)
        for batch in batches:
            row, piece, start, length, crc = [], [], [], [], []
            for i, text in enumerate(batch.column(1).to_pylist()):
                ids = tokenizer.ids(text).astype("<u4", copy=False).tobytes() + end
                n = len(ids) // 4
                edges = [0, *range(n % capacity or capacity, n + 1, capacity)] if n > capacity else [0, n]
                for k, (a, b) in enumerate(zip(edges, edges[1:], strict=False)):
                    row.append(i)
                    piece.append(k)
                    start.append(a)
                    length.append(b - a)
                    crc.append(zlib.crc32(ids[4 * a : 4 * b]))
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(row, pa.int64())), pa.array(piece, pa.int32()), *(pa.array(x, pa.int64()) for x in (start, length, crc))], ["id", "piece", "start", "length", "ids_crc32"])

    return cut


def _numbered(fill: Iterable[int], level: int) -> np.ndarray:
    """Bin numbers that no other task of any round gives."""
    n = len(list(fill))
    return (np.int64(level) << 58) + (np.int64(TaskContext.get().partitionId()) << 34) + np.arange(n, dtype=np.int64)


def pack(df: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text", capacity: int = CAPACITY, end_id: int = END_ID, fan_in: int = FAN_IN, most_bins: int = MOST_BINS, slice_bins: int = SLICE_BINS) -> DataFrame:
    """One row per piece: id, piece, start, length, ids_crc32, sequence_id, offset.

    A null text is empty: one piece that holds the end id. Null ids stay null,
    repeated rows are packed each on its own, an empty table packs to nothing.
    """
    ship(df.sparkSession)
    source = df.select(F.col(id_col).alias("id"), text_of(text_col).alias("text"))
    cut = _cutter(path, capacity, end_id)
    done_at = capacity - int(capacity * NEARLY_FULL)

    def first(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Cuts the partition's documents, in the same process, and packs each run of about PIECES_HELD pieces; its bins get numbers from a counter that goes on."""
        given = 0
        held: list[pa.RecordBatch] = []

        def flush() -> pa.RecordBatch:
            nonlocal given
            t = pa.Table.from_batches(held).combine_chunks()
            where, place, fill = best_fit(t["length"].to_numpy(), capacity)
            number = _numbered(fill, 0) + given
            given += len(fill)
            t = t.append_column("bin", pa.array(number[where])).append_column("at", pa.array(place)).append_column("fill", pa.array(np.array(fill, np.int64)[where]))
            held.clear()
            return t.combine_chunks().to_batches()

        for batch in cut(batches):
            held.append(batch)
            if sum(x.num_rows for x in held) >= PIECES_HELD:
                yield from flush()
        if sum(x.num_rows for x in held):
            yield from flush()

    packed = stash(source.mapInArrow(tidy(first, LibraryTokenizer), f"id {source.schema['id'].dataType.simpleString()}, {_PIECE}, bin long, at long, fill long"), "pack-0")
    bins = packed.where((F.col("at") == 0) & (F.col("fill") < done_at)).select("bin", "fill")
    moves: list[DataFrame] = []
    open_bins, width = bins.agg(F.count(F.lit(1)), F.count_distinct(F.shiftright("bin", 34))).first()
    level = 0
    while open_bins > 1:
        level += 1
        width = max(-(-width // fan_in), -(-open_bins // most_bins))

        def merge(frames: Iterator[pd.DataFrame], level: int = level) -> Iterator[pd.DataFrame]:
            got = [f for f in frames if len(f)]
            if got:
                t = pd.concat(got)
                where, place, fill = best_fit(t["fill"].to_numpy(), capacity)
                number = _numbered(fill, level)
                yield pd.DataFrame({"bin": t["bin"].to_numpy(), "parent": number[where], "shift": place, "fill": np.array(fill, np.int64)[where]})

        moved = stash(bins.repartition(width, F.xxhash64("bin", F.lit(level))).mapInPandas(merge, "bin long, parent long, shift long, fill long"), f"pack-{level}")
        moves.append(moved)
        bins = moved.where((F.col("shift") == 0) & (F.col("fill") < done_at)).select(F.col("parent").alias("bin"), "fill")
        before, open_bins = open_bins, bins.count()
        if width == 1:
            break
        if width == -(-before // most_bins) and open_bins > most_bins:
            moves.append(stash(_merged_counts(bins, capacity, level + 1, slice_bins), f"pack-{level + 1}"))
            break

    # From the last round down: where each bin of the first round came to lie.
    total = None
    for moved in reversed(moves):
        here = moved.select("bin", "parent", "shift")
        if total is None:
            total = here
        else:
            up = total.select(F.col("bin").alias("parent"), F.col("parent").alias("top"), F.col("shift").alias("more"))
            total = here.join(up, "parent", "left").select("bin", F.coalesce("top", "parent").alias("parent"), (F.col("shift") + F.coalesce("more", F.lit(0))).alias("shift"))
    if total is not None:
        packed = packed.join(total, "bin", "left").select(*packed.columns, "parent", "shift")
    else:
        packed = packed.withColumns({"parent": F.lit(None).cast("long"), "shift": F.lit(None).cast("long")})
    return packed.select(
        F.col("id").alias(id_col), "piece", "start", "length", "ids_crc32",
        F.coalesce("parent", "bin").alias("sequence_id"), (F.col("at") + F.coalesce("shift", F.lit(0))).alias("offset"),
    )
