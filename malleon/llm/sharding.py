"""Consistent hashing with virtual nodes and bounded loads, in DataFrame functions only.

Shards own arcs of a ring of hashes, one for each virtual node. A row starts at the
hash of its id, in the arc whose node follows. Every shard has a capacity; of an
arc whose shard is full, the rows that do not fit go on clockwise, arc by arc, to
the next shard with room. With slack 0 the capacities are the even shares, so
counts differ by at most one; with more slack fewer rows move when shards change.

How many rows leave each arc follows from counts alone: the walk is done on counts
of arcs (a bounded table). Rows then take their place by rank within a cell, a
bounded slice of an arc.
"""

from __future__ import annotations

from bisect import bisect_left

import xxhash
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from malleon.llm.runtime import text_of

SHARDS, VIRTUAL_NODES, SLACK = 8, 128, 0.0
#: Arcs are sliced so that this many cells are never exceeded; the table of cells on the driver and in the broadcast has at most so many rows.
MOST_CELLS = 65_536
HALF = 1 << 63


def ring(shards: int, nodes: int) -> tuple[list[int], list[int]]:
    """Places of the virtual nodes on the ring of signed 64-bit numbers, ascending, and the shard of each."""
    at = sorted((xxhash.xxh64_intdigest(f"shard {s} node {v}") - HALF, s) for s in range(shards) for v in range(nodes))
    return [a for a, _ in at], [s for _, s in at]


def walk(counts: list[int], owner: list[int], capacity: list[int]) -> list[list[tuple[int, int, int]]]:
    """For each arc, in order, (rows, shard, first slot) of the parts that its rows are split into.

    Arc by arc round the ring, rows that still wait come to a node: those that set
    out from the nearest arc first. The node's shard takes what it has room for; the
    rest go on. All rows are placed when the capacities sum to the rows at least.
    """
    room = list(capacity)
    parts: list[list[tuple[int, int, int]]] = [[] for _ in counts]
    # Own rows first: a shard's room is for the arcs it owns before it is for what comes by.
    left = []
    for arc, n in enumerate(counts):
        s = owner[arc]
        took = min(n, room[s])
        if took:
            parts[arc].append((took, s, capacity[s] - room[s]))
            room[s] -= took
        left.append(n - took)
    for arc, n in enumerate(left):
        step = 0
        while n and step < len(owner):
            step += 1
            s = owner[(arc + step) % len(owner)]
            took = min(n, room[s])
            if took:
                parts[arc].append((took, s, capacity[s] - room[s]))
                room[s] -= took
                n -= took
    return parts


def capacities(rows: int, shards: int, slack: float) -> list[int]:
    """Even shares, the first rows % shards of them larger by one; with slack, each at least that part more."""
    return [max(rows // shards + (s < rows % shards), int((1 + slack) * rows / shards)) for s in range(shards)]


def _arc(position: Column, at: list[int]) -> Column:
    """Index of the first node at or after the position; past the last node, the first. Searched in two steps."""
    side = max(1, round(len(at) ** 0.5))
    blocks = [at[i : i + side] for i in range(0, len(at), side)]
    heads = F.array(*(F.lit(b[0]) for b in blocks))
    block = F.size(F.filter(heads, lambda h: h < position))
    inside = F.element_at(F.array(*(F.array(*map(F.lit, b)) for b in blocks)), F.greatest(block, F.lit(1)))
    less = F.when(block == 0, 0).otherwise((block - 1) * side + F.size(F.filter(inside, lambda h: h < position)))
    return F.when(less == len(at), 0).otherwise(less)


def shard(df: DataFrame, shards: int = SHARDS, id_col: str = "doc_id", text_col: str = "text", nodes: int = VIRTUAL_NODES, slack: float = SLACK, spread: tuple[str, ...] = ()) -> DataFrame:
    """id, size (UTF-8 bytes plus 1), text_crc32, shard and slot (gapless from 0 in each shard), one row per input row.

    Null texts count as no bytes. Null ids start from one place of the ring, and so
    do equal ids; `spread` names columns that then tell rows apart within an arc, so
    that an id that very many rows share is ranked in several tasks. Rows that agree
    in all of these are ranked together in any order. An empty table gives no rows.
    """
    spark = df.sparkSession
    at, owner = ring(shards, nodes)
    slices = max(1, MOST_CELLS // len(at))
    ident = F.col(id_col)
    position = F.when(ident.isNull(), F.lit(0)).otherwise(F.xxhash64(ident))
    sliced = F.pmod(F.xxhash64(F.lit("slice"), ident, *spread), F.lit(slices)).cast("int")
    cell = (_arc(position, at) * slices + sliced).cast("int")

    counted = df.select(cell.alias("cell")).groupBy("cell").agg(F.count(F.lit(1)).alias("n")).collect()  # at most MOST_CELLS rows
    by_cell = {r.cell: r.n for r in counted}
    counts = [0] * len(at)
    for c, n in by_cell.items():
        counts[c // slices] += n
    parts = walk(counts, owner, capacities(sum(counts), shards, slack))
    ends = []
    for p in parts:
        total = 0
        ends.append([total := total + n for n, _, _ in p])

    # Of each cell: the parts of its arc that it reaches, as (rank in the cell below which it holds, shard, slot of rank 0).
    table = []
    before = dict.fromkeys(range(len(at)), 0)
    for c in sorted(by_cell):
        arc, n = c // slices, by_cell[c]
        lo, hi = before[arc], before[arc] + n
        before[arc] = hi
        first, last = bisect_left(ends[arc], lo + 1), bisect_left(ends[arc], hi)
        own = []
        for k in range(first, last + 1):
            size, s, slot = parts[arc][k]
            own.append((ends[arc][k] - lo, s, slot + lo - (ends[arc][k] - size)))
        table.append((c, own))
    lookup = spark.createDataFrame(table, "cell int, parts array<struct<below: long, shard: int, slot: long>>")

    text = text_of(text_col)
    rows = df.select(ident.alias("id"), (F.octet_length(text).cast("long") + 1).alias("size"), F.crc32(F.encode(text, "UTF-8")).alias("text_crc32"), position.alias("position"), cell.alias("cell"))
    ranked = rows.withColumn("rank", F.row_number().over(Window.partitionBy("cell").orderBy("position", "id", "size", "text_crc32")).cast("long") - 1)
    placed = ranked.join(F.broadcast(lookup), "cell").withColumn("part", F.filter("parts", lambda p: p["below"] > F.col("rank"))[0])
    return placed.select(F.col("id").alias(id_col), "size", "text_crc32", F.col("part.shard").alias("shard"), (F.col("part.slot") + F.col("rank")).alias("slot"))
