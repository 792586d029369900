"""Token counts by a map-side lookup in two tiers.

Tier one is a broadcast table of frequent pre-tokens and their token counts: each
task keeps the heaviest pre-tokens of its rows in a bounded summary, the
summaries (at most TASK_ROWS pieces a task, never the texts' pre-tokens) are shuffled
and added up, and the heaviest TABLE_ROWS of all stay. Tier two is a bounded cache in
each worker process, kept from task to task, that encodes what the table misses.
Counting then needs no shuffle at all.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from heapq import nlargest

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from malleon.llm.pieces import LONGEST_CACHED, PATTERN, LibraryTokenizer, PieceCache, segments
from malleon.llm.runtime import once, ship, text_of

#: Rows of the broadcast table; with pieces of at most LONGEST_CACHED characters it stays under 10 MB.
TABLE_ROWS = 32_768
#: Pieces that a task hands on, and that it holds before it drops the rarest half.
TASK_ROWS, TASK_HELD = 4_096, 200_000


def frequent_lengths(df: DataFrame, path: str, text_col: str = "text", rows: int = TABLE_ROWS) -> dict[str, int]:
    """The most frequent pre-tokens of all texts with their token counts; at most `rows` of them."""

    ship(df.sparkSession)

    def summarise(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokenizer, seen = once(LibraryTokenizer, path), Counter()
        for batch in batches:
            for text in batch.column(0).to_pylist():
                if tokenizer.splits(text):
                    for part in segments(text):
                        seen.update(PATTERN.findall(part))
                if len(seen) > TASK_HELD:
                    seen = Counter(dict(nlargest(TASK_HELD // 2, seen.items(), key=lambda x: x[1])))
        top = nlargest(TASK_ROWS, ((p, n) for p, n in seen.items() if len(p) <= LONGEST_CACHED), key=lambda x: x[1])
        yield pa.RecordBatch.from_arrays([pa.array([p for p, _ in top], pa.string()), pa.array([n for _, n in top], pa.int64())], ["piece", "n"])

    heavy = (
        df.select(text_of(text_col).alias("text")).mapInArrow(summarise, "piece string, n long")
        .groupBy("piece").agg(F.sum("n").alias("n")).orderBy(F.desc("n"), "piece").limit(rows).collect()
    )
    tokenizer = once(LibraryTokenizer, path)
    return {r.piece: len(tokenizer.whole(r.piece)) for r in heavy}


_lookups: dict[tuple[str, int], PieceCache] = {}


def _lookup(path: str, table: dict[str, int]) -> PieceCache:
    """The table and the misses of all tasks of this worker so far; only those of the last table are kept."""
    key = (path, id(table))
    if key not in _lookups:
        tokenizer = once(LibraryTokenizer, path)
        _lookups.clear()
        _lookups[key] = PieceCache(lambda piece: len(tokenizer.ids(piece)), table)
    return _lookups[key]


def count_tokens(df: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text", limit: int = 512, table: dict[str, int] | None = None) -> DataFrame:
    """One row per input row: id, n_bytes, n_tokens, over_limit (n_tokens > limit).

    A null text counts as empty: no bytes, no tokens. A null id stays null;
    repeated rows give repeated results; an empty table gives none. Strings of
    added tokens inside a text are handled as the library's default does: such
    texts, and those with characters outside the compared blocks, are encoded whole.
    """
    ship(df.sparkSession)
    spark = df.sparkSession
    table = frequent_lengths(df, path, text_col) if table is None else table
    shared = spark.sparkContext.broadcast(table)

    def lengths(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokenizer, cache = once(LibraryTokenizer, path), _lookup(path, shared.value)
        for batch in batches:
            counts = []
            for text in batch.column(1).to_pylist():
                if tokenizer.splits(text):
                    counts.append(sum(sum(map(cache.__getitem__, PATTERN.findall(part))) for part in segments(text)))
                else:
                    counts.append(len(tokenizer.whole(text)))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(counts, pa.int64())], ["id", "n_bytes", "n_tokens"])

    source = df.select(F.col(id_col).alias("id"), text_of(text_col).alias("text"), F.octet_length(text_of(text_col)).cast("long").alias("n_bytes"))
    out = source.mapInArrow(lengths, f"id {source.schema['id'].dataType.simpleString()}, n_bytes long, n_tokens long")
    return out.select(F.col("id").alias(id_col), "n_bytes", "n_tokens", (F.col("n_tokens") > limit).alias("over_limit"))
