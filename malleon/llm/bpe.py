"""Byte-level BPE encoding and decoding by overlapping chunks.

Every text is cut into chunks that overlap. Each chunk is pre-tokenised on its own;
boundaries near its start may be wrong, but from the first boundary on that it
shares with the chunk before, both agree, since the pattern looks only forward. The
text is cut at these shared boundaries and the parts between them are encoded. Where
a chunk shares none (one pre-token longer than the overlap), it is joined to the
part before, which is pre-tokenised anew from its own, true, start.

A text's chunks are pre-tokenised in one worker, unless the text is very long: then
it is first cut into blocks in the same way, which meet in parallel, and each block
between two shared boundaries is encoded by chunks. A block that starts inside a
long run of letters, digits, signs or white space finds no boundary before the
run's own end, so what two neighbours share is a true boundary. Decoding
concatenates the raw bytes of the ids.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from malleon.llm.pieces import PATTERN, RankTokenizer
from malleon.llm.runtime import once, ship, text_of, tidy

#: Chunks within a worker, and blocks of very long texts, which go to several.
CHUNK_CHARS, OVERLAP_CHARS = 2_048, 128
BLOCK_CHARS, BLOCK_OVERLAP = 65_536, 1_024


def boundaries(text: str) -> np.ndarray:
    """Where pre-tokens of the text end, found by the pattern from the start of the text."""
    pieces = PATTERN.findall(text)
    return np.cumsum(np.fromiter(map(len, pieces), np.int64, len(pieces)))


def parts(text: str, chunk: int = CHUNK_CHARS, overlap: int = OVERLAP_CHARS) -> list[str]:
    """The text cut where neighbouring chunks agree on a boundary."""
    if len(text) <= chunk:
        return [text]
    out, step = [], chunk - overlap
    begin = 0  # of the part that is not finished, a true boundary
    ends = boundaries(text[:chunk])[:-1]  # the last piece may go on beyond the chunk
    for at in range(step, len(text) - overlap, step):
        fresh = at + boundaries(text[at : at + chunk])
        if at + chunk < len(text):
            fresh = fresh[:-1]
        shared = np.intersect1d(ends, fresh[fresh <= at + overlap], assume_unique=True)
        if len(shared):
            out.append(text[begin : shared[0]])
            begin, ends = int(shared[0]), fresh
        else:
            ends = begin + boundaries(text[begin : at + chunk])[:-1]
    out.append(text[begin:])
    return out


def encoded(tokenizer: RankTokenizer, text: str, chunk: int = CHUNK_CHARS, overlap: int = OVERLAP_CHARS) -> list[int]:
    return [i for part in parts(text, chunk, overlap) for i in tokenizer.whole(part)]


def encode(df: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text", chunk_chars: int = CHUNK_CHARS, overlap_chars: int = OVERLAP_CHARS, block_chars: int = BLOCK_CHARS, block_overlap: int = BLOCK_OVERLAP, keep_ids: bool = False) -> DataFrame:
    """One row per input row: id, n_tokens, ids_sha256 (decimal ids joined by one space), decoded_sha256 (of the decoded bytes).

    With keep_ids also ids (array<int>). A null text is empty: no ids, and the
    digests of nothing. Null ids stay null; repeated rows give repeated results.
    """
    ship(df.sparkSession)
    assert 1 < overlap_chars < chunk_chars and 1 < block_overlap < block_chars
    id_type = df.schema[id_col].dataType.simpleString()
    source = df.select(F.col(id_col).alias("id"), text_of(text_col).alias("text"))
    shape = f"id {id_type}, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids array<int>" * keep_ids

    def whole(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokenizer = once(RankTokenizer, path)
        for batch in batches:
            counts, shas, raw, every = [], [], [], []
            for text in batch.column(1).to_pylist():
                ids = encoded(tokenizer, text, chunk_chars, overlap_chars)
                counts.append(len(ids))
                shas.append(hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest())
                raw.append(hashlib.sha256(tokenizer.decode(ids)).hexdigest())
                if keep_ids:
                    every.append(ids)
            arrays = [batch.column(0), pa.array(counts, pa.int64()), pa.array(shas, pa.string()), pa.array(raw, pa.string())]
            names = ["id", "n_tokens", "ids_sha256", "decoded_sha256"]
            yield pa.RecordBatch.from_arrays(arrays + [pa.array(every, pa.list_(pa.int32()))] * keep_ids, names + ["ids"] * keep_ids)

    short = source.where(F.length("text") <= block_chars).mapInArrow(tidy(whole, RankTokenizer), shape)

    # Rows equal in id and text are encoded once and counted; the group's columns name a long text from here on.
    name = ["id", "h1", "h2", "copies"]
    long = (
        source.where(F.length("text") > block_chars)
        .groupBy("id", F.xxhash64("text").alias("h1"), F.xxhash64(F.lit(1), "text").alias("h2"))
        .agg(F.first("text").alias("text"), F.count(F.lit(1)).alias("copies"))
    )
    step = block_chars - block_overlap
    blocks = long.select(
        *name, F.posexplode(F.transform(F.sequence(F.lit(0), F.length("text") - block_overlap - 1, F.lit(step)), lambda at: F.struct(at.alias("at"), F.substring("text", at + 1, F.lit(block_chars)).alias("body")))).alias("k", "part"),
    ).select(*name, "k", "part.at", "part.body")

    def pretokenise(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            heads, tails = [], []
            col = {n: batch.column(i) for i, n in enumerate(batch.schema.names)}
            for at, body in zip(col["at"].to_pylist(), col["body"].to_pylist(), strict=True):
                inner = boundaries(body)[:-1]  # the last piece may go on beyond the block, or ends with the text
                heads.append((at + inner[inner <= block_overlap]).tolist())
                tails.append((at + inner[inner >= step]).tolist())
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(heads, pa.list_(pa.int32())), pa.array(tails, pa.list_(pa.int32()))], [*batch.schema.names, "heads", "tails"])

    plain = f"id {id_type}, h1 long, h2 long, copies long"
    found = blocks.repartition("id", "h1", "h2", "k").mapInArrow(tidy(pretokenise, RankTokenizer), f"{plain}, k int, at int, body string, heads array<int>, tails array<int>")
    in_order = Window.partitionBy(*name).orderBy("k")
    # cut: the first boundary that this block and the one before share. A block without one joins its predecessor.
    cuts = found.withColumn("cut", F.when(F.col("k") == 0, F.lit(0)).otherwise(F.array_min(F.array_intersect("heads", F.lag("tails").over(in_order)))))
    between = (
        cuts.withColumn("part", F.count("cut").over(in_order.rowsBetween(Window.unboundedPreceding, 0)))
        # what the block adds to the text of its predecessors
        .withColumn("fresh", F.when(F.col("cut").isNotNull(), F.expr("substring(body, cut - at + 1)")).otherwise(F.expr(f"substring(body, {block_overlap + 1})")))
        .groupBy(*name, "part").agg(F.min("cut").alias("cut"), F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("k", "fresh"))), lambda x: x["fresh"]), "").alias("body"))
        .withColumn("end", F.lead("cut").over(Window.partitionBy(*name).orderBy("part")))
        .withColumn("body", F.when(F.col("end").isNotNull(), F.expr("substring(body, 1, end - cut)")).otherwise(F.col("body")))
    )

    def encode_parts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokenizer = once(RankTokenizer, path)
        for batch in batches:
            packed = [np.array(encoded(tokenizer, text, chunk_chars, overlap_chars), "<u4").tobytes() for text in batch.column(5).to_pylist()]
            yield pa.RecordBatch.from_arrays([*batch.columns[:5], pa.array(packed, pa.binary())], [*name, "part", "ids"])

    def assemble(pdf: pd.DataFrame) -> pd.DataFrame:
        tokenizer, ids_sha, raw_sha, n, every = once(RankTokenizer, path), hashlib.sha256(), hashlib.sha256(), 0, []
        for packed in pdf.sort_values("part")["ids"]:
            ids = np.frombuffer(packed, "<u4").tolist()
            ids_sha.update((" " * (n > 0 and len(ids) > 0) + " ".join(map(str, ids))).encode())
            raw_sha.update(tokenizer.decode(ids))
            n += len(ids)
            every += ids if keep_ids else ()
        ident = pdf["id"].iloc[0]
        row = {"id": None if pd.isna(ident) else ident, "n_tokens": n, "ids_sha256": ids_sha.hexdigest(), "decoded_sha256": raw_sha.hexdigest()} | ({"ids": every} if keep_ids else {})
        return pd.DataFrame([row] * int(pdf["copies"].iloc[0]))

    by_part = between.select(*name, "part", "body").mapInArrow(tidy(encode_parts, RankTokenizer), f"{plain}, part long, ids binary")
    out = short.unionByName(by_part.groupBy(*name).applyInPandas(assemble, shape))
    return out.select(F.col("id").alias(id_col), "n_tokens", "ids_sha256", "decoded_sha256", *(["ids"] if keep_ids else []))


def decode(df: DataFrame, path: str, ids_col: str = "ids", out_col: str = "bytes") -> DataFrame:
    """df with the raw bytes of its id arrays. Null arrays give null, empty arrays no bytes; an id outside the vocabulary is an error."""

    ship(df.sparkSession)

    @F.pandas_udf("binary")
    def raw(ids: pd.Series) -> pd.Series:
        tokenizer = once(RankTokenizer, path)
        return ids.map(lambda x: None if x is None else tokenizer.decode(x))

    col: Column = raw(F.col(ids_col).cast("array<int>"))
    return df.withColumn(out_col, col)
