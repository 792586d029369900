"""Removal of word windows that occur more than once, by a count-min prefilter and one exact grouping.

A window is a run of `window` words. Among its k-grams (k about half the window)
the one with the least hash, leftmost on ties, is the window's anchor: equal
windows have equal anchors at equal places, and neighbouring windows mostly share
one. So a sketch that counts each anchor once overestimates the counts of all
windows, and it holds about a tenth of what a sketch of windows would.

Pass one: each task adds its anchors to sparse count-min sketches with counters
that stop at two; these are merged by sketch block. Pass two: windows whose anchor
is estimated as repeated, and only these, go to an exact grouping by 96 bits of
hash. Within a task equal windows are found before the shuffle and go out once, so
a passage in a third of all documents is no hot key. What comes back to each
document are runs of window starts.

The merged sketch is broadcast while it has at most 2**MOST_BITS counters a row.
Larger inputs need a larger one: its counters then stay where they are, as rows of a
shuffled table, one for each counter in use, and each document gets those of its own
that reached two. So the prefilter is as sharp at any size.

Windows with one anchor meet in one bucket, different ones too. A bucket of more than
WINDOWS_A_BUCKET windows is split by the windows' own hashes.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from malleon.llm.runtime import row_key, ship, stash, text_of, tidy
from malleon.llm.words import FACTOR, OTHER_FACTOR, HashedWords, mix, rolled

WINDOW = 35
#: The sketch: two rows of 2**bits counters. bits follows the input from the lower one on; up to the upper one the sketch is broadcast (64 MB).
LEAST_BITS, MOST_BITS = 16, 28
BLOCK_BITS = 14
ANCHORS_HELD = 500_000
WINDOWS_HELD = 250_000
#: Candidate windows that one group of the exact grouping takes on average.
WINDOWS_A_BUCKET, LEAST_BUCKETS = 400_000, 256
#: Documents are hashed in stretches of so many words, which overlap by a window.
STRETCH = 1 << 19
_LOW20 = np.uint64((1 << 20) - 1)


def _least(x: np.ndarray, width: int) -> np.ndarray:
    """The least of each `width` consecutive numbers."""
    n, span = len(x) - width + 1, 1
    while 2 * span <= width:
        x = np.minimum(x[:-span], x[span:])
        span *= 2
    return np.minimum(x[:n], x[width - span : width - span + n])


def windows(h: np.ndarray, window: int, stretch: int = STRETCH) -> Iterator[tuple[int, np.ndarray, np.ndarray, np.ndarray]]:
    """For stretches of a text: where it starts, its word hashes, each window's anchor hash (44 bits) and each window's anchor place in the text."""
    k = (window + 1) // 2
    for at in range(0, max(1, len(h) - window + 1), stretch):
        part = h[at : at + stretch + window - 1]
        if len(part) < window:
            return
        grams = mix(rolled(part, k, FACTOR))
        place = np.arange(len(grams), dtype=np.uint64)
        least = _least((grams & ~_LOW20) | place, window - k + 1)
        yield at, part, least >> np.uint64(20), (least & _LOW20).astype(np.int64) + at


def _cells(anchors: np.ndarray, bits: int) -> list[np.ndarray]:
    """The cell of each anchor in either row of the sketch; the second row's cells follow the first's."""
    a = mix(anchors * np.uint64(FACTOR) + np.uint64(OTHER_FACTOR))
    shift = np.uint64(64 - bits)
    return [a >> shift, ((a * np.uint64(OTHER_FACTOR)) >> shift) + np.uint64(1 << bits)]


def _add(counts: np.ndarray, cells: np.ndarray, twice: bool) -> None:
    """Adds to saturating counters; cells holds no cell twice."""
    counts[cells] = 2 if twice else np.minimum(counts[cells] + 1, 2)


def sketch(df: DataFrame, window: int, bits: int, stretch: int = STRETCH) -> np.ndarray:
    """One bit for each counter of the merged sketch: whether it reached two. df: text."""
    part_bits = max(min(BLOCK_BITS, bits), bits - 6)  # a task sends a row for each of up to 128 parts of the sketch

    def sparse(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        word_hashes, held, size = HashedWords(), [], 0

        def flush() -> Iterator[pa.RecordBatch]:
            anchors = np.concatenate(held)
            held.clear()
            for cells in _cells(anchors, bits):
                cell, n = np.unique(cells, return_counts=True)
                wide = np.uint64(part_bits)
                edge = np.flatnonzero(np.diff(cell >> wide, prepend=np.uint64(1 << 63)))
                parts = np.split(np.arange(len(cell)), edge[1:])
                low = (cell & ((np.uint64(1) << wide) - np.uint64(1))).astype("<u4")
                yield pa.RecordBatch.from_arrays(
                    [pa.array([int(cell[p[0]] >> wide) for p in parts], pa.int32()), pa.array([low[p][n[p] == 1].tobytes() for p in parts], pa.binary()), pa.array([low[p][n[p] > 1].tobytes() for p in parts], pa.binary())],
                    ["block", "once", "twice"],
                )

        for batch in batches:
            for text in batch.column(0).to_pylist():
                for _, _, anchor, place in windows(word_hashes(text.encode())[1], window, stretch):
                    new = np.flatnonzero(np.diff(place, prepend=-1))
                    held.append(anchor[new])
                    size += len(new)
                if size >= ANCHORS_HELD:
                    yield from flush()
                    size = 0
        if size:
            yield from flush()

    def merge(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        """Blocks come in order; one is held at a time."""
        now, counts = None, np.zeros(0, np.uint8)
        for frame in frames:
            for b, once, twice in zip(frame["block"], frame["once"], frame["twice"], strict=True):
                if b != now:
                    if now is not None:
                        yield pd.DataFrame({"block": [now], "bits": [np.packbits(counts == 2).tobytes()]})
                    now, counts = b, np.zeros(1 << part_bits, np.uint8)
                _add(counts, np.frombuffer(once, "<u4"), False)
                _add(counts, np.frombuffer(twice, "<u4"), True)
        if now is not None:
            yield pd.DataFrame({"block": [now], "bits": [np.packbits(counts == 2).tobytes()]})

    out = np.zeros(2 << bits >> 3, np.uint8)
    part = 1 << part_bits >> 3
    merged = df.mapInArrow(tidy(sparse), "block int, once binary, twice binary").repartition("block").sortWithinPartitions("block").mapInPandas(merge, "block int, bits binary")
    for row in merged.toLocalIterator():
        out[row.block * part : row.block * part + part] = np.frombuffer(row.bits, np.uint8)
    return out


def _runs(doc: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Sorted (doc, at) as runs of consecutive places: doc, first place, length."""
    new = np.flatnonzero((np.diff(doc, prepend=-1) != 0) | (np.diff(at, prepend=-2) != 1))
    return doc[new], at[new], np.diff(np.append(new, len(doc)))


def _pairs(start: np.ndarray, length: np.ndarray) -> bytes:
    return np.column_stack([start, length]).astype("<i4").tobytes()


_BACK = "bucket int, key_id long, key_text long, runs binary, many binary, docs binary, spans binary, hashes binary"


def counters(source: DataFrame, window: int, bits: int, stretch: int = STRETCH) -> DataFrame:
    """key_id, key_text, cells (array<long>): for each row key the counters its anchors fall on that reached two, of one row of 2**bits. Rows without any are left out. source: key_id, key_text, text."""

    def cells(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        word_hashes = HashedWords()
        for batch in batches:
            rows = [[], [], [], []]
            for a, b, text in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                anchors = [anchor[np.flatnonzero(np.diff(place, prepend=-1))] for _, _, anchor, place in windows(word_hashes(text.encode())[1], window, stretch)]
                cell, n = np.unique(_cells(np.concatenate(anchors), bits)[0], return_counts=True) if anchors else (np.zeros(0, np.uint64), np.zeros(0, int))
                for column, x in zip(rows, (np.full(len(cell), a), np.full(len(cell), b), cell.view(np.int64), np.minimum(n, 2)), strict=True):
                    column.append(x)
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate([np.zeros(0, np.int64), *x])) for x in rows], ["key_id", "key_text", "cell", "n"])

    own = stash(source.mapInArrow(tidy(cells), "key_id long, key_text long, cell long, n long"), "counters")
    twice = own.groupBy("cell").agg(F.sum("n").alias("n")).where("n > 1").select("cell")
    return own.select("key_id", "key_text", "cell").distinct().join(twice, "cell").groupBy("key_id", "key_text").agg(F.collect_list("cell").alias("cells"))


def repeated_runs(df: DataFrame, window: int = WINDOW, id_col: str = "doc_id", text_col: str = "text", bits: int | None = None, stretch: int = STRETCH, most_bits: int = MOST_BITS, bucket_windows: int = WINDOWS_A_BUCKET) -> DataFrame:
    """key_id, key_text and runs (set of packed (start, length) pairs of int32) of repeated windows, one row per row key that has any, however many rows share it."""
    ship(df.sparkSession)
    spark = df.sparkSession
    source = df.select(*row_key(id_col, text_of(text_col)), text_of(text_col).alias("text")).where(F.length("text") >= 2 * window - 1)
    chars = source.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    # about one anchor in ten words of six bytes, eight counters for each
    bits = bits or max(LEAST_BITS, int(chars // 15).bit_length())
    buckets = max(LEAST_BUCKETS, int(chars) // 24 // bucket_windows)
    small = bits <= most_bits
    repeated = spark.sparkContext.broadcast(sketch(source.select("text"), window, bits, stretch)) if small else None
    if not small:
        reached = counters(source, window, min(bits, 63), stretch)
        # Of rows that share a key every one is needed: it is its own copy.
        source = source.join(reached, ["key_id", "key_text"]).select("key_id", "key_text", "text", "cells")

    def candidates(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        word_hashes, seen = HashedWords(), repeated.value if repeated else None
        keys: list[tuple[int, int]] = []
        held: list[tuple[np.ndarray, ...]] = []
        size = 0

        def flush() -> Iterator[pa.RecordBatch]:
            nonlocal size
            anchor, h1, h2, doc, at = (np.concatenate(x) for x in zip(*held, strict=True))
            order = np.lexsort((h2, h1))
            s1, s2 = h1[order], h2[order]
            first = np.flatnonzero(np.append(True, (s1[1:] != s1[:-1]) | (s2[1:] != s2[:-1])))
            n = np.diff(np.append(first, len(order)))
            here = np.zeros(len(order), bool)
            here[order] = np.repeat(n > 1, n)
            known = np.flatnonzero(here)  # in order of document and place
            rows: dict[str, list] = {k: [] for k in ("bucket", "key_id", "key_text", "runs", "many", "docs", "spans", "hashes")}

            def row(**x) -> None:
                for k, column in rows.items():
                    column.append(x.get(k))

            for d in np.split(known, np.flatnonzero(np.diff(doc[known])) + 1) if len(known) else []:
                _, start, length = _runs(doc[d], at[d])
                row(bucket=-1, key_id=keys[doc[d[0]]][0], key_text=keys[doc[d[0]]][1], runs=_pairs(start, length))
            bucket = (mix(anchor) % np.uint64(buckets)).astype(np.int64)
            one = np.zeros(len(order), bool)
            one[order[first[n > 1]]] = True  # one of each group that repeats here
            alone = ~here
            out = np.flatnonzero(alone | one)
            out = out[np.argsort(bucket[out], kind="stable")]
            for b in np.split(out, np.flatnonzero(np.diff(bucket[out])) + 1):
                m, s = b[one[b]], b[alone[b]]
                pack = lambda i: h1[i].astype("<u8").tobytes() + h2[i].astype("<u4").tobytes()
                d, start, length = _runs(doc[s], at[s])
                used, d = np.unique(d, return_inverse=True)
                row(bucket=int(bucket[b[0]]), many=pack(m), hashes=pack(s), spans=np.column_stack([d, start, length]).astype("<i4").tobytes() if len(s) else b"", docs=np.array([keys[x] for x in used.tolist()], "<i8").tobytes())
            held.clear()
            keys.clear()
            size = 0
            kinds = [pa.int32(), pa.int64(), pa.int64()] + [pa.binary()] * 5
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(rows.values(), kinds, strict=True)], list(rows))

        for batch in batches:
            for a, b, text, *own in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                _, h = word_hashes(text.encode())
                for begin, part, anchor, _ in windows(h, window, stretch):
                    if own:
                        hit = np.isin(_cells(anchor, min(bits, 63))[0].view(np.int64), own[0])
                    else:
                        hit = np.ones(len(anchor), bool)
                        for cell in _cells(anchor, bits):
                            hit &= (seen[(cell >> np.uint64(3)).astype(np.int64)] >> (7 - (cell & np.uint64(7)).astype(np.uint8))) & 1 == 1
                    if not hit.any():
                        continue
                    i = np.flatnonzero(hit)
                    held.append((anchor[i], mix(rolled(part, window, FACTOR)[i]), mix(rolled(part, window, OTHER_FACTOR)[i]) & np.uint64(0xFFFFFFFF), np.full(len(i), len(keys), np.int64), i + begin))
                    size += len(i)
                keys.append((a, b))
                if size >= WINDOWS_HELD:
                    yield from flush()
        if size:
            yield from flush()

    def unpacked(many: pd.Series, hashes: pd.Series, spans: pd.Series, keys: pd.Series) -> tuple[np.ndarray, ...]:
        """Of packed rows the windows' h1, h2, weight, document (a place in the last array, -1 for none) and start, and the documents' keys."""
        h1, h2, weight, where, docs, starts = ([np.zeros(0, t)] for t in ("<u8", "<u4", int, int, int, int))
        docs = [np.zeros((0, 2), np.int64)]
        base = 0
        for several, alone, packed, key in zip(many, hashes, spans, keys, strict=True):
            for raw, w in ((several, 2), (alone, 1)):
                n = len(raw) // 12
                h1.append(np.frombuffer(raw, "<u8", n))
                h2.append(np.frombuffer(raw, "<u4", n, 8 * n))
                weight.append(np.full(n, w))
                if w == 2:
                    where.append(np.full(n, -1))
                    starts.append(np.zeros(n, np.int64))
            span, key = np.frombuffer(packed, "<i4").reshape(-1, 3).astype(np.int64), np.frombuffer(key, "<i8").reshape(-1, 2)
            where.append(np.repeat(span[:, 0] + base, span[:, 2]))
            starts.append(np.repeat(span[:, 1] - np.cumsum(span[:, 2]) + span[:, 2], span[:, 2]) + np.arange(span[:, 2].sum()))
            docs.append(key)
            base += len(key)
        return tuple(np.concatenate(x) for x in (h1, h2, weight, where, starts, docs))

    def split(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        """Rows of large buckets, each as several rows by the windows' own hashes."""
        for frame in frames:
            rows = []
            for r in frame.itertuples(index=False):
                h1, h2, weight, where, starts, docs = unpacked(*(pd.Series([x]) for x in (r.many, r.hashes, r.spans, r.docs)))
                sub = (mix(h1) % np.uint64(r.subs)).astype(np.int64)
                for k in np.unique(sub).tolist():
                    m, s = np.flatnonzero((sub == k) & (weight == 2)), np.flatnonzero((sub == k) & (weight == 1))
                    pack = lambda i: h1[i].astype("<u8").tobytes() + h2[i].astype("<u4").tobytes()  # noqa: B023, E731
                    d, start, length = _runs(where[s], starts[s])
                    used, d = np.unique(d, return_inverse=True)
                    rows.append((r.bucket, k, pack(m), docs[used].astype("<i8").tobytes(), np.column_stack([d, start, length]).astype("<i4").tobytes(), pack(s)))
            yield pd.DataFrame(rows, columns=["bucket", "sub", "many", "docs", "spans", "hashes"])

    def resolve(pdf: pd.DataFrame) -> pd.DataFrame:
        """Exact groups of one bucket: windows that occur in more than one row of it, or are marked as repeated by one."""
        h1, h2, weight, where, starts, docs = unpacked(pdf["many"], pdf["hashes"], pdf["spans"], pdf["docs"])
        order = np.lexsort((h2, h1))
        s1, s2 = h1[order], h2[order]
        first = np.flatnonzero(np.append(True, (s1[1:] != s1[:-1]) | (s2[1:] != s2[:-1])))
        n = np.diff(np.append(first, len(order)))
        hit = np.zeros(len(order), bool)
        hit[order] = np.repeat(np.add.reduceat(weight[order], first) > 1, n)
        i = np.flatnonzero(hit & (where >= 0))
        i = i[np.lexsort((starts[i], where[i]))]
        d, start, length = _runs(where[i], starts[i])
        out = [(docs[d[x[0]]][0], docs[d[x[0]]][1], _pairs(start[x], length[x])) for x in np.split(np.arange(len(d)), np.flatnonzero(np.diff(d)) + 1) if len(x)]
        return pd.DataFrame(out, columns=["key_id", "key_text", "runs"])

    found = stash(source.mapInArrow(tidy(candidates), _BACK), "windows")
    near = found.where("bucket < 0").select("key_id", "key_text", "runs")
    size = ((F.length("many") + F.length("hashes")) / 12).cast("long")
    large = found.where("bucket >= 0").groupBy("bucket").agg(F.sum(size).alias("n")).where(F.col("n") > 2 * bucket_windows).select("bucket", F.ceil(F.col("n") / bucket_windows).cast("int").alias("subs"))
    large = stash(large, "large")
    packed = found.where("bucket >= 0").select("bucket", F.lit(0).alias("sub"), "many", "docs", "spans", "hashes")
    if not large.isEmpty():
        parts = found.join(large, "bucket").select("bucket", "subs", "many", "docs", "spans", "hashes").mapInPandas(split, "bucket int, sub int, many binary, docs binary, spans binary, hashes binary")
        packed = packed.join(large, "bucket", "left_anti").unionByName(parts)
    far = packed.groupBy("bucket", "sub").applyInPandas(resolve, "key_id long, key_text long, runs binary")
    return near.unionByName(far).groupBy("key_id", "key_text").agg(F.collect_set("runs").alias("runs"))


def covered(n_words: int, runs: list[bytes] | None, window: int) -> np.ndarray:
    """Which words lie in a repeated window."""
    edge = np.zeros(n_words + 1, np.int32)
    for packed in runs or []:
        start, length = np.frombuffer(packed, "<i4").reshape(-1, 2).astype(np.int64).T
        np.add.at(edge, start, 1)
        np.add.at(edge, start + length + window - 1, -1)
    return np.cumsum(edge[:-1]) > 0


def cleaned(df: DataFrame, window: int = WINDOW, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """df with texts rid of repeated windows: what is left, joined by one space. Texts that lose nothing, and null ones, stay as they are."""
    runs = repeated_runs(df, window, id_col, text_col)

    @F.pandas_udf("string")
    def left(texts: pd.Series, found: pd.Series) -> pd.Series:
        out = []
        for text, packed in zip(texts, found, strict=True):
            if packed is not None:
                words = text.encode().split()
                drop = covered(len(words), list(packed), window)
                text = b" ".join(w for w, d in zip(words, drop.tolist(), strict=True) if not d).decode()
            out.append(text)
        return pd.Series(out, dtype=object)

    rows = df.select(F.struct(*(F.col(c) for c in df.columns if c != text_col)).alias("own"), F.col(text_col).alias("text"), *row_key(id_col, text_of(text_col)))
    joined = rows.join(runs, ["key_id", "key_text"], "left")
    text = F.when(F.col("runs").isNull(), F.col("text")).otherwise(left("text", "runs"))
    return joined.select("own", text.alias("text")).select(*(F.col(f"own.`{c}`") if c != text_col else F.col("text").alias(text_col) for c in df.columns))


def dedup(df: DataFrame, window: int = WINDOW, id_col: str = "doc_id", text_col: str = "text", keep_text: bool = False, stretch: int = STRETCH) -> DataFrame:
    """One row per input row: id, n_words, n_removed, kept_sha256, and with keep_text the kept words joined by one space.

    Removed is each word covered by a window whose words also start anywhere else.
    A null text has no words; its digest is that of nothing. Null ids stay null.
    Rows that repeat in full are windows of each other, as any two copies are.
    Texts shorter than a window lose nothing.
    """
    runs = repeated_runs(df, window, id_col, text_col, stretch=stretch)
    id_type = df.schema[id_col].dataType.simpleString()
    source = df.select(F.col(id_col).alias("id"), *row_key(id_col, text_of(text_col)), text_of(text_col).alias("text"))

    def apply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            total, gone, sha, kept = [], [], [], []
            for text, found in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                words = text.encode().split()
                if found:
                    drop = covered(len(words), found, window)
                    left = [w for w, d in zip(words, drop.tolist(), strict=True) if not d]
                else:
                    left = words
                total.append(len(words))
                gone.append(len(words) - len(left))
                out = b" ".join(left)
                sha.append(hashlib.sha256(out).hexdigest())
                if keep_text:
                    kept.append(out.decode() if found else text)
            arrays = [batch.column(0), pa.array(total, pa.int64()), pa.array(gone, pa.int64()), pa.array(sha, pa.string())]
            yield pa.RecordBatch.from_arrays(arrays + [pa.array(kept, pa.string())] * keep_text, ["id", "n_words", "n_removed", "kept_sha256"] + ["kept_text"] * keep_text)

    joined = source.join(runs, ["key_id", "key_text"], "left").select("id", "text", "runs")
    out = joined.mapInArrow(tidy(apply), f"id {id_type}, n_words long, n_removed long, kept_sha256 string" + ", kept_text string" * keep_text)
    return out.withColumnRenamed("id", id_col)
