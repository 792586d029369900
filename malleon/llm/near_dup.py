"""SimHash fingerprints, and their links by the generalised pigeonhole principle.

Two fingerprints differ in at most `distance` bits only if, for any parts of the
bits and any thresholds that sum to distance + 1 - parts, some part differs in at
most its own threshold (a part of threshold -1 is not looked at). Correlated bits
go into the same part; the thresholds are allocated by dynamic programming on
estimated probes and candidates; each part is probed by its keys; and candidates
are verified by counting bits. Buckets of more than HOT_BUCKET fingerprints are
divided again on the bits that their key leaves out, by the same principle, until
all are small, so nothing is compared all against all and nothing is left out.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from malleon.llm.components import components
from malleon.llm.runtime import local_rows, row_key, scope, ship, stash, text_of, tidy

BITS, DISTANCE, SHINGLE, SEED = 64, 2, 3, 42
HOT_BUCKET = 4_096
#: Costs of a probe (a row shuffled) and of a candidate (a pair compared), in one unit.
PROBE_COST, CANDIDATE_COST = 1.0, 0.02
LOWER = bytes.maketrans(b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"abcdefghijklmnopqrstuvwxyz")


def shingle_hashes(text: str | None, shingle: int = SHINGLE) -> Iterator[np.ndarray]:
    """XXH64 of each shingle of the text, repeats included, in blocks; fewer words than a shingle: of all of them."""
    words = (text or "").encode().translate(LOWER).split()
    if words:
        n = max(1, len(words) - shingle + 1)
        for at in range(0, n, 1 << 16):
            yield np.fromiter((xxhash.xxh64_intdigest(b" ".join(words[i : i + shingle]), SEED) for i in range(at, min(n, at + (1 << 16)))), np.uint64)


def simhash_of(blocks: list[np.ndarray] | Iterator[np.ndarray]) -> int:
    """Bits that are set in over half of the hashes, as an unsigned number; no hashes: 0."""
    ones, n = np.zeros(BITS, np.int64), 0
    for hashes in blocks:
        ones += np.unpackbits(hashes.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
        n += len(hashes)
    return sum(1 << j for j in np.flatnonzero(2 * ones > n).tolist())


def simhash(text: str | None, shingle: int = SHINGLE) -> int:
    """The fingerprint of one text."""
    return simhash_of(shingle_hashes(text, shingle))


def fingerprints(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = SHINGLE, more: list[Column] = ()) -> DataFrame:
    """id, fp (long with the fingerprint's bits) and the columns `more`, one row per input row."""
    ship(df.sparkSession)
    source = df.select(text_of(text_col).alias("text"), F.col(id_col).alias("id"), *more)
    rest = source.drop("text").schema

    def hashed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            fps = np.array([simhash(t, shingle) for t in batch.column(0).to_pylist()], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([*batch.columns[1:], pa.array(fps)], [*rest.names, "fp"])

    return source.mapInArrow(tidy(hashed), ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in rest) + ", fp long")


def bit_statistics(nodes: DataFrame) -> tuple[int, np.ndarray]:
    """How many fingerprints there are, and for each two bits how many have both set. nodes: fp."""

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        both = np.zeros((BITS, BITS), np.int64)
        n = 0
        for batch in batches:
            fps = batch.column(0).to_numpy().view(np.uint8).reshape(-1, 8)
            bits = np.unpackbits(fps, axis=1, bitorder="little").astype(np.float32)
            both += (bits.T @ bits).astype(np.int64)
            n += len(bits)
        yield pa.RecordBatch.from_arrays([pa.array(np.append(np.arange(BITS * BITS), -1)), pa.array(np.append(both.ravel(), n))], ["cell", "n"])

    sums = dict(nodes.select("fp").mapInArrow(counted, "cell long, n long").groupBy("cell").agg(F.sum("n")).collect())
    return sums.pop(-1, 0), np.array([sums.get(i, 0) for i in range(BITS * BITS)]).reshape(BITS, BITS)


def correlated_parts(n: int, both: np.ndarray, parts: int) -> list[list[int]]:
    """Bits in parts of near equal width, each grown around a bit from those that are most correlated with it."""
    p = np.diag(both) / max(n, 1)
    sd = np.sqrt(np.maximum(p * (1 - p), 1e-9))
    corr = np.abs(both / max(n, 1) - np.outer(p, p)) / np.outer(sd, sd)
    np.fill_diagonal(corr, 0)
    left, out = list(range(BITS)), []
    for k in range(parts):
        width = len(left) // (parts - k)
        part = [max(left, key=lambda b: corr[b][left].max())]
        while len(part) < width:
            part.append(max((b for b in left if b not in part), key=lambda b: corr[b][part].sum()))
        out.append(sorted(part))
        left = [b for b in left if b not in part]
    return out


def pairs_within(n: int, both: np.ndarray, part: list[int], most: int) -> list[float]:
    """Estimated pairs of fingerprints that differ in at most t bits of the part, for t up to `most`.

    The bits of a part are correlated, so their joint distribution is that of a tree:
    each bit depends on the one before it that tells most about it. Two fingerprints
    drawn from it agree or differ bit by bit along the tree; the numbers of bits in
    which they differ are summed from its leaves up, up to `most`.
    """
    n = max(n, 1)
    p = np.clip(np.diag(both)[part] / n, 1e-6, 1 - 1e-6)
    one = np.clip(both[np.ix_(part, part)] / n, 1e-9, 1)
    # joint[i, j, x, y]: the chance that bit i is x and bit j is y
    joint = np.stack([np.stack([1 - p[:, None] - p[None, :] + one, p[None, :] - one], -1), np.stack([p[:, None] - one, one], -1)], -2).clip(1e-9, 1)
    alone = np.stack([1 - p, p], -1)
    told = (joint * np.log(joint / (alone[:, None, :, None] * alone[None, :, None, :]))).sum((-1, -2))
    up, order = {0: -1}, [0]
    while len(order) < len(part):
        left = [i for i in range(len(part)) if i not in up]
        parent, bit = max(((i, j) for i in order for j in left), key=lambda x: told[x])
        up[bit] = parent
        order.append(bit)
    differ = np.zeros((2, 2, most + 1))  # by the values of both fingerprints at a bit: one difference or none
    differ[[0, 1], [0, 1], 0] = 1
    if most:
        differ[[0, 1], [1, 0], 1] = 1
    below = {i: differ.copy() for i in order}
    for i in reversed(order):
        if i:
            given = joint[up[i], i] / joint[up[i], i].sum(1, keepdims=True)
            passed = np.einsum("ac,bd,cdk->abk", given, given, below[i])
            at = below[up[i]]
            below[up[i]] = np.stack([sum(at[:, :, j] * passed[:, :, k - j] for j in range(k + 1)) for k in range(most + 1)], -1)
    chance = np.einsum("a,b,abk->k", alone[0], alone[0], below[0])
    return (np.cumsum(chance) * n * (n - 1) / 2).tolist()


def allocate(costs: list[list[float]], units: int) -> tuple[float, list[int]]:
    """Thresholds, as units minus one, that sum to units - parts at the least cost. costs[part][u]: of giving the part u units."""
    best: list[tuple[float, list[int]]] = [(0.0, [])] + [(math.inf, [])] * units
    for cost in costs:
        best = [min(((best[u - k][0] + cost[k], [*best[u - k][1], k - 1]) for k in range(u + 1)), key=lambda x: x[0]) for u in range(units + 1)]
    return best[units]


def plan_parts(n: int, both: np.ndarray, distance: int, most_parts: int = 6) -> list[tuple[list[int], int]]:
    """Parts of the bits with thresholds of 0 or more: the cheapest of the layouts with 1 to most_parts parts."""
    units = distance + 1

    def layout(m: int) -> tuple[float, list[tuple[list[int], int]]]:
        parts = correlated_parts(n, both, m)
        costs = []
        for part in parts:
            near = pairs_within(n, both, part, distance)
            balls = [sum(math.comb(len(part), j) for j in range(t + 1)) for t in range(units)]
            costs.append([0.0] + [PROBE_COST * n * (1 + (t > 0) * balls[t]) + CANDIDATE_COST * near[t] if t <= len(part) else math.inf for t in range(units)])
        cost, chosen = allocate(costs, units)
        return cost, [(p, t) for p, t in zip(parts, chosen, strict=True) if t >= 0]

    return min((layout(m) for m in range(1, most_parts + 1)), key=lambda x: x[0])[1]


def _signed(mask: int) -> int:
    return mask - (1 << BITS) if mask >> (BITS - 1) else mask


def _mask(bits: list[int]) -> int:
    return _signed(sum(1 << b for b in bits))


def probes(nodes: DataFrame, plan: list[tuple[list[int], int]]) -> DataFrame:
    """Rows (part, key, sub_mask, sub_key, role, fp). role 0: indexed, 1: probing, 2: both."""
    rows = []
    for k, (part, t) in enumerate(plan):
        key = F.col("fp").bitwiseAND(F.lit(_mask(part)))
        flips = [0]
        for _ in range(t):
            flips = sorted({f ^ (1 << b) for f in flips for b in part} | set(flips))
        rows += [(k, key, 2)] if t == 0 else [(k, key, 0), *((k, key.bitwiseXOR(F.lit(_signed(f))), 1) for f in flips)]
    made = F.array(*(F.struct(F.lit(k).alias("part"), key.alias("key"), F.lit(role).alias("role")) for k, key, role in rows))
    return nodes.select(F.explode(made).alias("x"), "fp").select("x.part", "x.key", F.lit(0).cast("long").alias("sub_mask"), F.lit(0).cast("long").alias("sub_key"), "x.role", "fp")


_BUCKET = ["part", "key", "sub_mask", "sub_key"]


def _compare(distance: int):
    """Edges between the fingerprints of each bucket; rows come sorted by bucket."""

    def found(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rest: np.ndarray | None = None
        for batch in batches:
            rows = np.column_stack([batch.column(i).to_numpy().astype(np.int64) for i in range(6)])
            rows = rows if rest is None else np.concatenate([rest, rows])
            last = np.flatnonzero((rows[1:, :4] != rows[:-1, :4]).any(1))
            cut = last[-1] + 1 if len(last) else 0
            rest = rows[cut:]
            if cut:
                yield _edges(rows[:cut], distance)
        if rest is not None and len(rest):
            yield _edges(rest, distance)

    return found


def _edges(rows: np.ndarray, distance: int) -> pa.RecordBatch:
    """A spanning forest of the links in whole buckets, as (a, b)."""
    new = np.append(True, (rows[1:, :4] != rows[:-1, :4]).any(1))
    bucket = np.cumsum(new)
    fp, role = rows[:, 5].view(np.uint64), rows[:, 4]
    widest = int(np.diff(np.append(np.flatnonzero(new), len(rows))).max())
    found = []
    i = np.arange(len(rows))
    for k in range(1, widest):
        i = i[i + k < len(rows)]
        i = i[bucket[i] == bucket[i + k]]
        x = fp[i] ^ fp[i + k]
        hit = (np.bitwise_count(x) <= distance) & (x != 0) & ((role[i] != role[i + k]) | (role[i] == 2))
        found.append(np.column_stack([fp[i[hit]], fp[i[hit] + k]]))
    pairs = np.concatenate(found) if found else np.zeros((0, 2), np.uint64)
    names, at = np.unique(pairs, return_inverse=True)
    at = at.reshape(-1, 2)
    label = np.arange(len(names))
    while True:
        low = np.minimum(label[at[:, 0]], label[at[:, 1]])
        after = label.copy()
        np.minimum.at(after, at[:, 0], low)
        np.minimum.at(after, at[:, 1], low)
        after = after[after]
        if (after == label).all():
            break
        label = after
    tied = np.flatnonzero(label != np.arange(len(names)))
    return pa.RecordBatch.from_arrays([pa.array(names[tied].view(np.int64)), pa.array(names[label[tied]].view(np.int64))], ["a", "b"])


def links(nodes: DataFrame, distance: int = DISTANCE, hot_bucket: int = HOT_BUCKET) -> DataFrame:
    """Edges (a, b) whose components are those of all pairs of distinct fingerprints at most `distance` apart. nodes: fp, each once."""
    ship(nodes.sparkSession)
    n, both = bit_statistics(nodes)
    plan = plan_parts(max(n, 1), both, distance)
    rows = probes(nodes, plan)
    cold: list[DataFrame] = []
    level = 0
    part_masks = [_mask(p) for p, _ in plan]
    while True:
        hot = stash(rows.groupBy(_BUCKET).agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > hot_bucket).drop("n"), f"hot-{level}")
        if hot.isEmpty():
            cold.append(rows)
            break
        level += 1
        cold.append(rows.join(hot, _BUCKET, "left_anti"))
        # The bits outside the key and the divisions so far, in distance + 1 groups: one of them is equal in any two that link.
        masks = [tuple(r) for r in hot.select("part", "sub_mask").distinct().collect()]
        options = []
        for part, sub in masks:
            used = (part_masks[part] | sub) % (1 << BITS)
            free = [b for b in range(BITS) if not used >> b & 1]
            groups = [free[g :: distance + 1] for g in range(distance + 1)]
            options += [(part, sub, _signed(sub % (1 << BITS) | sum(1 << b for b in g))) for g in groups if g]
        finer = local_rows(nodes.sparkSession, options, "part int, sub_mask long, finer long")
        again = rows.join(hot, _BUCKET, "left_semi").join(F.broadcast(finer), ["part", "sub_mask"])
        rows = again.select("part", "key", F.col("finer").alias("sub_mask"), F.col("fp").bitwiseAND(F.col("finer")).alias("sub_key"), "role", "fp")
        rows = stash(rows, f"finer-{level}")
    every = reduce(DataFrame.unionByName, cold)
    sorted_rows = every.repartition(*_BUCKET).sortWithinPartitions(*_BUCKET).select(*_BUCKET, "role", "fp")
    return sorted_rows.mapInArrow(tidy(_compare(distance)), "a long, b long")


def rooted(nodes: DataFrame, edges: DataFrame) -> DataFrame:
    """fp, root, least of every node (fp, least), where roots name the components of the edges (a, b) of fps."""
    with scope(nodes.sparkSession):
        return _rooted(nodes, edges)


def _rooted(nodes: DataFrame, edges: DataFrame) -> DataFrame:
    roots = components(edges.select(_numbered("a").alias("a"), _numbered("b").alias("b")))
    named = nodes.withColumn("node", _numbered("fp")).join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
    return stash(named.select("fp", "root", "least"), "roots", outer=True)


def near_duplicates(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = SHINGLE, distance: int = DISTANCE, hot_bucket: int = HOT_BUCKET, more: list[Column] = ()) -> DataFrame:
    """One row per input row: id, fingerprint (16 hex digits), component_id, and the columns `more`.

    component_id is the smallest id that is reachable by links of at most
    `distance` differing bits, the row itself included. A null text is empty; texts
    without words have fingerprint zero and link like any other. A null id never
    names a component: it gets the smallest id among those reachable, or null if
    there is none. Rows that repeat give repeated results; an empty table gives none.
    """
    marked = stash(fingerprints(df, id_col, text_col, shingle, more), "simhash")
    nodes = stash(marked.groupBy("fp").agg(F.min("id").alias("least")), "nodes")
    named = rooted(nodes, links(nodes.select("fp"), distance, hot_bucket))
    least = named.groupBy("root").agg(F.min("least").alias("component_id"))
    labels = named.join(least, "root").select("fp", "component_id")
    kept = [c for c in marked.columns if c not in ("id", "fp")]
    return marked.join(labels, "fp").select(F.col("id").alias(id_col), F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id", *kept)


def _numbered(c: str) -> Column:
    """Fingerprints with their bits mixed, one to one, so that numbers have no order along paths of links."""
    x = F.col(c)
    x = x.bitwiseXOR(F.shiftleft(x, 13))
    x = x.bitwiseXOR(F.shiftrightunsigned(x, 7))
    return x.bitwiseXOR(F.shiftleft(x, 17))


def keep_first(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = SHINGLE, distance: int = DISTANCE) -> DataFrame:
    """df with one row of each component: see `keep_least`."""
    key = row_key(id_col, text_of(text_col))
    marked = near_duplicates(df, id_col, text_col, shingle, distance, more=key)
    # A component whose rows all have null ids has no name; its fingerprints then stand for it.
    group = F.coalesce(F.col("component_id").cast("string"), F.col("fingerprint"))
    return keep_least(df, marked.select(F.col(id_col).alias("id"), "key_id", "key_text", group.alias("root")), id_col, text_col)


def keep_least(df: DataFrame, classes: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """df with one row of each class: that of the smallest id (null ids last), and of several such rows the one with the least text hash; rows equal in both count as one. classes: id, key_id, key_text, root, a row for each row of df."""
    chosen = classes.groupBy("root").agg(F.min(F.struct(F.col("id").isNull(), F.col("id"), "key_id", "key_text")).alias("k")).select("k.key_id", "k.key_text")
    own = [F.col(c) for c in df.columns]
    rows = df.select(F.struct(*own).alias("own"), *row_key(id_col, text_of(text_col)))
    kept = rows.join(chosen, ["key_id", "key_text"], "left_semi")
    if not classes.groupBy("key_id", "key_text").agg(F.count(F.lit(1)).alias("n")).where("n > 1").isEmpty():
        kept = kept.dropDuplicates(["key_id", "key_text"])
    return kept.select("own.*")
