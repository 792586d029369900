"""Groups of texts whose shingle sets are alike to a given degree, for cases that a few differing SimHash bits cannot reach.

At a similarity of 0.8 on five-word shingles, 64-bit SimHash fingerprints differ in
about ten bits, and any exact probing of ten bits costs a fixed share of all pairs.
So here two searches propose pairs: near_dup finds fingerprints that differ in at
most two bits, and MinHash bands those that are further apart. Signatures leave out
band pairs that are far from alike, and the exact Jaccard similarity of the texts'
shingle hashes decides on every pair, whoever proposed it.

Equal texts are one node from the start. In a bucket of a band the first node
leads, the nodes like it follow it, the next node that does not leads the rest, and
so on: a group of g like texts costs g comparisons and g links, not g squared. This
is done first within each task, where texts are at hand, and only leaders go on to
meet those of other tasks, so that a group in very many rows meets in no single
task. Signatures choose which of those are worth a comparison; texts travel only for
these pairs. What that links is then settled: in every bucket that still has nodes
of several groups, each node is compared with all nodes of the other groups, a
follower like any other, so that every two nodes that share a band are verified or
already connected. A bucket is cut into cells of few nodes for it, and a pair that
shares several buckets is looked at in the first.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from malleon.llm.near_dup import DISTANCE, LOWER, links, rooted, simhash_of
from malleon.llm.runtime import BATCH_ROWS, once, row_key, scope, ship, stash, text_of, tidy
from malleon.llm.words import FACTOR, HashedWords, mix, rolled

SHINGLE, SIMILARITY = 5, 0.8
BANDS, ROWS = 16, 5
#: Signature bytes of a text; a pair whose estimate is over SLACK below the similarity asked for is not compared exactly.
SIGNATURE, SLACK = 256, 0.10
#: Rows and characters that a task links among themselves at a time.
NODES_HELD, CHARS_HELD = 4_000, 16 << 20
PAIRS_KNOWN = 200_000
#: Nodes of a bucket's largest group, and of its other groups, that meet in one cell; partners that a text meets in one task.
CELL_NODES, PARTNERS = 1_000, 500
_rng = np.random.default_rng(20_240)
_A = _rng.integers(0, 1 << 63, SIGNATURE, np.uint64) | np.uint64(1)
_B = _rng.integers(0, 1 << 63, SIGNATURE, np.uint64)


def minhashes(hashes: np.ndarray) -> np.ndarray:
    """SIGNATURE minima of the hashes under as many maps; no hashes: all ones."""
    out = np.full(SIGNATURE, np.uint64((1 << 64) - 1))
    for at in range(0, len(hashes), 256):
        out = np.minimum(out, (hashes[at : at + 256, None] * _A + _B).min(0))
    return out


def estimate(a: np.ndarray, many: np.ndarray) -> np.ndarray:
    """Estimated similarity of one signature with each of many, from bytes that agree, less those that agree by chance."""
    same = (many == a).mean(1)
    return (same - 1 / 256) / (1 - 1 / 256)


def jaccard(a: np.ndarray, many: list[np.ndarray]) -> np.ndarray:
    """Similarity of one sorted set of hashes with each of many; two empty sets are alike."""
    sizes = np.array([len(m) for m in many], np.int64)
    if not len(a):
        return (sizes == 0).astype(float)
    flat = np.concatenate(many) if many else a[:0]
    hit = a[np.minimum(np.searchsorted(a, flat), len(a) - 1)] == flat
    both = np.diff(np.append(0, np.cumsum(hit))[np.append(0, np.cumsum(sizes))])
    return both / (len(a) + sizes - both)


def word_shingles(text: str, shingle: int) -> np.ndarray:
    """A hash of each run of `shingle` words (A-Z in lower case), repeats included; of fewer words, of all of them."""
    _, words = once(HashedWords)(text.encode().translate(LOWER))
    if not len(words):
        return words
    width = min(shingle, len(words))
    return mix(rolled(words, width, FACTOR) + np.uint64(width))


def shingle_set(text: str, shingle: int) -> np.ndarray:
    return np.unique(word_shingles(text, shingle))


class Nodes:
    """Signatures and band keys of some nodes, and a function that gives a node's shingle set: which nodes are like a given one. `known` keeps what was compared, as pairs meet in several bands."""

    def __init__(self, sig: np.ndarray, keys: np.ndarray, similarity: float, sets: Callable[[int], np.ndarray] | None = None):
        self.sig, self.keys, self.similarity, self.sets = sig, keys, similarity, sets
        self.known: dict[tuple[int, int], bool] = {}

    def promising(self, one: int, many: np.ndarray) -> np.ndarray:
        return estimate(self.sig[one], self.sig[many]) >= self.similarity - SLACK

    def met_before(self, one: int, many: np.ndarray, band: int) -> np.ndarray:
        """Which share the bucket of a band before this one, so that they are compared there."""
        return (self.keys[many, :band] == self.keys[one, :band]).any(1)

    def alike(self, one: int, many: np.ndarray) -> np.ndarray:
        if len(self.known) > PAIRS_KNOWN:
            self.known.clear()
        out = self.promising(one, many)
        near = many[out]
        fresh = [m for m in near.tolist() if (one, m) not in self.known]
        for at in range(0, len(fresh), 256):
            part = fresh[at : at + 256]
            self.known.update(zip([(one, m) for m in part], (jaccard(self.sets(one), [self.sets(m) for m in part]) >= self.similarity).tolist(), strict=True))
        out[out] = [self.known[one, m] for m in near.tolist()]
        return out


def _led(bucket: np.ndarray, like: Callable[[int, np.ndarray], np.ndarray], order: np.ndarray) -> np.ndarray:
    """For nodes sorted by bucket, the index of each node's leader (its own if it leads). order: the numbers by which `like` knows them."""
    lead = np.arange(len(bucket))
    edges = np.append(np.flatnonzero(np.append(True, bucket[1:] != bucket[:-1])), len(bucket))
    for lo, hi in zip(edges, edges[1:], strict=False):
        rest = np.arange(lo, hi)
        while len(rest) > 1:
            near = like(int(order[rest[0]]), order[rest[1:]])
            lead[rest[1:][near]] = rest[0]
            rest = rest[1:][~near]
    return lead


def _others(root: np.ndarray) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """For the nodes of a bucket, but not those of its commonest root: the node, the nodes after it that have other roots now, and the roots, which the caller may change."""
    _, label, n = np.unique(root, return_inverse=True, return_counts=True)
    order = np.argsort(label == n.argmax(), kind="stable")
    label = label[order]
    for i in range(len(root) - int(n.max())):
        rest = i + 1 + np.flatnonzero(label[i + 1 :] != label[i])
        if len(rest):
            yield int(order[i]), order[rest], _Labels(label, i, rest)


class _Labels:
    """The roots of a bucket while links are found in it."""

    def __init__(self, label: np.ndarray, one: int, rest: np.ndarray):
        self.label, self.one, self.rest = label, one, rest

    def first_of_each(self, near: np.ndarray) -> np.ndarray:
        """Of the flagged nodes one of each root, whose roots become that of the first node: one link joins two groups."""
        at = self.rest[near]
        _, first = np.unique(self.label[at], return_index=True)
        self.label[np.isin(self.label, self.label[at])] = self.label[self.one]
        return np.flatnonzero(near)[first]


def _cells(placed: DataFrame, cell_nodes: int) -> DataFrame:
    """band, x, p, q, y: the buckets with several roots, cut into cells (p, q) so that any two nodes of different roots meet in one; with their roots.

    The nodes of the commonest root are dealt to slices, those of the others to slices
    of their own; each slice of the one meets each of the other, and the latter meet
    one another. placed: y, root, band, x, each node once in a band.
    """
    bucket = ["band", "x"]
    mixed = placed.groupBy(bucket).agg(F.min("root").alias("lo"), F.max("root").alias("hi")).where("lo <> hi").select(bucket)
    several = stash(placed.join(mixed, bucket, "left_semi"), "several")
    sizes = several.groupBy(*bucket, "root").agg(F.count(F.lit(1)).alias("n"))
    top = sizes.groupBy(bucket).agg(F.max(F.struct("n", "root")).alias("top"), F.sum("n").alias("n"))
    slices = lambda n: F.ceil(n / F.lit(cell_nodes)).cast("int")
    top = top.select(*bucket, F.col("top.root").alias("major"), slices(F.col("top.n")).alias("s"), slices(F.col("n") - F.col("top.n")).alias("t"))
    own = lambda n: F.pmod(F.xxhash64(F.lit(7), "y"), F.col(n)).cast("int")
    cell = lambda p, q: F.struct(p.cast("int").alias("p"), q.cast("int").alias("q"))
    t, s = F.sequence(F.lit(0), F.col("t") - 1), F.sequence(F.lit(0), F.col("s") - 1)
    of_major = F.transform(t, lambda j: cell(own("s"), F.col("s") + j))
    of_minor = F.concat(
        F.transform(s, lambda i: cell(i, F.col("s") + own("t"))),
        F.transform(F.filter(t, lambda j: j != own("t")), lambda j: cell(F.col("s") + F.least(j, own("t")), F.col("s") + F.greatest(j, own("t")))),
    )
    met = several.join(top, bucket).withColumn("cell", F.explode(F.when(F.col("root") == F.col("major"), of_major).otherwise(of_minor)))
    return met.select(*bucket, "cell.p", "cell.q", "y", "root")


def _sources(df: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """id, key_id, key_text, node, text. A node number is a hash of the text; where different texts share one, which a second hash tells, both hashes are mixed into it."""
    text = text_of(text_col)
    rows = df.select(F.col(id_col).alias("id"), *row_key(id_col, text), F.xxhash64(F.lit(1), text).alias("node"), F.xxhash64(F.lit(2), text).alias("second"), text.alias("text"))
    clash = stash(rows.groupBy("node").agg(F.min("second").alias("lo"), F.max("second").alias("hi")).where("lo <> hi").select("node", F.lit(True).alias("clash")), "clash")
    if not clash.isEmpty():
        rows = rows.join(clash, "node", "left").withColumn("node", F.when(F.col("clash"), F.xxhash64("node", "second", F.lit(3))).otherwise(F.col("node")))
    return rows.select("id", "key_id", "key_text", "node", "text")


_SIGNED = "key_id long, key_text long, node long, fp long, sig binary, bands array<long>, lead array<long>"


def _signed(shingle: int, similarity: float) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Rows (id, key_id, key_text, node, text) to those of _SIGNED; lead: for each band the node that a row's node follows among those of its task, or itself."""

    def made(held: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = pa.Table.from_batches(held).combine_chunks()
        node, first, back = np.unique(t["node"].to_numpy(), return_index=True, return_inverse=True)
        fps, sigs, bands, sets = [], [], [], []
        for text in t["text"].take(pa.array(first)).to_pylist():
            hashes = word_shingles(text, shingle)
            fps.append(simhash_of([hashes[at : at + (1 << 16)] for at in range(0, len(hashes), 1 << 16)]))
            sets.append(np.unique(hashes))
            low = minhashes(sets[-1])
            # minima are small numbers: their high bits say nothing, so the byte is taken from a product
            sigs.append(((low * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(56)).astype(np.uint8))
            bands.append(low[: BANDS * ROWS].reshape(BANDS, ROWS))
        keys = _band_keys(np.array(bands))
        nodes = Nodes(np.array(sigs), keys, similarity, sets.__getitem__)
        lead = np.empty((len(node), BANDS), np.int64)
        for band in range(BANDS):
            order = np.argsort(keys[:, band], kind="stable")
            lead[order, band] = node[order[_led(keys[order, band], nodes.alike, order)]]
        at = pa.array(back)
        of_node = [pa.array(np.array(fps, np.uint64).view(np.int64)), pa.array([x.tobytes() for x in sigs], pa.binary()), pa.array(list(keys), pa.list_(pa.int64())), pa.array(list(lead), pa.list_(pa.int64()))]
        out = pa.table([*(t[c] for c in t.column_names[:4]), *(x.take(at) for x in of_node)], [*t.column_names[:4], "fp", "sig", "bands", "lead"])
        return iter(out.to_batches(BATCH_ROWS))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        for batch in batches:
            if batch.num_rows:
                held.append(batch)
            if sum(b.num_rows for b in held) >= NODES_HELD or sum(pc.sum(pc.utf8_length(b["text"])).as_py() for b in held) >= CHARS_HELD:
                yield from made(held)
                held = []
        if held:
            yield from made(held)

    return run


def _matrices(t: pa.Table) -> tuple[np.ndarray, np.ndarray]:
    return np.frombuffer(b"".join(t["sig"].to_pylist()), np.uint8).reshape(-1, SIGNATURE), np.array(t["bands"].to_pylist(), np.int64).reshape(-1, BANDS)


def _proposed(similarity: float):
    """Sorted rows (x, s, y, sig, bands) of leaders to pairs (a, b): each bucket's leaders again lead and follow, now by signatures."""

    def pairs(t: pa.Table, bucket: np.ndarray) -> pa.RecordBatch:
        node = t["y"].to_numpy()
        lead = _led(bucket, Nodes(*_matrices(t), similarity).promising, np.arange(len(node)))
        follows = np.flatnonzero(lead != np.arange(len(lead)))
        return pa.RecordBatch.from_arrays([pa.array(node[lead[follows]]), pa.array(node[follows])], ["a", "b"])

    return lambda batches: _by_bucket(batches, ["x", "s"], pairs)


def _verified(shingle: int, similarity: float):
    """Sorted rows (a, s, tail, y, text), where text a comes before its partners, to the pairs (a, b) that are alike."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, own = None, np.zeros(0, np.uint64)
        for batch in batches:
            a, b = [], []
            for key, slice_, tail, y, text in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if not tail:
                    now, own = (key, slice_), shingle_set(text, shingle)
                elif now == (key, slice_) and jaccard(own, [shingle_set(text, shingle)])[0] >= similarity:
                    a.append(key)
                    b.append(y)
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])

    return run


def _worth(similarity: float):
    """Sorted rows (band, x, p, q, y, root, sig, bands) to those nodes (band, x, p, q, y, root) that have a promising partner of another root, not met in an earlier band."""

    def nodes(t: pa.Table, bucket: np.ndarray) -> pa.RecordBatch:
        known, root, band = Nodes(*_matrices(t), similarity), t["root"].to_numpy(), t["band"].to_numpy()
        hit = np.zeros(len(root), bool)
        for lo, hi in _spans(bucket):
            for one, many, _ in _others(root[lo:hi]):
                near = many[known.promising(lo + one, lo + many)]
                near = near[~known.met_before(lo + one, lo + near, band[lo])]
                hit[lo + near] = True
                hit[lo + one] |= len(near) > 0
        return t.select(_CELL + ["y", "root"]).filter(pa.array(hit)).combine_chunks().to_batches() or []

    return lambda batches: (b for out in _by_bucket(batches, _CELL, nodes) for b in out)


def _ties(shingle: int, similarity: float):
    """Sorted rows (band, x, p, q, y, root, sig, bands, text) to pairs (a, b) that connect what is alike among nodes of different roots."""

    def pairs(t: pa.Table, bucket: np.ndarray) -> pa.RecordBatch:
        node, root, band, texts = t["y"].to_numpy(), t["root"].to_numpy(), t["band"].to_numpy(), t["text"]
        found = [np.zeros((0, 2), np.int64)]
        sig, keys = _matrices(t)
        for lo, hi in _spans(bucket):
            sets: dict[int, np.ndarray] = {}

            def of(i: int, sets: dict[int, np.ndarray] = sets) -> np.ndarray:
                if i not in sets:
                    sets[i] = shingle_set(texts[i].as_py(), shingle)
                return sets[i]

            known = Nodes(sig, keys, similarity, of)
            for one, many, labels in _others(root[lo:hi]):
                fresh = ~known.met_before(lo + one, lo + many, band[lo])
                fresh[fresh] = known.alike(lo + one, lo + many[fresh])
                b = many[labels.first_of_each(fresh)]
                found.append(np.column_stack([np.full(len(b), node[lo + one]), node[lo + b]]))
        a, b = np.concatenate(found).T
        return pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], ["a", "b"])

    return lambda batches: _by_bucket(batches, _CELL, pairs)


def _spans(bucket: np.ndarray) -> list[tuple[int, int]]:
    edges = np.append(np.flatnonzero(np.append(True, bucket[1:] != bucket[:-1])), len(bucket)).tolist()
    return list(zip(edges, edges[1:], strict=False))


_CELL = ["band", "x", "p", "q"]


def classes(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = SHINGLE, similarity: float = SIMILARITY, distance: int = DISTANCE, cell_nodes: int = CELL_NODES, partners: int = PARTNERS) -> DataFrame:
    """id, key_id, key_text, root, one row per input row; rows of one root are a group. Texts without words are alike.

    A null text is empty. Rows that repeat are in the same group; an empty table gives none.
    """
    ship(df.sparkSession)
    with scope(df.sparkSession):
        return _classes(df, id_col, text_col, shingle, similarity, distance, cell_nodes, partners)


def _classes(df: DataFrame, id_col: str, text_col: str, shingle: int, similarity: float, distance: int, cell_nodes: int, partners: int) -> DataFrame:
    source = _sources(df, id_col, text_col)
    marked = stash(source.mapInArrow(tidy(_signed(shingle, similarity), HashedWords), f"id {source.schema['id'].dataType.simpleString()}, {_SIGNED}"), "signed")

    def with_sigs(rows: DataFrame) -> DataFrame:
        one = marked.groupBy(F.col("node").alias("y")).agg(F.first("sig").alias("sig"), F.first("bands").alias("bands"))
        return rows.join(one, "y").select(*rows.columns, "sig", "bands")

    def with_text(rows: DataFrame) -> DataFrame:
        """rows with the text of node y; of all texts only those that rows name are kept before anything is gathered."""
        asked = stash(rows.select(F.col("y").alias("node")).distinct(), "asked")
        one = source.select("node", "text").join(asked, "node", "left_semi").dropDuplicates(["node"]).withColumnRenamed("node", "y")
        return rows.join(one, "y").select(*rows.columns, "text")

    # Leaders of different tasks that share a bucket; a bucket of very many is dealt to slices.
    each = F.transform("bands", lambda x, i: F.struct(x.alias("x"), F.element_at("lead", i + 1).alias("lead")))
    leaders = marked.select(F.col("node").alias("y"), F.explode(F.filter(each, lambda z: z["lead"] == F.col("node"))).alias("z")).select("y", F.col("z.x").alias("x")).distinct()
    leaders = stash(leaders, "leaders")
    shared = leaders.groupBy("x").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("x", F.ceil(F.col("n") / cell_nodes).cast("int").alias("slices"))
    several = leaders.join(shared, "x").select("x", F.pmod(F.xxhash64(F.lit(11), "y"), "slices").cast("int").alias("s"), "y")
    by_bands = with_sigs(several).repartition("x", "s").sortWithinPartitions("x", "s", "y").mapInArrow(tidy(_proposed(similarity)), "a long, b long")

    # Fingerprints that differ in few bits, and nodes of one fingerprint, through one node of each fingerprint.
    prints = stash(marked.groupBy("fp").agg(F.min("node").alias("least")), "prints")
    near = links(prints.select("fp"), distance)
    ends = [prints.select(F.col("fp").alias(c), F.col("least").alias(f"node_{c}")) for c in ("a", "b")]
    by_prints = near.join(ends[0], "a").join(ends[1], "b").select(F.col("node_a").alias("a"), F.col("node_b").alias("b"))
    of_print = marked.select("fp", "node").distinct().join(prints, "fp").select(F.col("least").alias("a"), F.col("node").alias("b"))

    # Each pair once, and each text a once for `partners` of its partners.
    pairs = by_bands.unionByName(by_prints).unionByName(of_print).where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()
    pairs = stash(pairs, "pairs")
    slices = pairs.groupBy("a").agg(F.ceil(F.count(F.lit(1)) / partners).cast("int").alias("slices"))
    dealt = pairs.join(slices, "a").select("a", F.pmod(F.xxhash64(F.lit(13), "b"), "slices").cast("int").alias("s"), "b")
    meeting = dealt.select("a", "s", F.lit(False).alias("tail"), F.col("a").alias("y")).distinct().unionByName(dealt.select("a", "s", F.lit(True).alias("tail"), F.col("b").alias("y")))
    met = with_text(stash(meeting, "meeting")).repartition("a", "s").sortWithinPartitions("a", "s", "tail").mapInArrow(tidy(_verified(shingle, similarity), HashedWords), "a long, b long")

    followed = marked.select("node", F.explode(F.array_distinct("lead")).alias("a")).where("a <> node").select("a", F.col("node").alias("b"))
    linked = stash(followed.unionByName(met).distinct(), "linked")
    nodes = stash(marked.groupBy(F.col("node").alias("fp")).agg(F.min("id").alias("least")), "texts")
    roots = rooted(nodes, linked)

    # What still shares a bucket with nodes of other groups.
    spread = marked.select("node", "bands").dropDuplicates(["node"]).join(roots.select(F.col("fp").alias("node"), "root"), "node")
    cells = stash(_cells(stash(spread.select(F.col("node").alias("y"), "root", F.posexplode("bands").alias("band", "x")), "placed"), cell_nodes), "cells")
    if not cells.isEmpty():
        worth = with_sigs(cells).repartition(*_CELL).sortWithinPartitions(*_CELL, "y").mapInArrow(tidy(_worth(similarity)), "band int, x long, p int, q int, y long, root long")
        worth = stash(worth, "worth")
        ties = with_text(with_sigs(worth)).repartition(*_CELL).sortWithinPartitions(*_CELL, "y").mapInArrow(tidy(_ties(shingle, similarity), HashedWords), "a long, b long")
        roots = rooted(nodes, linked.unionByName(stash(ties, "ties")))
    return stash(marked.join(roots.select(F.col("fp").alias("node"), "root"), "node").select("id", "key_id", "key_text", "root"), "classes", outer=True)


def _by_bucket(batches: Iterator[pa.RecordBatch], by: list[str], edges: Callable[[pa.Table, np.ndarray], object]) -> Iterator:
    """edges() of whole buckets and their numbers; rows come sorted by the bucket's columns."""
    rest: pa.Table | None = None

    def starts(t: pa.Table) -> np.ndarray:
        keys = [t[c].to_numpy() for c in by]
        return 1 + np.flatnonzero(np.any([k[1:] != k[:-1] for k in keys], axis=0))

    def made(t: pa.Table) -> pa.RecordBatch:
        bucket = np.zeros(t.num_rows, np.int64)
        bucket[starts(t)] = 1
        return edges(t, bucket.cumsum())

    for batch in batches:
        t = pa.Table.from_batches([batch])
        t = t if rest is None else pa.concat_tables([rest, t]).combine_chunks()
        last = starts(t)
        cut = int(last[-1]) if len(last) else 0
        rest = t.slice(cut)
        if cut:
            yield made(t.slice(0, cut))
    if rest is not None and rest.num_rows:
        yield made(rest)


def _band_keys(bands: np.ndarray) -> np.ndarray:
    """One number for each band's minima; it differs from band to band."""
    out = np.zeros(bands.shape[:2], np.uint64) + np.arange(BANDS, dtype=np.uint64)
    for i in range(ROWS):
        out = (out ^ (bands[:, :, i] * np.uint64(0x9E3779B97F4A7C15))) * np.uint64(0xC2B2AE3D27D4EB4F)
        out ^= out >> np.uint64(29)
    return out.view(np.int64)
