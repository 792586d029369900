"""Exact top-k by inner product over a pivot-distance index.

Vectors become integers, floor(scale * x). One more coordinate brings all of them
to the norm of the longest; then the nearest to a query (with 0 there) are those of
the greatest inner product. Every vector is keyed by its nearest pivot and its
distance to it; sorted by distance, a pivot's vectors form rings (annuli), and a
ring of very many vectors has several cells. Of a ring the least and greatest
distance to every pivot are known, so by the triangle inequality each pivot bounds
from below how near the ring's vectors can be to a query, and the best bound counts.
A query visits rings in order of that bound, in rounds that grow by a factor: its
first ring, some more, many more. After each round the k-th score found is how far
the rest may lie; rings beyond that are never visited, and in a visited cell, whose
vectors are in order of distance to their pivot, only the stretch within it is scored.
Scores are exact integers; the bounds are widened by what floating point may lose.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.accumulators import Accumulator
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from malleon.llm.runtime import ship, stash

SCALE, K, QUERY_STEP = 1024, 10, 100
#: Pivots are chosen from a bounded sample, farthest first; every vector is indexed.
PIVOTS, SAMPLE = 32, 4_096
#: Vectors of a cell; distances of a pivot are first counted in so many bins, so there are PIVOTS * BINS rings at most.
CELL, BINS = 4_096, 128
#: Each round visits so many times as many rings as those before.
GROWTH = 8
#: Queries that a copy of a cell serves; for more, cells are copied. Visits that a task makes at a time.
QUERIES_A_CELL, VISITS = 65_536, 16_384
_SLACK = 1e-6
_NO_BOUND = -(1 << 63)


def integer_vectors(df: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding", scale: int = SCALE) -> DataFrame:
    """vec_id, v (array<long>), n2 (squared norm). Rows with a null id or vector, or null or non-finite components, are left out."""
    x = F.col(vector_col)
    fine = lambda c: c.isNotNull() & ~F.isnan(c) & (F.abs(c.cast("double")) < float("inf"))
    ok = df.where(F.col(id_col).isNotNull() & x.isNotNull() & F.forall(x, fine))
    v = ok.select(F.col(id_col).cast("long").alias("vec_id"), F.transform(x, lambda c: F.floor(F.lit(float(scale)) * c.cast("double")).cast("long")).alias("v"))
    return v.withColumn("n2", F.aggregate("v", F.lit(0).cast("long"), lambda a, c: a + c * c))


def _matrix(column: pa.Array | pd.Series, width: int) -> np.ndarray:
    """Vectors as rows; shorter ones end in zeros."""
    if isinstance(column, pa.Array) and (pc.list_value_length(column).to_numpy(zero_copy_only=False) == width).all():
        return column.flatten().to_numpy(zero_copy_only=False).reshape(-1, width)
    rows = column.to_numpy(zero_copy_only=False) if isinstance(column, pa.Array) else column.to_numpy()
    out = np.zeros((len(rows), width), np.int64)
    for i, r in enumerate(rows):
        out[i, : len(r)] = r
    return out


def _lifted(v: np.ndarray, n2: np.ndarray, longest: int) -> np.ndarray:
    return np.column_stack([v.astype(np.float64), np.sqrt(np.maximum(0.0, longest - n2.astype(np.float64)))])


def choose_pivots(sample: np.ndarray, pivots: int) -> np.ndarray:
    """Farthest-first: each pivot is the sampled vector farthest from those before it; fewer if the sample has fewer distinct ones."""
    if not len(sample):
        return sample
    chosen = [0]
    away = ((sample - sample[0]) ** 2).sum(1)
    while len(chosen) < pivots and away.max() > 0:
        chosen.append(int(away.argmax()))
        away = np.minimum(away, ((sample - sample[chosen[-1]]) ** 2).sum(1))
    return sample[chosen]


def _distances(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return np.sqrt(np.maximum(0.0, (a * a).sum(1)[:, None] + (b * b).sum(1)[None, :] - 2 * a @ b.T))


def _best(scores: np.ndarray, ids: np.ndarray, k: int) -> np.ndarray:
    """Indexes of the k best by (score, smaller id)."""
    if len(scores) > 4 * k:
        least = np.partition(scores, len(scores) - k)[len(scores) - k]
        at = np.flatnonzero(scores >= least)
    else:
        at = np.arange(len(scores))
    return at[np.lexsort((ids[at], -scores[at]))][:k]


def _bin_edges(sample: np.ndarray, points: np.ndarray) -> list[np.ndarray]:
    """For each pivot the distances that part its bins: shares of the sampled vectors nearest to it are about equal. Any edges give right results."""
    far = _distances(sample, points)
    nearest = far.argmin(1)
    cuts = np.arange(1, BINS) / BINS
    own = [far[nearest == p, p] for p in range(len(points))]
    return [np.unique(np.quantile(d, cuts)) if len(d) else np.zeros(0) for d in own]


def _reach(n2: np.ndarray, bound: np.ndarray, longest: int) -> np.ndarray:
    """How far from a query a vector may lie whose score is not below the bound."""
    total = n2 + float(longest)
    reach = np.sqrt(np.maximum(0.0, total - 2 * bound.astype(np.float64))) + _SLACK * (1 + np.sqrt(total))
    return np.where(bound == _NO_BOUND, np.inf, reach)


class _Cell:
    """The vectors of one cell in order of distance to their pivot."""

    def __init__(self, table: pa.Table, width: int, longest: int):
        table = table.combine_chunks()
        column = lambda name: table.column(name).to_numpy()
        self.far, self.ids, self.copies = column("far"), column("id"), column("copies")
        self.width, self.longest = width, longest
        # By Cauchy and Schwarz no sum exceeds the longest norm, so floating point is exact below 2^53, and much faster.
        self.kind = np.float64 if longest < 1 << 53 else np.int64
        self.base = _matrix(table.column("v").combine_chunks(), width).astype(self.kind)

    def best(self, asked: pa.RecordBatch, k: int) -> tuple[pa.RecordBatch, int]:
        """Each query's k best here that are not below its bound, and how many pairs were scored. A query's own row counts once less."""
        v = _matrix(asked.column("v"), self.width)
        far, bound = asked.column("far").to_numpy(), asked.column("bound").to_numpy()
        reach = _reach((v * v).sum(1), bound, self.longest)
        low, high = np.searchsorted(self.far, far - reach, "left"), np.searchsorted(self.far, far + reach, "right")
        a, b = int(low.min()), int(high.max())
        scores = v.astype(self.kind) @ self.base[a:b].T
        names, numbers = asked.column("id").to_numpy(), asked.column("query").to_numpy()
        least = bound.astype(self.kind)
        queries, at, got, copies = [], [], [], []
        for i in np.flatnonzero((scores >= least[:, None]).any(1)):
            hits = np.flatnonzero(scores[i] >= least[i])
            times = self.copies[a + hits].copy()
            same = np.flatnonzero(self.ids[a + hits] == names[i])
            if len(same):
                times[same[(self.base[a + hits[same]] == v[i]).all(1)]] -= 1
                hits, times = hits[times > 0], times[times > 0]
            top = _best(scores[i, hits], self.ids[a + hits], k)
            queries.append(np.full(len(top), numbers[i]))
            at.append(a + hits[top])
            got.append(scores[i, hits[top]])
            copies.append(times[top])
        joined = lambda arrays: np.concatenate([np.zeros(0, np.int64), *arrays]).astype(np.int64)
        return pa.RecordBatch.from_arrays([pa.array(joined(queries)), pa.array(self.ids[joined(at)]), pa.array(joined(got)), pa.array(joined(copies))], ["query", "vec_id", "score", "copies"]), len(v) * (b - a)


def top_k(df: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding", k: int = K, is_query: Column | None = None, scale: int = SCALE, pivots: int = PIVOTS, cell: int = CELL, growth: int = GROWTH, queries_a_cell: int = QUERIES_A_CELL, scored: Accumulator | None = None) -> DataFrame:
    """query_id, rank (from 1), vec_id, score: each query's k greatest integer inner products over all other rows, ties to the smaller vec_id.

    Queries are the rows where is_query holds (by default ids divisible by
    QUERY_STEP). Candidates are all rows but the query's own: rows that repeat an id,
    or an id and its vector, are rows of their own, as queries and as candidates.
    Fewer candidates than k: all of them. An empty table gives no rows. `scored`, if
    given, counts the pairs whose scores were computed.
    """
    ship(df.sparkSession)
    spark = df.sparkSession
    rows = integer_vectors(df, id_col, vector_col, scale)
    vectors = rows.groupBy("vec_id", "v").agg(F.first("n2").alias("n2"), F.count(F.lit(1)).alias("copies"))
    about = rows.agg(F.max("n2"), F.max(F.size("v"))).first()
    longest, width = about[0] or 0, max(1, about[1] or 1)
    chosen = rows.select("vec_id", "v", "n2").orderBy(F.xxhash64("vec_id"), "vec_id", "v").limit(SAMPLE).collect()
    if not chosen:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score long")
    sample = _lifted(_matrix(pd.Series([r.v for r in chosen], dtype=object), width), np.array([r.n2 for r in chosen], np.int64), longest)
    points = choose_pivots(sample, pivots)
    shared = spark.sparkContext.broadcast((points, _bin_edges(sample, points)))

    def keyed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        points, edges = shared.value
        for batch in batches:
            if batch.num_rows:
                far = _distances(_lifted(_matrix(batch.column(1), width), batch.column(2).to_numpy(), longest), points)
                pivot = far.argmin(1)
                own = far[np.arange(len(far)), pivot]
                bins = np.array([np.searchsorted(edges[p], d, "right") for p, d in zip(pivot.tolist(), own.tolist(), strict=True)], np.int32)
                yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(pivot.astype(np.int32)), pa.array(bins), pa.array(own)], ["vec_id", "v", "n2", "copies", "pivot", "bin", "far"])

    index = stash(vectors.mapInArrow(keyed, "vec_id long, v array<long>, n2 long, copies long, pivot int, bin int, far double"), "index")

    def extents(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Of a task's vectors in each bin: how many, and the least and greatest distance to each pivot."""
        points, _ = shared.value
        n = np.zeros(len(points) * BINS, np.int64)
        near, away = np.full((len(n), len(points)), np.inf), np.zeros((len(n), len(points)))
        for batch in batches:
            if batch.num_rows:
                far = _distances(_lifted(_matrix(batch.column(0), width), batch.column(1).to_numpy(), longest), points)
                at = batch.column(2).to_numpy().astype(np.int64) * BINS + batch.column(3).to_numpy()
                np.add.at(n, at, 1)
                np.minimum.at(near, at, far)
                np.maximum.at(away, at, far)
        at = np.flatnonzero(n)
        yield pa.RecordBatch.from_pydict({"pivot": pa.array((at // BINS).astype(np.int32)), "bin": pa.array((at % BINS).astype(np.int32)), "n": n[at], "near": pa.array(list(near[at]), pa.list_(pa.float64())), "away": pa.array(list(away[at]), pa.list_(pa.float64()))})

    partial = index.select("v", "n2", "pivot", "bin").mapInArrow(extents, "pivot int, bin int, n long, near array<double>, away array<double>")
    each = range(len(points))
    binned = partial.groupBy("pivot", "bin").agg(F.sum("n").alias("n"), F.array(*(F.min(F.col("near")[p]) for p in each)).alias("near"), F.array(*(F.max(F.col("away")[p]) for p in each)).alias("away"))
    # Rings: runs of a pivot's bins with about `cell` vectors; a ring of more is cut into several cells by a hash of the row.
    ring_rows, rings, last = [], [], None
    for r in sorted(binned.collect(), key=lambda r: (r.pivot, r.bin)):  # PIVOTS * BINS rows at most
        if last is not None and last[0] == r.pivot and last[1] + r.n <= cell:
            last[1] += r.n
            last[2], last[3] = np.minimum(last[2], r.near), np.maximum(last[3], r.away)
        else:
            last = [r.pivot, r.n, np.array(r.near), np.array(r.away)]
            rings.append(last)
        ring_rows.append((r.pivot, r.bin, len(rings) - 1))
    cells = np.array([-(-n // cell) for _, n, _, _ in rings])
    ring_of = spark.createDataFrame([(p, b, i, int(cells[i])) for p, b, i in ring_rows], "pivot int, bin int, ring int, cells int")
    placed = index.join(F.broadcast(ring_of), ["pivot", "bin"]).select("ring", F.pmod(F.xxhash64("vec_id", "v"), F.col("cells")).cast("int").alias("cell"), "far", F.col("vec_id").alias("id"), "v", "copies")
    ring_table = spark.sparkContext.broadcast((np.array([r[0] for r in rings]), np.array([r[2] for r in rings]), np.array([r[3] for r in rings]), cells))

    def visits(begin: int, end: int):
        """Rows (ring, cell) that a query searches in this round: the rings from begin to end in order of their bounds that the k-th score does not rule out."""

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            (points, _), (pivot, near, away, cells) = shared.value, ring_table.value
            for whole in batches:
                for start in range(0, whole.num_rows, 256):
                    batch = whole.slice(start, 256)
                    v, n2, bound = _matrix(batch.column(2), width), batch.column(3).to_numpy(), batch.column(4).to_numpy()
                    to_pivots = _distances(np.column_stack([v.astype(np.float64), np.zeros(len(v))]), points)
                    least = np.zeros((len(v), len(pivot)))  # no vector of the ring is nearer than this
                    for p in range(len(points)):
                        d = to_pivots[:, p, None]
                        np.maximum(least, np.maximum(near[None, :, p] - d, d - away[None, :, p]), out=least)
                    order = np.argsort(least, axis=1, kind="stable")[:, begin:end]
                    open_ = np.take_along_axis(least, order, 1) <= _reach(n2, bound, longest)[:, None]
                    q, at = np.nonzero(open_)
                    ring = order[q, at]
                    upto = np.cumsum(cells[ring])
                    done = 0
                    while done < len(ring):
                        stop = max(done + 1, int(np.searchsorted(upto, (upto[done - 1] if done else 0) + VISITS, "right")))
                        n = cells[ring[done:stop]]
                        some, of = np.repeat(ring[done:stop], n), np.repeat(q[done:stop], n)
                        nth = np.arange(len(some)) - np.repeat(np.cumsum(n) - n, n)
                        take = pa.array(of)
                        yield pa.RecordBatch.from_arrays(
                            [pa.array(some.astype(np.int32)), pa.array(nth.astype(np.int32)), pa.array(to_pivots[of, pivot[some]]), *(batch.column(c).take(take) for c in (1, 2, 4, 0))],
                            ["ring", "cell", "far", "id", "v", "bound", "query"],
                        )
                        done = stop

        return run

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Cells one after the other: a cell's vectors come first, in order of distance, then its queries."""
        key, held, base = None, [], None
        for batch in batches:
            if not batch.num_rows:
                continue
            keys = np.stack([batch.column(c).to_numpy() for c in range(4)], axis=1)
            cuts = [0, *(np.flatnonzero((keys[1:] != keys[:-1]).any(1)) + 1).tolist(), len(keys)]
            for a, b in zip(cuts[:-1], cuts[1:], strict=True):
                *now, is_query = keys[a].tolist()
                if now != key:
                    key, held, base = now, [], None
                part = batch.slice(a, b - a)
                if not is_query:
                    held.append(part)
                    continue
                if not held:
                    continue
                if base is None:
                    base = _Cell(pa.Table.from_batches(held), width, longest)
                out, n = base.best(part, k)
                if scored is not None:
                    scored.add(n)
                yield out

    asked = is_query if is_query is not None else F.col("vec_id") % QUERY_STEP == 0
    numbered = stash(vectors.where(asked).select(F.monotonically_increasing_id().alias("query"), "vec_id", "v", "n2"), "queries")
    parts = max(1, -(-numbered.count() // queries_a_cell))
    tag = lambda part, kind: [F.col("ring"), F.col("cell"), part.alias("part"), F.lit(kind).alias("kind"), F.col("far"), F.col("id"), F.col("v")]
    copied = placed.select(*tag(F.explode(F.sequence(F.lit(0), F.lit(parts - 1))) if parts > 1 else F.lit(0), 0), "copies", F.lit(0).cast("long").alias("bound"), F.lit(0).cast("long").alias("query"))
    place = ["ring", "cell", "part", "kind"]
    in_order = Window.partitionBy("query").orderBy(F.desc("score"), "vec_id")

    def leaders(found: DataFrame) -> DataFrame:
        """What can be in the top k, as its rows; `before`: how many rows are ahead."""
        few = found.withColumn("nth", F.row_number().over(in_order)).where(F.col("nth") <= k)
        ahead = few.withColumn("before", F.sum("copies").over(in_order.rowsBetween(Window.unboundedPreceding, 0)) - F.col("copies"))
        return ahead.where(F.col("before") < k).drop("nth")

    found, begin, end = None, 0, 1
    while begin < len(rings):
        if found is None:
            bounded = numbered.withColumn("bound", F.lit(_NO_BOUND))
        else:
            kth = found.groupBy("query").agg(F.min("score").alias("bound"), F.sum("copies").alias("n")).where(F.col("n") >= k).drop("n")
            bounded = numbered.join(kth, "query", "left").withColumn("bound", F.coalesce("bound", F.lit(_NO_BOUND)))
        to_search = bounded.mapInArrow(visits(begin, end), "ring int, cell int, far double, id long, v array<long>, bound long, query long")
        asking = to_search.select(*tag(F.pmod(F.xxhash64("query"), F.lit(parts)).cast("int"), 1), F.lit(0).cast("long").alias("copies"), "bound", "query")
        met = copied.unionByName(asking).repartition(*place[:3]).sortWithinPartitions(*place, "far")
        fresh = met.mapInArrow(search, "query long, vec_id long, score long, copies long")
        found = stash(leaders(fresh if found is None else fresh.unionByName(found.drop("before"))), "found")
        begin, end = end, end * growth + 1
    answers = numbered.select("query", F.col("vec_id").alias("of"), F.col("v").alias("of_v")).join(found, "query")
    ranked = answers.withColumn("rank", F.explode(F.sequence(F.col("before") + 1, F.least(F.lit(k).cast("long"), F.col("before") + F.col("copies")))))
    own = rows.where(asked).select(F.col("vec_id").alias("of"), F.col("v").alias("of_v"))
    return own.join(ranked, ["of", "of_v"]).select(F.col("of").alias("query_id"), F.col("rank").cast("int").alias("rank"), "vec_id", "score")
