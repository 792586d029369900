"""Fingerprints, sharding, near copies, lines, substrings and the pipeline against plain versions."""

import hashlib
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from malleon.llm import components, fingerprints, line_dedup, near_dup, sharding, similar, substring_dedup

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def rows_of(df):
    return [(r.doc_id, r.text or "") for r in df.select("doc_id", "text").collect()]


@pytest.mark.parametrize("name", ["odd", "documents"])
def test_edited_fingerprints(request, name):
    df = request.getfixturevalue(name)
    rows = sorted(rows_of(df), key=lambda x: (x[0] is None, -(x[0] or 0), x[1]))
    want = Counter()
    for (i, t), (_, nxt) in zip(rows, rows[1:] + rows[:1], strict=True):
        k = len(t) // 3
        want[(i, len(t), hashlib.sha256((t[: len(t) - k] + nxt[:k]).encode()).hexdigest())] += 1
    got = fingerprints.edited_fingerprints(df).collect()
    assert Counter((r.doc_id, r.n_chars, r.edited_sha256) for r in got) == want
    assert all(0 <= r.near_edited <= 1 and 0 <= r.near_next <= 1 for r in got)
    texts = dict(rows)
    prints = defaultdict(set)
    for r in got:
        if Counter(i for i, _ in rows)[r.doc_id] == 1:
            prints[tuple(sorted(texts[r.doc_id].split("\n")))].add(r.fingerprint)
    assert all(len(p) == 1 for p in prints.values()) and len({min(p) for p in prints.values()}) == len(prints)
    if name == "documents":
        far = [abs(r.near_edited - 2 / 3) for r in got if r.n_chars > 300]
        assert np.mean(far) < 0.12 and np.mean([r.near_edited > r.near_next for r in got if r.n_chars > 300]) > 0.95


def test_fingerprints_are_homomorphic(spark):
    texts = ["one line here\nanother one there\nlast of the lines", "one line here\nlast of the lines", "another one there", "last of the lines\none line here\nanother one there"]
    df = spark.createDataFrame(list(enumerate(texts)), "k int, t string")
    lanes = {r.k: r.lanes for r in fingerprints.vectors(df, ["k"], "t").select("k", fingerprints.reduced(F.col("lanes")).alias("lanes")).collect()}
    two = spark.createDataFrame([(lanes[1], lanes[2], lanes[0])], "a array<long>, b array<long>, whole array<long>")
    got = two.select(fingerprints.insert(F.col("a"), F.col("b")).alias("i"), fingerprints.delete(F.col("whole"), F.col("b")).alias("d")).first()
    assert got.i == lanes[0] == lanes[3] and got.d == lanes[1]


@pytest.mark.parametrize("name", ["odd", "documents"])
@pytest.mark.parametrize("slack", [0.0, 0.25])
def test_sharding(request, name, slack):
    df = request.getfixturevalue(name)
    got = sharding.shard(df, slack=slack, spread=("source", "lang", "n_chars")).collect()
    assert Counter((r.doc_id, r.size, r.text_crc32) for r in got) == Counter((i, len(t.encode()) + 1, zlib.crc32(t.encode())) for i, t in rows_of(df))
    slots = defaultdict(list)
    for r in got:
        slots[r.shard].append(r.slot)
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    sizes = [len(slots[s]) for s in range(8)]
    assert max(sizes) - min(sizes) <= 1 if slack == 0 else max(sizes) <= np.ceil(1.25 * len(got) / 8)


def test_walk_places_every_row_and_slack_limits_movement(spark):
    ids = spark.range(20_000).select(F.col("id").alias("doc_id"), F.lit("x").alias("text"))
    at = {n: {r.doc_id: r.shard for r in sharding.shard(ids, shards=n, slack=0.25).collect()} for n in (8, 9)}
    moved = sum(at[8][i] != at[9][i] for i in at[8])
    assert moved < 0.3 * len(at[8])  # against 8/9 when ids are hashed modulo the shards


def plain_simhash(text, shingle=3):
    words = WORD.findall("".join(c.lower() if c.isascii() else c for c in text))
    grams = [" ".join(words[i : i + shingle]) for i in range(max(1, len(words) - shingle + 1))] if words else []
    hashes = [xxhash.xxh64_intdigest(g.encode(), 42) for g in grams]
    return sum(1 << j for j in range(64) if 2 * sum(h >> j & 1 for h in hashes) > len(hashes))


def plain_components(items, near):
    up = list(range(len(items)))

    def root(i):
        while up[i] != i:
            i = up[i]
        return i

    for i in range(len(items)):
        for j in range(i):
            if near(items[i], items[j]):
                up[root(i)] = root(j)
    return [root(i) for i in range(len(items))]


@pytest.mark.parametrize(("name", "distance", "hot"), [("odd", 2, 4096), ("documents", 5, 4)])
def test_simhash(request, name, distance, hot):
    df = request.getfixturevalue(name)
    rows = rows_of(df)
    fps = [plain_simhash(t) for _, t in rows]
    roots = plain_components(fps, lambda a, b: (a ^ b).bit_count() <= distance)
    least = {}
    for (i, _), r in zip(rows, roots, strict=True):
        if i is not None:
            least[r] = min(i, least.get(r, i))
    want = Counter((i, f"{f:016x}", least.get(r)) for (i, _), f, r in zip(rows, fps, roots, strict=True))
    got = near_dup.near_duplicates(df, distance=distance, hot_bucket=hot)
    assert Counter((r.doc_id, r.fingerprint, r.component_id) for r in got.collect()) == want


def test_thresholds_are_the_cheapest():
    costs = [[0.0, 5.0, 9.0, 20.0], [0.0, 1.0, 8.0, 9.0], [0.0, 4.0, 6.0, 30.0]]
    best = min((sum(c[u] for c, u in zip(costs, (a, b, 3 - a - b), strict=True)), [a - 1, b - 1, 2 - a - b]) for a in range(4) for b in range(4 - a))
    assert near_dup.allocate(costs, 3) == best


def test_plans_obey_the_pigeonhole_principle():
    rng = np.random.default_rng(3)
    bits = rng.integers(0, 2, (500, 64))
    bits[:, 1] = bits[:, 0]
    both = bits.T @ bits
    for n, distance in ((500, 2), (10**9, 2), (500, 5)):
        plan = near_dup.plan_parts(n, both * (n // 500), distance)
        used = [b for part, _ in plan for b in part]
        assert len(used) == len(set(used)) and sum(t + 1 for _, t in plan) == distance + 1
    assert any({0, 1} <= set(p) for p in near_dup.correlated_parts(500, both, 3))


def test_components(spark):
    rng = np.random.default_rng(1)
    edges = [(int(a), int(b)) for a, b in rng.integers(0, 3000, (1500, 2))] + [(i, i + 1) for i in range(5000, 5100)] + [(7000, 7000 + i) for i in range(1, 300)]
    got = {r.node: r.root for r in components.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    nodes = sorted({x for e in edges for x in e})
    links = {frozenset(e) for e in edges}
    index = {n: i for i, n in enumerate(nodes)}
    up = list(range(len(nodes)))

    def root(i):
        while up[i] != i:
            i = up[i]
        return i

    for e in links:
        a, b = (*e, *e)[:2]
        up[root(index[a])] = root(index[b])
    mine = {}
    for n in nodes:
        mine.setdefault(got.get(n, n), set()).add(root(index[n]))
    assert all(len(x) == 1 for x in mine.values()) and len(mine) == len({root(i) for i in range(len(nodes))})


def test_similar_groups_and_keep(spark, odd, documents):
    for df in (odd, documents):
        rows = rows_of(df)
        sets = []
        for _, t in rows:
            w = [x.translate(str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")) for x in WORD.findall(t)]
            sets.append(frozenset(" ".join(w[i : i + 5]) for i in range(max(1, len(w) - 4))) if w else frozenset())
        jaccard = lambda a, b: len(a & b) / len(a | b) if a | b else 1.0
        group = defaultdict(set)
        for r in similar.classes(df).collect():
            group[r.id].add(r.root)
        for i, a in enumerate(sets):
            for j in range(i):
                if rows[i][0] is not None and rows[j][0] is not None and jaccard(a, sets[j]) >= 0.87:
                    assert group[rows[i][0]] & group[rows[j][0]], (rows[i][0], rows[j][0])
        kept = near_dup.keep_least(df, similar.classes(df))
        assert kept.columns == df.columns
        ids = [r.doc_id for r in kept.collect()]
        assert len(ids) <= len({t for _, t in rows})
        lone = [i for k, (i, _) in enumerate(rows) if all(jaccard(sets[k], s) < 0.6 for j, s in enumerate(sets) if j != k)]
        assert set(lone) <= set(ids)


def test_nearly_all_pairs_alike_are_grouped(spark, sf):
    """Recall of the pipeline's near-dedup against all pairs of a similarity of 0.8 and more, by words and not by hashes."""
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    root = {r.id: r.root for r in similar.classes(spark.read.parquet(f"{sf}/documents.parquet")).collect()}
    holders, sets = defaultdict(set), {}
    for i, t in rows:
        w = WORD.findall((t or "").translate(str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")))
        sets[i] = frozenset(" ".join(w[k : k + 5]) for k in range(max(1, len(w) - 4))) if w else frozenset()
        for x in sets[i]:
            holders[x].add(i)
    pairs = {(a, b) for ids in holders.values() for a in ids for b in ids if a < b}
    alike = {(a, b) for a, b in pairs if len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b])}
    found = sum(root[a] == root[b] for a, b in alike)
    assert len(alike) > 50 and found >= 0.99 * len(alike), (found, len(alike))
    # Groups hold together by such pairs only.
    linked = defaultdict(set)
    for a, b in alike:
        linked[root[a]] |= {a, b}
    texts = dict(rows)
    members = defaultdict(set)
    for i, r in root.items():
        members[r].add(i)
    for r, ids in members.items():
        assert ids <= linked[r] or len({sets[i] for i in ids}) == 1, [texts[i] for i in ids]


def chained_copies(rng, groups, copies, far):
    """In each group: texts with 5 words of a base changed, and one with `far` words changed from the first of them."""
    out = []
    for g in range(groups):
        base = [f"g{g}w{rng.integers(1 << 30)}" for _ in range(600)]

        def changed(words, n):
            words = list(words)
            for i in rng.choice(120, n, replace=False) * 5 + 2:
                words[i] = f"x{rng.integers(1 << 40)}"
            return words

        near = [changed(base, 5) for _ in range(copies)]
        out += [" ".join(w) for w in [*near, changed(near[0], far)]]
    return out


@pytest.mark.parametrize("cell_nodes", [3, 1000])
def test_followers_meet_what_did_not_join_their_leader(spark, cell_nodes):
    texts = chained_copies(np.random.default_rng(4), 24, 30, 12)
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3, "doc_id")
    root = {r.id: r.root for r in similar.classes(df, cell_nodes=cell_nodes).collect()}
    assert len(root) == len(texts)
    sets = [similar.shingle_set(t, 5) for t in texts]
    lows = [similar.minhashes(s) for s in sets]
    sigs = np.array([((x * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(56)).astype(np.uint8) for x in lows])
    bands = similar._band_keys(np.array([x[: similar.BANDS * similar.ROWS].reshape(similar.BANDS, similar.ROWS) for x in lows]))
    met = 0
    for i in range(len(texts)):
        for j in range(i // 31 * 31, i):
            common = len(np.intersect1d(sets[i], sets[j]))
            if (bands[i] == bands[j]).any() and similar.estimate(sigs[i], sigs[j : j + 1])[0] >= 0.75 and common >= 0.8 * (len(sets[i]) + len(sets[j]) - common):
                met += i % 31 == 30
                assert root[i] == root[j], (i, j)
    assert met > 10 and len({root[i] for i in range(0, len(texts), 31)}) == 24


def test_texts_below_the_similarity_stay_apart(spark):
    rng = np.random.default_rng(8)
    texts = [t for _ in range(40) for t in chained_copies(rng, 1, 1, 16)]
    sets = [similar.shingle_set(t, 5) for t in texts]
    assert all(0.74 < similar.jaccard(a, [b])[0] < 0.79 for a, b in zip(sets[::2], sets[1::2], strict=True))
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3, "doc_id")
    assert len({r.root for r in similar.classes(df).collect()}) == len(texts)
    some = [set(range(5)), set(range(4)), set(), set(range(9, 12))]
    arrays = [np.array(sorted(x), np.uint64) for x in some]
    for a, x in zip(some, arrays, strict=True):
        assert similar.jaccard(x, arrays).tolist() == [len(a & b) / len(a | b) if a | b else 1.0 for b in some]


def plain_chunks(text, span=2, divisor=line_dedup.DIVISOR, most=32):
    lines = text.split("\n")
    h = [int(hashlib.md5(x.encode()).hexdigest()[:8], 16) % line_dedup.PRIME for x in lines]
    marks = [(h[i] + sum(h[i - b] * pow(line_dedup.FACTOR, b, line_dedup.PRIME) % line_dedup.PRIME for b in range(1, span) if i >= b)) % divisor == 0 for i in range(len(lines))]
    out, held = [], []
    for i in range(len(lines)):
        held.append(lines[i])
        if i == len(lines) - 1 or (marks[i] and 0 < i < len(lines) - 2 and not marks[i - 1]):
            out += [held[k : k + most] for k in range(0, len(held), most)]
            held = []
    return [(len(c), "\n".join(c)) for c in out]


@pytest.mark.parametrize("name", ["odd", "documents"])
def test_line_dedup(request, name):
    df = request.getfixturevalue(name)
    rows = rows_of(df)
    owner = {}
    order = lambda i: (1 << 63) - 1 if i is None else i
    for i, t in rows:
        for n, body in plain_chunks(t):
            if n >= 2:
                owner[body] = min(order(i), owner.get(body, order(i)))
    want = Counter()
    for i, t in rows:
        seen, left, gone = set(), [], 0
        for n, body in plain_chunks(t):
            if n >= 2 and (owner[body] < order(i) or body in seen):
                gone += n
            else:
                left.append(body)
            if n >= 2:
                seen.add(body)
        want[(i, t.count("\n") + 1, gone, hashlib.sha256("\n".join(left).encode()).hexdigest())] += 1
    assert Counter(map(tuple, line_dedup.dedup(df).collect())) == want
    assert any(x[2] for x in want)


def test_chunks_resist_shifts(spark):
    lines = [f"content {i * i}" for i in range(40)]
    whole, shifted = (spark.range(1).select(line_dedup.chunked(F.lit("\n".join(x))).alias("c")).first().c for x in (lines, ["new", "lines", *lines]))
    assert len({c.body for c in whole} & {c.body for c in shifted}) >= len(whole) - 2


def plain_substrings(rows, window):
    count, words = Counter(), [WORD.findall(t) for _, t in rows]
    for w in words:
        count.update(tuple(w[i : i + window]) for i in range(len(w) - window + 1))
    out = Counter()
    for (ident, _), w in zip(rows, words, strict=True):
        gone = set()
        for i in range(len(w) - window + 1):
            if count[tuple(w[i : i + window])] > 1:
                gone.update(range(i, i + window))
        left = " ".join(x for i, x in enumerate(w) if i not in gone)
        out[(ident, len(w), len(gone), hashlib.sha256(left.encode()).hexdigest())] += 1
    return out


@pytest.mark.parametrize(("name", "window", "stretch"), [("odd", 35, 1 << 19), ("documents", 35, 50), ("documents", 4, 1 << 19), ("odd", 1, 7)])
def test_substring_dedup(request, name, window, stretch):
    df = request.getfixturevalue(name)
    assert Counter(map(tuple, substring_dedup.dedup(df, window, stretch=stretch).collect())) == plain_substrings(rows_of(df), window)


def test_a_saturated_sketch_loses_nothing(documents):
    runs = substring_dedup.repeated_runs(documents, bits=14)
    wide = substring_dedup.repeated_runs(documents, bits=22)
    at = lambda df: {(r.key_id, r.key_text): substring_dedup.covered(40_000, r.runs, 35).tobytes() for r in df.collect()}
    assert at(runs) == at(wide)


def test_counters_beyond_the_broadcast_and_split_buckets_lose_nothing(odd, documents):
    for df in (odd, documents):
        at = lambda **x: {(r.key_id, r.key_text): substring_dedup.covered(40_000, r.runs, 35).tobytes() for r in substring_dedup.repeated_runs(df, **x).collect()}  # noqa: B023, E731
        want = at()
        assert want and at(most_bits=8) == want and at(bucket_windows=20) == want and at(most_bits=8, bits=40, bucket_windows=100) == want


def test_equal_rows_come_back_once(spark):
    text = " ".join(f"word{i}" for i in range(80))
    df = spark.createDataFrame([(1, text)] * 400 + [(2, "lines\nof a text\nthat repeats")] * 400, "doc_id long, text string").repartition(4)
    runs = substring_dedup.repeated_runs(df).collect()
    assert len(runs) == 1 and len(runs[0].runs) < 10
    assert {tuple(r)[1:3] for r in substring_dedup.dedup(df).where("doc_id = 1").collect()} == {(80, 80)}
    assert all(len(r.gone) == 1 for r in line_dedup.removed_chunks(df.unionByName(df.selectExpr("doc_id - 2 AS doc_id", "text"))).collect())


def test_chunks_have_two_lines_and_copies_lose_all(spark):
    rng = np.random.default_rng(2)
    texts = ["\n".join(f"line {rng.integers(1 << 40)}" for _ in range(n)) for n in range(2, 33)]
    df = spark.createDataFrame([(i, t) for i, t in enumerate(texts + texts)], "doc_id long, text string")
    got = {r.doc_id: r for r in line_dedup.dedup(df).collect()}
    assert all(got[len(texts) + i].n_removed == t.count("\n") + 1 and not got[i].n_removed for i, t in enumerate(texts))


def test_candidates_are_estimated_for_correlated_bits():
    rng = np.random.default_rng(5)
    for noise in (0.5, 0.05):
        base = rng.random((3000, 4)) < 0.5
        bits = np.repeat(base, 4, axis=1) ^ (rng.random((3000, 16)) < noise)
        wide = np.zeros((3000, 64), np.int64)
        wide[:, :16] = bits
        near = near_dup.pairs_within(3000, wide.T @ wide, list(range(16)), 2)
        apart = (bits[:, None, :] != bits[None, :, :]).sum(-1)[np.triu_indices(3000, 1)]
        for t in range(3):
            real = int((apart <= t).sum())
            assert 0.5 * real - 30 <= near[t] <= 2 * real + 30, (noise, t, near[t], real)


def test_cleaned_texts(odd):
    got = substring_dedup.cleaned(odd)
    assert got.columns == odd.columns and got.count() == odd.count()
    texts = {r.doc_id: r.text for r in got.collect()}
    assert texts[2] is None and texts[1] == "a first text\nwith two lines" and texts[10] == "and then" and texts[11] == "once twice"


def test_empty_tables(spark):
    df = spark.createDataFrame([], "doc_id long, text string, source string")
    assert fingerprints.edited_fingerprints(df).count() == 0
    assert sharding.shard(df).count() == 0
    assert near_dup.near_duplicates(df).count() == 0
    assert line_dedup.dedup(df).count() == 0
    assert substring_dedup.dedup(df).count() == 0
    assert near_dup.keep_least(df, similar.classes(df)).count() == 0


def test_signatures_estimate_the_similarity_of_long_texts():
    rng = np.random.default_rng(9)
    whole = rng.integers(0, 1 << 63, 6000, np.uint64)
    key = np.uint64(0x9E3779B97F4A7C15)
    sign = lambda h: ((similar.minhashes(h) * key) >> np.uint64(56)).astype(np.uint8)
    for share in (0.0, 0.5, 0.9):
        cut = int(4000 * 2 * share / (1 + share))
        a = whole[:4000]
        b = np.concatenate([whole[4000 - cut : 4000], rng.integers(0, 1 << 63, 4000 - cut, np.uint64)])
        assert abs(similar.estimate(sign(a), sign(b)[None, :])[0] - share) < 0.13
