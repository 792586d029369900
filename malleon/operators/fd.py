"""Functional dependencies: partitions and their errors, level-wise induction over the lattice of attribute sets, and checks of single dependencies.

An attribute set is a bit mask. Its error is the rows less the groups of equal rows
(nulls equal nulls); X -> a holds if X and X with a have equal errors. Only errors
come to the driver, at most one number for each visited node of the lattice.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce
from itertools import combinations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import udtf

CHUNK_SETS = 32
#: Rows of the sample that refutes; relative standard error of approximate counts, and standard errors of a difference that refute.
SAMPLE_ROWS, APPROXIMATION, SCREEN = 50_000, 0.02, 8
COVER = "lhs array<string>, rhs string"


@dataclass(frozen=True)
class Fd:
    lhs: frozenset[str]
    rhs: str

    def __str__(self) -> str:
        return f"{', '.join(sorted(self.lhs)) or '{}'} -> {self.rhs}"


def normal(df: DataFrame, cols: list[str]) -> DataFrame:
    """The columns in a form that groups as values compare: maps as sorted entries; nested values as they are. Spark groups NaN with NaN and -0.0 with 0.0 already."""
    def form(c: str) -> Column:
        return F.array_sort(F.map_entries(c)).alias(c) if isinstance(df.schema[c].dataType, T.MapType) else F.col(c)

    return df.select(*(form(c) for c in cols))


# Partitions

def partition(df: DataFrame, cols: list[str], *, stripped: bool = True, ids: str | None = None) -> DataFrame:
    """Groups of rows equal on cols: cols and n; with ids the ids of each group too, which is for small tables. stripped leaves out groups of one."""
    aggs = [F.count(F.lit(1)).alias("n")] + ([F.array_sort(F.collect_list(ids)).alias("ids")] if ids else [])
    out = normal(df, [*cols, *([ids] if ids else [])]).groupBy(*cols).agg(*aggs)
    return out.where("n > 1") if stripped else out


def product(left: DataFrame, right: DataFrame) -> DataFrame:
    """Partition product. Each side: row, group (rows of groups of one may be missing). Result: row, group of rows that share both groups, without groups of one."""
    both = left.join(right.withColumnRenamed("group", "other"), "row")
    key = F.struct("group", "other")
    sizes = both.groupBy("group", "other").agg(F.count(F.lit(1)).alias("n")).where("n > 1")
    return both.join(sizes, ["group", "other"]).select("row", F.to_json(key).alias("group"))


def partition_error(df: DataFrame, cols: list[str]) -> int:
    """Rows less groups; of the empty set: rows less one."""
    if not cols:
        return max(df.count() - 1, 0)
    r = normal(df, cols).agg(F.count(F.lit(1)).alias("n"), F.count_distinct(F.struct(*cols)).alias("d")).first()
    return r["n"] - r["d"]


def fd_holds(df: DataFrame, lhs: list[str], rhs: str) -> bool:
    """Stops at the first violating group that is found."""
    rows = normal(df, [*lhs, rhs])
    bad = rows.groupBy(*lhs).agg(F.count_distinct(F.struct(rhs)).alias("d")).where("d > 1")
    return bad.limit(1).isEmpty()


def violations(df: DataFrame, lhs: list[str], rhs: str) -> DataFrame:
    """The rows of groups of lhs with more than one value of rhs. Counts and null-safe joins by the group key, no collected groups."""
    bad = df.groupBy(*(F.col(c).alias(f"_{c}") for c in lhs)).agg(F.count_distinct(F.struct(rhs)).alias("_d")).where("_d > 1").drop("_d")
    if not lhs:
        return df.limit(0) if bad.isEmpty() else df
    return df.join(bad, reduce(Column.__and__, (df[c].eqNullSafe(bad[f"_{c}"]) for c in lhs)), "left_semi")


def fd_confidence(df: DataFrame, lhs: list[str], rhs: str) -> DataFrame:
    """One row: kept rows (of each group its commonest value), rows, and removed, the fewest rows to remove for the dependency to hold."""
    pairs = normal(df, [*lhs, rhs]).groupBy(*lhs, rhs).agg(F.count(F.lit(1)).alias("n"))
    best = pairs.groupBy(*lhs).agg(F.max("n").alias("top"), F.sum("n").alias("n"))
    return best.agg(F.coalesce(F.sum("top"), F.lit(0)).alias("kept"), F.coalesce(F.sum("n"), F.lit(0)).alias("total")).select("kept", "total", (F.col("total") - F.col("kept")).alias("removed"))


# The lattice

def names_of(mask: int, cols: list[str]) -> list[str]:
    return [c for i, c in enumerate(cols) if mask >> i & 1]


def bits(mask: int) -> list[int]:
    return [i for i in range(mask.bit_length()) if mask >> i & 1]


def level_errors(df: DataFrame, cols: list[str], masks: list[int], chunk: int = CHUNK_SETS) -> tuple[int, dict[int, int]]:
    """Rows (0 if no mask is asked for), and the error of each mask: one aggregation with grouping sets for every `chunk` masks."""
    if not cols or not masks:
        return 0, {m: 0 for m in masks}
    rows = normal(df, cols)
    n, out = None, {}
    for at in range(0, len(masks), chunk):
        part = masks[at : at + chunk]
        sets = [names_of(m, cols) for m in part]
        used = sorted({c for s in sets for c in s}, key=cols.index)
        groups = rows.groupingSets(sets, *used).agg(F.grouping_id().alias("gid"), F.count(F.lit(1)).alias("n"))
        # In a grouping id, a column that is left out has its bit set, the first column the highest.
        code = {sum(1 << (len(used) - 1 - i) for i, c in enumerate(used) if c not in s): m for m, s in zip(part, sets, strict=True)}
        for r in groups.groupBy("gid").agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("d")).collect():
            out[code[r["gid"]]] = r["n"] - r["d"]
            n = r["n"]
    return n or 0, {m: out.get(m, 0) for m in masks}


@dataclass
class Lattice:
    """What induction leaves for maintenance: columns, rows, errors of counted masks, and the minimal cover as (lhs mask, rhs index). tested: candidates decided by errors; counted: nodes whose groups were counted over the whole table."""

    cols: list[str]
    rows: int
    errors: dict[int, int]
    cover: set[tuple[int, int]]
    max_lhs: int | None = None
    tested: int = 0
    counted: int = 0
    levels: int = 0
    candidates: dict[int, int] = field(default_factory=dict)

    def fds(self) -> set[Fd]:
        return {Fd(frozenset(names_of(x, self.cols)), self.cols[a]) for x, a in self.cover}

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(sorted(f.lhs), f.rhs) for f in sorted(self.fds(), key=str)], COVER)


def _inherited(x: int, cand: dict[int, int], full: int) -> int:
    """A node's candidates before any test: those that all its children below have left."""
    c = full
    for a in bits(x):
        c &= cand.get(x & ~(1 << a), 0)
    return c


def _decide(x: int, errors: dict[int, int], cand: dict[int, int], prune: str, refuted: frozenset | set = frozenset()) -> tuple[list[tuple[int, int]], int]:
    """Tests a node's candidates by errors: what holds as (lhs, rhs), and how many were tested. Those that hold stop being candidates.

    R1: once X - a -> a is proved at X, a is no candidate at X and above. R1R2: nor is
    what lies outside X, since supersets of X cannot have a minimal dependency on it.
    """
    held, tested, c = [], 0, cand[x]
    for a in bits(x & c):
        below = x & ~(1 << a)
        if c >> a & 1 and x in errors and below in errors and (below, a) not in refuted:
            tested += 1
            if errors[below] == errors[x]:
                held.append((below, a))
                c &= ~(1 << a)
                if prune == "R1R2":
                    c &= x
    cand[x] = c
    return held, tested


def _level(m: int, size: int) -> list[int]:
    return [sum(1 << i for i in c) for c in combinations(range(m), size)]


def minimal_cover(errors: dict[int, int], m: int, max_lhs: int | None = None, prune: str = "R1") -> tuple[set[tuple[int, int]], int, dict[int, int]]:
    """The minimal dependencies that errors show, how many were tested, and each node's candidates. errors must have each mask that pruning leaves."""
    full = (1 << m) - 1
    cand, cover, tested = {0: full}, set(), 0
    for size in range(1, min(m, (max_lhs if max_lhs is not None else m) + 1) + 1):
        for x in _level(m, size):
            cand[x] = _inherited(x, cand, full)
            held, n = _decide(x, errors, cand, prune)
            cover.update(held)
            tested += n
    return cover, tested, cand


def discover_fds(df: DataFrame, cols: list[str] | None = None, *, max_lhs: int | None = None, prune: str = "R1", mode: str = "exact", keep_errors: bool = False, sample_rows: int = SAMPLE_ROWS, seed: int = 1) -> Lattice:
    """Minimal dependencies by levels of the lattice, each level's errors in few jobs.

    Nodes without candidates, and supersets of keys, are not counted unless
    keep_errors asks for every error (for maintenance). Modes: "exact";
    "refute_then_verify" first refutes candidates on about sample_rows rows, since a
    violation in any subset refutes; "screen" takes a candidate as refuted if
    approximate counts, made in one pass without a shuffle of groups, differ by over
    SCREEN standard errors of their difference, and counts all others exactly. In both
    a node is counted over the whole table only if a candidate that is left needs it.
    """
    cols = list(cols or df.columns)
    m = len(cols)
    if m > 20 and max_lhs is None:
        raise ValueError("more than 20 columns need max_lhs")
    if mode not in ("exact", "refute_then_verify", "screen"):
        raise ValueError(mode)
    top = min(m, (max_lhs if max_lhs is not None else m) + 1)
    full = (1 << m) - 1
    rows = df.count()
    sample = None
    if mode == "refute_then_verify":
        part = max(1, rows // sample_rows)
        sample = df.where(F.pmod(F.xxhash64(F.lit(seed), *normal(df, cols).columns), F.lit(part)) == 0) if not _has_maps(df, cols) else df.limit(sample_rows)
    errors: dict[int, int] = {0: max(rows - 1, 0)}
    cand, cover, tested, counted = {0: full}, set(), 0, 0
    refuted: set[tuple[int, int]] = set()
    for size in range(1, top + 1):
        nodes = _level(m, size)
        live: list[int] = []
        for x in nodes:
            cand[x] = _inherited(x, cand, full)
            if any(errors.get(x & ~(1 << a)) == 0 for a in bits(x)):
                errors[x] = 0  # a superset of a key
            elif keep_errors or cand[x]:
                live.append(x)
        edges = {(x & ~(1 << a), a) for x in nodes for a in bits(x & cand[x])}
        need = set(live)
        if mode != "exact" and not keep_errors:
            both = sorted({x for below, a in edges for x in (below, below | 1 << a)} - {0})
            if sample is not None:
                _, small = level_errors(sample, cols, both)
                refuted |= {(x, a) for x, a in edges if x and small[x] != small[x | 1 << a]}
            else:
                groups = _approximate(df, cols, both)
                apart = lambda p, q: abs(p - q) > SCREEN * APPROXIMATION * (p * p + q * q) ** 0.5
                refuted |= {(x, a) for x, a in edges if x and apart(groups[x], groups[x | 1 << a])}
            # Left: both ends of what is not refuted, a lower end also if no earlier level had to count it.
            need = {x for below, a in edges - refuted for x in (below, below | 1 << a)}
        todo = sorted(need - errors.keys())
        _, got = level_errors(df, cols, todo)
        counted += len(todo)
        errors |= got
        for x in nodes:
            held, n = _decide(x, errors, cand, prune, refuted)
            cover.update(held)
            tested += n
        if not keep_errors and not any(cand[x] for x in nodes):
            break
    return Lattice(cols, rows, errors, cover, max_lhs, tested, counted, size, cand)


def _has_maps(df: DataFrame, cols: list[str]) -> bool:
    return any(isinstance(df.schema[c].dataType, T.MapType) for c in cols)


def _approximate(df: DataFrame, cols: list[str], masks: list[int]) -> dict[int, int]:
    """Approximate group counts of all masks in one pass with small state."""
    r = df.agg(*(F.approx_count_distinct(F.struct(*names_of(x, cols)), APPROXIMATION).alias(f"m{x}") for x in masks)).first() if masks else {}
    return {x: r[f"m{x}"] for x in masks}


def discover_local_fds(rows: DataFrame, parent: str, cols: list[str], max_lhs: int | None = None) -> set[Fd]:
    """Minimal dependencies that hold within each parent: induction in which the parent belongs to every left side. An empty left side: the attribute has one value in each parent."""
    m = len(cols)
    masks = [x for x in range(1 << m) if max_lhs is None or x.bit_count() <= max_lhs + 1]
    _, errors = level_errors(rows, [*cols, parent], [x | 1 << m for x in masks])
    cover, _, _ = minimal_cover({x: errors[x | 1 << m] for x in masks}, m, max_lhs)
    return {Fd(frozenset(names_of(x, cols)), cols[a]) for x, a in cover}


def brute_force(df: DataFrame, cols: list[str], max_lhs: int) -> set[Fd]:
    """Every minimal dependency by testing each one; a baseline and test oracle for few columns."""
    held: set[Fd] = set()
    for rhs in cols:
        others = [c for c in cols if c != rhs]
        for size in range(0, max_lhs + 1):
            for lhs in combinations(others, size):
                if not any(f.rhs == rhs and f.lhs <= set(lhs) for f in held) and fd_holds(df, list(lhs), rhs):
                    held.add(Fd(frozenset(lhs), rhs))
    return held


@udtf(returnType="node: int, size: int")
class LatticeNodes:
    """Table function: the nodes of an M-attribute lattice that meet the attributes of a mask. Register it by spark.udtf.register."""

    def eval(self, m: int, mask: int):
        for x in range(1, 1 << m):
            if x & mask:
                yield x, x.bit_count()


def fd_report(df: DataFrame, cols: list[str], max_lhs: int = 2) -> DataFrame:
    """lhs, rhs, status, removed: minimal dependencies ("holds"), and of single attributes those that fail by few rows ("soft", removed: the fewest rows to take away), at most a twentieth of all."""
    found = discover_fds(df, cols, max_lhs=max_lhs)
    rows = [(sorted(f.lhs), f.rhs, "holds", 0) for f in found.fds()]
    for a in cols:
        for b in cols:
            if a != b and not any(f.rhs == b and f.lhs <= {a} for f in found.fds()):
                removed = fd_confidence(df, [a], b).first()["removed"]
                if removed * 20 <= found.rows:
                    rows.append(([a], b, "soft", removed))
    return df.sparkSession.createDataFrame(rows, f"{COVER}, status string, removed long")


def cost_model(rows: int, columns: int, values: int) -> dict[str, float]:
    """Expected elementary steps for one edit of uniform independent columns: naive products over nodes of two and more attributes, and for incremental maintenance the average case, the published bound and a tighter one."""
    grow = 1 + 1 / values
    return {
        "naive": rows * (2**columns - columns - 1),
        "incremental_average": values * 2 ** (columns - 1),
        "incremental_bound": rows * (grow**columns - 1),
        "incremental_tight": rows * (grow ** (columns - 1) - 1),
        "counted_touches": 2 * 2 ** (columns - 1),
    }
