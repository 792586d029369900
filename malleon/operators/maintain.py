"""Keeping a cover of dependencies up to date under edits, in four ways.

NaiveMaintainer: induction anew (a baseline). GroupIndex: explicit groups in memory,
which touches an edited row's old and new group only and counts the rows it reads.
CountStateMaintainer: a count for each node and key; an edit adds -1 at its row's old
keys and +1 at its new ones. With errors_only it keeps no counts, only errors, and
counts the touched keys in the table before the batch.

Nothing is written anew for a batch. Rows and counts are a base on disk, in slots by
key, and what changed since. A small batch looks up its rows and its keys, which
reads their slots only, and what it changes stays with the driver up to a bound. A
large batch is joined with the base and appended to it. When what changed outgrows
its share of the base, both are written as a new base.
"""

from __future__ import annotations

import struct
import uuid
from collections import defaultdict
from collections.abc import Iterable
from dataclasses import dataclass

import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from malleon.operators.fd import Lattice, bits, discover_fds, level_errors, minimal_cover, names_of, normal
from malleon.sources.flat import scratch_root, written


@dataclass(frozen=True)
class FdDelta:
    added: frozenset
    removed: frozenset
    rows_accessed: int = 0


def touched_nodes(changed: int, m: int, max_size: int | None = None) -> list[int]:
    """Nodes that meet the changed attributes: half of the lattice for one attribute."""
    return [x for x in range(1, 1 << m) if x & changed and (max_size is None or x.bit_count() <= max_size)]


def naive_rows_accessed(df: DataFrame, cols: list[str], parent: str = "drop_last") -> int:
    """Rows that products read when all partitions are made anew: for each node of two and more attributes, the rows in groups of its chosen parent."""
    m = len(cols)
    need: dict[int, int] = defaultdict(int)
    for x in range(1, 1 << m):
        if x.bit_count() >= 2:
            need[x & ~(1 << (x.bit_length() - 1 if parent == "drop_last" else bits(x)[0]))] += 1
    masks = sorted(need)
    total = 0
    for at in range(0, len(masks), 16):
        for x in masks[at : at + 16]:
            own = df.groupBy(*names_of(x, cols)).agg(F.count(F.lit(1)).alias("n")).where("n > 1").agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
            total += own * need[x]
    return total


def repair_rows_accessed(df: DataFrame, id_col: str, cols: list[str], lhs: str, rhs: str, edits: int) -> tuple[int, int]:
    """Edits and the rows they read in GroupIndex (order "rowid") when the first rows by id in which rhs differs from lhs get the value of lhs, one after the other. Ids are unique.

    For each edit and each parent (a set of the other columns): the rows of the edited
    row's group up to the first that has the new value, or all. Rows edited before count with their new value.
    """
    others = [c for c in cols if c != rhs]
    wrong = ~F.col(lhs).eqNullSafe(F.col(rhs))
    parents = [names_of(x, others) for x in range(1, 1 << len(others))]
    key = lambda x, names: F.struct(F.lit(x).alias("parent"), F.to_json(F.struct(*names)).alias("values"))
    keyed = df.withColumn("k", F.explode(F.array(*(key(x, names) for x, names in enumerate(parents)))))
    rows = keyed.select("k.parent", "k.values", F.col(id_col).alias("other"), F.col(lhs).alias("fixed"), F.col(rhs).alias("old"))
    bad = df.where(wrong).orderBy(id_col).limit(edits)
    asked = bad.withColumn("k", F.explode(F.array(*(key(x, names) for x, names in enumerate(parents)))))
    asked = asked.select("k.parent", "k.values", F.col(id_col).alias("row"), F.col(lhs).alias("new"))
    met = rows.join(F.broadcast(asked), ["parent", "values"]).where("other <> row")
    now = F.when(F.col("other") < F.col("row"), F.col("fixed")).otherwise(F.col("old"))
    # Rows before an edited one are right or repaired by then: there, rhs has the value of lhs.
    first = met.where(now.eqNullSafe(F.col("new"))).groupBy("parent", "row").agg(F.min("other").alias("first"))
    read = met.join(F.broadcast(first), ["parent", "row"], "left").where("first IS NULL OR other <= first").count()
    return bad.count(), read


class NaiveMaintainer:
    def __init__(self, df: DataFrame, cols: list[str], **options):
        self.cols, self.options = cols, options
        self.lattice = discover_fds(df, cols, **options)

    def update(self, edited: DataFrame) -> FdDelta:
        """edited: the whole table after the edits."""
        before = self.lattice.fds()
        self.lattice = discover_fds(edited, self.cols, **self.options)
        return FdDelta(frozenset(self.lattice.fds() - before), frozenset(before - self.lattice.fds()))


class GroupIndex:
    """Explicit groups of every lattice node, in one process; for tables of up to some 100,000 rows. The measure of rows accessed is defined on it."""

    def __init__(self, rows: Iterable[tuple], cols: list[str], order: str = "rowid"):
        """rows: (row id, value of each column). order: in what order a group is read, "rowid" or "hash"."""
        self.cols, self.m = cols, len(cols)
        self.values = {r[0]: list(r[1:]) for r in rows}
        self.order = (lambda group: sorted(group)) if order == "rowid" else (lambda group: list(group))
        self.groups: list[dict[tuple, set]] = [{} for _ in range(1 << self.m)]
        for row in self.values:
            for x in range(1, 1 << self.m):
                self.groups[x].setdefault(self._key(row, x), set()).add(row)
        self.cover, _, _ = minimal_cover(self._errors(), self.m)

    def _key(self, row, x: int) -> tuple:
        v = self.values[row]
        return tuple(v[i] for i in bits(x))

    def _errors(self) -> dict[int, int]:
        n = len(self.values)
        return {0: max(n - 1, 0)} | {x: n - len(self.groups[x]) for x in range(1, 1 << self.m)}

    def lattice(self) -> Lattice:
        return Lattice(self.cols, len(self.values), self._errors(), set(self.cover))

    def update(self, attr: str, row, value) -> FdDelta:
        """Sets one cell. In each node with the attribute, the row leaves its group and joins one of its parent's group that has the new value: that group is read in order until a row has it."""
        a = self.cols.index(attr)
        before, accessed = set(self.cover), 0
        nodes = touched_nodes(1 << a, self.m)
        old_keys = {x: self._key(row, x) for x in nodes}
        for x in nodes:
            parent = x & ~(1 << a)
            if parent:
                for other in self.order(self.groups[parent].get(self._key(row, parent), ())):
                    if other != row:
                        accessed += 1
                        if self.values[other][a] == value:
                            break
        self.values[row][a] = value
        for x in nodes:
            group = self.groups[x][old_keys[x]]
            group.discard(row)
            if not group:
                del self.groups[x][old_keys[x]]
            self.groups[x].setdefault(self._key(row, x), set()).add(row)
        # What lacks the attribute stays; dependencies that have it are those of the touched half.
        fresh, _, _ = minimal_cover(self._errors(), self.m)
        self.cover = {f for f in before if not (f[0] >> a & 1 or f[1] == a)} | {f for f in fresh if f[0] >> a & 1 or f[1] == a}
        name = lambda fs: frozenset(Lattice(self.cols, 0, {}, fs).fds())
        return FdDelta(name(self.cover - before), name(before - self.cover), accessed)


#: Row changes up to which a batch is applied by lookups, and changed entries that the driver holds before they are appended.
SMALL_BATCH, OVERLAY = 2_000, 100_000
#: The seed with which Spark's xxhash64 begins.
SPARK_SEED = 42
#: Share of the base that what was appended may reach.
APPENDED_SHARE = 0.5


class SlottedTable:
    """Rows by key: a base in slots, appended changes, and changes held by the driver. additive: the one value column is a number, and changes are added to it; else a change replaces the row, or deletes it.

    Rows of a key are found by a hash of the key, so a lookup reads the slots of its keys, and in them what the keys' ranges allow.
    """

    def __init__(self, df: DataFrame, key: list[str], additive: bool):
        self.spark, self.key, self.additive = df.sparkSession, key, additive
        self.values = [c for c in df.columns if c not in key]
        self.schema = df.select(*key, *self.values).schema
        self.slots = int(self.spark.conf.get("spark.sql.shuffle.partitions"))
        self.appended: DataFrame | None = None
        self.n_appended = 0
        self.held: dict[tuple, tuple | None] = {}
        self.seen: dict[tuple, tuple] = {}
        self._base(df)

    def _slot(self) -> Column:
        """By the last key column: a number by its remainder, so that the driver knows the slot too, anything else by a hash."""
        last = F.col(self.key[-1])
        return F.pmod(last if self._numbered() else F.xxhash64(last), F.lit(self.slots)).cast("int")

    def _numbered(self) -> bool:
        return isinstance(self.schema[self.key[-1]].dataType, T.IntegralType)

    def _slots_of(self, keys: list[tuple]) -> list[int]:
        if self._numbered():
            return sorted({k[-1] % self.slots for k in keys if k[-1] is not None})
        return sorted({r[0] for r in self._local(keys, T.StructType(self.schema.fields[: len(self.key)])).select(self._slot()).collect()})

    def _base(self, df: DataFrame) -> None:
        rows = df.select(*self.key, *self.values, self._slot().alias("slot")).repartition(self.slots, "slot").sortWithinPartitions("slot", *self.key)
        path = f"{scratch_root(self.spark)}/slots-{uuid.uuid4().hex}"
        rows.write.partitionBy("slot").parquet(path)
        self.base = self.spark.read.schema(rows.schema).parquet(path)
        self.n_base = None

    def _local(self, rows: list[tuple], schema: T.StructType) -> DataFrame:
        """A relation that is part of the plan, so that expressions over it run in the driver without a job."""
        return self.spark.createDataFrame(pa.Table.from_pylist([dict(zip(schema.names, r, strict=True)) for r in rows], to_arrow_schema(schema)), schema)

    def find(self, keys: list[tuple]) -> dict[tuple, tuple]:
        """The rows of these keys now, by key; at most one job."""
        out = {k: self.held[k] for k in keys if k in self.held and not self.additive}
        missing = [k for k in keys if k not in out]
        if missing and self.additive:
            # what was looked up once stays with the driver as long as nothing is appended
            out = {k: self.seen[k] for k in missing if k in self.seen}
            missing = [k for k in missing if k not in out]
        if missing:
            near = F.col(self.key[-1]).isin([k[-1] for k in missing])
            found = self.base.where(F.col("slot").isin(self._slots_of(missing)) & near).select(*self.schema.names, F.lit(0).alias("state"))
            if self.appended is not None:
                found = found.unionByName(self.appended.where(near))
            asked = set(missing)
            state: dict[tuple, int] = {}
            for r in found.collect():
                k, v = tuple(r[c] for c in self.key), tuple(r[c] for c in self.values)
                if k in asked and self.additive:
                    out[k] = (out.get(k, (0,))[0] + v[0],)
                elif k in asked and r["state"] >= state.get(k, 0):
                    state[k], out[k] = r["state"], None if r["state"] == 2 else v
        if self.additive:
            self.seen = {k: out.get(k, (0,)) for k in keys} | (self.seen if len(self.seen) < OVERLAY else {})
            out = {k: (out.get(k, (0,))[0] + self.held.get(k, (0,))[0],) for k in keys}
        return {k: v for k, v in out.items() if v is not None}

    def change(self, rows: dict[tuple, tuple | None]) -> None:
        for k, v in rows.items():
            self.held[k] = (self.held.get(k, (0,))[0] + v[0],) if self.additive else v
        if len(self.held) > OVERLAY:
            self._append(None)

    def _held(self) -> DataFrame:
        """Held changes as rows with a state: 1 there, 2 deleted."""
        blank = (None,) * len(self.values)
        rows = [(*k, *(v or blank), 1 if v is not None else 2) for k, v in self.held.items()]
        return self._local(rows, T.StructType([*self.schema.fields, T.StructField("state", T.IntegerType())]))

    def current(self) -> DataFrame:
        """All rows now."""
        names = self.schema.names
        if self.additive:
            rows = self.base.select(names)
            for more in ([self.appended] if self.appended is not None else []) + ([self._held()] if self.held else []):
                rows = rows.unionByName(more.select(names))
            v = self.values[0]
            return rows.groupBy(*self.key).agg(F.sum(v).alias(v)).where(F.col(v) > 0) if self.held or self.appended is not None else rows
        rows = self.base.select(names)
        for more in ([self.appended] if self.appended is not None else []) + ([self._held()] if self.held else []):
            rows = rows.join(more.select(*self.key), self.key, "left_anti").unionByName(more.where("state = 1").select(names))
        return rows

    def _append(self, changes: DataFrame | None) -> None:
        """Held changes, and then others (with state), join the appended ones; where these grow too many, a new base is written."""
        new = [x for x in (self._held() if self.held else None, changes) if x is not None]
        for more in new:
            if self.appended is None:
                together = more
            elif self.additive:
                together = self.appended.unionByName(more).groupBy(*self.key).agg(F.sum(self.values[0]).alias(self.values[0]), F.lit(1).alias("state")).where(F.col(self.values[0]) != 0)
            else:
                together = self.appended.join(more.select(*self.key), self.key, "left_anti").unionByName(more)
            self.appended = together
        self.held, self.seen = {}, {}
        self.appended, _ = written(self.appended.select(*self.schema.names, "state"))
        self.n_appended = self.appended.count()
        self.n_base = self.base.count() if self.n_base is None else self.n_base
        if self.n_appended > APPENDED_SHARE * self.n_base:
            now = self.current()
            self.appended = None
            self._base(now)


class CountStateMaintainer:
    """Errors of all nodes under batches of row changes; state="counts" or "errors_only". Ids are unique; map columns are kept as sorted entries."""

    def __init__(self, df: DataFrame, id_col: str, cols: list[str], *, state: str = "errors_only", max_lhs: int | None = None, small_batch: int = SMALL_BATCH):
        self.id_col, self.cols, self.m, self.state, self.max_lhs, self.small_batch = id_col, cols, len(cols), state, max_lhs, small_batch
        self.spark = df.sparkSession
        self.size = None if max_lhs is None else max_lhs + 1
        self.nodes = touched_nodes((1 << self.m) - 1, self.m, self.size)
        self.stored = SlottedTable(normal(df, [id_col, *cols]), [id_col], additive=False)
        self.schema = self.stored.schema
        self.rows, self.errors = level_errors(self.table, cols, self.nodes)
        self.errors = {0: max(self.rows - 1, 0)} | self.errors
        self.cover, _, _ = minimal_cover(self.errors, self.m, max_lhs)
        self.counts: SlottedTable | None = None
        if state == "counts":
            keyed = self.table.select(F.explode(self._keys([F.col(c) for c in cols], self.nodes)).alias("k"))
            self.counts = SlottedTable(keyed.groupBy("k.node", "k.h2", "k.h1").agg(F.count(F.lit(1)).alias("n")), ["node", "h2", "h1"], additive=True)

    @property
    def table(self) -> DataFrame:
        return self.stored.current()

    def _keys(self, values: list, nodes: list[int]) -> Column:
        """array<struct<node, h1, h2>>: the key is a 128-bit hash over values and which of them are null."""
        def key(x: int) -> Column:
            parts = [p for i in bits(x) for p in (values[i].isNull(), values[i])]
            return F.struct(F.lit(x).alias("node"), F.xxhash64(*parts).alias("h1"), F.xxhash64(F.lit(x), *parts).alias("h2"))

        return F.array(*(key(x) for x in nodes))

    def lattice(self) -> Lattice:
        return Lattice(self.cols, self.rows, dict(self.errors), set(self.cover), self.max_lhs)

    def apply_cells(self, edits: DataFrame) -> FdDelta:
        """edits: row_id, attr, new_value (string), seq; the last of a cell by seq wins. Edits of missing rows do nothing."""
        few = edits.select("row_id", "attr", "new_value", "seq").limit(self.small_batch + 1).collect()
        types = {f.name: f.dataType for f in self.schema}
        if len(few) <= self.small_batch:
            last: dict[tuple, str] = {}
            for r in sorted((r for r in few if r["attr"] in self.cols), key=lambda r: r["seq"]):
                last[r["row_id"], r["attr"]] = r["new_value"]
            return self.edit(last)
        last = edits.groupBy("row_id", "attr").agg(F.max_by("new_value", "seq").alias("v"), F.lit(True).alias("hit"))
        wide = last.groupBy("row_id").pivot("attr", self.cols).agg(F.first("v").alias("v"), F.first("hit").alias("hit"))
        joined = self.table.join(wide.withColumnRenamed("row_id", self.id_col), self.id_col)
        new = joined.select(self.id_col, *(F.when(F.col(f"{c}_hit"), F.col(f"{c}_v").cast(types[c])).otherwise(F.col(c)).alias(c) for c in self.cols))
        return self._joined(new, self.table.limit(0).select(self.id_col))

    def edit(self, cells: dict[tuple, str]) -> FdDelta:
        """A few cells, (row id, attribute) -> new value as a string; see `apply_cells`."""
        old = self.stored.find([(i,) for i in {i for i, _ in cells}])
        types = {f.name: f.dataType for f in self.schema}
        new = {k: list(v) for k, v in old.items()}
        for a in {a for _, a in cells}:
            of = {i: v for (i, b), v in cells.items() if b == a and (i,) in new}
            for (i, _), v in zip(of.items(), self._cast(list(of.values()), types[a]), strict=True):
                new[(i,)][self.cols.index(a)] = v
        return self._looked_up(old, {k: tuple(v) for k, v in new.items()})

    def _cast(self, values: list[str | None], kind: T.DataType) -> list:
        """Strings as Spark casts them; plain ones here, others by a local relation, which is no job."""
        if isinstance(kind, T.StringType):
            return values
        if isinstance(kind, T.LongType) and all(v is not None and len(v) < 19 and v.isascii() and v.isdigit() for v in values):
            return [int(v) for v in values]
        text = self.stored._local([(v,) for v in values], T.StructType([T.StructField("v", T.StringType())]))
        return [r[0] for r in text.select(F.col("v").cast(kind)).collect()]

    def apply(self, upserts: DataFrame | None = None, deletes: DataFrame | None = None) -> FdDelta:
        """upserts: whole rows, new or changed, each id once. deletes: ids; a row that is in both is deleted."""
        names = [self.id_col, *self.cols]
        new = self.table.limit(0) if upserts is None else normal(upserts, names)
        gone = self.table.limit(0).select(self.id_col) if deletes is None else deletes.select(self.id_col)
        few_new = [] if upserts is None else new.limit(self.small_batch + 1).collect()
        few_gone = [] if deletes is None else gone.limit(self.small_batch + 1).collect()
        if len(few_new) <= self.small_batch and len(few_gone) <= self.small_batch:
            now: dict[tuple, tuple | None] = {(r[0],): tuple(r)[1:] for r in few_new} | {(r[0],): None for r in few_gone}
            return self._looked_up(self.stored.find(list(now)), now)
        return self._joined(new, gone)

    def _looked_up(self, old: dict[tuple, tuple], new: dict[tuple, tuple | None]) -> FdDelta:
        """A small batch: old and new rows by id (new: None where deleted). Their keys are hashed in the driver, and the counts of these keys looked up."""
        new = {k: v for k, v in new.items() if v != old.get(k) or (v is None) != (k not in old)}
        new = {k: v for k, v in new.items() if not (v is None and k not in old)}
        changed = {k: sum(1 << i for i in range(self.m) if k not in old or v is None or old[k][i] != v[i]) for k, v in new.items()}
        mask = 0
        for c in changed.values():
            mask |= c
        if not mask:
            return FdDelta(frozenset(), frozenset())
        nodes = touched_nodes(mask, self.m, self.size)
        sides = [(changed[k], -1, old[k]) for k in new if k in old] + [(changed[k], 1, v) for k, v in new.items() if v is not None]
        delta: dict[tuple, int] = defaultdict(int)
        for (c, sign, _), keys in zip(sides, self._hashed([s[2] for s in sides], nodes), strict=True):
            for k in keys:
                if k[0] & c:
                    delta[k] += sign
        delta = {k: d for k, d in delta.items() if d}
        if self.counts is not None:
            was = {k: v[0] for k, v in self.counts.find(list(delta)).items()}
            self.counts.change({k: (d,) for k, d in delta.items()})
        else:
            was = self._counted(self._touched(delta), nodes)
        sums: dict[int, list[int]] = defaultdict(lambda: [0, 0])
        for k, d in delta.items():
            n = was.get(k, 0)
            sums[k[0]][0] += (n == 0 and d > 0) - (n > 0 and n + d == 0)
            sums[k[0]][1] += d
        self.stored.change(new)
        return self._moved(mask, nodes, {x: (g, r) for x, (g, r) in sums.items()}, sum(v is not None and k not in old for k, v in new.items()) - sum(v is None for v in new.values()))

    def _hashed(self, rows: list[tuple], nodes: list[int]) -> list[list[tuple[int, int, int]]]:
        """(node, h2, h1) of each row's keys at the nodes, as `_keys` gives them; made in the driver."""
        kinds = [self.schema[c].dataType for c in self.cols]
        if not all(isinstance(k, (T.LongType, T.IntegerType, T.StringType, T.BooleanType)) for k in kinds):
            found = self.stored._local(rows, T.StructType([T.StructField(c, k) for c, k in zip(self.cols, kinds, strict=True)])).select(self._keys([F.col(c) for c in self.cols], nodes).alias("k")).collect()
            return [[(k["node"], k["h2"], k["h1"]) for k in r["k"]] for r in found]

        def part(v, kind, seed: int) -> int:
            seed = xxhash.xxh64_intdigest(struct.pack("<i", v is None), seed)
            if v is None:
                return seed
            raw = v.encode() if isinstance(kind, T.StringType) else struct.pack("<q" if isinstance(kind, T.LongType) else "<i", v)
            return xxhash.xxh64_intdigest(raw, seed)

        def key(row: tuple, x: int) -> tuple[int, int, int]:
            h1, h2 = SPARK_SEED, xxhash.xxh64_intdigest(struct.pack("<i", x), SPARK_SEED)
            for i in bits(x):
                h1, h2 = part(row[i], kinds[i], h1), part(row[i], kinds[i], h2)
            return x, _signed(h2), _signed(h1)

        return [[key(r, x) for x in nodes] for r in rows]

    def _touched(self, delta: dict[tuple, int]) -> DataFrame:
        """Touched keys as a small local relation."""
        kinds = T.StructType([T.StructField("node", T.IntegerType()), T.StructField("h2", T.LongType()), T.StructField("h1", T.LongType())])
        return self.stored._local(list(delta), kinds)

    def _counted(self, touched: DataFrame, nodes: list[int]) -> dict[tuple, int]:
        """How many rows of the table have each touched key: one pass, whose keys meet the small touched side by a broadcast."""
        keyed = self.table.select(F.explode(self._keys([F.col(c) for c in self.cols], nodes)).alias("k")).select("k.node", "k.h2", "k.h1")
        found = keyed.join(F.broadcast(touched), ["node", "h2", "h1"], "left_semi").groupBy("node", "h2", "h1").agg(F.count(F.lit(1)).alias("n"))
        return {(r["node"], r["h2"], r["h1"]): r["n"] for r in found.collect()}  # at most the keys of a small batch

    def _joined(self, new: DataFrame, gone: DataFrame) -> FdDelta:
        """A large batch: one shuffle of its keys, and one pass over the table or its counts."""
        new = new.join(gone, self.id_col, "left_anti")
        touched = new.select(self.id_col).unionByName(gone).distinct()
        table = self.table
        old = table.join(touched, self.id_col, "left_semi")
        o, n = (d.select(self.id_col, F.lit(True).alias(f"{p}_there"), *(F.col(c).alias(f"{p}_{c}") for c in self.cols)) for p, d in (("o", old), ("n", new)))
        pairs, _ = written(o.join(n, self.id_col, "full_outer"))
        both = F.col("o_there") & F.col("n_there")
        same = [F.coalesce(both, F.lit(False)) & F.col(f"o_{c}").eqNullSafe(F.col(f"n_{c}")) for c in self.cols]
        inserted, deleted = F.count_if(F.col("n_there") & F.col("o_there").isNull()), F.count_if(F.col("o_there") & F.col("n_there").isNull())
        seen = pairs.agg(*(F.coalesce(F.bool_or(~s), F.lit(False)).alias(f"c{i}") for i, s in enumerate(same)), inserted.alias("i"), deleted.alias("d")).first()
        mask = sum(1 << i for i in range(self.m) if seen[f"c{i}"])
        if not mask:
            return FdDelta(frozenset(), frozenset())
        nodes = touched_nodes(mask, self.m, self.size)
        moved = [~s for s in same]

        def side(prefix: str, sign: int) -> DataFrame:
            keys = self._keys([F.col(f"{prefix}_{c}") for c in self.cols], nodes)
            # a row counts at a node only if one of the node's attributes changed in it
            hit = F.array(*(_any([moved[i] for i in bits(x)]) for x in nodes))
            rows = pairs.where(F.col(f"{prefix}_there")).select(F.explode(F.arrays_zip(keys.alias("k"), hit.alias("h"))).alias("z")).where("z.h")
            return rows.select("z.k.node", "z.k.h2", "z.k.h1", F.lit(sign).alias("d"))

        key = ["node", "h2", "h1"]
        delta, _ = written(side("o", -1).unionByName(side("n", 1)).groupBy(*key).agg(F.sum("d").alias("d")).where("d <> 0"))
        if self.counts is not None:
            was = self.counts.current()
        else:
            keyed = table.select(F.explode(self._keys([F.col(c) for c in self.cols], nodes)).alias("k")).select("k.node", "k.h2", "k.h1")
            was = keyed.join(delta.select(*key), key, "left_semi").groupBy(*key).agg(F.count(F.lit(1)).alias("n"))
        met = delta.join(was, key, "left").select("node", F.coalesce("n", F.lit(0)).alias("n"), "d")
        born, died = (F.col("n") == 0) & (F.col("d") > 0), (F.col("n") > 0) & (F.col("n") + F.col("d") == 0)
        sums = {r["node"]: (r["groups"], r["rows"]) for r in met.groupBy("node").agg((F.count_if(born) - F.count_if(died)).alias("groups"), F.sum("d").alias("rows")).collect()}
        if self.counts is not None:
            self.counts._append(delta.select(*key, F.col("d").alias("n"), F.lit(1).alias("state")))
        self.stored._append(pairs.select(self.id_col, *(F.col(f"n_{c}").alias(c) for c in self.cols), F.when(F.col("n_there"), 1).otherwise(2).alias("state")))
        return self._moved(mask, nodes, sums, seen["i"] - seen["d"])

    def _moved(self, mask: int, nodes: list[int], sums: dict[int, tuple[int, int]], more_rows: int) -> FdDelta:
        """Errors and cover after groups and rows were added at nodes. sums: node -> (groups, rows)."""
        before = set(self.cover)
        self.rows += more_rows
        for x in nodes:
            groups, rows = sums.get(x, (0, 0))
            self.errors[x] += rows - groups
        self.errors[0] = max(self.rows - 1, 0)
        fresh, _, _ = minimal_cover(self.errors, self.m, self.max_lhs)
        meets = lambda f: (f[0] | 1 << f[1]) & mask
        self.cover = {f for f in before if not meets(f)} | {f for f in fresh if meets(f)}
        name = lambda fs: frozenset(Lattice(self.cols, 0, {}, fs).fds())
        return FdDelta(name(self.cover - before), name(before - self.cover))


def _signed(h: int) -> int:
    return h - (1 << 64) if h >> 63 else h


def _any(flags: list):
    out = flags[0]
    for f in flags[1:]:
        out = out | f
    return out
