"""Span tables: the operators on the vertical store, each a change of few small tables.

A move re-keys the moved atom's own table through the links on its way, edits the
tree, and merges tuples that the move made equal. Tables of other atoms are touched
only where tuples merge or split.
"""

from __future__ import annotations

from collections.abc import Iterable
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from malleon.plans.tree import ROOT, PnfViolation, SchemaError, SchemaTree
from malleon.sources.flat import FlatStore, OpReport, written


def _reach(store: FlatStore, chain: list[int]) -> DataFrame:
    """src, dst: each tuple of the chain's first relation with those below it in the last."""
    out = None
    for r in chain[1:]:
        link = store.tables[r].select(F.col("pid").alias("dst" if out is not None else "src"), F.col("cid").alias("next"))
        out = link.withColumnRenamed("next", "dst") if out is None else out.join(link, "dst").select("src", F.col("next").alias("dst"))
    return out


def merge_level(store: FlatStore, relation: int, stop: frozenset[int] = frozenset(), parents: DataFrame | None = None, log: list | None = None) -> FlatStore:
    """Merges tuples of a relation that are equal in parent and atoms, the least id staying, then what that brings together below, except in relations of `stop`.

    parents: ids of parents whose tuples may have become equal; without it all are looked at.
    """
    rows = store.level(relation)
    if parents is not None:
        rows = rows.join(parents.select(F.col("id").alias("_pid")), "_pid", "left_semi")
    key = [c for c in rows.columns if c != "_id"]
    groups = rows.groupBy(*(F.col(k).alias(f"g{k}") for k in key)).agg(F.min("_id").alias("_rep"), F.count(F.lit(1)).alias("_n")).where("_n > 1").drop("_n")
    on = [F.col(k).eqNullSafe(F.col(f"g{k}")) for k in key]
    mapped, _ = written(rows.join(groups, reduce(Column.__and__, on)).select(F.col("_id").alias("old"), F.col("_rep").alias("new")))
    gone = mapped.where("old <> new")
    n = gone.count()
    if log is not None:
        log.append((store.tree.path(relation), n))
    if not n:
        return store  # nothing became equal, so nothing below can
    dead = gone.select(F.col("old").alias("id"))
    changed: dict[int, DataFrame | None] = {relation: store.tables[relation].join(dead.withColumnRenamed("id", "cid"), "cid", "left_anti").select("pid", "cid")}
    for a in store.tree.atoms(relation):
        changed[a.number] = store.tables[a.number].join(dead, "id", "left_anti").select("id", "val")
    remap = gone.withColumnRenamed("old", "pid")
    for c in store.tree.relations(relation):
        changed[c.number] = store.tables[c.number].join(remap, "pid", "left").select(F.coalesce("new", "pid").alias("pid"), "cid")
    now = store.evolve(tables=changed)
    touched = gone.select(F.col("new").alias("id")).distinct()
    for c in now.tree.relations(relation):
        if c.number not in stop:
            now = merge_level(now, c.number, stop, touched, log)
    return now


def _copied(store: FlatStore, relation: int, copies: DataFrame) -> dict[int, DataFrame]:
    """Tables of a relation and all below it after its parents were copied. copies: old, new, a row for every parent that stays, old = new among them."""
    link = store.tables[relation].join(copies.select(F.col("old").alias("pid"), F.col("new").alias("to")), "pid")
    base = (store.tables[relation].agg(F.max("cid")).first()[0] or 0) + 1
    fixed, _ = written(link.select("to", "cid", F.when(F.col("to") == F.col("pid"), F.col("cid")).otherwise(F.monotonically_increasing_id() + base).alias("fresh")))
    out = {relation: fixed.select(F.col("to").alias("pid"), F.col("fresh").alias("cid"))}
    moved = fixed.select(F.col("cid").alias("old"), F.col("fresh").alias("new"))
    for a in store.tree.atoms(relation):
        out[a.number] = store.tables[a.number].join(moved.withColumnRenamed("old", "id"), "id").select(F.col("new").alias("id"), "val")
    for c in store.tree.relations(relation):
        out |= _copied(store, c.number, moved)
    return out


class SpanTable:
    """A nested table that is reshaped one attribute at a time. Methods return the reshaped table; this one stays as it was."""

    def __init__(self, store: FlatStore):
        self.store = store

    @staticmethod
    def of(df: DataFrame, name: str = "root") -> SpanTable:
        return SpanTable(FlatStore.decompose(df, name))

    @staticmethod
    def empty(spark, name: str) -> SpanTable:
        return SpanTable(FlatStore.empty(spark, name))

    @property
    def tree(self) -> SchemaTree:
        return self.store.tree

    @property
    def report(self) -> OpReport | None:
        return self.store.report

    def nested(self) -> DataFrame:
        return self.store.to_nested()

    def _done(self, store: FlatStore, op: str, log: list, **figures) -> SpanTable:
        changed = sum(store.tables[k] is not self.store.tables.get(k) for k in store.tables)
        report = OpReport(op, merged=sum(n for _, n in log), tables=changed, levels=tuple(log), **figures)
        return SpanTable(FlatStore(store.spark, store.tree, store.tables, {k: v for k, v in store.files.items() if store.tables[k] is self.store.tables.get(k)}, self.store, report))

    def undo(self) -> SpanTable:
        return SpanTable(self.store.undo())

    # Moves

    def move_in(self, attr: str, target: str, *, empties: str = "definition", strategy: str = "fused", merge: str = "auto") -> SpanTable:
        """Moves an atom (by path) into a relation below its own, at any depth.

        fused: one re-keying along the composed links, then merging from the top down,
        not in the target. stepwise: level by level, each step a whole move; an
        ablation. Source tuples without any tuple in the target keep the rest and lose
        the value ("definition"), go away ("lemma"), or get a tuple of nulls ("preserve").
        merge="skip" is for callers who know that the other atoms are a key.
        """
        tree, p, t = self.tree, self.tree.atom(attr), self.tree.relation(target)
        source = tree[p].parent
        chain = tree.chain(source, t)
        if len(chain) < 2:
            raise SchemaError(f"{target!r} is not below {attr!r}")
        tree.require_atom_left(source, p)
        if strategy == "stepwise":
            out = self
            for r in chain[1:]:
                out = out.move_in(out.tree.path(p), out.tree.path(r), empties=empties, merge=merge)
            return SpanTable(FlatStore(out.store.spark, out.tree, out.store.tables, out.store.files, self.store, out.report))
        store = self.store
        # One step down the link is the way itself; a longer way is composed once, as it is read several times.
        way = lambda s: _reach(s, chain) if len(chain) == 2 else written(_reach(s, chain))[0]
        reach = way(store)
        bare = store.tables[source].select(F.col("cid").alias("id")).join(reach.select(F.col("src").alias("id")), "id", "left_anti")
        if empties == "lemma":
            store = _deleted(store, source, bare)
        elif empties == "preserve":
            store = _padded(store, chain)
            reach = way(store)
        value = reach.join(store.tables[p].withColumnRenamed("id", "src"), "src").select(F.col("dst").alias("id"), "val")
        log: list = []
        now = store.evolve(tree.move(p, t), {p: value})
        if merge != "skip":
            now = merge_level(now, source, frozenset({t}), None, log)
        return self._done(now, "move_in", log, lost_tuples=0 if empties == "preserve" else bare)

    def move_out(self, attr: str, target: str = "", *, empties: str = "definition") -> SpanTable:
        """Moves an atom (by path) up to an ancestor relation: every tuple on the way splits by the values below it.

        The copy with the least value keeps the tuple's id, the others get fresh ones;
        relations off the way are copied. Tuples without any value below them go away,
        or stay with a null ("preserve"). A relation whose only member moved is dropped.
        """
        tree, p, top = self.tree, self.tree.atom(attr), self.tree.relation(target)
        source = tree[p].parent
        chain = tree.chain(top, source)
        if len(chain) < 2:
            raise SchemaError(f"{attr!r} is not below {target or 'the root'!r}")
        last = [n.number for n in tree.atoms(source)] == [p]
        if last and tree.relations(source):
            raise PnfViolation(f"{tree.path(source)!r} would have no atom left")
        store = self.store
        how = "left" if empties == "preserve" else "inner"
        need = {source: store.tables[p].select("id", "val")}
        for upper, lower in zip(reversed(chain[:-1]), reversed(chain[1:]), strict=True):
            below = store.tables[lower].join(need[lower].withColumnRenamed("id", "cid"), "cid").select(F.col("pid").alias("id"), "val").distinct()
            own = store.tables[upper].select(F.col("cid").alias("id"))
            need[upper], _ = written(own.join(below, "id", how).select("id", "val"))
        after = tree.move(p, top)
        after = after.drop(source) if last else after
        bare = self._bare(need, chain)
        if bare is not None:
            # No tuple on the way has two values, so none splits: the moved values get new ids, and tuples without any go.
            total = 0
            for r, n in bare.items():
                total += n
                if n:
                    store = _deleted(store, r, store.tables[r].select(F.col("cid").alias("id")).join(need[r].select("id"), "id", "left_anti"))
            return self._done(store.evolve(after, {p: need[top]} | ({source: None} if last else {})), "move_out", [], lost_tuples=total)
        split, lost, made = {}, 0, 0
        for r in chain[:-1]:
            first = need[r].groupBy("id").agg(F.min(F.struct("val")).alias("first"), F.count(F.lit(1)).alias("n"))
            base = (store.tables[r].agg(F.max("cid")).first()[0] or 0) + 1
            fresh = need[r].join(first, "id").select(F.col("id").alias("old"), "val", F.when(F.col("val").eqNullSafe(F.col("first.val")), F.col("id")).otherwise(F.monotonically_increasing_id() + base).alias("new"))
            split[r], _ = written(fresh)
            kept = split[r].agg(F.count(F.lit(1)).alias("n"), F.count_distinct("old").alias("old")).first()
            made += kept["n"] - kept["old"]
            lost += store.tables[r].count() - kept["old"]
        changed: dict[int, DataFrame | None] = {}
        for r, lower in zip(chain[:-1], chain[1:], strict=True):
            moved = split[r].select("old", "new")
            for a in tree.atoms(r):
                changed[a.number] = store.tables[a.number].join(moved.withColumnRenamed("old", "id"), "id").select(F.col("new").alias("id"), "val")
            for c in tree.relations(r):
                if c.number != lower:
                    changed |= _copied(store, c.number, moved)
            up = split[r].select(F.col("old").alias("pid"), F.col("val"), F.col("new").alias("to"))
            down = (split[lower].select(F.col("old").alias("cid"), F.col("val").alias("v"), F.col("new").alias("from"))
                    if lower != source else need[source].select(F.col("id").alias("cid"), F.col("val").alias("v"), F.col("id").alias("from")))
            met = store.tables[lower].join(down, "cid").join(up.withColumnRenamed("pid", "p"), (F.col("pid") == F.col("p")) & F.col("v").eqNullSafe(F.col("val")))
            changed[lower] = met.select(F.col("to").alias("pid"), F.col("from").alias("cid"))
        changed[top] = store.tables[top].join(split[top].select(F.col("old").alias("cid"), "new"), "cid").select("pid", F.col("new").alias("cid"))
        changed[p] = split[top].select(F.col("new").alias("id"), "val")
        if last:
            changed[source] = None
        return self._done(store.evolve(after, changed), "move_out", [], split=made, lost_tuples=lost)

    def _bare(self, need: dict[int, DataFrame], chain: list[int]) -> dict[int, int] | None:
        """For each of the chain's relations but the last, how many tuples have no row in need; None if any has several."""
        out = {}
        for r in chain[:-1]:
            seen = need[r].agg(F.count(F.lit(1)).alias("n"), F.count_distinct("id").alias("ids")).first()
            if seen["n"] != seen["ids"]:
                return None
            out[r] = self.store.tables[r].count() - seen["ids"]
        return out

    def wrap(self, attr: str, name: str) -> SpanTable:
        """An atom (by path) becomes a new relation of its values at its own level. The new relation takes over the ids, so the atom's table stays."""
        tree, p = self.tree, self.tree.atom(attr)
        at = tree[p].parent
        tree.require_atom_left(at, p)
        after, w = tree.add(at, "relation", name)
        after = after.move(p, w)
        log: list = []
        now = self.store.evolve(after, {w: self.store.tables[p].select(F.col("id").alias("pid"), F.col("id").alias("cid"))})
        return self._done(merge_level(now, at, log=log), "wrap", log)

    def lift(self, attr: str, name: str, *, carry: str = "all") -> SpanTable:
        """An atom (by path) stays; its siblings sink into a new relation, one tuple for each value. carry="atomic": sibling relations stay and merge."""
        tree, p = self.tree, self.tree.atom(attr)
        at = tree[p].parent
        tree.require_atom_left(at, p)
        store = self.store
        rows = store.level(at, [p])
        least = rows.groupBy(F.col("_pid").alias("gp"), F.col(f"a{p}").alias("gv")).agg(F.min("_id").alias("g"))
        groups, _ = written(rows.join(least, (F.col("_pid") == F.col("gp")) & F.col(f"a{p}").eqNullSafe(F.col("gv"))).select(F.col("_pid").alias("pid"), F.col("_id").alias("id"), "g", F.col(f"a{p}").alias("val")))
        after, w = tree.add(at, "relation", name)
        changed = {at: groups.select("pid", F.col("g").alias("cid")).distinct(), p: groups.where("id = g").select("id", "val"), w: groups.select(F.col("g").alias("pid"), F.col("id").alias("cid"))}
        for n in tree.children(at):
            if n.number != p and (n.kind == "atom" or carry == "all"):
                after = after.move(n.number, w)
        merged = []
        if carry == "atomic":
            for c in tree.relations(at):
                changed[c.number] = store.tables[c.number].join(groups.select(F.col("id").alias("pid"), "g"), "pid").select(F.col("g").alias("pid"), "cid")
                merged.append(c.number)
        now, log = store.evolve(after, changed), []
        for c in merged:
            now = merge_level(now, c, log=log)
        if carry == "atomic":
            now = merge_level(now, w, log=log)
        return self._done(now, "lift", log)

    # Columns

    def add_attr(self, path: str, name: str, dtype: str, default=None) -> SpanTable:
        """A new atom at a level: an entry of the tree; its values are the default, computed when read."""
        at = self.tree.relation(path)
        after, n = self.tree.add(at, "atom", name, dtype)
        value = self.store.tables[at].select(F.col("cid").alias("id"), F.lit(default).cast(dtype).alias("val"))
        return self._done(self.store.evolve(after, {n: value}), "add_attr", [])

    def add_relation(self, path: str, name: str, attrs: Iterable[tuple[str, str]]) -> SpanTable:
        """A new, empty relation at a level."""
        after, r = self.tree.add(self.tree.relation(path), "relation", name)
        tables = {r: self.store.spark.createDataFrame([], "pid long, cid long")}
        for a, dtype in attrs:
            after, n = after.add(r, "atom", a, dtype)
            tables[n] = self.store.spark.createDataFrame([], f"id long, val {dtype}")
        return self._done(self.store.evolve(after, tables), "add_relation", [])

    def drop_attr(self, path: str, *, remerge: bool = True) -> SpanTable:
        """Drops an atom; tuples that differed in it only merge."""
        p = self.tree.atom(path)
        at = self.tree[p].parent
        self.tree.require_atom_left(at, p)
        log: list = []
        now = self.store.evolve(self.tree.drop(p), {p: None})
        return self._done(merge_level(now, at, log=log) if remerge else now, "drop_attr", log)

    def rename(self, path: str, name: str) -> SpanTable:
        return self._done(self.store.evolve(self.tree.rename(self.tree.find(path), name)), "rename", [])

    def reorder(self, path: str, names: list[str]) -> SpanTable:
        return self._done(self.store.evolve(self.tree.reorder(self.tree.relation(path), names)), "reorder", [])

    # Data

    def insert(self, path: str, rows: DataFrame, *, parent: dict[str, str] | None = None) -> SpanTable:
        """Inserts tuples at a level. rows has the level's atoms; below the root also columns that name the parent: parent maps atoms of the parent level to columns of rows.

        Rows without a parent are left out and counted as lost, rows with several go to each; rows equal to a tuple that is there are not inserted again.
        """
        at = self.tree.relation(path)
        atoms = self.tree.atoms(at)
        if at == ROOT:
            placed, lost = rows.withColumn("_pid", F.lit(0).cast("long")), 0
        else:
            up = self.tree[at].parent
            number = {n.name: n.number for n in self.tree.atoms(up)}
            keys = self.store.level(up, [number[a] for a in parent]).withColumnRenamed("_pid", "_up").withColumnRenamed("_id", "_pid")
            on = reduce(Column.__and__, (rows[c].eqNullSafe(keys[f"a{number[a]}"]) for a, c in parent.items()))
            placed = rows.join(keys, on).select("_pid", *(rows[n.name] for n in atoms))
            lost = rows.join(keys, on, "left_anti")
        values = placed.select("_pid", *(F.col(n.name).cast(n.dtype).alias(f"a{n.number}") for n in atoms)).distinct()
        there = self.store.level(at)
        new = values.join(there, reduce(Column.__and__, (values[c].eqNullSafe(there[c]) for c in values.columns)), "left_anti")
        base = (self.store.tables[at].agg(F.max("cid")).first()[0] or 0) + 1
        fixed, _ = written(new.withColumn("_id", F.monotonically_increasing_id() + base))
        changed = {at: self.store.tables[at].unionByName(fixed.select(F.col("_pid").alias("pid"), F.col("_id").alias("cid")))}
        for n in atoms:
            changed[n.number] = self.store.tables[n.number].unionByName(fixed.select(F.col("_id").alias("id"), F.col(f"a{n.number}").alias("val")))
        return self._done(self.store.evolve(tables=changed), "insert", [], lost_tuples=lost)

    def _chosen(self, at: int, predicate: Column) -> DataFrame:
        """Ids of tuples of a level by a condition on its atoms' names."""
        atoms = self.tree.atoms(at)
        rows = self.store.level(at).withColumnsRenamed({f"a{n.number}": n.name for n in atoms})
        return rows.where(predicate).select(F.col("_id").alias("id"))

    def delete(self, path: str, predicate: Column) -> SpanTable:
        """Deletes tuples of a level and all below them. Parents that are left without any stay."""
        at = self.tree.relation(path)
        chosen, _ = written(self._chosen(at, predicate))
        return self._done(_deleted(self.store, at, chosen), "delete", [], lost_tuples=chosen)

    def update(self, path: str, predicate: Column, values: dict[str, Column]) -> SpanTable:
        """Sets atoms of the chosen tuples of a level (expressions may name the level's atoms), then merges tuples that became equal."""
        at = self.tree.relation(path)
        number = {n.name: n for n in self.tree.atoms(at)}
        rows = self.store.level(at).withColumnsRenamed({f"a{n.number}": n.name for n in number.values()})
        changed = {}
        for name, expr in values.items():
            n = number[name]
            changed[n.number] = rows.select(F.col("_id").alias("id"), F.when(predicate, expr.cast(n.dtype)).otherwise(F.col(name)).alias("val"))
        log: list = []
        return self._done(merge_level(self.store.evolve(tables=changed), at, log=log), "update", log)

    def apply_edits(self, path: str, key: str, edits: DataFrame) -> SpanTable:
        """A batch of cell edits of one level. edits: edit_id, row_key, attr, new_value (strings); the last edit of a cell by edit_id wins; then tuples that became equal merge."""
        at = self.tree.relation(path)
        number = {n.name: n for n in self.tree.atoms(at)}
        last = edits.groupBy("row_key", "attr").agg(F.max_by("new_value", "edit_id").alias("new_value"))
        ids = self.store.tables[number[key].number].select("id", F.col("val").cast("string").alias("row_key"))
        mine, _ = written(last.join(ids, "row_key").select("id", "attr", "new_value"))
        changed = {}
        for name, n in number.items():
            own = mine.where(F.col("attr") == name).select("id", "new_value", F.lit(True).alias("hit"))
            changed[n.number] = self.store.tables[n.number].join(own, "id", "left").select("id", F.when(F.col("hit"), F.col("new_value").cast(n.dtype)).otherwise(F.col("val")).alias("val"))
        log: list = []
        return self._done(merge_level(self.store.evolve(tables=changed), at, log=log), "apply_edits", log)


def _deleted(store: FlatStore, relation: int, ids: DataFrame) -> FlatStore:
    """The store without these tuples and what is below them: ids go down the links."""
    changed = {relation: store.tables[relation].join(ids.withColumnRenamed("id", "cid"), "cid", "left_anti").select("pid", "cid")}
    for a in store.tree.atoms(relation):
        changed[a.number] = store.tables[a.number].join(ids, "id", "left_anti").select("id", "val")
    now = store.evolve(tables=changed)
    for c in store.tree.relations(relation):
        below = store.tables[c.number].join(ids.withColumnRenamed("id", "pid"), "pid", "left_semi").select(F.col("cid").alias("id"))
        now = _deleted(now, c.number, below)
    return now


def _padded(store: FlatStore, chain: list[int]) -> FlatStore:
    """The store with a tuple of nulls in each relation of the chain wherever a tuple of the one above has none."""
    for upper, lower in zip(chain, chain[1:], strict=False):
        ids = store.tables[upper].select(F.col("cid").alias("pid"))
        base = (store.tables[lower].agg(F.max("cid")).first()[0] or 0) + 1
        bare, _ = written(ids.join(store.tables[lower].select("pid"), "pid", "left_anti").withColumn("cid", F.monotonically_increasing_id() + base))
        changed = {lower: store.tables[lower].unionByName(bare)}
        for a in store.tree.atoms(lower):
            changed[a.number] = store.tables[a.number].unionByName(bare.select(F.col("cid").alias("id"), F.lit(None).cast(a.dtype).alias("val")))
        store = store.evolve(tables=changed)
    return store
