"""Dependencies inside nested tables: induction from the leaves up, maintenance, conversion between scopes, and rewriting when the schema changes."""

from __future__ import annotations

from dataclasses import dataclass, replace
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from malleon.operators.fd import discover_fds, discover_local_fds, fd_holds, level_errors, names_of
from malleon.operators.maintain import CountStateMaintainer, FdDelta
from malleon.operators.span import SpanTable
from malleon.plans.tree import ROOT, SchemaTree


@dataclass(frozen=True)
class NestedFd:
    """scope: path of the relation within whose parent tuples it is read ("" for global); lhs and rhs: paths of atoms."""

    scope: str
    lhs: frozenset[str]
    rhs: str
    status: str = "holds"


def chain_view(span: SpanTable, relation: str) -> tuple[DataFrame, dict[str, str]]:
    """Flat rows of a relation with the atoms of all its ancestors, and the path of each column."""
    tree = span.tree
    at = tree.relation(relation)
    paths = [tree.path(a.number) for r in tree.chain(ROOT, at) for a in tree.atoms(r)]
    names = {f"c{i}": p for i, p in enumerate(paths)}
    rows = span.store.flat(*paths)
    return rows.toDF(*names), names


def discover_nested_fds(span: SpanTable, relation: str, *, method: str = "bottom_up", max_lhs: int = 2) -> set[NestedFd]:
    """Minimal dependencies whose right side is an atom of the relation and whose left side has atoms of it and its ancestors, read over the whole table.

    "view": induction on the flat view with all ancestors' atoms. "bottom_up": left
    sides of the relation's own atoms first; what fails stays potential and is tried
    with atoms from above, one count of groups for all that a step tries.
    """
    tree = span.tree
    at = tree.relation(relation)
    view, names = chain_view(span, relation)
    own = [c for c, p in names.items() if tree[tree.atom(p)].parent == at]
    if method == "view":
        found = discover_fds(view, list(names), max_lhs=max_lhs).fds()
        return {NestedFd("", frozenset(names[c] for c in f.lhs), names[f.rhs]) for f in found if f.rhs in own}
    # What the relation's own atoms do not determine is potential: each size of left sides adds atoms from above, and all errors that a size needs are counted together.
    cols = list(names)
    place = {c: 1 << i for i, c in enumerate(cols)}
    errors: dict[int, int] = {}

    def count(masks: set[int]) -> None:
        todo = sorted(masks - errors.keys() - {0})
        errors.update(level_errors(view, cols, todo)[1])
        if 0 in masks and 0 not in errors:
            errors[0] = max(view.count() - 1, 0)

    held: set[tuple[int, str]] = set()
    for size in range(max_lhs + 1):
        for lower in range(size, -1, -1):  # atoms of the relation itself first, then fewer of them and more from above
            tries = []
            for base in combinations(own, lower):
                for up in combinations([c for c in cols if c not in own], size - lower):
                    lhs = sum(place[c] for c in (*base, *up))
                    tries += [(lhs, rhs) for rhs in own if rhs not in base and not any(r == rhs and x & lhs == x for x, r in held)]
            count({x for lhs, rhs in tries for x in (lhs, lhs | place[rhs])})
            held |= {(lhs, rhs) for lhs, rhs in tries if errors[lhs] == errors[lhs | place[rhs]]}
    return {NestedFd("", frozenset(names[c] for c in names_of(x, cols)), names[r]) for x, r in held}


def local_nested_fds(span: SpanTable, relation: str, max_lhs: int | None = None) -> set[NestedFd]:
    """Minimal dependencies among a relation's atoms that hold inside each parent tuple; scope is the relation. Only the relation's own level is read."""
    at = span.tree.relation(relation)
    names = {f"a{a.number}": span.tree.path(a.number) for a in span.tree.atoms(at)}
    found = discover_local_fds(span.store.level(at), "_pid", list(names), max_lhs)
    return {NestedFd(relation, frozenset(names[c] for c in f.lhs), names[f.rhs]) for f in found}


class NestedMaintainer:
    """Keeps the dependencies of one relation's chain view under edits of any of its levels: an edit of a level touches the rows of all below it."""

    def __init__(self, span: SpanTable, relation: str, max_lhs: int = 2):
        self.span, self.relation, self.max_lhs = span, relation, max_lhs
        view, self.names = chain_view(span, relation)
        self.state = CountStateMaintainer(self._keyed(span), "_id", list(self.names), max_lhs=max_lhs)

    def _keyed(self, span: SpanTable) -> DataFrame:
        tree = span.tree
        at = tree.relation(self.relation)
        rows = span.store.level(at)
        for r in reversed(tree.chain(ROOT, at)[:-1]):
            level = span.store.level(r)
            up = level.select(F.col("_id").alias("_at"), F.col("_pid").alias("_up"), *(c for c in level.columns if c not in ("_id", "_pid")))
            rows = rows.join(up, F.col("_pid") == F.col("_at")).drop("_pid", "_at").withColumnRenamed("_up", "_pid")
        return rows.select("_id", *(F.col(f"a{tree.atom(p)}").alias(c) for c, p in self.names.items()))

    def apply(self, edited: SpanTable) -> FdDelta:
        """edited: the table after the edits. Rows of the view that differ are the batch."""
        after, before = self._keyed(edited), self.state.table
        fresh = after.exceptAll(before.select(*after.columns))
        gone = before.select("_id").join(after.select("_id"), "_id", "left_anti")
        self.span = edited
        return self.state.apply(fresh, gone)

    def fds(self) -> set[NestedFd]:
        tree = self.span.tree
        at = tree.relation(self.relation)
        return {NestedFd("", frozenset(self.names[c] for c in f.lhs), self.names[f.rhs]) for f in self.state.lattice().fds() if tree[tree.atom(self.names[f.rhs])].parent == at}


def to_global(fd: NestedFd, tree: SchemaTree) -> NestedFd:
    """A dependency read inside each tuple of a scope is one over the whole table with the atoms on the way to that tuple on its left: in normal form they identify it."""
    if not fd.scope:
        return fd
    at = tree.relation(fd.scope)
    prefix = {tree.path(a.number) for r in tree.chain(ROOT, at)[:-1] for a in tree.atoms(r)}
    return replace(fd, scope="", lhs=fd.lhs | prefix)


def to_local(fd: NestedFd, scope: str, tree: SchemaTree) -> NestedFd | None:
    """The dependency without that prefix, if it has all of it; else None."""
    at = tree.relation(scope)
    prefix = {tree.path(a.number) for r in tree.chain(ROOT, at)[:-1] for a in tree.atoms(r)}
    return replace(fd, scope=scope, lhs=fd.lhs - prefix) if not fd.scope and prefix <= fd.lhs else None


def rewrite_nfds(fds: set[NestedFd], before: SchemaTree, after: SchemaTree) -> set[NestedFd]:
    """Dependencies after a schema change, paths rewritten by node. status: "holds" where all its atoms are still on one chain as before, "must_recheck" where the change may have taken a prefix away, "unscopable" where its atoms no longer share a chain; those with dropped atoms go."""
    out = set()
    there = {n.number for n in after.nodes}
    for fd in fds:
        numbers = {p: before.atom(p) for p in (*fd.lhs, fd.rhs)}
        if not set(numbers.values()) <= there:
            continue
        path = {p: after.path(n) for p, n in numbers.items()}
        levels = {after[n].parent for n in numbers.values()}
        deepest = max(levels, key=lambda r: len(after.ancestors(r)))
        on_chain = levels <= set(after.ancestors(deepest))
        scope, status = fd.scope, fd.status
        if fd.scope:
            number = before.relation(fd.scope)
            scope = after.path(number) if number in there else ""
            above = [{a.number for r in t.chain(ROOT, number)[:-1] for a in t.atoms(r)} if number in there else set() for t in (before, after)]
            if number not in there or not above[0] <= above[1]:
                status = "must_recheck"
        if not on_chain:
            status = "unscopable"
        out.add(NestedFd(scope, frozenset(path[p] for p in fd.lhs), path[fd.rhs], status))
    return out


def revalidate(fds: set[NestedFd], span: SpanTable) -> set[NestedFd]:
    """Tests what must be rechecked; what fails goes."""
    out = set()
    for fd in fds:
        if fd.status != "must_recheck":
            out.add(fd)
            continue
        whole = to_global(fd, span.tree)
        rows = span.store.flat(*sorted(whole.lhs), whole.rhs)
        if fd_holds(rows, rows.columns[:-1], rows.columns[-1]):
            out.add(replace(fd, status="holds"))
    return out
