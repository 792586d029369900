"""Schema trees: relations that hold atoms and relations. Immutable; every change makes a new tree.

A node is an atom or a relation and keeps its number for life, so stored tables,
which are named by node, stay in place when a node moves.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, replace

from pyspark.sql import types as T

ROOT = 0


class SchemaError(ValueError):
    """A move or change that the tree does not allow."""


class PnfViolation(SchemaError):
    """A change after which some level would have no atom left."""


@dataclass(frozen=True)
class Node:
    number: int
    parent: int | None
    kind: str  # "atom" or "relation"
    name: str
    ordinal: int
    dtype: str | None = None


@dataclass(frozen=True)
class SchemaTree:
    nodes: tuple[Node, ...]

    @staticmethod
    def of(name: str, *members: tuple) -> SchemaTree:
        """From nested members: (name, dtype) is an atom, (name, [members]) a relation."""
        nodes: list[Node] = [Node(ROOT, None, "relation", name, 0)]

        def add(parent: int, members) -> None:
            for i, (n, kind) in enumerate(members):
                relation = isinstance(kind, list | tuple)
                nodes.append(Node(len(nodes), parent, "relation" if relation else "atom", n, i, None if relation else kind))
                if relation:
                    add(len(nodes) - 1, kind)

        add(ROOT, members)
        return SchemaTree(tuple(nodes))

    @staticmethod
    def from_schema(name: str, schema: T.StructType) -> SchemaTree:
        """Arrays of structs are relations; everything else, other arrays and maps too, is an atom."""

        def members(s: T.StructType) -> list:
            return [
                (f.name, members(f.dataType.elementType)) if isinstance(f.dataType, T.ArrayType) and isinstance(f.dataType.elementType, T.StructType) else (f.name, f.dataType.simpleString())
                for f in s
            ]

        return SchemaTree.of(name, *members(schema))

    def __getitem__(self, number: int) -> Node:
        return next(n for n in self.nodes if n.number == number)

    def children(self, relation: int, kind: str | None = None) -> list[Node]:
        return sorted((n for n in self.nodes if n.parent == relation and kind in (None, n.kind)), key=lambda n: n.ordinal)

    def atoms(self, relation: int) -> list[Node]:
        return self.children(relation, "atom")

    def relations(self, relation: int) -> list[Node]:
        return self.children(relation, "relation")

    def find(self, path: str) -> int:
        """The node at a path of names from below the root, split by "/"; the empty path is the root."""
        at = ROOT
        for name in filter(None, path.split("/")):
            found = [n for n in self.children(at) if n.name == name]
            if not found:
                raise SchemaError(f"no {name!r} in {self.path(at) or 'the root'!r}")
            at = found[0].number
        return at

    def relation(self, path: str) -> int:
        if self[at := self.find(path)].kind != "relation":
            raise SchemaError(f"{path!r} is not a relation")
        return at

    def atom(self, path: str) -> int:
        if self[at := self.find(path)].kind != "atom":
            raise SchemaError(f"{path!r} is not an atom")
        return at

    def path(self, number: int) -> str:
        names, n = [], self[number]
        while n.parent is not None:
            names.append(n.name)
            n = self[n.parent]
        return "/".join(reversed(names))

    def ancestors(self, number: int) -> list[int]:
        """The node itself, then its parents up to the root."""
        out = [number]
        while (p := self[out[-1]].parent) is not None:
            out.append(p)
        return out

    def descendants(self, relation: int) -> Iterator[Node]:
        """Relations below the relation, parents first."""
        for r in self.relations(relation):
            yield r
            yield from self.descendants(r.number)

    def chain(self, above: int, below: int) -> list[int]:
        """Relations from one level down to a descendant, both included."""
        up = self.ancestors(below)
        if above not in up:
            raise SchemaError(f"{self.path(below)!r} is not below {self.path(above) or 'the root'!r}")
        return up[: up.index(above) + 1][::-1]

    def _with(self, *changed: Node) -> SchemaTree:
        by = {n.number: n for n in self.nodes} | {n.number: n for n in changed}
        out = SchemaTree(tuple(by[k] for k in sorted(by)))
        for r in (n for n in out.nodes if n.kind == "relation"):
            names = [n.name for n in out.children(r.number)]
            if len(set(names)) < len(names):
                raise SchemaError(f"{out.path(r.number) or 'the root'!r} would have a name twice: {names}")
        return out

    def fresh(self) -> int:
        return max(n.number for n in self.nodes) + 1

    def add(self, parent: int, kind: str, name: str, dtype: str | None = None) -> tuple[SchemaTree, int]:
        number = self.fresh()
        ordinal = max((n.ordinal for n in self.children(parent)), default=-1) + 1
        return self._with(Node(number, parent, kind, name, ordinal, dtype)), number

    def move(self, number: int, parent: int) -> SchemaTree:
        ordinal = max((n.ordinal for n in self.children(parent)), default=-1) + 1
        return self._with(replace(self[number], parent=parent, ordinal=ordinal))

    def drop(self, number: int) -> SchemaTree:
        gone = {number, *(n.number for r in ([self[number], *self.descendants(number)] if self[number].kind == "relation" else []) for n in [r, *self.atoms(r.number)])}
        return SchemaTree(tuple(n for n in self.nodes if n.number not in gone))

    def rename(self, number: int, name: str) -> SchemaTree:
        return self._with(replace(self[number], name=name))

    def reorder(self, relation: int, names: list[str]) -> SchemaTree:
        by = {n.name: n for n in self.children(relation)}
        if sorted(by) != sorted(names):
            raise SchemaError(f"{names} does not name the members of {self.path(relation) or 'the root'!r}")
        return self._with(*(replace(by[n], ordinal=i) for i, n in enumerate(names)))

    def require_atom_left(self, relation: int, leaving: int) -> None:
        """Every level must keep an atom, else nothing tells its tuples apart."""
        if [n.number for n in self.atoms(relation)] == [leaving]:
            raise PnfViolation(f"{self.path(relation) or 'the root'!r} would have no atom left")

    def struct(self, relation: int = ROOT) -> T.StructType:
        return T.StructType([
            T.StructField(n.name, T.ArrayType(self.struct(n.number), False) if n.kind == "relation" else T._parse_datatype_string(n.dtype)) for n in self.children(relation)
        ])

    def expression(self, relation: int = ROOT) -> str:
        """The schema in one line: relations with their members in brackets."""
        return f"{self[relation].name}({', '.join(n.name if n.kind == 'atom' else self.expression(n.number) for n in self.children(relation))})"
