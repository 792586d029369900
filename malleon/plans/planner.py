"""Plans of moves: what is asked for, checked on the tree, rewritten, and only then done."""

from __future__ import annotations

from dataclasses import dataclass

from malleon.operators.span import SpanTable
from malleon.plans.tree import SchemaTree


@dataclass(frozen=True)
class MoveIn:
    attr: str  # path of the atom before the move
    target: str
    empties: str = "definition"


@dataclass(frozen=True)
class MoveOut:
    attr: str
    target: str
    empties: str = "definition"


@dataclass(frozen=True)
class Wrap:
    attr: str
    name: str


@dataclass(frozen=True)
class Lift:
    attr: str
    name: str
    carry: str = "all"


@dataclass(frozen=True)
class Reorder:
    path: str
    names: tuple[str, ...]


Op = MoveIn | MoveOut | Wrap | Lift | Reorder


def _last(path: str) -> str:
    return path.rpartition("/")[2]


def _parent(path: str) -> str:
    return path.rpartition("/")[0]


def is_lossless_move(tree: SchemaTree, attr: str, target: str) -> bool:
    """Whether moving in and out again gives back the table, by structure alone: no relation beside the way down could vary with the attribute."""
    source = tree[tree.atom(attr)].parent
    chain = tree.chain(source, tree.relation(target))
    return all(len(tree.relations(r)) == 1 for r in chain[:-1])


def optimize(ops: list[Op], tree: SchemaTree) -> list[Op]:
    """Fuses successive moves in of one attribute, cancels a move in that the next move out undoes where that loses nothing, and keeps the last of successive reorders."""
    out: list[Op] = []
    for op in ops:
        last = out[-1] if out else None
        if isinstance(op, MoveIn) and isinstance(last, MoveIn) and op.attr == f"{last.target}/{_last(last.attr)}" and op.empties == last.empties:
            out[-1] = MoveIn(last.attr, op.target, op.empties)
        elif isinstance(op, MoveOut) and isinstance(last, MoveIn) and op.attr == f"{last.target}/{_last(last.attr)}" and op.target == _parent(last.attr) and last.empties == op.empties == "preserve" and is_lossless_move(tree, last.attr, last.target):
            out.pop()
        elif isinstance(op, Reorder) and isinstance(last, Reorder) and op.path == last.path:
            out[-1] = op
        else:
            out.append(op)
    return out


def run(span: SpanTable, ops: list[Op], *, optimized: bool = True) -> SpanTable:
    for op in optimize(ops, span.tree) if optimized else ops:
        match op:
            case MoveIn(attr, target, empties):
                span = span.move_in(attr, target, empties=empties)
            case MoveOut(attr, target, empties):
                span = span.move_out(attr, target, empties=empties)
            case Wrap(attr, name):
                span = span.wrap(attr, name)
            case Lift(attr, name, carry):
                span = span.lift(attr, name, carry=carry)
            case Reorder(path, names):
                span = span.reorder(path, list(names))
    return span
