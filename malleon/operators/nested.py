"""The algebra on nested DataFrames, each operator one declarative plan. Relations are arrays of structs with set semantics.

This is the reference implementation: one sub-relation per operator and one level
at a time. span.py does the same over the vertical store, at any depth.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from malleon.plans.tree import PnfViolation, SchemaError

EMPTIES = ("definition", "lemma", "preserve")


def is_relation(field: T.StructField) -> bool:
    return isinstance(field.dataType, T.ArrayType) and isinstance(field.dataType.elementType, T.StructType)


def parts(df: DataFrame, *without: str) -> tuple[list[str], list[str]]:
    """Names of the atoms and of the relations, without some."""
    fields = [f for f in df.schema if f.name not in without]
    return [f.name for f in fields if not is_relation(f)], [f.name for f in fields if is_relation(f)]


def _members(df: DataFrame, relation: str) -> list[str]:
    field = df.schema[relation]
    if not is_relation(field):
        raise SchemaError(f"{relation!r} is not a relation")
    return field.dataType.elementType.names


def as_set(tuples: Column) -> Column:
    """Canonical form of a relation: sorted, each tuple once. Equal tuples are neighbours once sorted; array_distinct compares all pairs of structs."""
    once = lambda s: F.filter(s, lambda x, i: (i == 0) | ~x.eqNullSafe(F.get(s, i - 1)))
    return F.transform(F.array(F.array_sort(tuples)), once)[0]  # the sorted array as a lambda's variable, so that it is sorted once and not for each tuple


def _member(tuples: Column, name: str) -> Column:
    return F.transform(tuples, lambda x: x[name])


def _merge_elements(tuples: Column, dtype: T.StructType) -> Column:
    """A set of nested tuples in normal form: tuples equal on atoms become one with the union of their relations, level by level."""
    inner = [f for f in dtype if is_relation(f)]
    if not inner:
        return as_set(tuples)
    atoms = [f.name for f in dtype if not is_relation(f)]
    key = lambda x: F.struct(*(x[a].alias(a) for a in atoms))
    keys = as_set(F.transform(tuples, key))

    def gathered(k: Column) -> Column:
        same = F.filter(tuples, lambda x: key(x).eqNullSafe(k))
        return F.struct(*(k[f.name].alias(f.name) if not is_relation(f) else _merge_elements(F.flatten(_member(same, f.name)), f.dataType.elementType).alias(f.name) for f in dtype))

    return F.transform(keys, gathered)


def _unions(df: DataFrame, names: list[str]) -> list[Column]:
    return [_merge_elements(F.flatten(F.collect_list(n)), df.schema[n].dataType.elementType).alias(n) for n in names]


def pnf_union(df: DataFrame, *more: DataFrame) -> DataFrame:
    """Union of nested tables in normal form: tuples equal on atoms merge, and so on inside their relations."""
    whole = reduce(DataFrame.unionByName, more, df)
    atoms, relations = parts(whole)
    if not relations:
        return whole.distinct()
    return whole.groupBy(*atoms).agg(*_unions(whole, relations)).select(*df.columns)


def check_pnf(df: DataFrame) -> DataFrame:
    """level, tuples, distinct_tuples: at every level, how many tuples there are and how many differ in (parent, atoms)."""
    out = []

    def level(rows: DataFrame, name: str, parent: list[str]) -> None:
        atoms, relations = parts(rows, *parent)
        out.append(rows.agg(F.lit(name).alias("level"), F.count(F.lit(1)).alias("tuples"), F.count_distinct(F.struct(*parent, *atoms)).alias("distinct_tuples")))
        for r in relations:
            path = f"{name}/{r}".lstrip("/")
            tag = f"_{len(out)}_parent"
            level(rows.select(F.struct(*parent, *atoms).alias(tag), F.explode(r).alias("_x")).select(tag, "_x.*"), path, [tag])

    level(df, "", [])
    return reduce(DataFrame.unionByName, out)


def move_in(df: DataFrame, attr: str, into: str, *, empties: str = "definition") -> DataFrame:
    """Pushes an atom into a sibling relation: each of its tuples gets its parent's value, and parents equal on their other atoms merge.

    A parent with no tuple in the relation keeps its other members and loses the value
    ("definition"), goes away ("lemma"), or gets one tuple of nulls with the value ("preserve").
    """
    atoms, relations = parts(df, attr, into)
    _members(df, into)
    if not atoms:
        raise PnfViolation(f"without {attr!r} no atom is left")
    element = df.schema[into].dataType.elementType
    if attr in element.names:
        raise SchemaError(f"{into!r} has an {attr!r} already")
    with_attr = lambda x: F.struct(*(x[n].alias(n) for n in element.names), F.col(attr).alias(attr))
    moved = F.transform(into, with_attr)
    if empties == "lemma":
        df = df.where(F.size(into) > 0)
    elif empties == "preserve":
        blank = F.struct(*(F.lit(None).cast(f.dataType).alias(f.name) for f in element), F.col(attr).alias(attr))
        moved = F.when(F.size(into) > 0, moved).otherwise(F.array(blank))
    got = df.select(*atoms, *relations, moved.alias(into))
    merged = got.groupBy(*atoms).agg(*_unions(got, [*relations, into]))
    return merged.select(*(c for c in df.columns if c != attr))


def move_out(df: DataFrame, attr: str, source: str, *, empties: str = "definition") -> DataFrame:
    """Lifts an atom out of a relation: a parent splits by its values and copies its other relations. Of a relation with no other member nothing stays.

    A parent with no tuple in the relation goes away ("definition", "lemma") or keeps a null ("preserve").
    """
    atoms, relations = parts(df, source)
    rest = [n for n in _members(df, source) if n != attr]
    if len(rest) == len(_members(df, source)):
        raise SchemaError(f"no {attr!r} in {source!r}")
    outer = F.explode_outer if empties == "preserve" else F.explode
    values = F.array_distinct(F.transform(source, lambda x: x[attr]))
    split = df.withColumn(attr, outer(values))
    inside = F.transform(F.filter(source, lambda x: x[attr].eqNullSafe(F.col(attr))), lambda x: F.struct(*(x[n].alias(n) for n in rest))) if rest else None
    keep = [as_set(F.col(r)).alias(r) if r != source else as_set(inside).alias(r) for r in [*relations, *([source] if rest else [])]]
    return split.select(*atoms, attr, *keep)


def wrap(df: DataFrame, attr: str, name: str) -> DataFrame:
    """An atom becomes a new relation of its values; tuples equal on the other atoms merge."""
    atoms, relations = parts(df, attr)
    if not atoms:
        raise PnfViolation(f"without {attr!r} no atom is left")
    return df.groupBy(*atoms).agg(*_unions(df, relations), as_set(F.collect_list(F.struct(attr))).alias(name))


def lift(df: DataFrame, attr: str, name: str, *, carry: str = "all") -> DataFrame:
    """An atom stays and its siblings sink into a new relation, one tuple for each value. carry="atomic" leaves sibling relations beside the atom, merged."""
    atoms, relations = parts(df, attr)
    if not atoms:
        raise PnfViolation(f"{attr!r} has no atoms beside it")
    below = [*atoms, *(relations if carry == "all" else [])]
    above = [] if carry == "all" else relations
    return df.groupBy(attr).agg(as_set(F.collect_list(F.struct(*below))).alias(name), *_unions(df, above))


def nest(df: DataFrame, attrs: list[str], name: str) -> DataFrame:
    """Groups by the other atoms and gathers the named ones into a relation; other relations are united."""
    atoms, relations = parts(df, *attrs)
    return df.groupBy(*atoms).agg(*_unions(df, relations), as_set(F.collect_list(F.struct(*attrs))).alias(name))


def unnest(df: DataFrame, name: str, *, outer: bool = False) -> DataFrame:
    """One tuple for each tuple of the relation; outer keeps parents without any, with nulls."""
    rest = [c for c in df.columns if c != name]
    explode = F.explode_outer if outer else F.explode
    return df.select(*rest, explode(name).alias("_x")).select(*rest, *(F.col(f"_x.{n}").alias(n) for n in _members(df, name)))


def nest_via_moves(df: DataFrame, attrs: list[str], name: str) -> DataFrame:
    """NEST from single moves: wrap the last attribute, move the others into the new relation."""
    out = wrap(df, attrs[-1], name)
    for a in reversed(attrs[:-1]):
        out = move_in(out, a, name)
    return out.withColumn(name, as_set(F.transform(name, lambda x: F.struct(*(x[a].alias(a) for a in attrs)))))


def unnest_via_moves(df: DataFrame, name: str) -> DataFrame:
    """UNNEST from single moves: every attribute of the relation moves out; the last takes the relation with it."""
    for a in _members(df, name):
        df = move_out(df, a, name)
    return df


def move_in_by_nesting(df: DataFrame, attr: str, into: str) -> DataFrame:
    """move_in as the nested algebra has it: unnest the relation, nest it again with the attribute."""
    members = _members(df, into)
    return nest(unnest(df, into), [*members, attr], into)


def move_out_by_nesting(df: DataFrame, attr: str, source: str) -> DataFrame:
    """move_out as the nested algebra has it: unnest the relation, nest its other members. Other relations are copied."""
    rest = [n for n in _members(df, source) if n != attr]
    flat = unnest(df, source)
    return nest(flat, rest, source) if rest else pnf_union(flat)


def flattened(df: DataFrame) -> DataFrame:
    """A nested table as flat rows along each chain of relations, empty relations as nulls; one chain at most at every level."""
    while relations := parts(df)[1]:
        if len(relations) > 1:
            raise SchemaError(f"{relations} are side by side")
        df = unnest(df, relations[0], outer=True)
    return df


def same(a: DataFrame, b: DataFrame) -> bool:
    """Whether two nested tables hold the same tuples; columns by name."""
    text = lambda d: d.select(F.to_json(F.struct(*sorted(d.columns)), {"ignoreNullFields": "false"}).alias("row"))
    return text(a).exceptAll(text(b.select(*a.columns))).isEmpty() and text(b.select(*a.columns)).exceptAll(text(a)).isEmpty()
