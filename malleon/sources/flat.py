"""The vertical store: a table (id, val) for each atom, a link table (pid, cid) for each relation, and the schema tree.

A store is a version: immutable, with tables that are DataFrames over Parquet. An
operator makes a new version that shares every table it did not change. On disk a
version is a manifest that names the tables' folders; writing a version writes only
the tables that are new.
"""

from __future__ import annotations

import atexit
import json
import shutil
import tempfile
import uuid
from dataclasses import asdict, dataclass, field, replace
from functools import cached_property, reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from malleon.plans.tree import ROOT, Node, SchemaTree

_local_dir: list[str] = []
#: The parent id of all root tuples.
TOP = 0
STRUCTURE = "node_id int, parent_id int, kind string, name string, ordinal int, dtype string, file string"


def scratch_root(spark: SparkSession) -> str:
    """The shared folder of spark.checkpoint.dir. Where that is unset, a temporary one on a single machine, deleted at exit, and an error on a cluster, whose machines share no such folder."""
    shared = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if shared:
        return shared.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    if not _local_dir:
        _local_dir.append(tempfile.mkdtemp(prefix="malleon-scratch-"))
        atexit.register(shutil.rmtree, _local_dir[0], True)
    return f"file://{_local_dir[0]}"


def written(df: DataFrame, folder: str | None = None) -> tuple[DataFrame, str]:
    """df as Parquet in the shared folder, read back, and its path. Ids that depend on task placement are fixed by this, and lineage ends."""
    path = f"{folder or scratch_root(df.sparkSession)}/t-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path), path


@dataclass(frozen=True)
class OpReport:
    """What an operator did: tuples that merged, split or were lost, tables written anew, and how often it moved rows by key."""

    op: str
    merged: int = 0
    split: int = 0
    #: A number, or the tuples themselves, which are counted when somebody asks.
    lost_tuples: int | DataFrame = 0
    tables: int = 0
    levels: tuple = ()

    @cached_property
    def lost(self) -> int:
        return self.lost_tuples if isinstance(self.lost_tuples, int) else self.lost_tuples.count()


@dataclass(frozen=True)
class FlatStore:
    spark: SparkSession
    tree: SchemaTree
    tables: dict[int, DataFrame]
    files: dict[int, str] = field(default_factory=dict)
    before: FlatStore | None = None
    report: OpReport | None = None

    @staticmethod
    def decompose(df: DataFrame, name: str = "root", folder: str | None = None) -> FlatStore:
        """From a nested DataFrame. Ids of a level are given once, when the level is written; no shuffle."""
        tree = SchemaTree.from_schema(name, df.schema)
        spark, tables, files = df.sparkSession, {}, {}

        def level(rows: DataFrame, relation: int) -> None:
            fixed, path = written(rows.withColumn("_id", F.monotonically_increasing_id()), folder)
            tables[relation] = fixed.select(F.col("_pid").alias("pid"), F.col("_id").alias("cid"))
            files[relation] = path
            for a in tree.atoms(relation):
                tables[a.number] = fixed.select(F.col("_id").alias("id"), F.col(f"`{a.name}`").alias("val"))
                files[a.number] = path
            for r in tree.relations(relation):
                inner = fixed.select(F.col("_id").alias("_pid"), F.explode(f"`{r.name}`").alias("_x"))
                level(inner.select("_pid", *(F.col(f"_x.`{c.name}`") for c in tree.children(r.number))), r.number)

        level(df.withColumn("_pid", F.lit(TOP).cast("long")), ROOT)
        return FlatStore(spark, tree, tables, files)

    @staticmethod
    def from_keys(tree: SchemaTree, levels: dict[str, tuple[DataFrame, str, str | None]]) -> FlatStore:
        """From flat tables with natural keys: path -> (rows, key column, column of the parent's key). Only selects, no job and no shuffle."""
        tables = {}
        for path, (rows, key, parent) in levels.items():
            relation = tree.relation(path)
            up = F.col(parent).cast("long") if parent else F.lit(TOP).cast("long")
            tables[relation] = rows.select(up.alias("pid"), F.col(key).cast("long").alias("cid"))
            for a in tree.atoms(relation):
                tables[a.number] = rows.select(F.col(key).cast("long").alias("id"), F.col(a.name).alias("val"))
        return FlatStore(next(iter(tables.values())).sparkSession, tree, tables)

    @staticmethod
    def empty(spark: SparkSession, name: str) -> FlatStore:
        return FlatStore(spark, SchemaTree.of(name), {ROOT: spark.createDataFrame([], "pid long, cid long")})

    def evolve(self, tree: SchemaTree | None = None, tables: dict[int, DataFrame | None] | None = None, report: OpReport | None = None) -> FlatStore:
        """The next version: with changed tables (None: dropped) and a changed tree."""
        now = {k: v for k, v in (self.tables | (tables or {})).items() if v is not None}
        files = {k: v for k, v in self.files.items() if k not in (tables or {})}
        return FlatStore(self.spark, tree or self.tree, now, files, self, report)

    def undo(self) -> FlatStore:
        """The version before; tables are shared, so nothing is copied."""
        return self.before or self

    # Structure and versions on disk

    def structure(self) -> DataFrame:
        return self.spark.createDataFrame([(n.number, n.parent, n.kind, n.name, n.ordinal, n.dtype, f"{'v' if n.kind == 'atom' else 'l'}_{n.number}") for n in self.tree.nodes], STRUCTURE)

    def entries(self) -> DataFrame:
        """node_id, entries: how many links or values, without nulls, each node's table holds. Every table is read, of each its one column."""
        counts = [df.agg(F.lit(k).alias("node_id"), F.count("val" if self.tree[k].kind == "atom" else "cid").alias("entries")) for k, df in self.tables.items()]
        return reduce(DataFrame.unionByName, counts)

    def snapshot(self, folder: str, version: str) -> FlatStore:
        """Writes the tables that are not on disk yet and a manifest that names all; returns the store over what was written."""
        tables, files = {}, {}
        for k, df in self.tables.items():
            tables[k], files[k] = (df, self.files[k]) if str(self.files.get(k, "")).startswith(f"{folder}/t-") and set(df.columns) == set(self.spark.read.parquet(self.files[k]).columns) else written(df, folder)
        manifest = json.dumps({"nodes": [asdict(n) for n in self.tree.nodes], "files": files})
        self.spark.createDataFrame([(manifest,)], "manifest string").write.mode("overwrite").parquet(f"{folder}/manifest-{version}")
        return replace(self, tables=tables, files=files)

    @staticmethod
    def load(spark: SparkSession, folder: str, version: str) -> FlatStore:
        found = json.loads(spark.read.parquet(f"{folder}/manifest-{version}").first()["manifest"])
        files = {int(k): v for k, v in found["files"].items()}
        return FlatStore(spark, SchemaTree(tuple(Node(**n) for n in found["nodes"])), {k: spark.read.parquet(v) for k, v in files.items()}, files)

    def materialised(self) -> FlatStore:
        """The same version with every table that is not on disk written in the shared folder."""
        tables, files = {}, {}
        for k, df in self.tables.items():
            tables[k], files[k] = (df, self.files[k]) if k in self.files else written(df)
        return replace(self, tables=tables, files=files)

    def bucketed(self, prefix: str, buckets: int) -> FlatStore:
        """The same version over managed tables, values bucketed and sorted by id and links by child: joins of a level's atoms with its link then need no shuffle. Needs a catalogue that keeps tables."""
        tables = {}
        for k, df in self.tables.items():
            key = "id" if self.tree[k].kind == "atom" else "cid"
            df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(f"{prefix}_{k}")
            tables[k] = self.spark.table(f"{prefix}_{k}")
        return replace(self, tables=tables, files={})

    # Upward mapping

    def level(self, relation: int, atoms: list[int] | None = None) -> DataFrame:
        """_pid, _id and a column a<number> for each wanted atom of a level; one join for each."""
        out = self.tables[relation].select(F.col("pid").alias("_pid"), F.col("cid").alias("_id"))
        for a in [n.number for n in self.tree.atoms(relation)] if atoms is None else atoms:
            v = self.tables[a].select(F.col("id").alias("_id"), F.col("val").alias(f"a{a}"))
            out = out.join(v, "_id", "left")
        return out

    def to_nested(self, relation: int = ROOT) -> DataFrame:
        """The whole nested table in canonical form. Arrays gather a parent's tuples in one row; for tables to read whole, not for 100 TB: see `flat` and `display`."""

        def members(r: int) -> DataFrame:
            rows = self.level(r)
            for c in self.tree.relations(r):
                below = members(c.number)
                order = [n.name for n in self.tree.children(c.number)]
                groups = below.groupBy(F.col("_pid").alias("_id")).agg(F.array_sort(F.collect_list(F.struct(*(F.col(f"`{n}`") for n in order)))).alias(f"r{c.number}"))
                rows = rows.join(groups, "_id", "left").withColumn(f"r{c.number}", F.coalesce(f"r{c.number}", F.array().cast(T.ArrayType(self.tree.struct(c.number), False))))
            return rows.select("_pid", *(F.col(f"{'a' if n.kind == 'atom' else 'r'}{n.number}").alias(n.name) for n in self.tree.children(r)))

        return members(relation).drop("_pid")

    def flat(self, *paths: str, outer: bool = False) -> DataFrame:
        """Flat rows of the named atoms along the one chain of relations that holds them; columns are named by the atoms, or by their paths where names repeat. Only the tables of these atoms and of the chain are read."""
        atoms = [self.tree.atom(p) for p in paths]
        at = [self.tree[a].parent for a in atoms]
        deepest = max(at, key=lambda r: len(self.tree.ancestors(r)))
        chain = self.tree.chain(ROOT, deepest)
        if not set(at) <= set(chain):
            raise ValueError("atoms of relations side by side have no flat rows")
        rows = None
        for r in chain:
            own = self.level(r, [a for a, p in zip(atoms, at, strict=True) if p == r])
            if rows is None:
                rows = own.withColumnRenamed("_id", "_at").drop("_pid")
            else:
                rows = rows.join(own.withColumnsRenamed({"_pid": "_at", "_id": "_next"}), "_at", "left" if outer else "inner").drop("_at").withColumnRenamed("_next", "_at")
        names = [self.tree[a].name for a in atoms]
        return rows.select(*(F.col(f"a{a}").alias(n if names.count(n) == 1 else self.tree.path(a)) for a, n in zip(atoms, names, strict=True)))

    def display(self, relation_path: str, attrs: list[str], where: tuple[str, Column] | None = None, limit: int | None = None, offset: int = 0) -> DataFrame:
        """Chosen atoms of one level: ids are cut down by the predicate and the page first, then one join for each atom. where: (atom, condition on `val`)."""
        relation = self.tree.relation(relation_path)
        number = {n.name: n.number for n in self.tree.atoms(relation)}
        ids = self.tables[relation].select(F.col("cid").alias("_id"))
        if where is not None:
            ids = self.tables[number[where[0]]].where(where[1]).select(F.col("id").alias("_id")).join(ids, "_id", "left_semi")
        if limit is not None:
            ids = ids.orderBy("_id").offset(offset).limit(limit)
        for a in attrs:
            ids = ids.join(self.tables[number[a]].select(F.col("id").alias("_id"), F.col("val").alias(a)), "_id", "left")
        return ids.select(*attrs)

    def audit(self) -> DataFrame:
        """Links whose parent is missing and values or links of missing tuples: relation, kind, n. All zero in a sound store."""
        out = []
        for r in [self.tree[ROOT], *self.tree.descendants(ROOT)]:
            ids = self.tables[r.number].select(F.col("cid").alias("id"))
            if r.number != ROOT:
                parents = self.tables[r.parent].select(F.col("cid").alias("pid"))
                out.append(self.tables[r.number].join(parents, "pid", "left_anti").agg(F.lit(self.tree.path(r.number)).alias("relation"), F.lit("orphan").alias("kind"), F.count(F.lit(1)).alias("n")))
            for a in self.tree.atoms(r.number):
                out.append(self.tables[a.number].join(ids, "id", "left_anti").agg(F.lit(self.tree.path(a.number)).alias("relation"), F.lit("stray value").alias("kind"), F.count(F.lit(1)).alias("n")))
        result = out[0] if out else self.spark.createDataFrame([], "relation string, kind string, n long")
        for o in out[1:]:
            result = result.unionByName(o)
        return result
