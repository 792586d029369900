"""Guidance from induced dependencies: completing blank cells, warning of edits that break a dependency, and resolving them."""

from __future__ import annotations

from collections.abc import Iterable
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from malleon.operators.fd import Fd
from malleon.operators.maintain import CountStateMaintainer
from malleon.sources.flat import written

SUGGESTION = "row_id string, attr string, value string, fd string, support long"


def _determinants(base: DataFrame, fd: Fd, batch: DataFrame, id_col: str) -> DataFrame:
    """For the left sides in the batch: the value of the right side in rows outside the batch, if there is only one, and how many rows have it."""
    lhs = sorted(fd.lhs)
    others = base.join(batch.select(id_col), id_col, "left_anti")
    keys = batch.select(*(F.col(c).alias(f"k_{c}") for c in lhs)).distinct()
    near = others.join(keys, _equal(others, keys, lhs), "left_semi").where(F.col(fd.rhs).isNotNull())
    sums = near.groupBy(*(F.col(c).alias(f"k_{c}") for c in lhs)).agg(F.min(fd.rhs).alias("value"), F.count_distinct(fd.rhs).alias("d"), F.count(F.lit(1)).alias("support"))
    return sums.where("d = 1").drop("d")


def _equal(a: DataFrame, b: DataFrame, cols: Iterable[str]) -> Column:
    return reduce(Column.__and__, (a[c] == b[f"k_{c}"] for c in cols))


def _rules(fds: Iterable[Fd]) -> list[Fd]:
    """Smaller left sides first; dependencies without a left side say nothing about a row."""
    return sorted((f for f in fds if f.lhs), key=lambda f: (len(f.lhs), str(f)))


def suggest(base: DataFrame, batch: DataFrame, fds: Iterable[Fd], id_col: str) -> DataFrame:
    """row_id, attr, value, fd, support: for each blank cell of the batch whose left side is filled and known elsewhere. Of several rules the smallest left side wins, then the most support."""
    found = None
    for i, fd in enumerate(_rules(fds)):
        det = _determinants(base, fd, batch, id_col)
        blank = batch.where(F.col(fd.rhs).isNull())
        hit = blank.join(det, _equal(blank, det, sorted(fd.lhs))).select(F.col(id_col).cast("string").alias("row_id"), F.lit(fd.rhs).alias("attr"), F.col("value").cast("string").alias("value"), F.lit(str(fd)).alias("fd"), "support", F.lit(len(fd.lhs)).alias("width"), F.lit(i).alias("nth"))
        found = hit if found is None else found.unionByName(hit)
    if found is None:
        return batch.sparkSession.createDataFrame([], SUGGESTION)
    best = found.groupBy("row_id", "attr").agg(F.min_by(F.struct("value", "fd", "support"), F.struct("width", -F.col("support"), "nth")).alias("x"))
    return best.select("row_id", "attr", "x.value", "x.fd", "x.support")


def check(base: DataFrame, batch: DataFrame, fds: Iterable[Fd], id_col: str) -> DataFrame:
    """row_id, attr, value, expected, fd, support: cells of the batch that differ from the only value that rows of the same left side have outside it."""
    found = None
    for fd in _rules(fds):
        det = _determinants(base, fd, batch, id_col).withColumnRenamed("value", "expected")
        filled = batch.where(F.col(fd.rhs).isNotNull())
        hit = filled.join(det, _equal(filled, det, sorted(fd.lhs))).where(F.col(fd.rhs) != F.col("expected")).select(
            F.col(id_col).cast("string").alias("row_id"), F.lit(fd.rhs).alias("attr"), F.col(fd.rhs).cast("string").alias("value"), F.col("expected").cast("string").alias("expected"), F.lit(str(fd)).alias("fd"), "support",
        )
        found = hit if found is None else found.unionByName(hit)
    return found if found is not None else batch.sparkSession.createDataFrame([], "row_id string, attr string, value string, expected string, fd string, support long")


def resolve(base: DataFrame, batch: DataFrame, fd: Fd, id_col: str, choice: str) -> DataFrame:
    """The table after a batch of edited rows, one dependency and a decision on the rows that break it.

    "undo": those rows stay as they were (new ones are left out). "propagate": all rows
    of the same left side get the batch's value; left sides on which the batch disagrees
    with itself are undone. "force": the batch is applied as it is.
    """
    cols = base.columns
    lhs = sorted(fd.lhs)
    rest = base.join(batch.select(id_col), id_col, "left_anti").select(*cols)
    if choice == "force":
        return rest.unionByName(batch.select(*cols))
    broken = check(base, batch, [fd], id_col).select(F.col("row_id").alias("_row")).distinct()
    flagged = batch.join(broken, batch[id_col].cast("string") == F.col("_row"), "left").withColumn("_bad", F.col("_row").isNotNull())
    if choice == "undo":
        fine = flagged.where("NOT _bad").select(*cols)
        undone = base.join(flagged.where("_bad").select(id_col), id_col, "left_semi").select(*cols)
        return rest.unionByName(fine).unionByName(undone)
    if choice != "propagate":
        raise ValueError(choice)
    wanted = flagged.where("_bad").groupBy(*(F.col(c).alias(f"k_{c}") for c in lhs)).agg(F.min(fd.rhs).alias("_to"), F.count_distinct(fd.rhs).alias("_d"))
    agreed = wanted.where("_d = 1").drop("_d")
    split = wanted.where("_d > 1").drop("_d", "_to")
    clash = flagged.where("_bad").join(split, _equal(flagged, split, lhs), "left_semi").select(id_col)
    undone = base.join(clash, id_col, "left_semi").select(*cols)
    mine = batch.join(clash, id_col, "left_anti").select(*cols)
    moved = rest.join(agreed, _equal(rest, agreed, lhs), "left")
    after = moved.select(*(F.coalesce(F.col("_to"), F.col(c)).alias(c) if c == fd.rhs else F.col(c) for c in cols))
    return after.unionByName(mine).unionByName(undone)


def effort(log: DataFrame) -> DataFrame:
    """One row from a log of cells (typed string, suggested string or null): cells, characters typed without guidance, characters typed with it (an accepted suggestion costs one keystroke), and cells completed."""
    typed = F.length("typed").cast("long")
    accepted = F.col("suggested").eqNullSafe(F.col("typed")) & F.col("typed").isNotNull()
    return log.agg(
        F.count(F.lit(1)).alias("cells"), F.coalesce(F.sum(typed), F.lit(0)).alias("keys_without"),
        F.coalesce(F.sum(F.when(accepted, F.lit(1).cast("long")).otherwise(typed)), F.lit(0)).alias("keys_with"), F.count_if(accepted).alias("completed"),
    )


class GuidedSession:
    """The loop: an edit batch is completed and checked, decided on, applied, and the cover follows. enabled=False is the baseline without guidance."""

    def __init__(self, base: DataFrame, id_col: str, cols: list[str], *, enabled: bool = True, choice: str = "undo", max_lhs: int = 2):
        self.state = CountStateMaintainer(base, id_col, cols, max_lhs=max_lhs)
        self.id_col, self.cols, self.enabled, self.choice = id_col, cols, enabled, choice
        self.warned = self.completed = 0

    def fds(self) -> set[Fd]:
        return self.state.lattice().fds()

    def submit(self, batch: DataFrame):
        """A batch of whole rows, new or edited, blanks null. Returns the change of the cover."""
        rows = batch.select(self.id_col, *self.cols)
        if self.enabled:
            base, fds = self.state.table, self.fds()
            got = suggest(base, rows, fds, self.id_col)
            self.completed += got.count()
            wide = got.groupBy("row_id").pivot("attr", self.cols).agg(F.first("value"))
            filled = rows.join(wide.select(F.col("row_id").alias("_row"), *(F.col(c).alias(f"_s_{c}") for c in self.cols)), rows[self.id_col].cast("string") == F.col("_row"), "left")
            rows, _ = written(filled.select(self.id_col, *(F.coalesce(F.col(c), F.col(f"_s_{c}").cast(rows.schema[c].dataType)).alias(c) for c in self.cols)))
            broken = check(base, rows, fds, self.id_col)
            self.warned += broken.count()
            if self.choice == "undo":
                rows = rows.join(broken.select(F.col("row_id").alias("_row")).distinct(), rows[self.id_col].cast("string") == F.col("_row"), "left_anti")
            elif self.choice == "propagate":
                for fd in _rules(fds):
                    after = resolve(base, rows, fd, self.id_col, "propagate")
                    rows, _ = written(after.exceptAll(base.select(*after.columns)))
        return self.state.apply(rows)
