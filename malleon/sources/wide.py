"""The wide store, a baseline: one row-wise table for each relation, children naming their parents. Moving an attribute rewrites whole tables."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from malleon.sources.flat import written


@dataclass(frozen=True)
class WideStore:
    """parent and child tables in full width; child.up names the parent's key."""

    parent: DataFrame
    child: DataFrame
    key: str
    up: str

    def transport(self, attr: str) -> WideStore:
        """Moves an attribute from the parent to the child: both tables are joined, projected and written anew."""
        child = self.child.join(self.parent.select(F.col(self.key).alias(self.up), attr), self.up, "left")
        return replace(self, parent=written(self.parent.drop(attr))[0], child=written(child)[0])

    def transport_back(self, attr: str) -> WideStore:
        """Moves it back; parents without children get null."""
        values = self.child.groupBy(F.col(self.up).alias(self.key)).agg(F.min(attr).alias(attr))
        return replace(self, parent=written(self.parent.join(values, self.key, "left"))[0], child=written(self.child.drop(attr))[0])

    def display(self, attrs: list[str], where: Column | None = None) -> DataFrame:
        rows = self.parent if where is None else self.parent.where(where)
        return rows.select(*attrs)
