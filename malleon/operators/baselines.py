"""What the operators are compared with: the nested algebra step by step, and a script of plain SQL steps as a relational designer would need."""

from __future__ import annotations

import re
import uuid
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from malleon.operators import nested
from malleon.sources.flat import written


def move_in_by_hand(df: DataFrame, attr: str, into: str) -> tuple[DataFrame, int]:
    """Moves an attribute in by unnesting and nesting; the result and how many algebra steps a user took. Other relations of the table are unnested and nested again too."""
    members = df.schema[into].dataType.elementType.names
    atoms, others = nested.parts(df, into)
    steps = 2
    if not others:
        return nested.nest(nested.unnest(df, into), [*members, attr], into), steps
    # With relations beside it, each is taken through separately and the results are joined on the atoms that stay.
    stay = [a for a in atoms if a != attr]
    out = nested.nest(nested.unnest(df.drop(*others), into), [*members, attr], into)
    for o in others:
        side = nested.unnest(df.select(*stay, o), o).distinct()
        back = nested.nest(side, df.schema[o].dataType.elementType.names, o)
        out = out.join(back, stay, "left").withColumn(o, F.coalesce(o, F.array().cast(df.schema[o].dataType)))
        steps += 3
    return out.select(*(c for c in df.columns if c != attr)), steps


@dataclass(frozen=True)
class Script:
    """An executed script: its tables, how many statements ran, and how many rows its tables took."""

    tables: dict[str, DataFrame]
    statements: int
    rows_written: int


def run_script(spark: SparkSession, tables: dict[str, DataFrame], statements: list[str]) -> Script:
    """Runs statements like those of `sql_script`, each CREATE TABLE to files of its own. Tables are views of this script only, by a prefix."""
    prefix = f"script_{uuid.uuid4().hex}_"
    now = dict(tables)
    rows = 0
    for statement in statements:
        words = statement.split()
        if words[0] == "CREATE":
            for name, df in now.items():
                df.createOrReplaceTempView(prefix + name)
            body = statement.split(" AS ", 1)[1]
            for name in now:
                body = re.sub(rf"\b(FROM|JOIN) {name}\b", rf"\1 {prefix}{name}", body)
            now[words[2]], _ = written(spark.sql(body))
            rows += now[words[2]].count()
            for name in now:
                spark.catalog.dropTempView(prefix + name)
        elif words[0] == "DROP":
            del now[words[2]]
        else:  # ALTER TABLE a RENAME TO b
            now[words[5]] = now.pop(words[2])
    return Script(now, len(statements), rows)


def sql_script(parent: str, child: str, attr: str, dtype: str, key: str, up: str) -> list[str]:
    """Statements that move an attribute from a parent table to a child table in a relational designer with migration by hand."""
    return [
        f"CREATE TABLE {child}_new AS SELECT c.*, p.{attr} FROM {child} c LEFT JOIN {parent} p ON c.{up} = p.{key}",
        f"CREATE TABLE {parent}_new AS SELECT * EXCEPT ({attr}) FROM {parent}",
        f"DROP TABLE {child}",
        f"DROP TABLE {parent}",
        f"ALTER TABLE {child}_new RENAME TO {child}",
        f"ALTER TABLE {parent}_new RENAME TO {parent}",
    ]
