"""Connected components of a DataFrame of edges, by repeated contraction; no edge or component ever reaches the driver."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from malleon.llm.runtime import scope, stash


def components(edges: DataFrame) -> DataFrame:
    """edges: a long, b long. Returns node, root for every node that is not its component's root. Roots differ between components.

    In each round every node points to its least neighbour, if that is less than
    itself, then to where that one points; edges are rewritten to what their ends
    point to. Node numbers should be in no order along paths (hashes are not); then
    rounds grow with the logarithm of a component's width, and the second step
    quarters the paths that are in order. Self-loops and repeated edges are harmless.
    """
    least, most = F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")
    with scope(edges.sparkSession):
        return _contracted(edges, least, most)


def _contracted(edges: DataFrame, least: Column, most: Column) -> DataFrame:
    live = stash(edges.where("a <> b").select(least, most).distinct(), "edges-0")
    steps: list[DataFrame] = []
    while not live.isEmpty():
        # b > a on every row: a's least neighbour below itself comes from the rows in which it is b.
        one = live.groupBy(F.col("b").alias("node")).agg(F.min("a").alias("up"))
        two = one.select(F.col("node").alias("up"), F.col("up").alias("next"))
        up = stash(one.join(two, "up", "left").select("node", F.coalesce("next", "up").alias("up")), f"up-{len(steps)}")
        steps.append(up)
        a, b = up.select(F.col("node").alias("a"), F.col("up").alias("a_up")), up.select(F.col("node").alias("b"), F.col("up").alias("b_up"))
        moved = live.join(a, "a", "left").join(b, "b", "left").select(F.coalesce("a_up", "a").alias("a"), F.coalesce("b_up", "b").alias("b"))
        live = stash(moved.where("a <> b").select(least, most).distinct(), f"edges-{len(steps)}")
    if not steps:
        return edges.select(F.col("a").alias("node"), F.col("b").alias("root")).limit(0)
    # From the last round to the first: where each node of a round ends.
    out = steps[-1].select("node", F.col("up").alias("root"))
    for k, up in enumerate(reversed(steps[:-1])):
        later = out.select(F.col("node").alias("up"), "root")
        here = up.join(later, "up", "left").select("node", F.coalesce("root", "up").alias("root"))
        out = stash(here.unionByName(out.join(up.select("node"), "node", "left_anti")), f"roots-{k}")
    return stash(out, "components", outer=True)
