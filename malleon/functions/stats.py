"""Significance of the difference of two samples."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from malleon.sources.flat import written


def mid_ranks(df: DataFrame, value: str = "value") -> DataFrame:
    """df with mid_rank, the mean rank of equal values, and ties, how many are equal. Distinct values are dealt to ranges; ranks run on within a range from the rows of all ranges before it."""
    by_value = df.groupBy(value).agg(F.count(F.lit(1)).alias("ties"))
    fixed, _ = written(by_value.repartitionByRange(value).withColumn("range", F.spark_partition_id()))
    totals = fixed.groupBy("range").agg(F.sum("ties").alias("n")).orderBy("range").collect()  # one row for each range
    before, n = [], 0
    for r in totals:
        before.append((r["range"], n))
        n += r["n"]
    ahead = df.sparkSession.createDataFrame(before, "range int, ahead long")
    below = F.coalesce(F.sum("ties").over(Window.partitionBy("range").orderBy(value).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    ranks = fixed.join(F.broadcast(ahead), "range").withColumn("mid_rank", F.col("ahead") + below + (F.col("ties") + 1) / 2)
    return df.join(ranks.select(value, "ties", "mid_rank"), value)


def mann_whitney(df: DataFrame, group: str = "tool", value: str = "value") -> DataFrame:
    """One row: n1, n2, u (of the first group by name), z by the normal approximation with the correction for ties, and p, two-sided."""
    ranked = mid_ranks(df, value)
    first = ranked.agg(F.min(group).alias("g")).first()["g"]
    own = F.col(group) == F.lit(first)
    sums = ranked.agg(
        F.count_if(own).alias("n1"), F.count_if(~own).alias("n2"), F.sum(F.when(own, F.col("mid_rank"))).alias("r1"),
        F.sum(F.col("ties") * F.col("ties") - 1).alias("tie_sum"),
    )
    n1, n2, n = F.col("n1"), F.col("n2"), F.col("n1") + F.col("n2")
    u = F.col("r1") - n1 * (n1 + 1) / 2
    variance = n1 * n2 / 12 * ((n + 1) - F.col("tie_sum") / (n * (n - 1)))
    tail = F.udf(lambda z: None if z is None else math.erfc(abs(z) / math.sqrt(2)), "double")  # of the one row
    return sums.select("n1", "n2", u.alias("u"), ((u - n1 * n2 / 2) / F.sqrt(variance)).alias("z")).withColumn("p", tail("z"))
