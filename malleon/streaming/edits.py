"""Edit logs as streams: dedupe, late edits, windows of activity, and the last value of each cell, kept in a table batch by batch."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from malleon.sources.flat import written

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def as_edits(events: DataFrame) -> DataFrame:
    """Events as edits of cells (user, kind of event). The time is cast: a watermark needs a timestamp with a zone."""
    return events.select(
        F.col("event_id").alias("edit_id"), F.col("ts").cast("timestamp").alias("ts"), F.col("user_id").alias("row_id"), F.col("event_type").alias("attr"), F.floor("value").cast("string").alias("new_value")
    )


def last_writes(edits: DataFrame) -> DataFrame:
    """The last edit of each cell, by time and then by edit_id, and how many there were."""
    return edits.groupBy("row_id", "attr").agg(F.max_by("new_value", F.struct("ts", "edit_id")).alias("new_value"), F.max(F.struct("ts", "edit_id")).alias("at"), F.count(F.lit(1)).alias("edits"))


def windows(edits: DataFrame, width: str = "1 day", *, slide: str | None = None, watermark: str | None = None) -> DataFrame:
    """Edits by attribute in tumbling windows, or in sliding ones that begin every `slide`."""
    source = edits.withWatermark("ts", watermark) if watermark else edits
    return source.groupBy(F.window("ts", width, slide).alias("w"), "attr").agg(F.count(F.lit(1)).alias("edits")).select(F.col("w.start").alias("day"), "attr", "edits")


def sessions(edits: DataFrame, gap: str = "6 hours", *, watermark: str | None = None) -> DataFrame:
    """Runs of a row's edits without a gap."""
    source = edits.withWatermark("ts", watermark) if watermark else edits
    return source.groupBy(F.session_window("ts", gap).alias("w"), "row_id").agg(F.count(F.lit(1)).alias("edits")).select("row_id", F.col("w.start").alias("begin"), "edits")


def deduplicated(edits: DataFrame, watermark: str = "1 day") -> DataFrame:
    """Each edit once, replays within the watermark dropped."""
    return edits.withWatermark("ts", watermark).dropDuplicatesWithinWatermark(["edit_id"])


def changes(edits: DataFrame) -> DataFrame:
    """row_id, attr, changes: a stateful operator on a stream. For each cell it keeps the last value and how often the value became another one, and gives the number after each batch. Edits of a batch count in order of time and edit_id."""

    def run(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        value, n = state.get if state.exists else ("", 0)
        for new in pd.concat(list(frames)).sort_values(["ts", "edit_id"])["new_value"]:
            new = None if pd.isna(new) else new
            n += new != value
            value = new
        state.update((value, n))
        yield pd.DataFrame({"row_id": [key[0]], "attr": [key[1]], "changes": [n]})

    return edits.groupBy("row_id", "attr").applyInPandasWithState(run, "row_id long, attr string, changes long", "value string, changes long", "update", GroupStateTimeout.NoTimeout)


def as_of(probes: DataFrame, edits: DataFrame) -> DataFrame:
    """probes (row_id, attr, ts) with new_value, that of the last edit of the cell at or before ts, or null.

    An as-of join: both sides in one sequence for each cell and a value carried down.
    It shuffles by cell once and needs neither a range join nor pairs.
    """
    log = edits.select("row_id", "attr", "ts", F.struct("new_value").alias("v"), F.col("edit_id").alias("n"), F.lit(False).alias("probe"))
    asked = probes.select("row_id", "attr", "ts", F.lit(None).cast(log.schema["v"].dataType).alias("v"), F.lit(None).cast("long").alias("n"), F.lit(True).alias("probe"))
    down = Window.partitionBy("row_id", "attr").orderBy("ts", "probe", "n").rowsBetween(Window.unboundedPreceding, 0)
    return log.unionByName(asked).withColumn("last", F.last("v", ignorenulls=True).over(down)).where("probe").select("row_id", "attr", "ts", F.col("last.new_value").alias("new_value"))


class CellTable:
    """The last value of each cell under micro-batches. Applying a batch again changes nothing, so a replay after a failure is harmless.

    An edit that is older than what its cell has is late: it goes to `late` and not into the table.
    """

    def __init__(self, spark: SparkSession):
        self.state = spark.createDataFrame([], "row_id long, attr string, new_value string, at struct<ts: timestamp, edit_id: long>")
        self.late = spark.createDataFrame([], "edit_id long, ts timestamp, row_id long, attr string, new_value string")

    def apply(self, batch: DataFrame, batch_id: int = 0) -> None:
        edits = batch.dropDuplicates(["edit_id"])
        held = self.state.select("row_id", "attr", F.col("at").alias("held"))
        old = edits.join(held, ["row_id", "attr"]).where(F.struct("ts", "edit_id") < F.col("held"))
        known = self.late.select("edit_id")
        self.late, _ = written(self.late.unionByName(old.select(*self.late.columns).join(known, "edit_id", "left_anti")))
        fresh = last_writes(edits).select("row_id", "attr", "new_value", "at")
        both = self.state.unionByName(fresh).groupBy("row_id", "attr").agg(F.max_by("new_value", "at").alias("new_value"), F.max("at").alias("at"))
        self.state, _ = written(both.select("row_id", "attr", "new_value", "at"))


def drain(stream: DataFrame, each: Callable[[DataFrame, int], None], checkpoint: str) -> None:
    """Runs a stream over what is there now, each micro-batch through a function."""
    stream.writeStream.outputMode("update").foreachBatch(each).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
