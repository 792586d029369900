"""Readers of the tables, of spreadsheet files and of edit logs; writers of nested tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T


def table(spark: SparkSession, folder: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{folder}/{name}.parquet")


def spreadsheet(spark: SparkSession, path: str, schema: T.StructType | str, *, header: bool = True) -> DataFrame:
    """A CSV export of a sheet. The schema is given: inferring it would read everything twice."""
    return spark.read.schema(schema).csv(path, header=header)


def json_rows(spark: SparkSession, path: str, schema: T.StructType | str) -> DataFrame:
    """Nested rows as JSON lines."""
    return spark.read.schema(schema).json(path)


def edit_log(spark: SparkSession, path: str, schema: T.StructType | str, files_a_batch: int = 1000) -> DataFrame:
    """Parquet files of edits as a stream."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_a_batch).parquet(path)


def save_nested(df: DataFrame, path: str, fmt: str = "parquet") -> None:
    df.write.mode("overwrite").format(fmt).save(path)
