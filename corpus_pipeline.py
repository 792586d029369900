"""The corpus pipeline: documents go through five stages, each on all that the one before kept."""

from __future__ import annotations

from malleon import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from malleon.llm import line_dedup, near_dup, packing, similar, substring_dedup, toxicity
from malleon.llm.queries import TOKENIZER
from malleon.llm.runtime import scope, stash


def _counted(docs: DataFrame) -> DataFrame:
    """docs with n_chars, if they have it, as the texts now have them; it stays where the text is null."""
    if "n_chars" not in docs.columns:
        return docs
    return docs.withColumn("n_chars", F.coalesce(F.length("text").cast(docs.schema["n_chars"].dataType), F.col("n_chars")))


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier rejects go."""
    model = toxicity.train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return toxicity.clean(docs, model)


def dedup_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Repeated chunks of lines go from all documents but one."""
    left = line_dedup.deduplicated(docs)
    return _counted(left.select(*(F.col(f"own.`{c}`") if c != "text" else F.col("text") for c in docs.columns)))


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies stays: five-word shingles, similarity of 0.8 or more."""
    return near_dup.keep_least(docs, similar.classes(docs))


def dedup_substrings(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Words in windows that repeat go; a text that loses any is what is left of it, joined by one space."""
    return _counted(substring_dedup.cleaned(docs))


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of all documents in sequences of at most 1024 tokens."""
    return packing.pack(docs, _tokenizer_assets.path(TOKENIZER))


STAGES = [
    ("toxicity", drop_toxic),
    ("line dedup", dedup_lines),
    ("simhash near-dedup", drop_near_copies),
    ("substring dedup", dedup_substrings),
    ("best-fit packing", pack_sequences),
]

#: A trained classifier and a tokenizer decide what run() returns; SQL has neither.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents of sf_dir, each result written and read again."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (_, stage) in enumerate(STAGES):
        with scope(spark):
            docs = stash(stage(spark, docs, sf_dir), f"stage-{k}", outer=True)
    return docs
