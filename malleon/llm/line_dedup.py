"""Removal of repeated multi-line chunks whose boundaries follow the content, in DataFrame functions only.

Each line has a hash; a place is marked where a rolling hash over the last SPAN line
hashes is 0 modulo DIVISOR, and a chunk ends at each mark that follows no other mark
(and at MOST_LINES). So boundaries depend on few nearby lines only, a passage keeps
its chunks when other lines shift it, and chunks have two lines at least. Chunks are
grouped by their bytes over all documents; where one occurs in several, the document
of the smallest id keeps it and the others lose it.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from malleon.llm.runtime import row_key, text_of

SPAN, DIVISOR, MOST_LINES, LEAST_LINES = 2, 2, 32, 2
PRIME, FACTOR = 2_147_483_647, 1_000_003
_LAST_ID = (1 << 63) - 1


def _let(value: Column, body: Callable[[Column], Column]) -> Column:
    """body of the value, which is computed once however often the body names it."""
    return F.element_at(F.transform(F.array(value), body), 1)


def chunked(text: Column, span: int = SPAN, divisor: int = DIVISOR, most_lines: int = MOST_LINES) -> Column:
    """array<struct<lines: int, body: string>>: the text in chunks of lines. Lines are what newlines separate; the empty text is one empty line.

    The hash of a line is the first 32 bits of its MD5, modulo a prime; that of a
    place sums the last `span` of them, each times a power of a factor, modulo the
    prime. What comes before the first line counts as 0. Neither the first line nor
    the last but one ends a chunk; only a text of one line, and what MOST_LINES
    leaves over, makes a chunk of one.
    """

    def of_lines(lines: Column) -> Column:
        line_hash = lambda x: F.conv(F.substring(F.md5(x), 1, 8), 16, 10).cast("long") % PRIME
        return _let(F.transform(lines, line_hash), lambda hashes: of_hashes(lines, hashes))

    def of_hashes(lines: Column, hashes: Column) -> Column:
        def mark(h: Column, i: Column) -> Column:
            total = h
            for back in range(1, span):
                total = total + F.when(i >= back, F.element_at(hashes, F.greatest(i - back, F.lit(0)) + 1) * pow(FACTOR, back, PRIME) % PRIME).otherwise(0)
            return total % divisor == 0

        return _let(F.transform(hashes, mark), lambda marks: of_marks(lines, marks))

    def of_marks(lines: Column, marks: Column) -> Column:
        def ends(m: Column, i: Column) -> Column:
            fresh = m & ~F.element_at(marks, F.greatest(i, F.lit(1))) & (i > 0) & (i + 2 < F.size(marks))
            return F.when(fresh | (i + 1 == F.size(marks)), i + 1).otherwise(0)

        return _let(F.filter(F.transform(marks, ends), lambda e: e > 0), lambda last: of_ends(lines, last))

    def of_ends(lines: Column, last: Column) -> Column:
        def parts(end: Column, k: Column) -> Column:
            begin = F.when(k == 0, 1).otherwise(F.element_at(last, F.greatest(k, F.lit(1))) + 1)
            return F.transform(F.sequence(begin, end, F.lit(most_lines)), lambda b: F.struct(F.least(F.lit(most_lines), end - b + 1).alias("lines"), F.array_join(F.slice(lines, b, F.least(F.lit(most_lines), end - b + 1)), "\n").alias("body")))

        return F.flatten(F.transform(last, parts))

    return _let(F.split(text, "\n", -1), of_lines)


def removed_chunks(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", least_lines: int = LEAST_LINES) -> DataFrame:
    """key_id, key_text and gone, the bodies of chunks that a row loses to rows of smaller ids; one row per row key that loses any, however many rows share the key."""
    ident = F.coalesce(F.col(id_col).try_cast("long"), F.lit(_LAST_ID))
    long_enough = F.filter(chunked(text_of(text_col)), lambda c: c["lines"] >= least_lines)
    bodies = F.array_distinct(F.transform(long_enough, lambda c: c["body"]))
    each = df.select(*row_key(id_col, text_of(text_col)), ident.alias("order"), F.explode(bodies).alias("body"))
    name = [F.xxhash64("body").alias("h1"), F.xxhash64(F.lit(1), "body").alias("h2")]
    # Equal bytes meet here, added up in each task first; the hashes below only carry what this found to its rows.
    groups = each.groupBy("body").agg(F.min("order").alias("first"), F.max("order").alias("last")).where("first < last")
    found = each.select("key_id", "key_text", "order", *name).join(groups.select(*name, "body", "first"), ["h1", "h2"]).where("order > first")
    return found.groupBy("key_id", "key_text").agg(F.collect_set("body").alias("gone"))


def deduplicated(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", least_lines: int = LEAST_LINES) -> DataFrame:
    """own (a struct of df's other columns), text (what is left), n_lines and n_removed (lines), one row per input row.

    Rows of one id keep what they share. Within a row a chunk that occurred before
    in it goes. Null ids count as the largest; a null text stays null and counts as
    one empty line. A document that loses every line has an empty text.
    """
    own = [F.col(c) for c in df.columns if c != text_col]
    gone = removed_chunks(df, id_col, text_col, least_lines)
    rows = df.select(F.struct(*own).alias("own"), F.col(text_col).alias("text"), *row_key(id_col, text_of(text_col)))
    joined = rows.join(gone, ["key_id", "key_text"], "left")
    chunks = chunked(F.coalesce("text", F.lit("")))

    def kept(all_chunks: Column) -> Column:
        bodies = F.transform(all_chunks, lambda c: c["body"])
        return _let(
            bodies,
            lambda b: F.filter(
                all_chunks,
                lambda c, i: (c["lines"] < least_lines) | ~(F.coalesce(F.array_contains(F.col("gone"), c["body"]), F.lit(False)) | (F.array_position(b, c["body"]) <= i)),
            ),
        )

    # A body of one line may equal no body of several, so the place of its first equal is among chunks of its size.
    left = joined.withColumn("chunks", _let(chunks, kept))
    return left.select(
        "own", F.when(F.col("text").isNull(), None).otherwise(F.array_join(F.transform("chunks", lambda c: c["body"]), "\n")).alias("text"),
        F.size(F.split(F.coalesce("text", F.lit("")), "\n", -1)).cast("long").alias("n_lines"),
        F.aggregate(F.transform("chunks", lambda c: c["lines"].cast("long")), F.lit(0).cast("long"), lambda a, x: a + x).alias("n_left"),
    ).select("own", "text", "n_lines", (F.col("n_lines") - F.col("n_left")).alias("n_removed"))


def dedup(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", least_lines: int = LEAST_LINES) -> DataFrame:
    """One row per input row: id, n_lines, n_removed, kept_sha256 (of the text that is left; a null text counts as empty)."""
    out = deduplicated(df.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")), "id", "text", least_lines)
    return out.select(F.col("own.id").alias(id_col), "n_lines", "n_removed", F.sha2(F.coalesce("text", F.lit("")), 256).alias("kept_sha256"))
