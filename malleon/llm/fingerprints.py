"""Homomorphic multiset hashes of documents, in SQL functions only.

A text is a multiset of paragraphs (its lines). Every paragraph has a wide vector:
EXACT lanes cut from its SHA-512, and LIKE lanes in which each shingle of three
words adds +1 or -1 by hash bits. A text's fingerprint is the sum of its
paragraphs' vectors, exact lanes modulo 2**32 and like lanes modulo 2**24. So order
does not matter, equal multisets have equal fingerprints, and a paragraph is
inserted or deleted by adding or subtracting its vector. The like lanes are a
random projection of shingle counts: their inner products estimate likeness.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from malleon.llm.runtime import SPACE_CLASS, text_of

EXACT_LANES, LIKE_LANES, SHINGLE = 16, 128, 3
EXACT_BITS, LIKE_BITS = 32, 24
#: Neighbouring ids are found within ranges of ids; so many ranges for each shuffle partition.
RANGES_A_PARTITION = 8
MOST_RANGES = 16_384


def _lane_sums(digest: Column, first: Column, hashes: list[Column], real: Column) -> list[Column]:
    """Sums over shingle rows. Two like lanes share a long, 32 bits each; a paragraph's exact lanes count at its first row."""
    exact = [F.sum(F.when(first, F.conv(F.substring(digest, 8 * j + 1, 8), 16, 10).cast("long"))).alias(f"e{j}") for j in range(EXACT_LANES)]
    both = F.lit(0x0000000100000001)
    like = [F.sum(F.when(real, F.shiftrightunsigned(h, j).bitwiseAND(both))).alias(f"l{k}_{j}") for k, h in enumerate(hashes) for j in range(32)]
    return [*exact, *like, F.sum(real.cast("long")).alias("shingles")]


def vectors(df: DataFrame, key: list[str], text: str, copies: list[str] = ()) -> DataFrame:
    """For rows of the key: lanes array<long>, the fingerprint's lanes before the moduli, exact ones first; df must not repeat a key."""
    words = F.split(F.btrim("para", F.lit(" \t\n\v\f\r")), SPACE_CLASS)
    shifted = {f"w{i}": F.expr(f"slice(w, {i + 1}, size(w))") for i in range(SHINGLE)}
    lines = df.select(*key, F.explode(F.split(text, "\n", -1)).alias("para")).select(*key, F.sha2("para", 512).alias("digest"), words.alias("w"))
    lines = lines.select(*key, "digest", F.size("w").alias("n_words"), *(c.alias(k) for k, c in shifted.items()))
    rows = lines.select(*key, "digest", F.posexplode(F.slice(F.arrays_zip(*shifted), F.lit(1), F.greatest(F.col("n_words") - (SHINGLE - 1), F.lit(1)))).alias("i", "s"))
    parts = [F.col("s").getField(f"w{i}") for i in range(SHINGLE)]
    hashes = [F.xxhash64(F.lit(k), *parts) for k in range(LIKE_LANES // 64)]
    flat = rows.select(*key, "digest", (F.col("i") == 0).alias("lead"), (parts[0] != "").alias("real"), *(h.alias(f"h{k}") for k, h in enumerate(hashes)))
    sums = flat.groupBy(*key).agg(*_lane_sums(F.col("digest"), F.col("lead"), [F.col(f"h{k}") for k in range(len(hashes))], F.col("real")), *(F.first(c).alias(c) for c in copies))
    low = F.lit(0xFFFFFFFF)
    sign = lambda ones: 2 * F.coalesce(ones, F.lit(0)) - F.col("shingles")
    exact = [F.col(f"e{j}").bitwiseAND(low) for j in range(EXACT_LANES)]
    like = [sign(x) for k in range(len(hashes)) for j in range(32) for x in (F.col(f"l{k}_{j}").bitwiseAND(low), F.shiftrightunsigned(f"l{k}_{j}", 32))]
    return sums.select(*key, *copies, F.array(*exact, *like).alias("lanes"))


def reduced(lanes: Column) -> Column:
    """Lanes modulo their powers of two."""
    return F.transform(lanes, lambda x, i: F.when(i < EXACT_LANES, x.bitwiseAND(F.lit((1 << EXACT_BITS) - 1))).otherwise(x.bitwiseAND(F.lit((1 << LIKE_BITS) - 1))))


def printed(lanes: Column) -> Column:
    """A fingerprint as Base64 of its lanes, exact ones as 4 bytes, the others as 3."""
    wide = lambda x, i: F.when(i < EXACT_LANES, F.lpad(F.hex(x), EXACT_BITS // 4, "0")).otherwise(F.lpad(F.hex(x), LIKE_BITS // 4, "0"))
    return F.base64(F.unhex(F.array_join(F.transform(reduced(lanes), wide), "")))


def _zipped(a: Column, b: Column, sign: int) -> Column:
    return reduced(F.zip_with(a, b, lambda x, y: x + sign * y))


def insert(lanes: Column, paragraph: Column) -> Column:
    """The lanes of a text with one more paragraph, from the lanes of both."""
    return _zipped(lanes, paragraph, 1)


def delete(lanes: Column, paragraph: Column) -> Column:
    return _zipped(lanes, paragraph, -1)


def likeness(a: Column, b: Column) -> Column:
    """Estimated likeness of two texts' shingle counts, 0 to 1: twice their inner product over the sum of their squares. Two texts without shingles: 1 if their exact lanes agree, else 0."""
    half, whole = 1 << (LIKE_BITS - 1), 1 << LIKE_BITS
    like = lambda x: F.transform(F.slice(reduced(x), EXACT_LANES + 1, LIKE_LANES), lambda v: F.when(v >= half, v - whole).otherwise(v).cast("double"))
    dot = lambda x, y: F.aggregate(F.zip_with(like(x), like(y), lambda p, q: p * q), F.lit(0.0), lambda s, v: s + v)
    squares = dot(a, a) + dot(b, b)
    estimate = F.when(squares == 0, F.lit(0.0)).otherwise(F.greatest(F.lit(0.0), F.least(F.lit(1.0), 2 * dot(a, b) / squares)))
    return F.when(reduced(a) == reduced(b), F.lit(1.0)).otherwise(estimate)


def _bisect(value: Column, bounds: list[int]) -> Column:
    """How many bounds are less than the value, by a search in two steps."""
    if not bounds:
        return F.lit(0)
    side = max(1, round(len(bounds) ** 0.5))
    blocks = [bounds[i : i + side] for i in range(0, len(bounds), side)]
    heads = F.array(*(F.lit(b[0]) for b in blocks))
    block = F.size(F.filter(heads, lambda h: h < value))
    inside = F.element_at(F.array(*(F.array(*map(F.lit, b)) for b in blocks)), F.greatest(block, F.lit(1)))
    return F.when(block == 0, 0).otherwise((block - 1) * side + F.size(F.filter(inside, lambda h: h < value)))


def edited_fingerprints(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next of every row.

    The next document is the one that follows in descending order of id; after the
    last comes the first. Rows of one id follow each other in order of their texts,
    null ids come last. The edited text is the text whose last floor(n_chars / 3)
    code points give way to the first as many (or all) of the next document. A null
    text is empty and has one empty paragraph, as the empty text has; a single row
    is its own next. Repeated rows give repeated results; an empty table gives none.

    Ids are cut into ranges at quantiles of all ids. A range's rows meet in one
    task; the first row of the next range is added to it, so every row finds its
    successor there, and texts are shuffled once.
    """
    spark = df.sparkSession
    source = df.select(F.col(id_col).cast("long").alias("id"), text_of(text_col).alias("text"))
    n_ranges = min(MOST_RANGES, RANGES_A_PARTITION * int(spark.conf.get("spark.sql.shuffle.partitions")))
    cuts = source.agg(F.percentile_approx("id", [i / n_ranges for i in range(1, n_ranges)], 20 * n_ranges).alias("cuts"), F.max("id").alias("top"), F.count(F.lit(1)).alias("n"), F.count("id").alias("named")).first()
    # The greatest id of each range is a bound: bounds are ids that occur.
    bounds = sorted({*(cuts.cuts or []), *([cuts.top] if cuts.top is not None else [])})
    nulls_range = -1
    placed = source.withColumn("range", F.when(F.col("id").isNull(), nulls_range).otherwise(_bisect(F.col("id"), bounds)))
    # Going down: a range's successor is the next lower one, then the rows of null ids, then the highest again.
    order = [*range(len(bounds) - 1, -1, -1), *([nulls_range] if cuts.named < cuts.n else [])]
    before = dict(zip(order[1:] + order[:1], order, strict=True))
    pairs = F.create_map(*(F.lit(x) for kv in before.items() for x in kv)) if before else F.create_map(F.lit(0), F.lit(0))
    in_order = Window.partitionBy("range").orderBy(F.col("ghost"), F.col("id").desc_nulls_last(), "text")
    heads = placed.where(F.col("id").isin(bounds)) if len(bounds) <= 1000 else placed.where(F.element_at(F.array(*(F.lit(b) for b in bounds)), F.col("range") + 1) == F.col("id"))
    if cuts.named < cuts.n:
        heads = heads.unionByName(placed.where("id IS NULL"))
    first = heads.groupBy("range").agg(F.min("text").alias("text"), F.first("id").alias("id"))
    ghosts = first.select("id", "text", F.element_at(pairs, F.col("range")).alias("range"), F.lit(True).alias("ghost"))
    rows = placed.select("id", "text", "range", F.lit(False).alias("ghost")).unionByName(ghosts)
    n, k = F.length("text"), F.floor(F.length("text") / 3).cast("int")
    seen = rows.withColumns({"row": F.row_number().over(in_order), "following": F.lead("text").over(in_order)})
    edited = F.when(k > 0, F.concat(F.expr("substring(text, 1, length(text) - cast(floor(length(text) / 3) as int))"), F.expr("substring(following, 1, cast(floor(length(text) / 3) as int))"))).otherwise(F.col("text"))
    two = seen.select(
        "range", "row", "id", "ghost", n.cast("long").alias("n_chars"),
        F.explode(F.when(F.col("ghost"), F.array(F.struct(F.lit(0).alias("kind"), F.col("text").alias("t")))).otherwise(F.array(F.struct(F.lit(0).alias("kind"), F.col("text").alias("t")), F.struct(F.lit(1).alias("kind"), edited.alias("t"))))).alias("x"),
    ).select("range", "row", "id", "ghost", "n_chars", "x.kind", F.col("x.t").alias("t"), F.when(F.col("x.kind") == 1, F.sha2("x.t", 256)).alias("sha"))
    own = vectors(two, ["range", "row", "kind", "id", "ghost", "n_chars", "sha"], "t")
    # kind 1 follows kind 0 of its row; kind 0 of the next row follows among those of kind 0.
    by_kind = Window.partitionBy("range", "kind").orderBy("row")
    by_row = Window.partitionBy("range", "row").orderBy("kind")
    with_next = own.withColumn("next", F.lead("lanes").over(by_kind)).withColumns({"edited": F.lead("lanes").over(by_row), "edited_sha256": F.lead("sha").over(by_row)})
    done = with_next.where((F.col("kind") == 0) & ~F.col("ghost"))
    return done.select(
        F.col("id").alias(id_col), "n_chars", "edited_sha256", printed(F.col("lanes")).alias("fingerprint"), printed(F.col("edited")).alias("edited_fingerprint"),
        likeness(F.col("lanes"), F.col("edited")).alias("near_edited"), likeness(F.col("lanes"), F.col("next")).alias("near_next"),
    )
