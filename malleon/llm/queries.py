"""The registered queries of this subpackage: each applies one operator with production parameters to its whole table."""

from __future__ import annotations

from malleon import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from malleon.llm import bpe, fingerprints, line_dedup, near_dup, packing, sharding, substring_dedup, token_counts, topk, toxicity

TOKENIZER, RANKS = "byte_bpe_50k.json", "byte_bpe_50k.tiktoken"


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_multiset_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fingerprints of every document and of its edited text, and how alike they are. Null text: empty; null ids follow the others; repeated rows each get a row."""
    return fingerprints.edited_fingerprints(_table(spark, sf_dir, "documents"))


def op2_bounded_load_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document's place in shards 0 to 7 by the law `rows`: counts at most one apart. Null text: size 1; repeated rows each get a slot."""
    placed = sharding.shard(_table(spark, sf_dir, "documents"), spread=("source", "lang", "n_chars"))
    return placed.selectExpr("doc_id", "size", "text_crc32", "'rows' AS law", "shard", "slot", "CAST(NULL AS INT) AS grown_shard")


def op3_simhash_near_dup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fingerprint and component of every document; links are fingerprints at 2 or fewer differing bits. Null or empty text: fingerprint zero."""
    return near_dup.near_duplicates(_table(spark, sf_dir, "documents"))


def op4_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tokens of every document as the tokenizer library counts them. Null or empty text: none."""
    return token_counts.count_tokens(_table(spark, sf_dir, "documents"), _tokenizer_assets.path(TOKENIZER))


def op5_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Score of every document by the classifier that the labels not held out teach. Null text: empty; every row gets a score."""
    docs = _table(spark, sf_dir, "documents")
    return toxicity.classify(docs, toxicity.train(docs, _table(spark, sf_dir, "labels")))


def op6_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What of every document's lines is left when repeated chunks are gone from all documents but one. Null text: one empty line."""
    return line_dedup.dedup(_table(spark, sf_dir, "documents"))


def op7_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every piece's sequence and place in it. Null or empty text: its end token alone."""
    return packing.pack(_table(spark, sf_dir, "documents"), _tokenizer_assets.path(TOKENIZER))


def op8_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words of every document, how many lie in repeated windows, and the hash of the rest. Null text: no words."""
    return substring_dedup.dedup(_table(spark, sf_dir, "documents"))


def op9_exact_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The 10 best of every query against all other rows. Null or non-finite vectors take no part; rows that repeat an id are rows of their own."""
    return topk.top_k(_table(spark, sf_dir, "embeddings"))


def op10_bpe_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Token ids of every document and the bytes they decode to, as hashes. Null text: empty."""
    return bpe.encode(_table(spark, sf_dir, "documents"), _tokenizer_assets.path(RANKS))


QUERIES = {
    f.__name__: f
    for f in (
        op1_multiset_fingerprints, op2_bounded_load_shards, op3_simhash_near_dup, op4_token_counts, op5_toxicity,
        op6_line_dedup, op7_best_fit_packing, op8_substring_dedup, op9_exact_top_k, op10_bpe_round_trip,
    )
}

_LINES = f"""lines AS (
  SELECT doc_id, k, line, ('0x' || substr(md5(line), 1, 8))::BIGINT % {line_dedup.PRIME} AS h
  FROM (SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line, generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) AS k FROM documents)
), marked AS (
  SELECT *, (h + coalesce(lag(h) OVER (PARTITION BY doc_id ORDER BY k) * {line_dedup.FACTOR} % {line_dedup.PRIME}, 0)) % {line_dedup.DIVISOR} = 0 AS mark, count(*) OVER (PARTITION BY doc_id) AS size FROM lines
), ended AS (
  SELECT *, CASE WHEN mark AND k > 1 AND k + 1 < size AND NOT lag(mark) OVER (PARTITION BY doc_id ORDER BY k) THEN 1 ELSE 0 END AS ends FROM marked
), natural_chunks AS (
  SELECT *, coalesce(sum(ends) OVER (PARTITION BY doc_id ORDER BY k ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS c FROM ended
), cut AS (
  SELECT *, (row_number() OVER (PARTITION BY doc_id, c ORDER BY k) - 1) // {line_dedup.MOST_LINES} AS part FROM natural_chunks
), chunks AS (
  SELECT doc_id, c, part, min(k) AS first_line, count(*) AS n, string_agg(line, chr(10) ORDER BY k) AS body FROM cut GROUP BY doc_id, c, part
)"""

#: For tables in which no id repeats.
ORACLE_SQL: dict[str, str] = {
    "op6_line_dedup": f"""WITH {_LINES}, judged AS (
  SELECT *, n >= {line_dedup.LEAST_LINES} AND (min(doc_id) OVER (PARTITION BY body, n >= {line_dedup.LEAST_LINES}) < doc_id
    OR row_number() OVER (PARTITION BY doc_id, body ORDER BY first_line) > 1) AS gone FROM chunks
) SELECT doc_id, sum(n)::BIGINT AS n_lines, coalesce(sum(n) FILTER (WHERE gone), 0)::BIGINT AS n_removed, sha256(coalesce(string_agg(body, chr(10) ORDER BY first_line) FILTER (WHERE NOT gone), '')) AS kept_sha256
FROM judged GROUP BY doc_id""",
    "op8_substring_dedup": f"""WITH words AS (
  SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') AS w FROM documents
), windows AS (
  SELECT doc_id, i, array_to_string(w[i : i + {substring_dedup.WINDOW - 1}], ' ') AS body FROM words, unnest(range(1, len(w) - {substring_dedup.WINDOW - 2})) AS t(i)
), repeated AS (
  SELECT doc_id, i FROM windows WHERE body IN (SELECT body FROM windows GROUP BY body HAVING count(*) > 1)
), gone AS (
  SELECT DISTINCT doc_id, i + j AS i FROM repeated, unnest(range(0, {substring_dedup.WINDOW})) AS t(j)
), kept AS (
  SELECT a.doc_id, count(*) AS n, string_agg(a.word, ' ' ORDER BY a.i) AS body
  FROM (SELECT doc_id, unnest(w) AS word, generate_subscripts(w, 1) AS i FROM words) a ANTI JOIN gone g ON a.doc_id = g.doc_id AND a.i = g.i GROUP BY a.doc_id
) SELECT doc_id, len(w)::BIGINT AS n_words, (len(w) - coalesce(n, 0))::BIGINT AS n_removed, sha256(coalesce(body, '')) AS kept_sha256 FROM words LEFT JOIN kept USING (doc_id)""",
    "op9_exact_top_k": f"""WITH every AS (
  SELECT vec_id, embedding, row_number() OVER () AS r FROM embeddings WHERE vec_id IS NOT NULL AND embedding IS NOT NULL
), parts AS (
  SELECT r, vec_id, unnest(embedding) AS x, generate_subscripts(embedding, 1) AS i FROM every
), fine AS (
  SELECT r, vec_id, i, floor({topk.SCALE} * x::DOUBLE)::BIGINT AS v FROM parts WHERE r NOT IN (SELECT r FROM parts WHERE x IS NULL OR NOT isfinite(x))
), scored AS (
  SELECT q.r, q.vec_id AS query_id, c.vec_id, sum(q.v * c.v)::BIGINT AS score FROM fine q JOIN fine c ON q.i = c.i AND q.r <> c.r WHERE q.vec_id % {topk.QUERY_STEP} = 0 GROUP BY q.r, q.vec_id, c.r, c.vec_id
) SELECT query_id, rank, vec_id, score FROM (SELECT *, (row_number() OVER (PARTITION BY r ORDER BY score DESC, vec_id))::INT AS rank FROM scored) WHERE rank <= {topk.K}""",
}
