"""The registered queries against their SQL, and the columns that their results must have."""

import pytest

from malleon.llm.queries import ORACLE_SQL, QUERIES
from tests.oracle import compare, connect

COLUMNS = {
    "op1": ["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"],
    "op2": ["doc_id", "size", "text_crc32", "law", "shard", "slot", "grown_shard"],
    "op3": ["doc_id", "fingerprint", "component_id"],
    "op4": ["doc_id", "n_bytes", "n_tokens", "over_limit"],
    "op5": ["doc_id", "held_out", "score", "predicted"],
    "op6": ["doc_id", "n_lines", "n_removed", "kept_sha256"],
    "op7": ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"],
    "op8": ["doc_id", "n_words", "n_removed", "kept_sha256"],
    "op9": ["query_id", "rank", "vec_id", "score"],
    "op10": ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"],
}


@pytest.mark.parametrize("name", sorted(ORACLE_SQL))
def test_query_equals_its_sql(spark, sf, name):
    compare(spark, connect(sf), QUERIES[name], ORACLE_SQL[name], sf)


@pytest.mark.parametrize("name", sorted(QUERIES))
def test_columns(spark, small, name):
    assert QUERIES[name](spark, small).columns == COLUMNS[name.split("_")[0]]
