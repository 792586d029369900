"""Token counts, BPE and packing against the libraries themselves."""

import base64
import hashlib
import zlib
from collections import Counter, defaultdict

import numpy as np
from malleon import _tokenizer_assets as P
import pytest
import tiktoken
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer, pre_tokenizers

from malleon.llm import bpe, packing, pieces, token_counts

JSON, RANKS = P.path("byte_bpe_50k.json"), P.path("byte_bpe_50k.tiktoken")
LIBRARY = Tokenizer.from_file(JSON)


def ranks_library():
    with open(RANKS, "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    return tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})


TIKTOKEN = ranks_library()


def test_blocks_taken_as_safe_are_classified_like_the_library():
    split = pre_tokenizers.ByteLevel(add_prefix_space=False)
    for cp in range(0x110000):
        ch = chr(cp)
        if 0xD800 <= cp < 0xE000 or pieces.UNSAFE.search(ch):
            continue
        text = f"a{ch}1{ch} {ch}"
        at, mine = 0, []
        for piece in pieces.PATTERN.findall(text):
            mine.append((at, at + len(piece)))
            at += len(piece)
        assert mine == [span for _, span in split.pre_tokenize_str(text)], hex(cp)


@settings(max_examples=200, deadline=None)
@given(st.text(alphabet="ab'slt 1\n\t.é　-", max_size=60))
def test_pieces_encode_apart(text):
    found = pieces.PATTERN.findall(text)
    assert "".join(found) == text
    assert [i for p in found for i in TIKTOKEN.encode_ordinary(p)] == TIKTOKEN.encode_ordinary(text)


@settings(max_examples=300, deadline=None)
@given(st.text(max_size=80) | st.text(alphabet="ab'slt 1\n\t.é　-", max_size=80))
def test_ids_by_rank_are_the_librarys(text):
    tokenizer = pieces.once(pieces.LibraryTokenizer, JSON)
    assert tokenizer.ranks is not None
    assert tokenizer.ids(text).tolist() == LIBRARY.encode(text, add_special_tokens=False).ids


def test_segments_cut_where_pieces_end(monkeypatch):
    monkeypatch.setattr(pieces, "SEGMENT", 50)
    text = "it's  a text, with   spaces \n\n and words" * 20 + "y" * 300
    parts = list(pieces.segments(text))
    assert "".join(parts) == text and len(parts) > 5
    assert [p for s in parts for p in pieces.PATTERN.findall(s)] == pieces.PATTERN.findall(text)


def test_cache_is_bounded_and_keeps_its_seed():
    cache = pieces.PieceCache(len, {"seed": 99}, cap=10)
    for i in range(100):
        assert cache[f"w{i}"] == len(f"w{i}")
    assert len(cache) <= 11 and cache["seed"] == 99


@pytest.mark.parametrize("name", ["odd", "documents"])
def test_counts(request, name):
    df = request.getfixturevalue(name)
    got = Counter(map(tuple, token_counts.count_tokens(df, JSON).collect()))
    want = Counter()
    for r in df.select("doc_id", "text").collect():
        text = r.text or ""
        n = len(LIBRARY.encode(text, add_special_tokens=False).ids)
        want[(r.doc_id, len(text.encode()), n, n > 512)] += 1
    assert got == want


@pytest.mark.parametrize(
    ("name", "chunk", "overlap", "block", "block_overlap"),
    [("odd", bpe.CHUNK_CHARS, bpe.OVERLAP_CHARS, bpe.BLOCK_CHARS, bpe.BLOCK_OVERLAP), ("odd", 60, 20, 60, 20), ("odd", 40, 9, 150, 40), ("documents", 300, 30, 700, 80)],
)
def test_bpe(request, name, chunk, overlap, block, block_overlap):
    df = request.getfixturevalue(name)
    got = Counter((r.doc_id, r.n_tokens, r.ids_sha256, r.decoded_sha256, tuple(r.ids)) for r in bpe.encode(df, RANKS, chunk_chars=chunk, overlap_chars=overlap, block_chars=block, block_overlap=block_overlap, keep_ids=True).collect())
    want = Counter()
    for r in df.select("doc_id", "text").collect():
        text = r.text or ""
        ids = TIKTOKEN.encode_ordinary(text)
        want[(r.doc_id, len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(text.encode()).hexdigest(), tuple(ids))] += 1
    assert got == want


def test_parts_of_long_runs_are_joined():
    rng = np.random.default_rng(1)
    texts = ["".join(rng.choice(["a" * 90, "7" * 33, " ", "'ll", "it's", "\n\n  ", "--", "é", "x "], 60)) for _ in range(100)]
    for text in texts:
        for chunk, overlap in ((16, 5), (50, 20), (200, 10)):
            parts = bpe.parts(text, chunk, overlap)
            assert "".join(parts) == text and [i for p in parts for i in TIKTOKEN.encode_ordinary(p)] == TIKTOKEN.encode_ordinary(text)
    assert max(len(bpe.parts(t, 50, 20)) for t in texts) > 10


def test_decode(spark):
    df = spark.createDataFrame([([1, 2, 300],), ([],), (None,)], "ids array<int>")
    assert [None if r.bytes is None else bytes(r.bytes) for r in bpe.decode(df, RANKS).collect()] == [TIKTOKEN.decode_bytes([1, 2, 300]), b"", None]


@settings(max_examples=100, deadline=None)
@given(st.lists(st.integers(1, 64), max_size=80))
def test_best_fit_is_a_packing_and_near_the_bound(sizes):
    where, place, fill = packing.best_fit(np.array(sizes, np.int64), 64)
    spans = defaultdict(list)
    for w, p, s in zip(where, place, sizes, strict=True):
        spans[int(w)].append((int(p), s))
    for b, items in spans.items():
        at = 0
        for p, s in sorted(items):
            assert p == at
            at += s
        assert at == fill[b] <= 64
    assert len(fill) <= 11 / 9 * max(-(-sum(sizes) // 64), sum(s > 32 for s in sizes)) * 11 / 9 + 1


def test_packing_by_counts_is_a_packing():
    rng = np.random.default_rng(3)
    for _ in range(50):
        sizes = rng.integers(1, 64, int(rng.integers(1, 400)))
        counts = dict(zip(*(x.tolist() for x in np.unique(sizes, return_counts=True)), strict=True))
        bins = {}
        for size, runs in packing.best_fit_of_counts(counts, 64).items():
            assert sum(n for n, _, _ in runs) == counts[size]
            for n, first, offset in runs:
                for b in range(first, first + n):
                    bins.setdefault(b, []).append((offset, size))
        for items in bins.values():
            at = 0
            for offset, size in sorted(items):
                assert offset == at
                at += size
            assert at <= 64
        assert len(bins) <= len(packing.best_fit(sizes, 64)[2]) + 1 and sorted(bins) == list(range(len(bins)))


@pytest.mark.parametrize(("name", "most"), [("odd", 16_000), ("documents", 16_000), ("documents", 20)])
def test_packing(request, name, most):
    df = request.getfixturevalue(name)
    got = packing.pack(df, JSON, fan_in=2, most_bins=most).collect()
    texts = Counter((r.doc_id, r.text or "") for r in df.select("doc_id", "text").collect())
    want = Counter()
    for (ident, text), copies in texts.items():
        ids = [*LIBRARY.encode(text, add_special_tokens=False).ids, 2]
        head = len(ids) % 1024 or 1024
        edges = [0, *range(head, len(ids) + 1, 1024)] if len(ids) > 1024 else [0, len(ids)]
        for k, (a, b) in enumerate(zip(edges, edges[1:], strict=False)):
            want[(ident, k, a, b - a, zlib.crc32(np.array(ids[a:b], "<u4").tobytes()))] += copies
    assert Counter((r.doc_id, r.piece, r.start, r.length, r.ids_crc32) for r in got) == want
    bins = defaultdict(list)
    for r in got:
        bins[r.sequence_id].append((r.offset, r.length))
    for items in bins.values():
        at = 0
        for offset, length in sorted(items):
            assert offset == at
            at += length
        assert at <= 1024
    if most > 100:
        whole = packing.best_fit(np.array([r.length for r in got]), 1024)[2]
        assert len(bins) <= 1.03 * len(whole) + 1


def test_empty_tables(spark):
    df = spark.createDataFrame([], "doc_id long, text string")
    assert token_counts.count_tokens(df, JSON).count() == bpe.encode(df, RANKS).count() == packing.pack(df, JSON).count() == 0
