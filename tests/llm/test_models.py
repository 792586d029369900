"""Toxicity on held-out rows and on planted insults; top-k against brute force; the pipeline."""

import tracemalloc
from collections import defaultdict
from itertools import combinations

import numpy as np
from malleon import _tokenizer_assets
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from malleon.llm import packing, topk, toxicity
from malleon.llm.runtime import tidy
from tests.llm.conftest import odd_texts

INSULTS = ["idiot", "moron", "loser", "scum", "clown", "trash"]


def plain_kernel(a, b):
    """Sum over pairs of equal three-character subsequences of DECAY to the characters that both span, for short units."""
    def spans(u):
        out = defaultdict(float)
        for i, j, k in combinations(range(len(u)), 3):
            if k - i < toxicity.SPAN:
                out[u[i] + u[j] + u[k]] += toxicity.DECAY ** (k - i + 1)
        return out

    def norm(u):
        return np.sqrt(sum(toxicity.DECAY ** (2 * (k - i + 1)) for i, j, k in combinations(range(len(u)), 3) if k - i < toxicity.SPAN))

    x, y = spans(a), spans(b)
    return sum(v * y.get(g, 0) for g, v in x.items()) / (norm(a) * norm(b))


def test_kernel_is_the_gapped_subsequence_kernel():
    units = ["idiot", "idxiot", "moron", "banana", "anagram"]
    got = toxicity.kernel(units, units)
    want = [[plain_kernel(a, b) for b in units] for a in units]
    assert np.allclose(got, want, atol=1e-5)
    assert got[0][1] > 0.5 > got[0][2]


@pytest.fixture(scope="module")
def model():
    rng = np.random.default_rng(0)
    syllables = ["ta", "ren", "lo", "mi", "sha", "gor", "ven", "qui", "ples", "und", "eri", "con"]
    word = lambda: "".join(rng.choice(syllables, rng.integers(1, 4)))
    texts, labels = [], []
    for i in range(400):
        words = [word() for _ in range(40)]
        if i % 5 == 0:
            for at in rng.integers(0, 40, 2):
                words[at] = rng.choice(INSULTS)
        texts.append(" ".join(words) + ".")
        labels.append(int(i % 5 == 0))
    return toxicity.fit(texts, labels), word


def test_gapped_and_inserted_insults_are_found(model):
    fitted, word = model
    scorer = toxicity.Scorer(fitted)
    score = lambda t: fitted.score(scorer.margins([t])[0])
    clean = [" ".join(word() for _ in range(60)) for _ in range(50)]
    assert sum(score(t) >= 0.7 for t in clean) <= 1
    for insult in INSULTS:
        forms = [insult, insult.upper(), insult[:3] + "x" + insult[3:], " ".join(insult), f"({insult}!)", insult[:2] + insult[1] + insult[2:]]
        caught = [score(f"{clean[0]} {f} {clean[1]}") >= 0.7 for f in forms]
        assert caught[0] and caught[1] and caught[3] and caught[4] and sum(caught) >= 5, (insult, caught)
    assert 0 <= score("") <= 0.5 and score("a" * 5000) < 0.7


def test_scores_do_not_depend_on_the_cache(model, monkeypatch):
    fitted, word = model
    texts = [" ".join(word() for _ in range(30)) + " idiot" * (i % 2) for i in range(200)]
    fresh = [toxicity.Scorer(fitted).margins([t])[0] for t in texts]
    assert np.allclose(fresh, toxicity.Scorer(fitted).margins(texts))
    monkeypatch.setattr(toxicity, "WORDS_KEPT", 50)
    assert np.allclose(fresh, toxicity.Scorer(fitted).margins(texts))


def test_fit_makes_no_copies_of_what_the_machine_is_trained_on(model):
    """About 16,000 units by 320 landmarks are 41 MB of doubles."""
    _, word = model
    texts = [" ".join(word() for _ in range(8)) + f" {INSULTS[i % 6]}" * (i % 50 == 0) + "." for i in range(4_000)]
    tracemalloc.start()
    toxicity.fit(texts, [int(i % 50 == 0) for i in range(4_000)])
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 80e6, peak


def test_fit_of_texts_without_units():
    fitted = toxicity.fit(["", "a b", ". !"], [1, 0, 0])
    assert toxicity.Scorer(fitted).margins([""]) == [0.0] and 0 < fitted.score(0.0) < 0.5


def test_workers_hold_no_other_operators_state(spark, small):
    """A scorer goes with its task, a tokenizer when a task of another operator begins in its worker."""
    docs = spark.read.parquet(f"{small}/documents.parquet").repartition(8)

    def living(batches):
        import gc

        held = [type(x).__name__ for x in gc.get_objects()]
        for _ in batches:
            yield pa.RecordBatch.from_pydict({"scorers": [held.count("Scorer")], "tokenizers": [held.count("LibraryTokenizer")]})

    probe = lambda: spark.range(64).repartition(16).mapInArrow(tidy(living), "scorers long, tokenizers long").agg(F.sum("scorers"), F.sum("tokenizers")).first()
    packing.pack(docs, _tokenizer_assets.path("byte_bpe_50k.json")).collect()
    toxicity.classify(docs, toxicity.train(docs, spark.read.parquet(f"{small}/labels.parquet"))).collect()
    assert tuple(probe()) == (0, 0)


def test_held_out_accuracy(spark, sf):
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    got = toxicity.classify(docs, toxicity.train(docs, labels)).join(labels, "doc_id").toPandas()
    out = got[got.held_out]
    assert ((out.predicted == 1) == (out.toxic == 1)).mean() > 0.9
    assert (out[out.predicted == 1].toxic == 1).mean() > 0.9


def test_odd_rows_and_missing_labels(spark, odd):
    none = spark.createDataFrame([], "doc_id long, toxic int")
    fitted = toxicity.train(odd, none)
    got = toxicity.classify(odd, fitted)
    assert got.count() == odd.count() and got.where("score IS NULL OR score < 0 OR score > 1").isEmpty()
    assert toxicity.clean(odd, fitted).schema == odd.schema
    one = spark.createDataFrame([(1, 1), (None, 1), (3, None), (5, 0)], "doc_id long, toxic int")
    assert toxicity.classify(odd, toxicity.train(odd, one)).count() == odd.count()


def plain_top_k(rows, k, step):
    out = []
    fine = [(n, i, [int(np.floor(1024 * float(c))) for c in v]) for n, (i, v) in enumerate(rows) if i is not None and v is not None and all(c is not None and np.isfinite(c) for c in v)]
    for m, i, q in fine:
        if i % step == 0:
            scores = sorted((-sum(a * b for a, b in zip(q, v, strict=False)), j) for n, j, v in fine if n != m)
            out += [(i, r + 1, j, -s) for r, (s, j) in enumerate(scores[:k])]
    return sorted(out)


@pytest.mark.parametrize(("pivots", "cell", "growth", "queries_a_cell"), [(32, 4096, 8, 65_536), (5, 16, 2, 3)])
def test_top_k(spark, small, pivots, cell, growth, queries_a_cell):
    df = spark.read.parquet(f"{small}/embeddings.parquet")
    want = plain_top_k([(r.vec_id, r.embedding) for r in df.collect()], 10, 100)
    assert sorted(map(tuple, topk.top_k(df, pivots=pivots, cell=cell, growth=growth, queries_a_cell=queries_a_cell).collect())) == want


def test_top_k_rules_out_far_rings(spark):
    """Vectors in tight clusters: the bounds leave most of them unvisited."""
    rng = np.random.default_rng(8)
    at = rng.normal(size=(20, 3)) * 5
    rows = [(i, (at[i % 20] + rng.normal(size=3) * 0.01).tolist()) for i in range(2_000)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    scored = spark.sparkContext.accumulator(0)
    got = topk.top_k(df, k=5, cell=40, pivots=20, growth=2, scored=scored)
    assert sorted(map(tuple, got.collect())) == plain_top_k(rows, 5, 100)
    assert 0 < scored.value < 0.2 * 20 * 2_000


def test_top_k_repeated_rows(spark):
    """Rows that repeat an id, or an id and its vector, are each a candidate of all the others, and a query if the id is one."""
    rows = [(100, [1.0, 0.5])] * 4 + [(100, [0.5, 1.0])] * 2 + [(7, [1.0, 1.0])] * 3 + [(200, [0.0, 0.0])] + [(i, [0.01 * i, 0.3]) for i in range(10, 60)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").repartition(5)
    for k in (2, 5, 80):
        assert sorted(map(tuple, topk.top_k(df, k=k, cell=6, pivots=3).collect())) == plain_top_k(rows, k, 100)


def test_top_k_odd_vectors(spark):
    rng = np.random.default_rng(4)
    rows = [(int(i), rng.normal(size=4).tolist()) for i in range(60)] + [(100 + i, [1.0, 1.0, 1.0, 1.0]) for i in range(50)]
    rows += [(200, None), (201, [1.0, None, 0.0, 0.0]), (202, [float("nan"), 0.0, 0.0, 0.0]), (203, [float("inf")] * 4), (None, [1.0] * 4), (204, [0.0] * 4)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>").withColumns({"ring": F.lit(1), "v": F.lit("x"), "score": F.lit(2)})
    want = plain_top_k([(r.vec_id, r.embedding) for r in df.collect()], 3, 10)
    got = topk.top_k(df, k=3, is_query=F.col("vec_id") % 10 == 0, cell=8, pivots=4)
    assert sorted(map(tuple, got.collect())) == want
    assert topk.top_k(df.limit(0)).count() == 0
    assert topk.top_k(df.where("vec_id = 100")).count() == 0


def test_pipeline(spark, small):
    import corpus_pipeline

    documents = spark.read.parquet(f"{small}/documents.parquet")
    docs = documents
    for name, stage in corpus_pipeline.STAGES[:-1]:
        after = stage(spark, docs, small)
        assert after.columns == documents.columns, name
        assert after.join(docs, "doc_id", "left_anti").isEmpty() and after.count() <= docs.count()
        docs = after
    out = corpus_pipeline.run(spark, small)
    assert out.select("doc_id").distinct().count() == docs.count()
    assert out.groupBy("sequence_id").agg(F.sum("length").alias("n")).where("n > 1024").isEmpty()


def test_pipeline_stages_on_odd_rows(spark, odd, small):
    """Nulls, empty and long texts, ties, repeated rows and clashing columns pass all stages; each keeps the columns and only rows that it had."""
    import corpus_pipeline

    docs, many = odd, odd.count()
    for name, stage in corpus_pipeline.STAGES[:-1]:
        after = stage(spark, docs, small)
        assert after.columns == odd.columns, name
        rows = after.collect()
        assert len(rows) <= many, name
        assert {r.doc_id for r in rows} <= {i for i, _ in odd_texts()}, name
        docs, many = spark.createDataFrame(rows, odd.schema), len(rows)
    packed = corpus_pipeline.STAGES[-1][1](spark, docs, small).collect()
    assert {r.doc_id for r in packed} == {r.doc_id for r in docs.collect()}
    # Lines that three texts share stay in one at most.
    left = {r.doc_id: r.text for r in docs.collect()}
    assert sum("line 5 of a shared passage" in (t or "") for t in left.values()) <= 1


def test_pipeline_stages_on_empty_tables(spark, odd, small):
    import corpus_pipeline

    for name, stage in corpus_pipeline.STAGES:
        assert stage(spark, odd.limit(0), small).isEmpty(), name
    none = spark.createDataFrame([], odd.schema)
    assert toxicity.training_rows(none, spark.createDataFrame([], "doc_id long, toxic int")) == []
    assert toxicity.classify(none, toxicity.fit([], [])).isEmpty()
