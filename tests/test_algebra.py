"""Lemmas, theorems, worked shapes and invariants of the algebra; nested reference, vertical store and composed nest/unnest are three independent ways."""

import random
import threading

import pytest
from pyspark.sql import functions as F

from malleon.operators import baselines, nested
from malleon.operators.span import SpanTable
from malleon.plans.planner import Lift, MoveIn, MoveOut, Reorder, Wrap, is_lossless_move, optimize, run
from malleon.plans.tree import PnfViolation, SchemaError, SchemaTree
from malleon.sources.flat import FlatStore
from malleon.sources.wide import WideStore

SHAPE = "p string, a int, q array<struct<b: int, c: string>>, x array<struct<e: int>>"


def random_table(spark, seed: int, empties: bool = False):
    rng = random.Random(seed)
    rows = {}
    for _ in range(12):
        key = (rng.choice(["u", "v", None]), rng.randrange(3))
        q = {(rng.randrange(3), rng.choice("st")) for _ in range(rng.randrange(0 if empties else 1, 4))}
        x = {(rng.randrange(4),) for _ in range(rng.randrange(0, 3))}
        rows[key] = (*key, sorted(q), sorted(x))
    return spark.createDataFrame(list(rows.values()), SHAPE)


def canonical(df):
    atoms, relations = nested.parts(df)
    return df.select(*atoms, *(nested.as_set(F.col(r)).alias(r) for r in relations))


def equal(a, b) -> bool:
    return nested.same(canonical(a), canonical(b))


@pytest.mark.parametrize("seed", range(2))
def test_moves_three_ways(spark, seed):
    df = random_table(spark, seed)
    into = nested.move_in(df, "p", "q")
    assert equal(into, nested.move_in_by_nesting(df, "p", "q"))
    assert equal(into, SpanTable.of(df).move_in("p", "q").nested())
    assert equal(into, baselines.move_in_by_hand(df, "p", "q")[0])
    out = nested.move_out(df, "b", "q")
    assert equal(out, SpanTable.of(df).move_out("q/b").nested())
    assert equal(nested.move_out(df.drop("x"), "b", "q"), nested.move_out_by_nesting(df.drop("x"), "b", "q"))
    assert equal(nested.wrap(df, "p", "w"), SpanTable.of(df).wrap("p", "w").nested())
    for carry in ("all", "atomic"):
        assert equal(nested.lift(df, "p", "w", carry=carry), SpanTable.of(df).lift("p", "w", carry=carry).nested())
    for got in (into, out):
        assert got.columns and nested.check_pnf(got).where("tuples <> distinct_tuples").isEmpty()


@pytest.mark.parametrize("policy", nested.EMPTIES)
def test_empty_relations(spark, policy):
    df = random_table(spark, 7, empties=True).unionByName(spark.createDataFrame([("lone", 99, [], [(1,)])], SHAPE))
    span = SpanTable.of(df)
    moved = span.move_in("p", "q", empties=policy)
    assert equal(nested.move_in(df, "p", "q", empties=policy), moved.nested())
    out = span.move_out("q/b", empties=policy)
    assert equal(nested.move_out(df, "b", "q", empties=policy), out.nested())
    bare = df.where(F.size("q") == 0).count()
    assert bare and moved.report.lost == out.report.lost == (0 if policy == "preserve" else bare)


def test_theorems(spark):
    df = spark.createDataFrame([(i % 3, i % 5, i % 2, i) for i in range(30)], "a int, b int, c int, d int")
    assert equal(nested.nest(df, ["b", "c", "d"], "n"), nested.nest_via_moves(df, ["b", "c", "d"], "n"))
    deep = nested.nest(df, ["b", "c"], "n")
    assert equal(nested.unnest(deep, "n"), nested.unnest_via_moves(deep, "n"))


def test_round_trip_is_lossless_only_without_relations_beside(spark):
    df = random_table(spark, 3)
    tree = SchemaTree.from_schema("root", df.schema)
    assert not is_lossless_move(tree, "p", "q")
    plain = df.drop("x")
    assert is_lossless_move(SchemaTree.from_schema("root", plain.schema), "p", "q")
    assert equal(plain, SpanTable.of(plain).move_in("p", "q").move_out("q/p").nested())
    beside = spark.createDataFrame([("u", 1, [(1, "s")], [(1,)]), ("v", 1, [(2, "s")], [(2,)])], SHAPE)
    back = SpanTable.of(beside).move_in("p", "q").move_out("q/p").nested()
    assert not equal(beside, back) and back.select(F.sum(F.size("x"))).first()[0] == 4


DEEP = "seg string, n int, people array<struct<k: int, orders array<struct<o: int, t: double>>, tags array<struct<g: string>>>>"


def deep_table(spark):
    rows = [
        ("s", 1, [(1, [(1, 1.0), (2, 2.0)], [("x",)]), (2, [(3, 3.0)], [])]),
        ("t", 1, [(1, [(4, 1.0)], [("y",)]), (3, [(5, 5.0)], [("z",)])]),
        ("s", 2, [(4, [(6, 6.0)], [])]),
    ]
    return spark.createDataFrame(rows, DEEP)


def test_several_levels_fused_and_stepwise(spark):
    span = SpanTable.of(deep_table(spark))
    fused, steps = (span.move_in("seg", "people/orders", strategy=s) for s in ("fused", "stepwise"))
    want = spark.createDataFrame(
        [(1, [(1, [(1, 1.0, "s"), (2, 2.0, "s"), (4, 1.0, "t")], [("x",), ("y",)]), (2, [(3, 3.0, "s")], []), (3, [(5, 5.0, "t")], [("z",)])]), (2, [(4, [(6, 6.0, "s")], [])])],
        "n int, people array<struct<k: int, orders array<struct<o: int, t: double, seg: string>>, tags array<struct<g: string>>>>",
    )
    assert nested.same(fused.nested(), want) and nested.same(steps.nested(), want)
    assert fused.report.merged == 3 - 1  # one root, one person: their relations united
    out = fused.move_out("people/orders/seg")
    roots = {(r.seg, r.n): sorted(p.k for p in r.people) for r in out.nested().collect()}
    assert roots == {("s", 1): [1, 2], ("t", 1): [1, 3], ("s", 2): [4]}
    assert out.store.audit().agg(F.sum("n")).first()[0] == 0
    tags = {(r.seg, p.k): sorted(t.g for t in p.tags) for r in out.nested().collect() for p in r.people}
    assert tags[("s", 1)] == tags[("t", 1)] == ["x", "y"]  # what was united is copied to both


def test_move_out_by_one_level_of_several(spark):
    got = SpanTable.of(deep_table(spark)).move_out("people/orders/t", "people").nested()
    assert sorted((r.seg, p.k, p.t, tuple(o.o for o in p.orders)) for r in got.collect() for p in r.people)[:2] == [("s", 1, 1.0, (1,)), ("s", 1, 2.0, (2,))]
    assert nested.check_pnf(got).where("tuples <> distinct_tuples").isEmpty()


def test_only_member_takes_the_relation_along(spark):
    df = spark.createDataFrame([(1, [(1,), (2,)]), (2, [(1,)])], "a int, r array<struct<b: int>>")
    out = SpanTable.of(df).move_out("r/b")
    assert out.tree.expression() == "root(a, b)" and sorted(map(tuple, out.nested().collect())) == [(1, 1), (1, 2), (2, 1)]


def test_preconditions(spark):
    df = spark.createDataFrame([(1, [(1, 2)])], "a int, r array<struct<b: int, c: int>>")
    span = SpanTable.of(df)
    for bad in (lambda: span.move_in("a", "r"), lambda: span.wrap("a", "w"), lambda: span.lift("a", "w"), lambda: nested.move_in(df, "a", "r"), lambda: nested.wrap(df, "a", "w"), lambda: nested.lift(df, "a", "w")):
        with pytest.raises(PnfViolation):
            bad()
    for bad in (lambda: span.move_in("r", "r"), lambda: span.move_in("a", "nowhere"), lambda: span.move_out("r/b", "r"), lambda: span.rename("a", "r"), lambda: span.reorder("", ["a"])):
        with pytest.raises(SchemaError):
            bad()


def test_columns_and_versions(spark, tmp_path):
    df = spark.createDataFrame([(1, "x", [(1,)]), (1, "y", [(2,)])], "a int, b string, r array<struct<c: int>>")
    span = SpanTable.of(df)
    after = span.add_attr("", "d", "string", "new").rename("b", "bb").reorder("", ["d", "bb", "r", "a"])
    assert after.nested().columns == ["d", "bb", "r", "a"] and equal(after.undo().undo().undo().nested(), df)
    merged = span.drop_attr("b")
    assert merged.report.merged == 1 and [[x.c for x in r.r] for r in merged.nested().collect()] == [[1, 2]]
    folder = f"file://{tmp_path}/store"
    first = merged.store.snapshot(folder, "1")
    count = len(list((tmp_path / "store").glob("t-*")))
    again = SpanTable(first).rename("a", "aa").store.snapshot(folder, "2")
    assert len(list((tmp_path / "store").glob("t-*"))) == count  # a rename writes a manifest only
    assert nested.same(FlatStore.load(spark, folder, "2").to_nested(), again.to_nested())
    assert FlatStore.load(spark, folder, "1").tree.expression() == "root(a, r(c))"
    assert span.store.structure().count() == 5


def test_data_changes(spark):
    span = SpanTable.of(deep_table(spark))
    gone = span.delete("people", F.col("k") == 1)
    assert gone.store.audit().agg(F.sum("n")).first()[0] == 0
    assert sorted(r[0] for r in gone.store.flat("people/orders/o").collect()) == [3, 5, 6]
    merged = span.update("", F.lit(True), {"seg": F.lit("all")})
    assert merged.nested().count() == 2 and merged.report.merged == 2
    assert nested.check_pnf(merged.nested()).where("tuples <> distinct_tuples").isEmpty()
    new = spark.createDataFrame([(9, "s", 1), (9, "s", 1), (1, "s", 1), (9, "none", 5)], "k int, seg string, n int")
    put = span.insert("people", new, parent={"seg": "seg", "n": "n"})
    assert sorted(r[0] for r in put.store.flat("people/k").collect()) == [1, 1, 2, 3, 4, 9]
    log = spark.createDataFrame([(1, "1", "n", "7"), (2, "1", "n", "2"), (3, "5", "n", "9")], "edit_id int, row_key string, attr string, new_value string")
    assert {r.n for r in span.apply_edits("", "n", log).nested().collect()} == {2}


def test_planner(spark):
    tree = SchemaTree.from_schema("root", deep_table(spark).schema)
    fused = optimize([MoveIn("seg", "people"), MoveIn("people/seg", "people/orders")], tree)
    assert fused == [MoveIn("seg", "people/orders")]
    there, back = MoveIn("seg", "people", "preserve"), MoveOut("people/seg", "", "preserve")
    assert optimize([there, back], tree) == [] and len(optimize([MoveIn("seg", "people/orders", "preserve"), MoveOut("people/orders/seg", "", "preserve")], tree)) == 2
    assert optimize([Reorder("", ("a",)), Reorder("", ("b",))], tree) == [Reorder("", ("b",))]
    ops = [MoveIn("seg", "people"), MoveIn("people/seg", "people/orders")]
    assert nested.same(run(SpanTable.of(deep_table(spark)), ops).nested(), run(SpanTable.of(deep_table(spark)), ops, optimized=False).nested())
    assert run(SpanTable.of(deep_table(spark)), [Wrap("seg", "w"), Lift("people/orders/o", "l")]).tree.expression() == "root(n, people(k, orders(o, l(t)), tags(g)), w(seg))"


def test_wide_store_has_the_same_contents(spark):
    parent = spark.createDataFrame([(1, "a"), (2, "b"), (3, "c")], "k long, v string")
    child = spark.createDataFrame([(10, 1), (11, 1), (12, 2)], "c long, k1 long")
    wide = WideStore(parent, child, "k", "k1").transport("v")
    tree = SchemaTree.of("parent", ("k", "bigint"), ("v", "string"), ("child", [("c", "bigint")]))
    flat = SpanTable(FlatStore.from_keys(tree, {"": (parent, "k", None), "child": (child, "c", "k1")})).move_in("v", "child", merge="skip")
    assert sorted(map(tuple, flat.store.flat("child/c", "child/v").collect())) == sorted(map(tuple, wide.child.select("c", "v").collect()))
    assert sorted(map(tuple, wide.transport_back("v").parent.select("k", "v").collect()), key=str) == [(1, "a"), (2, "b"), (3, None)]
    assert len(baselines.sql_script("parent", "child", "v", "string", "k", "k1")) == 6


def test_deep_union_in_the_reference(spark):
    df = deep_table(spark).select("n", "people")
    got = nested.pnf_union(df).collect()
    assert sorted((r.n, p.k, len(p.orders), len(p.tags)) for r in got for p in r.people) == [(1, 1, 3, 2), (1, 2, 1, 0), (1, 3, 1, 1), (2, 4, 1, 0)]


def test_bucketed_tables_join_without_a_shuffle(spark):
    df = spark.range(500).select("id", (F.col("id") % 7).alias("v"), F.array(F.struct(F.col("id").alias("c"))).alias("r"))
    store = FlatStore.decompose(df).bucketed("bucketed_test", 4)
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        level = store.level(0)
        plan = level._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    assert "Exchange hashpartitioning" not in plan and level.count() == 500


def test_relations_are_sets_without_comparing_all_pairs(spark):
    nan, none = float("nan"), None
    rows = spark.createDataFrame([([(2, nan, ["b"]), (1, none, ["a"]), (2, nan, ["b"]), none, (none, 0.0, []), (none, -0.0, []), (1, none, ["a"]), none, (1, none, none)],), ([],), (none,)], "r array<struct<a: int, b: double, c: array<string>>>")
    sets = rows.select(F.to_json(F.struct(nested.as_set(F.col("r")).alias("r")), {"ignoreNullFields": "false"}).alias("j"), F.to_json(F.struct(F.array_sort(F.array_distinct("r")).alias("r")), {"ignoreNullFields": "false"}).alias("k")).collect()
    assert all(r["j"] == r["k"] for r in sets)
    assert rows.select(F.size(nested.as_set(F.col("r"))).alias("n")).first()["n"] == 5
    n = 200_000
    many = spark.range(1).select(F.transform(F.sequence(F.lit(1), F.lit(n)), lambda x: F.struct((x * 7 % n).alias("a"), (x % 3).alias("b"))).alias("r"))
    limit = threading.Timer(60, lambda: spark.sparkContext.cancelAllJobs())
    limit.start()
    try:
        assert many.select(F.size(nested.as_set(F.concat("r", "r"))).alias("n")).first()["n"] == n
    finally:
        limit.cancel()


def test_structure_table_counts_what_the_given_tables_hold(spark, small):
    from malleon.queries import QUERIES

    df = spark.createDataFrame([("u", 1, [(1, "s"), (2, None)], []), ("v", None, [], [(5,)])], SHAPE)
    store = FlatStore.decompose(df)
    held = {store.tree.path(r["node_id"]): r["entries"] for r in store.entries().collect()}
    assert held == {"": 2, "p": 2, "a": 1, "q": 2, "q/b": 2, "q/c": 1, "x": 1, "x/e": 1}
    assert QUERIES["structure_table"](spark, small).inputFiles()
