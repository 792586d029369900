"""Induction, maintenance, nested dependencies and guidance against brute force and hand answers."""

import random

import pytest
from pyspark.sql import functions as F

from malleon import workloads as W
from malleon.functions.stats import mann_whitney
from malleon.operators import fd as fds
from malleon.operators import guide, maintain, nested_fd
from malleon.operators.fd import Fd
from malleon.operators.span import SpanTable
from malleon.queries import QUERIES

STUDENT = [(1, "Ann", "alg", "x"), (2, "Ann", "geo", "x"), (3, "Ben", "alg", "y"), (4, "Ben", "geo", "y"), (5, "Cyd", "alg", "x")]
COLS = ["who", "subject", "mark"]


def F_(lhs: str, rhs: str) -> Fd:
    return Fd(frozenset(filter(None, lhs.split(","))), rhs)


def student(spark):
    return spark.createDataFrame(STUDENT, "id int, who string, subject string, mark string")


def test_worked_lattice(spark):
    df = student(spark)
    errors = {tuple(c): fds.partition_error(df, list(c)) for c in [("who",), ("subject",), ("mark",), ("who", "mark"), ("subject", "mark"), ("who", "subject"), ()]}
    assert list(errors.values()) == [2, 3, 3, 2, 1, 0, 4]
    assert fds.discover_fds(df, COLS).fds() == {F_("who", "mark")}
    assert fds.partition(df, ["mark"], ids="id").count() == 2
    assert fds.partition_error(fds.partition(df, ["mark"]).select("mark"), ["mark"]) == 0


def test_an_edit_retires_and_its_undoing_restores(spark):
    index = maintain.GroupIndex(STUDENT, COLS)
    one = index.update("mark", 2, "y")
    assert one.removed == {F_("who", "mark")} and F_("who,subject", "mark") in one.added
    assert index.lattice().errors[0b110] == 2
    two = index.update("mark", 2, "x")
    assert two.added == {F_("who", "mark")} and F_("who,subject", "mark") in two.removed


def brute(rows, cols):
    held = set()
    for i, rhs in enumerate(cols):
        for m in sorted((x for x in range(1 << len(cols)) if not x >> i & 1), key=int.bit_count):
            lhs = frozenset(fds.names_of(m, cols))
            if any(f.rhs == rhs and f.lhs <= lhs for f in held):
                continue
            seen = {}
            if all(seen.setdefault(tuple(r[j] for j in fds.bits(m)), r[i]) == r[i] for r in rows):
                held.add(Fd(lhs, rhs))
    return held


@pytest.mark.parametrize("seed", range(40))
def test_covers_from_errors_equal_brute_force(seed):
    rng = random.Random(seed)
    m = rng.randrange(1, 5)
    cols = list("abcd")[:m]
    rows = [tuple(rng.randrange(rng.choice([1, 2, 3])) for _ in cols) for _ in range(rng.randrange(0, 9))]
    n = len(rows)
    errors = {0: max(n - 1, 0)} | {x: n - len({tuple(r[i] for i in fds.bits(x)) for r in rows}) for x in range(1, 1 << m)}
    for prune in ("R1", "R1R2"):
        got = fds.Lattice(cols, n, errors, fds.minimal_cover(errors, m, prune=prune)[0]).fds()
        assert got == brute(rows, cols), prune


def test_induction_options_agree(spark, small):
    df = spark.read.parquet(f"{small}/part.parquet").select("p_name", "p_brand", "p_type", "p_size")
    want = fds.brute_force(df, df.columns, 3)
    for options in ({}, {"prune": "R1R2"}, {"keep_errors": True}, {"mode": "refute_then_verify"}):
        assert fds.discover_fds(df, max_lhs=3, **options).fds() == want


def test_nulls_constants_and_small_tables(spark):
    df = spark.createDataFrame([(None, 1, 7, 0.0), (None, 1, 7, -0.0), (2, None, 7, float("nan")), (2, None, 7, float("nan"))], "a int, b int, c int, d double")
    got = fds.discover_fds(df).fds()
    assert F_("", "c") in got and F_("a", "b") in got and F_("b", "a") in got and F_("a", "d") in got
    assert fds.discover_fds(df.limit(0)).fds() == fds.discover_fds(df.limit(1)).fds() == {F_("", x) for x in "abcd"}
    maps = spark.createDataFrame([({"x": 1, "y": 2}, 1), ({"y": 2, "x": 1}, 1)], "m map<string,int>, v int")
    assert fds.partition_error(maps, ["m"]) == 1


def test_product_confidence_and_violations(spark):
    df = student(spark)
    side = lambda c: df.join(fds.partition(df, [c]).select(c), c).select(F.col("id").alias("row"), F.col(c).alias("group"))
    assert sorted(r.row for r in fds.product(side("subject"), side("mark")).collect()) == [1, 5]
    assert tuple(fds.fd_confidence(df, ["mark"], "who").first()) == (4, 5, 1)
    assert fds.fd_holds(df, ["who"], "mark") and not fds.fd_holds(df, ["mark"], "who")
    assert sorted(r.id for r in fds.violations(df, ["mark"], "who").collect()) == [1, 2, 5]


def test_rows_accessed_and_cost_model(spark, small):
    base = W.fd5(spark, small)
    rows = [tuple(r) for r in base.orderBy("event_id").collect()]
    assert maintain.naive_rows_accessed(base, W.FD5) == 23_735
    index = maintain.GroupIndex(rows, W.FD5)
    bad = [r for r in rows if r[1] != r[2]][:100]
    read = [index.update("c2", r[0], r[1]).rows_accessed for r in bad]
    assert sum(read) / 100 == pytest.approx(56.4, abs=0.1)
    model = fds.cost_model(10_000, 5, 10)
    assert model["naive"] == 260_000 and model["incremental_average"] == 160 and round(model["incremental_bound"]) == 6105 and round(model["incremental_tight"]) == 4641
    assert len(maintain.touched_nodes(1 << 2, 5)) == 16


@pytest.mark.parametrize("state", ["errors_only", "counts"])
def test_maintainers_agree_after_random_edits(spark, state):
    rng = random.Random(11)
    cols = ["a", "b", "c"]
    rows = [(i, rng.choice([1, 2, None]), rng.randrange(2), rng.randrange(3)) for i in range(14)]
    df = spark.createDataFrame(rows, "id int, a int, b int, c int")
    counted, index = maintain.CountStateMaintainer(df, "id", cols, state=state), maintain.GroupIndex(rows, cols)
    now = {r[0]: list(r[1:]) for r in rows}
    for _ in range(2):
        edits = [(rng.randrange(14), rng.choice(cols), rng.choice([1, 2, None]), i) for i in range(8)] + [(999, "a", 1, 99)]
        counted.apply_cells(spark.createDataFrame([(r, c, None if v is None else str(v), s) for r, c, v, s in edits], "row_id int, attr string, new_value string, seq int"))
        for r, c, v, _s in edits[:-1]:
            index.update(c, r, v)
            now[r][cols.index(c)] = v
        want = brute(list(now.values()), cols)
        assert counted.lattice().fds() == index.lattice().fds() == want
        naive = maintain.NaiveMaintainer(spark.createDataFrame([(k, *v) for k, v in now.items()], "id int, a int, b int, c int"), cols)
        assert naive.lattice.fds() == want
    counted.apply(spark.createDataFrame([(100, 5, 5, 5), (0, 9, 9, 9)], "id int, a int, b int, c int"), spark.createDataFrame([(3,), (4,), (555,)], "id int"))
    now |= {100: [5, 5, 5], 0: [9, 9, 9]}
    del now[3], now[4]
    assert counted.lattice().fds() == brute(list(now.values()), cols) and counted.rows == len(now)


def test_untouched_nodes_keep_their_errors(spark, small):
    m = maintain.CountStateMaintainer(W.fd5(spark, small), "event_id", W.FD5)
    before = dict(m.errors)
    rows = W.fd5(spark, small).where("c1 <> c2").limit(40)
    m.apply_cells(rows.select(F.col("event_id").alias("row_id"), F.lit("c2").alias("attr"), F.col("c1").cast("string").alias("new_value"), F.lit(0).alias("seq")))
    assert all(m.errors[x] == e for x, e in before.items() if not x >> 1 & 1) and m.errors != before


BOOK = "who string, cell string, homes array<struct<addr: string, zip: int, home: string>>"


def book(spark):
    rows = [("Ann", "1", [("Elm 1", 11, "h1"), ("Oak 2", 12, "h2")]), ("Ben", "2", [("Elm 1", 11, "h1")]), ("Cyd", "3", [("Fir 3", 11, "h3"), ("Oak 2", 12, "h2"), ("Ash 4", 14, "h4")])]
    return spark.createDataFrame(rows, BOOK)


def test_nested_dependencies(spark):
    span = SpanTable.of(book(spark))
    view, up = (nested_fd.discover_nested_fds(span, "homes", method=m) for m in ("view", "bottom_up"))
    assert view == up
    assert nested_fd.NestedFd("", frozenset({"homes/addr"}), "homes/home") in up and nested_fd.NestedFd("", frozenset({"homes/home"}), "homes/zip") in up
    keeper = nested_fd.NestedMaintainer(span, "homes")
    assert keeper.fds() == view
    edited = span.update("homes", F.col("addr") == "Fir 3", {"zip": F.lit(12), "home": F.lit("h1")})
    keeper.apply(edited)
    assert keeper.fds() == nested_fd.discover_nested_fds(edited, "homes", method="view")
    assert nested_fd.NestedFd("", frozenset({"homes/home"}), "homes/zip") not in keeper.fds()


def test_scopes_and_rewriting(spark):
    span = SpanTable.of(book(spark))
    local = nested_fd.NestedFd("homes", frozenset({"homes/zip"}), "homes/addr")
    whole = nested_fd.to_global(local, span.tree)
    assert whole.lhs == {"who", "cell", "homes/zip"} and nested_fd.to_local(whole, "homes", span.tree) == local
    after = span.move_in("cell", "homes")
    got = nested_fd.rewrite_nfds({local, nested_fd.NestedFd("", frozenset({"who"}), "cell")}, span.tree, after.tree)
    assert got == {nested_fd.NestedFd("homes", frozenset({"homes/zip"}), "homes/addr", "must_recheck"), nested_fd.NestedFd("", frozenset({"who"}), "homes/cell")}
    assert nested_fd.NestedFd("homes", frozenset({"homes/zip"}), "homes/addr") in nested_fd.revalidate(got, after)
    wrapped = span.wrap("cell", "cells")
    assert {f.status for f in nested_fd.rewrite_nfds({nested_fd.NestedFd("", frozenset({"cell"}), "homes/zip")}, span.tree, wrapped.tree)} == {"unscopable"}
    dropped = span.drop_attr("homes/zip")
    assert nested_fd.rewrite_nfds({local}, span.tree, dropped.tree) == set()


def test_guidance(spark):
    flat = spark.createDataFrame([(1, "a", "A", 10), (2, "a", "A", 10), (3, "b", "B", 20), (4, "c", "C", None)], "id int, k string, name string, zip int")
    rules = [F_("k", "name"), F_("k", "zip")]
    new = spark.createDataFrame([(9, "a", None, None), (10, "c", None, None), (11, None, None, None), (12, "zz", None, None)], flat.schema)
    got = {(r.row_id, r.attr): (r.value, r.support) for r in guide.suggest(flat, new, rules, "id").collect()}
    assert got == {("9", "name"): ("A", 2), ("9", "zip"): ("10", 2), ("10", "name"): ("C", 1)}
    edit = spark.createDataFrame([(1, "a", "Q", 10), (3, "b", "R", 20)], flat.schema)
    warned = {(r.row_id, r.attr, r.value, r.expected) for r in guide.check(flat, edit, rules, "id").collect()}
    assert warned == {("1", "name", "Q", "A")}  # row 3 has no other row of its key to vouch against it
    names = lambda df: {r.id: r.name for r in df.collect()}
    assert names(guide.resolve(flat, edit, rules[0], "id", "undo")) == {1: "A", 2: "A", 3: "R", 4: "C"}
    assert names(guide.resolve(flat, edit, rules[0], "id", "propagate")) == {1: "Q", 2: "Q", 3: "R", 4: "C"}
    assert names(guide.resolve(flat, edit, rules[0], "id", "force")) == {1: "Q", 2: "A", 3: "R", 4: "C"}
    wide = spark.createDataFrame([(i, "k", "A", 1) for i in range(1, 5)], flat.schema)
    torn = spark.createDataFrame([(1, "k", "P", 1), (2, "k", "Q", 1)], flat.schema)
    assert names(guide.resolve(wide, torn, rules[0], "id", "propagate")) == {1: "A", 2: "A", 3: "A", 4: "A"}
    log = spark.createDataFrame([("Alpha", "Alpha"), ("Beta", None), ("Beta", "Gamma")], "typed string, suggested string")
    assert tuple(guide.effort(log).first()) == (3, 13, 9, 1)


def test_guided_session(spark):
    flat = spark.createDataFrame([(i, k, k.upper()) for i, k in enumerate("aabbcc")], "id int, k string, name string")
    batch = spark.createDataFrame([(10, "a", None), (11, "b", "X")], flat.schema)
    guided, free = (guide.GuidedSession(flat, "id", ["k", "name"], enabled=e) for e in (True, False))
    assert not guided.submit(batch).removed and guided.completed == 1 and guided.warned == 1
    assert F_("k", "name") in free.submit(batch).removed
    forced = guide.GuidedSession(flat, "id", ["k", "name"], choice="force")
    assert F_("k", "name") in forced.submit(batch).removed
    spread = guide.GuidedSession(flat, "id", ["k", "name"], choice="propagate")
    spread.submit(batch)
    assert F_("k", "name") in spread.fds() and {r.name for r in spread.state.table.where("k = 'b'").collect()} == {"X"}


def test_mann_whitney(spark):
    df = spark.createDataFrame([("a", x) for x in (1.0, 2.0, 2.0, 5.0)] + [("b", x) for x in (2.0, 6.0, 7.0)], "tool string, value double")
    r = mann_whitney(df).first()
    assert (r.n1, r.n2, r.u) == (4, 3, 2.0) and r.z < -1.4


def test_table_function_and_report(spark):
    spark.udtf.register("lattice_nodes", fds.LatticeNodes)
    assert sorted(r.node for r in spark.sql("SELECT * FROM lattice_nodes(4, 2)").collect()) == maintain.touched_nodes(2, 4)
    rows = [(i, i % 5, i % 5 if i else 4) for i in range(60)]
    got = {(tuple(r.lhs), r.rhs, r.status, r.removed) for r in fds.fd_report(spark.createDataFrame(rows, "k int, a int, b int"), ["k", "a", "b"]).collect()}
    assert (("a",), "b", "soft", 1) in got and (("k",), "a", "holds", 0) in got


def test_settings(spark):
    from malleon.conf import EngineConf

    df = student(spark)
    conf = EngineConf(max_lhs=1, prune="R1R2", strategy="stepwise", empties="preserve")
    assert conf.discover(df, COLS).fds() == {F_("who", "mark")} == conf.maintainer(df, "id", COLS).lattice().fds()
    span = SpanTable.of(book(spark))
    assert conf.move_out(conf.move_in(span, "cell", "homes"), "homes/cell").tree.expression() == "root(who, homes(addr, zip, home), cell)"
    assert conf.lift(span, "cell", "w").tree.expression() == "root(cell, w(who, homes(addr, zip, home)))"


def test_part_covers_reach_the_top_of_the_lattice(spark, sf):
    part = spark.read.parquet(f"{sf}/part.parquet")
    lhs = ["p_brand", "p_name", "p_retailprice", "p_type"]
    assert fds.fd_holds(part, lhs, "p_size")
    assert not any(fds.fd_holds(part, [c for c in lhs if c != less], "p_size") for less in lhs)
    for name in ("fds_part", "fds_part_both_rules", "fds_part_refuted_first", "fds_part_screened"):
        got = [tuple(r) for r in QUERIES[name](spark, sf).collect()]
        assert (",".join(lhs), "p_size") in got and len(got) == len(set(got)), name


def test_cost_is_of_the_whole_table(spark, small, tmp_path):
    rows = [tuple(r) for r in W.fd5(spark, small).orderBy("event_id").collect()]
    index = maintain.GroupIndex(rows, W.FD5)
    read = [index.update("c2", r[0], r[1]).rows_accessed for r in [r for r in rows if r[1] != r[2]][:100]]
    assert maintain.repair_rows_accessed(W.fd5(spark, small), "event_id", W.FD5, "c1", "c2", 100) == (100, sum(read))
    events = spark.read.parquet(f"{small}/events.parquet")
    many = events.crossJoin(spark.range(101)).withColumn("event_id", F.col("event_id") + F.col("id") * 1000).drop("id")
    many.write.parquet(f"{tmp_path}/events.parquet")
    assert QUERIES["cost_rows_accessed"](spark, str(tmp_path)).first()["n_rows"] == 101_000


def test_refuting_and_screening_count_fewer_nodes_and_lose_nothing(spark, sf):
    for df, cols in ((W.fd5(spark, sf), W.FD5), (W.geo(spark, sf), W.GEO), (spark.read.parquet(f"{sf}/lineitem.parquet"), ["l_returnflag", "l_linestatus", "l_discount", "l_tax", "l_linenumber"])):
        whole = fds.discover_fds(df, cols)
        for mode in ("refute_then_verify", "screen"):
            found = fds.discover_fds(df, cols, mode=mode)
            assert found.fds() == whole.fds() and found.counted <= whole.counted
            assert all(whole.errors.get(x, e) == e for x, e in found.errors.items())
    assert fds.discover_fds(W.fd5(spark, sf), W.FD5, mode="refute_then_verify").counted < fds.discover_fds(W.fd5(spark, sf), W.FD5).counted // 2


def test_true_dependencies_survive_the_screen(spark):
    """Equal columns of very many values: approximate counts of both sides differ, and every dependency holds but those on the last column."""
    df = spark.range(60_000).select(*(F.xxhash64("id", F.lit(0)).alias(f"c{k}") for k in range(4)), (F.col("id") % 59_000).alias("last"))
    want = fds.discover_fds(df, max_lhs=2).fds()
    assert len(want) > 12 and fds.discover_fds(df, max_lhs=2, mode="screen").fds() == want


@pytest.mark.parametrize("state", ["counts", "errors_only"])
@pytest.mark.parametrize("small", [0, 3, 1000])
def test_batches_by_lookup_and_by_join_agree_with_induction(spark, state, small, monkeypatch):
    monkeypatch.setattr(maintain, "OVERLAY", 12)
    rng = random.Random(small)
    rows = {i: [rng.choice([None, 1, 2]), rng.choice("xyz"), rng.choice([True, False])] for i in range(30)}
    schema = "id long, a int, b string, c boolean"
    frame = lambda rs: spark.createDataFrame([(i, *v) for i, v in rs.items()], schema)
    m = maintain.CountStateMaintainer(frame(rows), "id", ["a", "b", "c"], state=state, small_batch=small)
    for step in range(2):
        new = {i: [rng.choice([None, 1, 2]), rng.choice("xyz"), rng.choice([True, False])] for i in rng.sample(range(34), 4)}
        gone = rng.sample(sorted(rows), 1)
        m.apply(frame(new), spark.createDataFrame([(i,) for i in gone], "id long"))
        rows = {i: v for i, v in {**rows, **new}.items() if i not in gone}
        edits = [(i, rng.choice(["a", "b"]), "2", k) for k, i in enumerate(rng.sample(sorted(rows), 2))] + [(999, "a", "1", 9)]
        m.apply_cells(spark.createDataFrame(edits, "row_id long, attr string, new_value string, seq int"))
        for i, attr, v, _ in edits[:2]:
            rows[i] = [2, *rows[i][1:]] if attr == "a" else [rows[i][0], v, rows[i][2]]
        want = fds.discover_fds(frame(rows), ["a", "b", "c"], keep_errors=True)
        assert m.rows == len(rows) and {x: e for x, e in m.errors.items() if x} == {x: e for x, e in want.errors.items() if x}, step
        assert m.lattice().fds() == want.fds()
        assert {tuple(r) for r in m.table.collect()} == {(i, *v) for i, v in rows.items()}


def test_local_dependencies(spark):
    """subject -> mark holds inside each class and not over all; who -> mark holds nowhere in class 1."""
    rows = [(1, "ann", "alg", 1), (1, "ben", "alg", 1), (1, "ann", "geo", 2), (2, "cyd", "alg", 3), (2, "ben", "alg", 3), (2, "cyd", "art", 4)]
    flat = spark.createDataFrame(rows, "class int, who string, subject string, mark int")
    nested = flat.groupBy("class").agg(F.array_sort(F.collect_list(F.struct("who", "subject", "mark"))).alias("results"))
    span = SpanTable.of(nested)
    found = nested_fd.local_nested_fds(span, "results")
    assert nested_fd.NestedFd("results", frozenset({"results/subject"}), "results/mark") in found
    whole = {(f.lhs, f.rhs) for f in nested_fd.discover_nested_fds(span, "results", max_lhs=3)}
    for f in found:
        g = nested_fd.to_global(f, span.tree)
        assert any(x <= g.lhs and r == g.rhs for x, r in whole) and nested_fd.to_local(g, "results", span.tree).lhs <= f.lhs


def test_p_value(spark):
    from math import erfc, sqrt

    values = [("a", 1.0), ("a", 2.0), ("a", 2.0), ("b", 2.0), ("b", 5.0), ("b", 7.0), ("b", 9.0)]
    r = mann_whitney(spark.createDataFrame(values, "tool string, value double")).first()
    ranks = {1.0: 1.0, 2.0: 3.0, 5.0: 5.0, 7.0: 6.0, 9.0: 7.0}
    u = sum(ranks[v] for t, v in values if t == "a") - 3 * 4 / 2
    sd = sqrt(3 * 4 / 12 * (8 - (3**3 - 3) / (7 * 6)))
    assert r.u == u and abs(r.z - (u - 6) / sd) < 1e-9 and abs(r.p - erfc(abs(r.z) / sqrt(2))) < 1e-12
