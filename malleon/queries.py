"""Queries that the driver runs: name -> function of (spark, folder), and SQL with the same rows where SQL can express them. Results are flat, with natural keys."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from malleon import workloads as W
from malleon.functions.stats import mann_whitney
from malleon.operators import baselines, guide, maintain, nested, nested_fd
from malleon.operators.fd import Fd, cost_model, discover_fds, fd_confidence, level_errors, names_of, partition, product, violations
from malleon.operators.span import SpanTable
from malleon.plans import planner
from malleon.sources.flat import FlatStore, scratch_root
from malleon.sources.readers import table
from malleon.sources.wide import WideStore
from malleon.streaming import edits

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE_SQL: dict[str, str] = {}


def query(sql: str | None = None, *names: str):
    """Registers a function under its name, with its SQL."""

    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLE_SQL[f.__name__] = sql
        return f

    return add


def _flat(df: DataFrame) -> DataFrame:
    return nested.flattened(df)


def _rows(spark: SparkSession, rows: list, schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


# Moves

SEGMENTS = "SELECT c_nationkey, c_custkey, o_orderkey, c_mktsegment FROM customer JOIN orders ON o_custkey = c_custkey"


def _segment_rows(span: SpanTable) -> DataFrame:
    return span.store.flat("c_nationkey", "persons/c_custkey", "persons/orders/o_orderkey", "persons/orders/c_mktsegment")


@query(SEGMENTS)
def move_in_segment_multilevel(spark, d):
    return _segment_rows(SpanTable.of(W.segment_book(spark, d)).move_in("c_mktsegment", "persons/orders"))


@query(SEGMENTS)
def move_in_stepwise_same(spark, d):
    return _segment_rows(SpanTable.of(W.segment_book(spark, d)).move_in("c_mktsegment", "persons/orders", strategy="stepwise"))


@query("SELECT count(DISTINCT c_nationkey) AS roots, count(DISTINCT c_custkey) AS persons, count(o_orderkey) AS orders FROM customer LEFT JOIN orders ON o_custkey = c_custkey")
def move_in_segment_levels(spark, d):
    s = SpanTable.of(W.segment_book(spark, d)).move_in("c_mktsegment", "persons/orders").store
    count = lambda p, name: s.tables[s.tree.relation(p)].agg(F.count(F.lit(1)).alias(name))
    return count("", "roots").crossJoin(count("persons", "persons")).crossJoin(count("persons/orders", "orders"))


REGIONS = """SELECT n_regionkey, (SELECT count(*) FROM supplier JOIN nation m ON s_nationkey = m.n_nationkey WHERE m.n_regionkey = n.n_regionkey) AS suppliers,
 (SELECT count(*) FROM customer JOIN nation m ON c_nationkey = m.n_nationkey WHERE m.n_regionkey = n.n_regionkey) AS customers FROM (SELECT DISTINCT n_regionkey FROM nation) n"""


@query(REGIONS)
def move_in_off_path_union(spark, d):
    out = SpanTable.of(W.region_two_branches(spark, d)).move_in("n_name", "customers").nested()
    return out.select("n_regionkey", F.size("suppliers").cast("long").alias("suppliers"), F.size("customers").cast("long").alias("customers"))


@query(REGIONS)
def move_in_reference_union(spark, d):
    out = nested.move_in(W.region_two_branches(spark, d), "n_name", "customers")
    return out.select("n_regionkey", F.size("suppliers").cast("long").alias("suppliers"), F.size("customers").cast("long").alias("customers"))


@query("SELECT source, lang, string_agg(doc_id::VARCHAR, ',' ORDER BY doc_id) AS docs FROM documents GROUP BY source, lang")
def move_out_lang(spark, d):
    out = nested.move_out(W.doc_categories(spark, d), "lang", "docs")
    return out.select("source", "lang", F.array_join(F.transform("docs", lambda x: x["doc_id"].cast("string")), ",").alias("docs"))


@query("SELECT lang, source, doc_id FROM documents")
def move_in_source_after_out(spark, d):
    ops = [planner.MoveOut("docs/lang", ""), planner.MoveIn("source", "docs")]
    return planner.run(SpanTable.of(W.doc_categories(spark, d)), ops).store.flat("lang", "docs/source", "docs/doc_id")


@query("SELECT lang, count(*) AS n, min(source) AS first_source, max(source) AS last_source FROM documents GROUP BY lang")
def move_in_source_reference(spark, d):
    out = nested.move_in(nested.move_out(W.doc_categories(spark, d), "lang", "docs"), "source", "docs")
    sources = F.transform("docs", lambda x: x["source"])
    return out.select("lang", F.size("docs").cast("long").alias("n"), F.array_min(sources).alias("first_source"), F.array_max(sources).alias("last_source"))


@query("SELECT DISTINCT r_regionkey, c_mktsegment, n_nationkey FROM region JOIN nation ON n_regionkey = r_regionkey JOIN customer ON c_nationkey = n_nationkey")
def move_out_two_levels(spark, d):
    span = SpanTable.of(W.region_names(spark, d)).move_out("nations/customers/c_mktsegment")
    return span.store.flat("r_regionkey", "c_mktsegment", "nations/n_nationkey")


@query("SELECT n_nationkey, c_custkey FROM nation JOIN customer ON c_nationkey = n_nationkey")
def move_out_only_attr(spark, d):
    c = table(spark, d, "customer").groupBy(F.col("c_nationkey").alias("n_nationkey")).agg(F.array_sort(F.collect_list(F.struct("c_custkey"))).alias("customers"))
    out = SpanTable.of(c).move_out("customers/c_custkey")
    return out.store.flat("n_nationkey", "c_custkey")


@query("SELECT c_nationkey, c_mktsegment, c_custkey FROM customer")
def move_roundtrip_lossless(spark, d):
    book = table(spark, d, "customer").groupBy("c_nationkey", "c_mktsegment").agg(F.array_sort(F.collect_list(F.struct("c_custkey"))).alias("persons"))
    span = SpanTable.of(book).move_in("c_mktsegment", "persons").move_out("persons/c_mktsegment")
    return span.store.flat("c_nationkey", "c_mktsegment", "persons/c_custkey")


@query("""SELECT n.n_name, (SELECT count(*) FROM supplier JOIN nation m ON s_nationkey = m.n_nationkey WHERE m.n_regionkey = n.n_regionkey) AS suppliers,
 (SELECT count(*) FROM customer WHERE c_nationkey = n.n_nationkey) AS customers FROM nation n""")
def move_roundtrip_lossy(spark, d):
    out = SpanTable.of(W.region_two_branches(spark, d)).move_in("n_name", "customers").move_out("customers/n_name").nested()
    return out.select("n_name", F.size("suppliers").cast("long").alias("suppliers"), F.size("customers").cast("long").alias("customers"))


@query("SELECT p_brand, string_agg(DISTINCT p_type, ',' ORDER BY p_type) AS types FROM part GROUP BY p_brand")
def wrap_part_type(spark, d):
    out = SpanTable.of(table(spark, d, "part").select("p_brand", "p_type").distinct()).wrap("p_type", "types").nested()
    return out.select("p_brand", F.array_join(F.transform("types", lambda x: x["p_type"]), ",").alias("types"))


@query("SELECT p_type, count(DISTINCT p_brand) AS brands, min(p_brand) AS first_brand FROM part GROUP BY p_type")
def lift_type(spark, d):
    out = SpanTable.of(table(spark, d, "part").select("p_type", "p_brand").distinct()).lift("p_type", "members").nested()
    return out.select("p_type", F.size("members").cast("long").alias("brands"), F.array_min(F.transform("members", lambda x: x["p_brand"])).alias("first_brand"))


BRANDS = "SELECT p_type, p_brand, p_partkey FROM part"


def _brand_parts(spark, d):
    return table(spark, d, "part").groupBy("p_brand", "p_type").agg(F.array_sort(F.collect_list(F.struct("p_partkey"))).alias("parts"))


@query(BRANDS)
def lift_brand_all(spark, d):
    return SpanTable.of(_brand_parts(spark, d)).lift("p_type", "brands", carry="all").store.flat("p_type", "brands/p_brand", "brands/parts/p_partkey")


@query("SELECT p_type, count(DISTINCT p_brand) AS brands, count(DISTINCT p_partkey) AS parts FROM part GROUP BY p_type")
def lift_brand_atomic(spark, d):
    out = SpanTable.of(_brand_parts(spark, d)).lift("p_type", "brands", carry="atomic").nested()
    return out.select("p_type", F.size("brands").cast("long").alias("brands"), F.size("parts").cast("long").alias("parts"))


NEST = "SELECT p_type, string_agg(DISTINCT p_brand || ':' || p_size, ',' ORDER BY p_brand || ':' || p_size) AS members FROM part GROUP BY p_type"


def _nested_parts(df: DataFrame) -> DataFrame:
    return df.select("p_type", F.array_join(F.array_sort(F.transform("members", lambda x: F.concat(x["p_brand"], F.lit(":"), x["p_size"].cast("string")))), ",").alias("members"))


@query(NEST)
def nest_two_attrs(spark, d):
    return _nested_parts(nested.nest(table(spark, d, "part").select("p_type", "p_brand", "p_size"), ["p_brand", "p_size"], "members"))


@query(NEST)
def theorem_nest_via_moves(spark, d):
    return _nested_parts(nested.nest_via_moves(table(spark, d, "part").select("p_type", "p_brand", "p_size").distinct(), ["p_brand", "p_size"], "members"))


LINES = "SELECT DISTINCT o_orderkey, o_orderpriority, l_linenumber, l_partkey, l_suppkey, l_quantity FROM orders {} JOIN lineitem ON l_orderkey = o_orderkey"


@query(LINES.format(""))
def unnest_inner(spark, d):
    return nested.unnest(W.orders_lines(spark, d), "lines").distinct()


@query(LINES.format("LEFT"))
def unnest_outer_orders(spark, d):
    return nested.unnest(W.orders_lines(spark, d), "lines", outer=True).distinct()


@query("SELECT DISTINCT o_orderkey, l_linenumber, l_partkey FROM orders JOIN lineitem ON l_orderkey = o_orderkey")
def theorem_unnest_via_moves(spark, d):
    rows = W.orders_lines(spark, d).select("o_orderkey", F.transform("lines", lambda x: F.struct(x["l_linenumber"].alias("l_linenumber"), x["l_partkey"].alias("l_partkey"))).alias("lines"))
    return nested.unnest_via_moves(rows, "lines").distinct()


def _differences(spark, a: DataFrame, b: DataFrame) -> DataFrame:
    text = lambda x: x.select(F.to_json(F.struct(*sorted(x.columns))).alias("row"))
    diff = text(a).exceptAll(text(b)).unionByName(text(b).exceptAll(text(a)))
    return diff.agg(F.count(F.lit(1)).alias("differences")).crossJoin(a.agg(F.count(F.lit(1)).alias("tuples")))


@query("SELECT 0::BIGINT AS differences, count(DISTINCT c_nationkey) AS tuples FROM customer")
def lemma_import_equals_nest_unnest(spark, d):
    book = table(spark, d, "customer").groupBy("c_nationkey", "c_mktsegment").agg(F.array_sort(F.collect_list(F.struct("c_custkey"))).alias("persons"))
    return _differences(spark, nested.move_in(book, "c_mktsegment", "persons"), nested.move_in_by_nesting(book, "c_mktsegment", "persons"))


@query("SELECT 0::BIGINT AS differences, count(*) AS tuples FROM (SELECT DISTINCT source, lang FROM documents)")
def lemma_export_equals_nest_unnest(spark, d):
    book = W.doc_categories(spark, d)
    return _differences(spark, nested.move_out(book, "lang", "docs"), nested.move_out_by_nesting(book, "lang", "docs"))


@query("SELECT '' AS level, count(DISTINCT o_orderkey) AS tuples, count(DISTINCT o_orderkey) AS distinct_tuples FROM orders UNION ALL SELECT 'lines', count(*), count(DISTINCT (l_orderkey, l_linenumber)) FROM lineitem JOIN orders ON o_orderkey = l_orderkey")
def pnf_check_lineitem(spark, d):
    l = table(spark, d, "lineitem").groupBy(F.col("l_orderkey").alias("o_orderkey")).agg(F.collect_list(F.struct("l_linenumber")).alias("lines"))
    return nested.check_pnf(table(spark, d, "orders").select("o_orderkey").join(l, "o_orderkey", "left").select("o_orderkey", F.coalesce("lines", F.array().cast(l.schema["lines"].dataType)).alias("lines")))


@query("SELECT source, count(*) AS docs FROM documents GROUP BY source")
def pnf_union_dupes(spark, d):
    book = W.doc_categories(spark, d)
    return nested.pnf_union(book, book).select("source", F.size("docs").cast("long").alias("docs"))


@query("SELECT r_regionkey, n_nationkey, c_custkey, r_name FROM region JOIN nation ON n_regionkey = r_regionkey JOIN customer ON c_nationkey = n_nationkey")
def move_in_region_name(spark, d):
    return SpanTable.of(W.region_names(spark, d)).move_in("r_name", "nations/customers").store.flat("r_regionkey", "nations/n_nationkey", "nations/customers/c_custkey", "nations/customers/r_name")


@query("SELECT n_nationkey, c_mktsegment, count(*) AS customers FROM nation JOIN customer ON c_nationkey = n_nationkey GROUP BY ALL")
def lift_segment(spark, d):
    span = SpanTable.of(W.region_names(spark, d)).lift("nations/customers/c_mktsegment", "people")
    rows = span.store.flat("nations/n_nationkey", "nations/customers/c_mktsegment", "nations/customers/people/c_custkey")
    return rows.groupBy("n_nationkey", "c_mktsegment").agg(F.count(F.lit(1)).alias("customers"))


@query("SELECT source, lang, doc_id FROM documents")
def flat_to_nested_docs(spark, d):
    flat = table(spark, d, "documents").select("source", "lang", "doc_id")
    return SpanTable.of(flat).lift("source", "docs").lift("docs/lang", "items").store.flat("source", "docs/lang", "docs/items/doc_id")


@query("SELECT conv_id, count(*) FILTER (WHERE role = 'user') AS user_turns, count(*) FILTER (WHERE role = 'assistant') AS assistant_turns FROM conversations GROUP BY conv_id")
def create_from_scratch(spark, d):
    c = W.conversations(spark, d)
    span = SpanTable.empty(spark, "conversation").add_attr("", "conv_id", "bigint")
    span = span.insert("", c.select("conv_id").distinct())
    for role in ("user", "assistant"):
        span = span.add_relation("", f"{role}_turns", [("turn", "bigint"), ("text", "string")])
        span = span.insert(f"{role}_turns", c.where(F.col("role") == role).select(F.col("conv_id").alias("conv"), "turn", "text"), parent={"conv_id": "conv"})
    return span.nested().select("conv_id", F.size("user_turns").cast("long").alias("user_turns"), F.size("assistant_turns").cast("long").alias("assistant_turns"))


# Columns and data

@query("SELECT c_mktsegment, c_custkey, 'new' AS note FROM customer")
def add_drop_reorder(spark, d):
    span = SpanTable.of(table(spark, d, "customer").select("c_custkey", "c_nationkey", "c_mktsegment"))
    span = span.add_attr("", "note", "string", "new").drop_attr("c_nationkey").reorder("", ["c_mktsegment", "c_custkey", "note"])
    return span.nested()


@query("SELECT c_custkey, o_orderkey, o_orderpriority FROM customer JOIN orders ON o_custkey = c_custkey UNION ALL SELECT c_custkey, -c_custkey, 'NEW' FROM customer WHERE c_nationkey = 3")
def insert_under_parents(spark, d):
    span = SpanTable.of(W.customer_orders(spark, d))
    new = table(spark, d, "customer").where("c_nationkey = 3").select(F.col("c_custkey").alias("owner"), (-F.col("c_custkey")).alias("o_orderkey"), F.lit("NEW").alias("o_orderpriority"), F.lit("N").alias("o_orderstatus"))
    lost = new.limit(3).withColumn("owner", F.lit(-7).cast("long"))
    span = span.insert("orders", new.unionByName(new).unionByName(lost), parent={"c_custkey": "owner"})
    return span.store.flat("c_custkey", "orders/o_orderkey", "orders/o_orderpriority")


@query("SELECT c_custkey, o_orderkey FROM customer JOIN orders ON o_custkey = c_custkey WHERE c_nationkey <> 5")
def delete_cascade_customer(spark, d):
    return SpanTable.of(W.customer_orders(spark, d)).delete("", F.col("c_nationkey") == 5).store.flat("c_custkey", "orders/o_orderkey")


@query("SELECT 0::BIGINT AS orphans, count(*) AS orders FROM customer JOIN orders ON o_custkey = c_custkey WHERE c_nationkey <> 5")
def audit_after_delete(spark, d):
    store = SpanTable.of(W.customer_orders(spark, d)).delete("", F.col("c_nationkey") == 5).store
    return store.audit().agg(F.sum("n").alias("orphans")).crossJoin(store.tables[store.tree.relation("orders")].agg(F.count(F.lit(1)).alias("orders")))


@query("SELECT c_nationkey, CASE WHEN c_mktsegment = 'BUILDING' THEN 'MACHINERY' ELSE c_mktsegment END AS c_mktsegment, count(*) AS persons FROM customer GROUP BY ALL")
def update_merge_segment(spark, d):
    book = table(spark, d, "customer").groupBy("c_nationkey", "c_mktsegment").agg(F.array_sort(F.collect_list(F.struct("c_custkey"))).alias("persons"))
    out = SpanTable.of(book).update("", F.col("c_mktsegment") == "BUILDING", {"c_mktsegment": F.lit("MACHINERY")}).nested()
    return out.select("c_nationkey", "c_mktsegment", F.size("persons").cast("long").alias("persons"))


@query("SELECT c_custkey, CASE WHEN c_custkey % 7 = 0 THEN 'LAST' ELSE c_mktsegment END AS c_mktsegment FROM customer")
def apply_edit_batch(spark, d):
    span = SpanTable.of(table(spark, d, "customer").select("c_custkey", "c_mktsegment"))
    hit = table(spark, d, "customer").where("c_custkey % 7 = 0").select(F.col("c_custkey").cast("string").alias("row_key"), F.lit("c_mktsegment").alias("attr"))
    log = hit.withColumns({"edit_id": F.lit(1), "new_value": F.lit("FIRST")}).unionByName(hit.withColumns({"edit_id": F.lit(2), "new_value": F.lit("LAST")}))
    return span.apply_edits("", "c_custkey", log).nested()


# Storage

@query("SELECT c_custkey, c_nationkey, c_mktsegment, o_orderkey, o_orderpriority, o_orderstatus FROM customer JOIN orders ON o_custkey = c_custkey")
def flat_store_roundtrip(spark, d):
    return nested.unnest(FlatStore.decompose(W.customer_orders(spark, d)).to_nested(), "orders")


PLACED = "FROM orders JOIN customer ON c_custkey = o_custkey"


@query(f"""SELECT * FROM (VALUES (0, NULL, 'relation', 'customer', 'l_0', (SELECT count(*) FROM customer)), (1, 0, 'atom', 'c_custkey', 'v_1', (SELECT count(c_custkey) FROM customer)),
 (2, 0, 'atom', 'c_nationkey', 'v_2', (SELECT count(c_nationkey) FROM customer)), (3, 0, 'atom', 'c_mktsegment', 'v_3', (SELECT count(c_mktsegment) FROM customer)), (4, 0, 'relation', 'orders', 'l_4', (SELECT count(*) {PLACED})),
 (5, 4, 'atom', 'o_orderkey', 'v_5', (SELECT count(o_orderkey) {PLACED})), (6, 4, 'atom', 'o_orderpriority', 'v_6', (SELECT count(o_orderpriority) {PLACED})),
 (7, 4, 'atom', 'o_orderstatus', 'v_7', (SELECT count(o_orderstatus) {PLACED}))) t(node_id, parent_id, kind, name, file, entries)""")
def structure_table(spark, d):
    """The structure table of customers with their orders in the vertical store, with what each of its tables holds."""
    store = FlatStore.decompose(W.customer_orders(spark, d), "customer")
    return store.structure().join(store.entries(), "node_id").select("node_id", "parent_id", "kind", "name", "file", "entries")


PAIRS = """SELECT DISTINCT a.l_partkey AS gid1, b.l_partkey AS gid2 FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey WHERE a.l_partkey < b.l_partkey"""


@query(f"SELECT gid1 || '-' || gid2 AS pair_id, gid1, p_brand FROM ({PAIRS}) JOIN part ON p_partkey = gid1")
def move_brand_flat(spark, d):
    span = SpanTable(W.stored_pairs(spark, d)).move_in("p_brand", "pairs", merge="skip")  # the part key stays: parents cannot merge
    return span.store.flat("pairs/pair_id", "pairs/gid1", "pairs/p_brand")


@query(f"SELECT DISTINCT p_partkey, p_brand FROM part JOIN ({PAIRS}) ON gid1 = p_partkey")
def move_brand_back(spark, d):
    span = SpanTable(W.stored_pairs(spark, d)).move_in("p_brand", "pairs", merge="skip").move_out("pairs/p_brand")
    return span.store.flat("p_partkey", "p_brand")


@query(f"SELECT gid1 || '-' || gid2 AS pair_id, gid1, p_brand FROM ({PAIRS}) JOIN part ON p_partkey = gid1")
def move_brand_wide(spark, d):
    return W.stored_wide(spark, d).transport("p_brand").child.select("pair_id", "gid1", "p_brand")


SHOWN = ["p_partkey", "p_name", "p_type", "p_size", "p_brand"]


def partners(store: FlatStore, k: int) -> DataFrame:
    """The first k attributes of the parts that are paired with a part named like gear, from the vertical store: only the tables of these atoms, the name and both keys are read, one join for each."""
    g1, g2 = (store.tables[store.tree.atom(f"pairs/{g}")].select("id", F.col("val").alias(g)) for g in ("gid1", "gid2"))
    both = g1.join(g2, "id")
    name = store.tables[store.tree.atom("p_name")].where(F.col("val").like("%gear%")).select(F.col("id").alias("hit"))
    ways = both.select(F.col("gid1").alias("hit"), F.col("gid2").alias("id")).unionByName(both.select(F.col("gid2").alias("hit"), F.col("gid1").alias("id")))
    found = ways.join(name, "hit", "left_semi")
    for a in SHOWN[:k]:
        found = found.join(store.tables[store.tree.atom(a)].select("id", F.col("val").alias(a)), "id")
    return found.select(*SHOWN[:k])


def partners_wide(wide: WideStore, k: int) -> DataFrame:
    """The same from the wide store: whatever k, one join with the table of parts."""
    pairs = wide.child.select("gid1", "gid2")
    ways = pairs.select(F.col("gid1").alias("hit"), F.col("gid2").alias("p_partkey")).unionByName(pairs.select(F.col("gid2").alias("hit"), F.col("gid1").alias("p_partkey")))
    hits = wide.parent.where(F.col("p_name").like("%gear%")).select(F.col("p_partkey").alias("hit"))
    return ways.join(hits, "hit").join(wide.parent, "p_partkey").select(*SHOWN[:k])


def _display(k: int):
    def run(spark, d):
        return partners(W.stored_pairs(spark, d), k)

    run.__name__ = f"display_pairs_k{k}"
    query(f"""SELECT {', '.join('q.' + a for a in SHOWN[:k])} FROM (SELECT gid1 AS hit, gid2 AS other FROM ({PAIRS}) UNION ALL SELECT gid2, gid1 FROM ({PAIRS})) w
 JOIN part p ON p.p_partkey = w.hit JOIN part q ON q.p_partkey = w.other WHERE p.p_name LIKE '%gear%'""")(run)


for _k in range(1, 6):
    _display(_k)


@query(f"""SELECT q.p_partkey, q.p_name, q.p_type, q.p_size FROM (SELECT gid1 AS hit, gid2 AS other FROM ({PAIRS}) UNION ALL SELECT gid2, gid1 FROM ({PAIRS})) w
 JOIN part p ON p.p_partkey = w.hit JOIN part q ON q.p_partkey = w.other WHERE p.p_name LIKE '%gear%'""")
def display_wide(spark, d):
    return partners_wide(W.stored_wide(spark, d), 4)


@query("SELECT c_custkey, c_mktsegment FROM customer WHERE c_mktsegment LIKE 'B%' ORDER BY c_custkey LIMIT 20 OFFSET 5")
def display_page(spark, d):
    c = table(spark, d, "customer")
    tree = W.SchemaTree.of("customer", ("c_custkey", "bigint"), ("c_mktsegment", "string"), ("c_acctbal", "double"))
    return FlatStore.from_keys(tree, {"": (c, "c_custkey", None)}).display("", ["c_custkey", "c_mktsegment"], where=("c_mktsegment", F.col("val").like("B%")), limit=20, offset=5)


@query("SELECT source, lang, doc_id FROM documents")
def snapshot_and_undo(spark, d):
    span = SpanTable.of(W.doc_categories(spark, d)).move_out("docs/lang").undo()
    folder = f"{scratch_root(spark)}/store-{uuid.uuid4().hex}"
    span.store.snapshot(folder, "1")
    return FlatStore.load(spark, folder, "1").flat("source", "docs/lang", "docs/doc_id")


# Dependencies

def _masks(cols: list[str], most: int | None = None) -> list[int]:
    return [m for m in range(1, 1 << len(cols)) if most is None or m.bit_count() <= most]


def _error_rows(spark, df, cols) -> DataFrame:
    _, errors = level_errors(df, cols, _masks(cols))
    return _rows(spark, [("+".join(names_of(m, cols)), e) for m, e in errors.items()], "node string, error long")


def error_sql(source: str, cols: list[str]) -> str:
    return " UNION ALL ".join(f"SELECT '{'+'.join(names_of(m, cols))}' AS node, (SELECT count(*) FROM ({source})) - (SELECT count(*) FROM (SELECT DISTINCT {', '.join(names_of(m, cols))} FROM ({source}))) AS error" for m in _masks(cols))


FD5_SQL = """SELECT event_id, user_id % 10 AS c1, CASE WHEN event_id % 2 = 0 THEN user_id % 10 ELSE (event_id // 10) % 10 END AS c2, ((event_id * 7919) // 13) % 10 AS c3,
 floor(value)::BIGINT % 10 AS c4, second(ts)::BIGINT % 10 AS c5 FROM events"""
FD5_FIXED = f"SELECT event_id, c1, CASE WHEN event_id % 2 = 1 {{}} THEN c1 ELSE c2 END AS c2, c3, c4, c5 FROM ({FD5_SQL})"
PART_COLS = ["p_name", "p_brand", "p_type", "p_size"]


@query(error_sql("SELECT * FROM part", PART_COLS))
def partition_errors_part(spark, d):
    return _error_rows(spark, table(spark, d, "part"), PART_COLS)


@query(error_sql(FD5_SQL, W.FD5))
def partition_errors_fd5(spark, d):
    return _error_rows(spark, W.fd5(spark, d), W.FD5)


@query("SELECT p_brand, p_size, count(*) AS n FROM part GROUP BY ALL HAVING count(*) > 1")
def stripped_groups_part(spark, d):
    return partition(table(spark, d, "part"), ["p_brand", "p_size"])


def cover_sql(source: str, cols: list[str], max_lhs: int | None = None) -> str:
    """Minimal dependencies: each candidate of the lattice (up to max_lhs attributes on the left) tested by its violating groups, those with a held subset left out."""
    tests = []
    for i, rhs in enumerate(cols):
        for m in range(1 << len(cols)):
            if not m >> i & 1 and (max_lhs is None or m.bit_count() <= max_lhs):
                lhs = names_of(m, cols)
                group = f"GROUP BY {', '.join(lhs)}" if lhs else ""
                tests.append(f"SELECT {m} AS m, '{','.join(sorted(lhs))}' AS lhs, '{rhs}' AS rhs WHERE NOT EXISTS (SELECT 1 FROM src {group} HAVING count(DISTINCT {rhs}) > 1)")
    return f"WITH src AS MATERIALIZED ({source}), held AS MATERIALIZED ({' UNION ALL '.join(tests)}) SELECT lhs, rhs FROM held h WHERE NOT EXISTS (SELECT 1 FROM held s WHERE s.rhs = h.rhs AND s.m <> h.m AND s.m & h.m = s.m)"


def _cover(spark, fds) -> DataFrame:
    return _rows(spark, [(",".join(sorted(f.lhs)), f.rhs) for f in fds], "lhs string, rhs string")


def _covers(name: str, cols: list[str], sql: str, load, **options) -> None:
    """Induction over the whole lattice, and SQL over the same."""
    def run(spark, d):
        return _cover(spark, discover_fds(load(spark, d), cols, **options).fds())

    run.__name__ = name
    query(cover_sql(sql, cols))(run)


GEO_SQL = "SELECT c_custkey, r_regionkey, r_name, n_nationkey, n_name, c_mktsegment FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"
_of = lambda t: lambda spark, d: table(spark, d, t)
_covers("fds_part", [*PART_COLS, "p_retailprice"], "SELECT * FROM part", _of("part"))
_covers("fds_part_both_rules", [*PART_COLS, "p_retailprice"], "SELECT * FROM part", _of("part"), prune="R1R2")
_covers("fds_part_refuted_first", [*PART_COLS, "p_retailprice"], "SELECT * FROM part", _of("part"), mode="refute_then_verify")
_covers("fds_part_screened", [*PART_COLS, "p_retailprice"], "SELECT * FROM part", _of("part"), mode="screen")
_covers("fds_geo", W.GEO, GEO_SQL, W.geo)
_covers("fds_nation", ["n_nationkey", "n_name", "n_regionkey"], "SELECT * FROM nation", _of("nation"))
_covers("fds_customer", ["c_nationkey", "c_mktsegment", "c_acctbal"], "SELECT * FROM customer", _of("customer"))
_covers("fds_supplier", ["s_suppkey", "s_nationkey", "s_acctbal"], "SELECT * FROM supplier", _of("supplier"))
_covers("fds_conversations", ["conv_id", "turn", "role", "text"], "SELECT * FROM conversations", _of("conversations"))
_covers("fds_documents", ["doc_id", "lang", "source", "n_chars"], "SELECT * FROM documents", _of("documents"))
_covers("fds_labels", ["doc_id", "quality", "toxic"], "SELECT * FROM labels", _of("labels"))
_covers("fds_lineitem_none", ["l_returnflag", "l_linestatus", "l_discount", "l_tax", "l_linenumber"], "SELECT * FROM lineitem", _of("lineitem"))
_covers("fds_fd5_before", W.FD5, FD5_SQL, W.fd5)


@query(cover_sql(FD5_FIXED.format(""), W.FD5))
def fds_fd5_after_naive(spark, d):
    m = maintain.NaiveMaintainer(W.fd5(spark, d), W.FD5)
    m.update(W.repaired(W.fd5(spark, d)))
    return _cover(spark, m.lattice.fds())


def _cell_edits(spark, d, below: int | None = None) -> DataFrame:
    rows = W.fd5(spark, d).where("event_id % 2 = 1" + (f" AND event_id < {below}" if below else ""))
    return rows.select(F.col("event_id").alias("row_id"), F.lit("c2").alias("attr"), F.col("c1").cast("string").alias("new_value"), F.lit(1).alias("seq"))


def _incremental(state: str):
    def run(spark, d):
        m = maintain.CountStateMaintainer(W.fd5(spark, d), "event_id", W.FD5, state=state)
        m.apply_cells(_cell_edits(spark, d, 1001))
        m.apply_cells(_cell_edits(spark, d))
        return _cover(spark, m.lattice().fds())

    run.__name__ = "fds_fd5_after_incremental" if state == "errors_only" else "fds_fd5_after_counted"
    query(cover_sql(FD5_FIXED.format(""), W.FD5))(run)


_incremental("errors_only")
_incremental("counts")


@query(error_sql(FD5_FIXED.format("AND event_id < 1001"), W.FD5))
def errors_after_partial_repair(spark, d):
    m = maintain.CountStateMaintainer(W.fd5(spark, d), "event_id", W.FD5)
    m.apply_cells(_cell_edits(spark, d, 1001))
    return _rows(spark, [("+".join(names_of(x, W.FD5)), e) for x, e in m.errors.items() if x], "node string, error long")


@query(error_sql(f"SELECT * FROM ({FD5_SQL}) WHERE event_id % 5 <> 0 UNION ALL SELECT -event_id, c5, c4, c3, c2, c1 FROM ({FD5_SQL}) WHERE event_id % 50 = 7", W.FD5))
def errors_after_inserts_and_deletes(spark, d):
    base = W.fd5(spark, d)
    m = maintain.CountStateMaintainer(base, "event_id", W.FD5)
    new = base.where("event_id % 50 = 7").select((-F.col("event_id")).alias("event_id"), *(F.col(b).alias(a) for a, b in zip(W.FD5, reversed(W.FD5), strict=True)))
    m.apply(new, base.where("event_id % 5 = 0").select("event_id"))
    return _rows(spark, [("+".join(names_of(x, W.FD5)), e) for x, e in m.errors.items() if x], "node string, error long")


@query(f"SELECT sum(top)::BIGINT AS kept, sum(n)::BIGINT AS total, (sum(n) - sum(top))::BIGINT AS removed FROM (SELECT c1, max(n) AS top, sum(n) AS n FROM (SELECT c1, c2, count(*) AS n FROM ({FD5_SQL}) GROUP BY ALL) GROUP BY c1)")
def fd_confidence_fd5(spark, d):
    return fd_confidence(W.fd5(spark, d), ["c1"], "c2")


WRONG_NAME = "CASE WHEN c_custkey = (SELECT min(c_custkey) FROM customer) THEN 'ELSEWHERE' ELSE r_name END"


def _geo_edit(spark, d):
    base = W.geo(spark, d)
    first = base.agg(F.min("c_custkey")).first()[0]
    return base, base.where(F.col("c_custkey") == first).withColumn("r_name", F.lit("ELSEWHERE"))


@query(f"WITH g AS (SELECT c_custkey, n_nationkey, {WRONG_NAME} AS r_name FROM ({GEO_SQL})) SELECT c_custkey, n_nationkey, r_name FROM g WHERE n_nationkey IN (SELECT n_nationkey FROM g GROUP BY 1 HAVING count(DISTINCT r_name) > 1)")
def fd_violations_geo_edit(spark, d):
    base, edit = _geo_edit(spark, d)
    now = base.join(edit, "c_custkey", "left_anti").unionByName(edit)
    return violations(now.select("c_custkey", "n_nationkey", "r_name"), ["n_nationkey"], "r_name")


def _nested_book(spark, d) -> SpanTable:
    o = table(spark, d, "orders").groupBy(F.col("o_custkey").alias("c_custkey")).agg(F.array_sort(F.collect_list(F.struct("o_orderkey", "o_orderstatus"))).alias("orders"))
    return SpanTable.of(table(spark, d, "customer").join(o, "c_custkey").select("c_custkey", "c_nationkey", "orders"))


NFD = ["c_custkey", "c_nationkey", "orders/o_orderkey", "orders/o_orderstatus"]
NFD_SQL = "SELECT lhs, rhs FROM (" + cover_sql("SELECT c_custkey, c_nationkey, o_orderkey, o_orderstatus FROM customer JOIN orders ON o_custkey = c_custkey", ["c_custkey", "c_nationkey", "o_orderkey", "o_orderstatus"], 2) + ") WHERE rhs IN ('o_orderkey', 'o_orderstatus')"


def _nested_rows(spark, fds) -> DataFrame:
    short = lambda p: p.rpartition("/")[2]
    return _rows(spark, [(",".join(sorted(map(short, f.lhs))), short(f.rhs)) for f in fds], "lhs string, rhs string")


@query(NFD_SQL)
def nested_fds_customer_orders(spark, d):
    return _nested_rows(spark, nested_fd.discover_nested_fds(_nested_book(spark, d), "orders", method="view"))


@query(NFD_SQL)
def nested_fds_bottom_up(spark, d):
    return _nested_rows(spark, nested_fd.discover_nested_fds(_nested_book(spark, d), "orders", method="bottom_up"))


@query("SELECT lhs, rhs, status FROM (VALUES ('nations/n_nationkey', 'nations/customers/r_name', 'holds'), ('r_regionkey', 'nations/customers/r_name', 'holds'), ('nations/n_nationkey', 'nations/n_name', 'holds')) t(lhs, rhs, status)")
def nfd_rewrite_after_move(spark, d):
    span = SpanTable.of(W.region_names(spark, d))
    found = {nested_fd.NestedFd("", frozenset({"r_regionkey"}), "r_name"), nested_fd.NestedFd("", frozenset({"nations/n_nationkey"}), "r_name"), nested_fd.NestedFd("nations", frozenset({"nations/n_nationkey"}), "nations/n_name")}
    after = span.move_in("r_name", "nations/customers")
    kept = nested_fd.revalidate(nested_fd.rewrite_nfds(found, span.tree, after.tree), after)
    return _rows(spark, [(",".join(sorted(f.lhs)), f.rhs, f.status) for f in kept], "lhs string, rhs string, status string")


# Guidance

RULES = [Fd(frozenset({"n_nationkey"}), "n_name"), Fd(frozenset({"n_nationkey"}), "r_name"), Fd(frozenset({"n_nationkey"}), "r_regionkey")]


def _new_customers(base: DataFrame) -> DataFrame:
    blank = {c: F.lit(None).cast(base.schema[c].dataType) for c in ("r_regionkey", "r_name", "n_name")}
    return base.where("c_custkey % 50 = 0").withColumns({"c_custkey": -F.col("c_custkey") - 1, **blank})


@query(f"""WITH g AS ({GEO_SQL}) SELECT (-b.c_custkey - 1)::VARCHAR AS row_id, a.attr, CASE a.attr WHEN 'n_name' THEN b.n_name WHEN 'r_name' THEN b.r_name ELSE b.r_regionkey::VARCHAR END AS value, n.support
 FROM g b CROSS JOIN (VALUES ('n_name'), ('r_name'), ('r_regionkey')) a(attr) JOIN (SELECT n_nationkey, count(*) AS support FROM g GROUP BY 1) n USING (n_nationkey) WHERE b.c_custkey % 50 = 0""")
def suggest_new_customers(spark, d):
    base = W.geo(spark, d)
    return guide.suggest(base, _new_customers(base), RULES, "c_custkey").select("row_id", "attr", "value", "support")


@query(f"WITH g AS ({GEO_SQL}) SELECT c_custkey::VARCHAR AS row_id, 'r_name' AS attr, 'ELSEWHERE' AS value, r_name AS expected FROM g WHERE c_custkey = (SELECT min(c_custkey) FROM customer)")
def warn_bad_region(spark, d):
    base, edit = _geo_edit(spark, d)
    return guide.check(base, edit, [RULES[1]], "c_custkey").select("row_id", "attr", "value", "expected")


def _resolved(choice: str, expr: str):
    def run(spark, d):
        base, edit = _geo_edit(spark, d)
        return guide.resolve(base, edit, RULES[1], "c_custkey", choice).select("c_custkey", "n_nationkey", "r_name")

    run.__name__ = f"resolve_{choice}"
    query(f"WITH g AS ({GEO_SQL}), e AS (SELECT n_nationkey AS k FROM g WHERE c_custkey = (SELECT min(c_custkey) FROM customer)) SELECT c_custkey, n_nationkey, {expr} AS r_name FROM g")(run)


_resolved("undo", "r_name")
_resolved("propagate", "CASE WHEN n_nationkey = (SELECT k FROM e) THEN 'ELSEWHERE' ELSE r_name END")
_resolved("force", WRONG_NAME)


@query(f"""WITH g AS ({GEO_SQL}) SELECT count(*) AS cells, sum(length(v))::BIGINT AS keys_without, count(*) AS keys_with, count(*) AS completed
 FROM (SELECT n_name AS v FROM g WHERE c_custkey % 50 = 0 UNION ALL SELECT r_name FROM g WHERE c_custkey % 50 = 0)""")
def guidance_effort(spark, d):
    base = W.geo(spark, d)
    got = guide.suggest(base, _new_customers(base), RULES[:2], "c_custkey")
    typed = base.where("c_custkey % 50 = 0").select((-F.col("c_custkey") - 1).cast("string").alias("row_id"), F.expr("stack(2, 'n_name', n_name, 'r_name', r_name) AS (attr, typed)"))
    return guide.effort(typed.join(got, ["row_id", "attr"], "left").select("typed", F.col("value").alias("suggested")))


# Streams

EDITS_SQL = "SELECT event_id AS edit_id, ts, user_id AS row_id, event_type AS attr, floor(value)::BIGINT::VARCHAR AS new_value FROM events"


@query(f"SELECT row_id, attr, arg_max(new_value, (ts, edit_id)) AS new_value FROM ({EDITS_SQL}) GROUP BY ALL")
def edit_stream_state(spark, d):
    cells = edits.CellTable(spark)
    stream = edits.as_edits(spark.readStream.schema(edits.EVENTS).option("pathGlobFilter", "events.parquet").parquet(f"{d}/"))
    edits.drain(stream, cells.apply, f"{scratch_root(spark)}/stream-{uuid.uuid4().hex}")
    return cells.state.select("row_id", "attr", "new_value")


@query(f"SELECT row_id, attr, arg_max(new_value, (ts, edit_id)) AS new_value FROM ({EDITS_SQL}) GROUP BY ALL")
def edit_batch_state(spark, d):
    return edits.last_writes(edits.as_edits(table(spark, d, "events"))).select("row_id", "attr", "new_value")


@query(f"SELECT date_trunc('day', ts)::TIMESTAMP AS day, attr, count(*) AS edits FROM ({EDITS_SQL}) GROUP BY ALL")
def edit_windows(spark, d):
    return edits.windows(edits.as_edits(table(spark, d, "events"))).withColumn("day", F.col("day").cast("timestamp_ntz"))


@query(f"""SELECT row_id, min(ts) AS begin, count(*) AS edits FROM (SELECT *, sum(fresh) OVER (PARTITION BY row_id ORDER BY ts, edit_id) AS s FROM (
 SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY row_id ORDER BY ts, edit_id) <= INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM ({EDITS_SQL}))) GROUP BY row_id, s""")
def edit_sessions(spark, d):
    return edits.sessions(edits.as_edits(table(spark, d, "events"))).withColumn("begin", F.col("begin").cast("timestamp_ntz"))


@query(f"""WITH e AS ({EDITS_SQL}), p AS (SELECT DISTINCT row_id, attr, TIMESTAMP '2024-01-15 00:00:00' AS ts FROM e)
 SELECT row_id, attr, (SELECT arg_max(e.new_value, (e.ts, e.edit_id)) FROM e WHERE e.row_id = p.row_id AND e.attr = p.attr AND e.ts <= p.ts) AS new_value FROM p""")
def edit_as_of(spark, d):
    log = edits.as_edits(table(spark, d, "events"))
    probes = log.select("row_id", "attr").distinct().withColumn("ts", F.lit("2024-01-15 00:00:00").cast("timestamp_ntz").cast("timestamp"))
    return edits.as_of(probes, log).select("row_id", "attr", "new_value")


# Baselines and measures

@query(f"SELECT gid1 || '-' || gid2 AS pair_id, p_brand FROM ({PAIRS}) JOIN part ON p_partkey = gid1")
def move_brand_nested_algebra(spark, d):
    pairs = W.part_pairs(spark, d).groupBy(F.col("gid1").alias("p_partkey")).agg(F.array_sort(F.collect_list(F.struct("pair_id", "gid2"))).alias("pairs"))
    book = table(spark, d, "part").select("p_partkey", "p_name", "p_brand").join(pairs, "p_partkey")
    out, _ = baselines.move_in_by_hand(book, "p_brand", "pairs")
    return nested.unnest(out, "pairs").select("pair_id", "p_brand")


@query(f"SELECT gid1 || '-' || gid2 AS pair_id, gid1, p_brand FROM ({PAIRS}) JOIN part ON p_partkey = gid1")
def move_brand_designer_script(spark, d):
    """The same move by a designer's script of statements, executed one by one."""
    done = baselines.run_script(spark, {"part": table(spark, d, "part").select("p_partkey", "p_name", "p_brand"), "pairs": W.part_pairs(spark, d)}, baselines.sql_script("part", "pairs", "p_brand", "string", "p_partkey", "gid1"))
    return done.tables["pairs"].select("pair_id", "gid1", "p_brand")


@query(f"""WITH pairs AS ({PAIRS}) SELECT * FROM (VALUES ('span algebra', 1, (SELECT count(*) FROM pairs)), ('nested algebra', 2, (SELECT count(*) FROM pairs)),
 ('designer script', 6, (SELECT count(*) FROM pairs) + (SELECT count(*) FROM part))) t(tool, steps, rows_written)""")
def steps_by_tool(spark, d):
    """Steps that each tool took to move the brand to the pairs, and rows it wrote; all three are executed."""
    part, pairs = table(spark, d, "part").select("p_partkey", "p_name", "p_brand"), W.part_pairs(spark, d).select("pair_id", "gid1", "gid2")
    moved = SpanTable(W.stored_pairs(spark, d)).move_in("p_brand", "pairs", merge="skip")
    values = moved.store.tables[moved.tree.atom("pairs/p_brand")]
    book = part.join(pairs.groupBy(F.col("gid1").alias("p_partkey")).agg(F.array_sort(F.collect_list(F.struct("pair_id", "gid2"))).alias("pairs")), "p_partkey")
    by_hand, steps = baselines.move_in_by_hand(book, "p_brand", "pairs")
    script = baselines.run_script(spark, {"part": part, "pairs": pairs}, baselines.sql_script("part", "pairs", "p_brand", "string", "p_partkey", "gid1"))
    rows = [("span algebra", 1, values.count()), ("nested algebra", steps, nested.unnest(by_hand, "pairs").count()), ("designer script", script.statements, script.rows_written)]
    return _rows(spark, rows, "tool string, steps int, rows_written long")


def _parents_sql() -> str:
    """Each row with its key in each set of the columns other than c2."""
    sets = [[c for i, c in enumerate(("c1", "c3", "c4", "c5")) if m >> i & 1] for m in range(1, 16)]
    return " UNION ALL ".join(f"SELECT {k} AS parent, concat_ws('|', {', '.join(cols)}) AS key, event_id, c1, c2 FROM f" for k, cols in enumerate(sets))


def _naive_sql() -> str:
    """Rows in groups of two and more of each node's parent without its last column, summed over nodes."""
    nodes = [m for m in _masks(W.FD5) if m.bit_count() >= 2]
    parents = [names_of(m & ~(1 << (m.bit_length() - 1)), W.FD5) for m in nodes]
    return " + ".join(f"(SELECT coalesce(sum(n), 0) FROM (SELECT count(*) AS n FROM f GROUP BY {', '.join(p)} HAVING count(*) > 1))" for p in parents)


@query(f"""WITH f AS MATERIALIZED ({FD5_SQL}), keyed AS MATERIALIZED ({_parents_sql()}), edited AS (SELECT event_id, c1 FROM f WHERE c1 <> c2 ORDER BY event_id LIMIT 100),
 met AS (SELECT k.parent, e.event_id AS row, o.event_id AS other, CASE WHEN o.event_id < e.event_id THEN o.c1 ELSE o.c2 END = e.c1 AS same
  FROM edited e JOIN keyed k ON k.event_id = e.event_id JOIN keyed o ON o.parent = k.parent AND o.key = k.key AND o.event_id <> e.event_id),
 firsts AS (SELECT parent, row, min(other) FILTER (WHERE same) AS first FROM met GROUP BY ALL),
 read AS (SELECT count(*) AS n FROM met JOIN firsts USING (parent, row) WHERE first IS NULL OR other <= first)
 SELECT (SELECT count(*) FROM f) AS n_rows, (SELECT n FROM read)::DOUBLE / (SELECT count(*) FROM edited) AS incremental, ({_naive_sql()})::BIGINT AS naive,
 (SELECT count(*) FROM f) * 26 AS model_naive, 160.0::DOUBLE AS model_average""")
def cost_rows_accessed(spark, d):
    """Rows read per edit on the near-dependency table: the first 100 violating rows are repaired; explicit groups against partitions made anew, both over the whole table, and the cost model's figures."""
    base = W.fd5(spark, d)
    rows = base.count()
    n, read = maintain.repair_rows_accessed(base, "event_id", W.FD5, "c1", "c2", 100)
    naive = maintain.naive_rows_accessed(base, W.FD5)
    model = cost_model(rows, 5, 10)
    return _rows(spark, [(rows, float(read) / max(n, 1), naive, model["naive"], float(model["incremental_average"]))], "n_rows long, incremental double, naive long, model_naive long, model_average double")


@query("""WITH s AS (SELECT o_orderpriority AS tool, o_totalprice AS value FROM orders WHERE o_orderpriority IN ('1-URGENT', '5-LOW')),
 r AS (SELECT tool, rank() OVER (ORDER BY value) + (count(*) OVER (PARTITION BY value) - 1) / 2.0 AS mid FROM s)
 SELECT count(*) FILTER (WHERE tool = '1-URGENT') AS n1, count(*) FILTER (WHERE tool = '5-LOW') AS n2,
 (2 * (sum(mid) FILTER (WHERE tool = '1-URGENT') - count(*) FILTER (WHERE tool = '1-URGENT') * (count(*) FILTER (WHERE tool = '1-URGENT') + 1) / 2.0))::BIGINT AS u_twice FROM r""")
def mann_whitney_demo(spark, d):
    s = table(spark, d, "orders").where(F.col("o_orderpriority").isin("1-URGENT", "5-LOW")).select(F.col("o_orderpriority").alias("tool"), F.col("o_totalprice").alias("value"))
    return mann_whitney(s).select("n1", "n2", F.round(F.col("u") * 2).cast("long").alias("u_twice"))


@query("SELECT user_id, event_id, ts, lag(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS before FROM events")
def edit_before_edit(spark, d):
    """Each edit with the one before it in its row: an as-of lookup on the log itself."""
    return table(spark, d, "events").select("user_id", "event_id", "ts", F.lag("event_id").over(Window.partitionBy("user_id").orderBy("ts", "event_id")).alias("before"))


# What reports, partitions, scopes and streams give besides

@query("SELECT p_partkey AS row FROM part WHERE (p_brand, p_size) IN (SELECT (p_brand, p_size) FROM part GROUP BY p_brand, p_size HAVING count(*) > 1)")
def partition_product(spark, d):
    """Rows that the product of the partitions by brand and by size keeps."""
    p = table(spark, d, "part")
    return product(p.select(F.col("p_partkey").alias("row"), F.col("p_brand").alias("group")), p.select(F.col("p_partkey").alias("row"), F.col("p_size").alias("group"))).select("row")


@query("SELECT c_custkey AS customer, c_mktsegment AS segment FROM customer")
def rename_attributes(spark, d):
    span = SpanTable.of(table(spark, d, "customer").select("c_custkey", "c_mktsegment"))
    return span.rename("c_custkey", "customer").rename("c_mktsegment", "segment").nested()


@query("SELECT 'move_out' AS op, (SELECT count(*) FROM (SELECT DISTINCT c_nationkey, c_mktsegment FROM customer)) - (SELECT count(DISTINCT c_nationkey) FROM customer) AS split, 0::BIGINT AS merged, 0::BIGINT AS lost UNION ALL "
       "SELECT 'move_in', 0, (SELECT count(*) FROM (SELECT DISTINCT c_nationkey, c_mktsegment FROM customer)) - (SELECT count(DISTINCT c_nationkey) FROM customer), 0 UNION ALL "
       "SELECT 'insert', 0, 0, (SELECT count(*) FROM nation WHERE n_nationkey NOT IN (SELECT c_nationkey FROM customer WHERE c_nationkey > 4))")  # fmt: skip
def move_reports(spark, d):
    """What operators report: tuples split, merged and lost."""
    c = table(spark, d, "customer")
    book = SpanTable.of(c.groupBy("c_nationkey").agg(F.array_sort(F.collect_list(F.struct("c_custkey", "c_mktsegment"))).alias("persons")))
    out = book.move_out("persons/c_mktsegment")
    back = out.move_in("c_mktsegment", "persons")
    few = book.delete("", F.col("c_nationkey") <= 4)
    new = few.insert("persons", table(spark, d, "nation").select(F.col("n_nationkey").alias("owner"), (-F.col("n_nationkey") - 1).alias("c_custkey"), F.lit("NEW").alias("c_mktsegment")), parent={"c_nationkey": "owner"})
    return _rows(spark, [(op, x.report.split, x.report.merged, x.report.lost) for op, x in (("move_out", out), ("move_in", back), ("insert", new))], "op string, split long, merged long, lost long")


LOCAL_COLS = ["l_linenumber", "l_returnflag", "l_linestatus"]


def local_cover_sql(source: str, parent: str, cols: list[str]) -> str:
    """Minimal dependencies within each parent: no group of parent and left side has two values."""
    tests = []
    for i, rhs in enumerate(cols):
        for m in range(1 << len(cols)):
            if not m >> i & 1:
                lhs = names_of(m, cols)
                tests.append(f"SELECT {m} AS m, '{','.join(sorted(lhs))}' AS lhs, '{rhs}' AS rhs WHERE NOT EXISTS (SELECT 1 FROM src GROUP BY {', '.join([parent, *lhs])} HAVING count(DISTINCT {rhs}) > 1)")
    return f"WITH src AS MATERIALIZED ({source}), held AS MATERIALIZED ({' UNION ALL '.join(tests)}) SELECT lhs, rhs FROM held h WHERE NOT EXISTS (SELECT 1 FROM held s WHERE s.rhs = h.rhs AND s.m <> h.m AND s.m & h.m = s.m)"


@query(local_cover_sql("SELECT l_orderkey, l_linenumber, l_returnflag, l_linestatus FROM lineitem JOIN orders ON o_orderkey = l_orderkey", "l_orderkey", LOCAL_COLS))
def nested_fds_local_lines(spark, d):
    """Dependencies that hold inside each order, read at the lines' own level."""
    l = table(spark, d, "lineitem").groupBy(F.col("l_orderkey").alias("o_orderkey")).agg(F.array_sort(F.collect_list(F.struct(*LOCAL_COLS))).alias("lines"))
    span = SpanTable.of(table(spark, d, "orders").select("o_orderkey").join(l, "o_orderkey"))
    return _nested_rows(spark, nested_fd.local_nested_fds(span, "lines"))


@query("SELECT lhs, rhs FROM (" + cover_sql("SELECT c_custkey, CASE WHEN c_custkey % 2 = 0 THEN 1 ELSE c_nationkey END AS c_nationkey, o_orderkey, o_orderstatus FROM customer JOIN orders ON o_custkey = c_custkey", ["c_custkey", "c_nationkey", "o_orderkey", "o_orderstatus"], 2) + ") WHERE rhs IN ('o_orderkey', 'o_orderstatus')")
def nested_fds_after_edit(spark, d):
    """Nested dependencies kept up to date while half of the parents change."""
    span = _nested_book(spark, d)
    kept = nested_fd.NestedMaintainer(span, "orders")
    kept.apply(span.update("", F.col("c_custkey") % 2 == 0, {"c_nationkey": F.lit(1)}))
    return _nested_rows(spark, kept.fds())


@query("""SELECT * FROM (VALUES ('nations/customers', 'nations/customers/c_custkey', 'nations/customers/c_mktsegment', 'must_recheck'),
 ('nations', 'nations/n_nationkey', 'nations/n_name', 'must_recheck')) t(scope, lhs, rhs, status)""")
def nfd_statuses_after_drop(spark, d):
    """Dependencies with a scope whose way from the root loses an atom: to be read again."""
    span = SpanTable.of(W.region_names(spark, d))
    found = {nested_fd.NestedFd("nations/customers", frozenset({"nations/customers/c_custkey"}), "nations/customers/c_mktsegment"), nested_fd.NestedFd("nations", frozenset({"nations/n_nationkey"}), "nations/n_name")}
    after = span.tree.drop(span.tree.atom("r_name"))
    now = nested_fd.rewrite_nfds(found, span.tree, after)
    return _rows(spark, [(f.scope, ",".join(sorted(f.lhs)), f.rhs, f.status) for f in now], "scope string, lhs string, rhs string, status string")


MOVED = "c_custkey % 50 = 1"


@query(f"""WITH g AS ({GEO_SQL}), n AS (SELECT DISTINCT n_nationkey, n_name, r_name, r_regionkey FROM g), m AS (SELECT c_custkey, (n_nationkey + 1) % 25 AS k FROM g WHERE {MOVED}),
 t AS (SELECT n_name AS v FROM m JOIN n ON k = n_nationkey UNION ALL SELECT r_name FROM m JOIN n ON k = n_nationkey UNION ALL SELECT r_regionkey::VARCHAR FROM m JOIN n ON k = n_nationkey)
 SELECT count(*) AS cells, coalesce(sum(length(v)), 0)::BIGINT AS keys_without, count(*) AS keys_with, count(*) AS completed FROM t""")
def guidance_move_entry(spark, d):
    """An entry moves to another's cells: only the new nation's key is typed, what it determines is suggested. Guidance off: all of it is typed."""
    base = W.geo(spark, d)
    known = base.select("n_nationkey", "n_name", "r_name", F.col("r_regionkey").cast("string").alias("r_regionkey")).distinct()
    moved = base.where(MOVED).withColumn("n_nationkey", (F.col("n_nationkey") + 1) % 25)
    blank = moved.withColumns({c: F.lit(None).cast(base.schema[c].dataType) for c in ("n_name", "r_name", "r_regionkey")})
    got = guide.suggest(base, blank, RULES, "c_custkey")
    typed = moved.select("c_custkey", "n_nationkey").join(known, "n_nationkey").select(F.col("c_custkey").cast("string").alias("row_id"), F.expr("stack(3, 'n_name', n_name, 'r_name', r_name, 'r_regionkey', r_regionkey) AS (attr, typed)"))
    return guide.effort(typed.join(got, ["row_id", "attr"], "left").select("typed", F.col("value").alias("suggested")))


@query(f"SELECT day, attr, count(*) AS edits FROM (SELECT date_trunc('day', ts)::TIMESTAMP - INTERVAL (k) DAY AS day, attr FROM ({EDITS_SQL}), range(2) t(k)) GROUP BY ALL")
def edit_sliding_windows(spark, d):
    """Edits in windows of two days that begin every day."""
    return edits.windows(edits.as_edits(table(spark, d, "events")), "2 days", slide="1 day").withColumn("day", F.col("day").cast("timestamp_ntz"))


@query(f"SELECT row_id, attr, arg_max(new_value, (ts, edit_id)) AS new_value FROM ({EDITS_SQL}) GROUP BY ALL")
def edit_state_after_replay(spark, d):
    """The cells after batches that come late and again: even ids, odd ids, and the even ones once more."""
    cells, log = edits.CellTable(spark), edits.as_edits(table(spark, d, "events"))
    for k, part in enumerate(("edit_id % 2 = 0", "edit_id % 2 = 1", "edit_id % 2 = 0")):
        cells.apply(log.where(part), k)
    return cells.state.select("row_id", "attr", "new_value")


@query(f"""SELECT row_id, attr, count(*) FILTER (WHERE new_value IS DISTINCT FROM before) AS changes FROM (SELECT *, lag(new_value, 1, '') OVER (PARTITION BY row_id, attr ORDER BY ts, edit_id) AS before FROM ({EDITS_SQL})) GROUP BY ALL""")
def edit_stream_changes(spark, d):
    """How often each cell's value changed, by a stateful operator over the stream of edits."""
    stream = edits.as_edits(spark.readStream.schema(edits.EVENTS).option("pathGlobFilter", "events.parquet").parquet(f"{d}/"))
    root = f"{scratch_root(spark)}/stream-{uuid.uuid4().hex}"
    edits.drain(edits.changes(stream), lambda rows, k: rows.write.mode("append").parquet(f"{root}/out"), f"{root}/checkpoint")
    return spark.read.parquet(f"{root}/out").groupBy("row_id", "attr").agg(F.max("changes").alias("changes"))
