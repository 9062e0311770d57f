"""All queries of the engine by name, each with DuckDB SQL that gives the same rows."""

from __future__ import annotations

import math
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import summary, theory
from ..functions.wires import rotate_right, wire_home
from ..operators import baselines, globalwin, mapreduce, merge, networks, tree
from ..operators.four_stage import group_intervals, ranked_lines, sort_four_stage, stages
from ..operators.index import SentinelIndex, dedup_sorted
from ..operators.lines import attach_ordinals
from ..operators.recursive import sort_recursive
from ..sources import tables as io
from ..streaming import streams
from . import audit, catalog_ops, ledger, planner
from .limits import Limits, Shape, cube_root

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLE: dict[str, str] = {}


def add(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql:
        ORACLE[name] = sql


def read(spark: SparkSession, d: str, name: str, *columns: str) -> DataFrame:
    return io.read_table(spark, d, name, list(columns) or None)


# Sorts: (table, id, key specs, columns returned, SQL order)
PRICE = ("orders", "o_orderkey", ["o_totalprice"], "o_totalprice NULLS FIRST, o_orderkey")
LINE_ID = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"]


def sort_query(name: str, table: str, id_, keys: list[str], order: str, method=sort_four_stage, shown: list[str] | None = None, prepare=None, **how) -> None:
    ids = [id_] if isinstance(id_, str) else id_
    shown = shown or [*ids, *(k.lstrip("-") for k in keys)]

    def run(spark: SparkSession, d: str) -> DataFrame:
        df = read(spark, d, table)
        df = prepare(df) if prepare else df.select(*dict.fromkeys([*ids, *(k.lstrip("-") for k in keys)]))
        out = method(df, keys, id_, **how)
        return (out[0] if isinstance(out, tuple) else out).select(*shown, "ordinal")

    add(name, run, f"SELECT {', '.join(shown)}, row_number() OVER (ORDER BY {order}) - 1 AS ordinal FROM {table}")


sort_query("sort4_orders_price", *PRICE)
sort_query("sort4_orders_date_desc", "orders", "o_orderkey", ["-o_orderdate"], "o_orderdate DESC NULLS FIRST, o_orderkey")
sort_query("sort4_orders_multi", "orders", "o_orderkey", ["o_orderpriority", "-o_orderdate"], "o_orderpriority NULLS FIRST, o_orderdate DESC NULLS FIRST, o_orderkey")
sort_query("sort4_events_ts", "events", "event_id", ["ts"], "ts NULLS FIRST, event_id")
sort_query("sort4_events_value", "events", "event_id", ["value"], "value NULLS FIRST, event_id")
sort_query("sort4_documents_text", "documents", "doc_id", ["text"], "text NULLS FIRST, doc_id", shown=["doc_id"])
sort_query("sort4_customer_acctbal", "customer", "c_custkey", ["c_acctbal"], "c_acctbal NULLS FIRST, c_custkey")
sort_query("sort4_part_name", "part", "p_partkey", ["p_name"], "p_name NULLS FIRST, p_partkey")
sort_query("sort4_embeddings_vec", "embeddings", "vec_id", ["embedding"], "embedding NULLS FIRST, vec_id", shown=["vec_id"])
for _name, _how in {
    "split_search": {"split": "search"}, "split_rank_diff": {"split": "rank_diff"}, "rule_leaders": {"rule": "leaders"}, "lines_hash": {"line_by": "hash"}, "lines_partition": {"line_by": "partition"},
    "grouped_blocked": {"grouping": "blocked"}, "grouped_greedy": {"grouping": "greedy"}, "carry_late": {"carry": "late"}, "stride_wide": {"stride": 50},
}.items():
    sort_query(f"sort4_{_name}", *PRICE, **_how)
sort_query("sort4_sorted_input", *PRICE, method=lambda df, k, i: sort_four_stage(df, k, i, Limits(cube_root(df.count()) ** 2 + 1, sorted_input=True)))
sort_query("sort4_split_theta", "supplier", "s_suppkey", ["s_acctbal"], "s_acctbal NULLS FIRST, s_suppkey", split="theta")
for _name, _how in {"sortcols": ("sort", "sort"), "mergecol": ("merge", "sort"), "mergetree": ("merge", "merge_tree")}.items():
    sort_query(f"sort_recursive_{_name}", *PRICE, method=lambda df, k, i, h=_how: sort_recursive(df, k, i, Limits(100), *h))
SUPPLIER = ("supplier", "s_suppkey", ["s_acctbal"], "s_acctbal NULLS FIRST, s_suppkey")
sort_query("sort_network_bitonic", *SUPPLIER, method=networks.sort_network)
sort_query("sort_network_odd_even", *SUPPLIER, method=networks.sort_network, kind="odd_even")
sort_query("sort_network_fused", "customer", "c_custkey", ["c_acctbal"], "c_acctbal NULLS FIRST, c_custkey", method=networks.sort_network, fuse=6)
sort_query("sort_network_customer", "customer", "c_custkey", ["c_acctbal"], "c_acctbal NULLS FIRST, c_custkey", method=networks.sort_network)
sort_query("sort_network_orders", *PRICE, method=networks.sort_network, fuse=9)
sort_query("sort_gaps_supplier", *SUPPLIER, method=networks.sort_gaps)
sort_query("sort_gaps_part", "part", "p_partkey", ["p_retailprice"], "p_retailprice NULLS FIRST, p_partkey", method=networks.sort_gaps)
sort_query("sort_merge_runs_events", "events", "event_id", ["value"], "value NULLS FIRST, event_id", method=lambda df, k, i: merge.sort_merge_runs(df, k, i, Limits(1000)))
sort_query("sort_merge_runs_recursive", "part", "p_partkey", ["p_retailprice"], "p_retailprice NULLS FIRST, p_partkey", method=lambda df, k, i: merge.sort_merge_runs(df, k, i, Limits(300), True))
sort_query("sort_single_reducer", *PRICE, method=baselines.sort_single_reducer)
sort_query("sort_sampled_ranges", *PRICE, method=baselines.sort_sampled_ranges)
sort_query("sort_pivot_rounds", *PRICE, method=lambda df, k, i: baselines.sort_pivot_rounds(df, k, i, 625))
sort_query("sort_oversampled", *PRICE, method=baselines.sort_oversampled)
sort_query("sort_builtin", *PRICE, method=baselines.sort_builtin)
sort_query("sort_planned", *PRICE, method=lambda df, k, i: planner.sort(df, k, i, Limits(625)))


def with_k(df: DataFrame) -> DataFrame:
    return df.select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"))


sort_query("sort4_events_props", "events", "event_id", ["k"], "k, event_id", prepare=with_k)
ORACLE["sort4_events_props"] = "SELECT event_id, k, row_number() OVER (ORDER BY k NULLS FIRST, event_id) - 1 AS ordinal FROM (SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events)"


def lineitem_sort(name: str, key: str) -> None:
    """No dense id: ordinals are attached to serve as one, and the tie-break is the five unique columns."""

    def run(spark: SparkSession, d: str) -> DataFrame:
        df = attach_ordinals(read(spark, d, "lineitem", *LINE_ID, "l_extendedprice", *([key] if key != "l_extendedprice" else [])), "row_id")
        rest = [c for c in [*LINE_ID, "l_extendedprice"] if c != key]
        return sort_four_stage(df, [key, *rest], "row_id", grouping="blocked").select(*LINE_ID, "l_extendedprice", "ordinal")

    rest_sql = ", ".join(c for c in [*LINE_ID, "l_extendedprice"] if c != key)
    add(name, run, f"SELECT {', '.join(LINE_ID)}, l_extendedprice, row_number() OVER (ORDER BY {key} NULLS FIRST, {rest_sql}) - 1 AS ordinal FROM lineitem")


for _n, _k in (("price", "l_extendedprice"), ("flag", "l_returnflag"), ("qty", "l_quantity")):
    lineitem_sort(f"sort4_lineitem_{_n}", _k)
add("sort4_median", lambda s, d: globalwin.page(read(s, d, "orders", "o_orderkey", "o_totalprice"), "o_totalprice", "o_orderkey", (n := read(s, d, "orders").count()) // 2, n // 2 + 1).select("o_orderkey", "o_totalprice"), "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice, o_orderkey LIMIT 1 OFFSET (SELECT count(*) // 2 FROM orders)")


# Merges: two lists as (table, id, key, filter)
def list_of(spark: SparkSession, d: str, number: int, table: str, id_: str, key: str, where: str = "true") -> DataFrame:
    rows = read(spark, d, table).where(where).select(F.expr(id_).alias("id"), F.col(key).alias("key"))
    return merge.as_list(rows, "key", "id", number)


LINE_KEY = "l_orderkey * 1000000 + l_linenumber * 100000 + (l_partkey * 31 + l_suppkey) % 100000"  # unique beside the price
LISTS = {
    "unequal": (("customer", "c_custkey", "c_acctbal", "true"), ("supplier", "s_suppkey", "s_acctbal", "true"), 50),
    "dates": (("orders", "o_orderkey", "o_orderdate", "true"), ("events", "event_id", "ts", "true"), 200),
    "prices": (("orders", "o_orderkey", "o_totalprice", "true"), ("lineitem", LINE_KEY, "l_extendedprice", "true"), 1000),
    "retail": (("orders", "o_orderkey", "o_totalprice", "true"), ("part", "p_partkey", "p_retailprice", "true"), 200),
    "disjoint": (("events", "event_id", "ts", "event_id < 5000"), ("events", "event_id", "ts", "event_id >= 5000"), 100),
    "even": (("events", "event_id", "value", "event_id % 2 = 0"), ("events", "event_id", "value", "event_id % 2 = 1"), 100),
    "empty": (("orders", "o_orderkey", "o_totalprice", "true"), ("orders", "o_orderkey", "o_totalprice", "false"), 200),
}


def merge_query(name: str, lists: str, **how) -> None:
    (a, b, t) = LISTS[lists]

    def run(spark: SparkSession, d: str) -> DataFrame:
        left, right = list_of(spark, d, 0, *a), list_of(spark, d, 1, *b)
        if how.get("sequential"):
            out = baselines.merge_sequential(left.unionByName(right))
        else:
            out = merge.merge_two(left, right, Limits(t), **how)
        return out.select(F.col("list_no").alias("side"), "id", "key", "ordinal")

    part = lambda n, x: f"SELECT CAST({n} AS BIGINT) AS side, {x[1]} AS id, {x[2]} AS key FROM {x[0]} WHERE {x[3]}"
    add(name, run, f"SELECT side, id, key, row_number() OVER (ORDER BY key NULLS FIRST, side, id) - 1 AS ordinal FROM ({part(0, a)} UNION ALL {part(1, b)})")


for _n in LISTS:
    merge_query(f"merge2_{_n}", _n)
merge_query("merge2_prefix", "unequal", base="prefix")
merge_query("merge2_shortcut", "prices", base="shortcut")
merge_query("merge2_pruned", "prices", feed="pruned")
merge_query("merge2_recursive", "even", recursive=True)
merge_query("merge2_recursive_segment", "unequal", recursive=True, feed="segment")
merge_query("merge2_sequential", "prices", sequential=True)


def many_query(name: str, table: str, id_: str, key: str, by: str, s: int) -> None:
    def run(spark: SparkSession, d: str) -> DataFrame:
        rows = read(spark, d, table).select(F.col(id_).alias("id"), F.col(key).alias("key"), F.expr(by).alias("part"))
        numbers = rows.select("part").distinct().withColumn("_no", F.row_number().over(Window.orderBy("part")) - 1)
        lists = merge.as_list(rows.join(F.broadcast(numbers), "part"), "key", "id", F.col("_no")).drop("_no").checkpoint()
        return merge.merge_many(lists, Limits(s)).select("part", "id", "key", "ordinal")

    add(name, run, f"SELECT {by} AS part, {id_} AS id, {key} AS key, row_number() OVER (ORDER BY {key} NULLS FIRST, {by}, {id_}) - 1 AS ordinal FROM {table}")


many_query("mergem_event_types", "events", "event_id", "value", "event_type", 200)
many_query("mergem_priorities", "orders", "o_orderkey", "o_totalprice", "o_orderpriority", 300)
many_query("mergem_langs", "documents", "doc_id", "n_chars", "lang", 50)
many_query("mergem_sources", "documents", "doc_id", "n_chars", "source", 50)
many_query("mergem_segments", "customer", "c_custkey", "c_acctbal", "c_mktsegment", 60)


def lineitem_lists(name: str, by: str, s: int) -> None:
    """Lists of lineitem rows: the id is the four other columns of its unique five."""

    def run(spark: SparkSession, d: str) -> DataFrame:
        rows = read(spark, d, "lineitem").select(*LINE_ID, F.col("l_extendedprice").alias("key"), F.expr(by).alias("part"))
        numbers = rows.select("part").distinct().withColumn("_no", F.row_number().over(Window.orderBy("part")) - 1)
        lists = merge.as_list(rows.join(F.broadcast(numbers), "part"), "key", LINE_ID, F.col("_no")).drop("_no").checkpoint()
        return merge.merge_many(lists, Limits(s)).select("part", *LINE_ID, "key", "ordinal")

    ids = ", ".join(LINE_ID)
    add(name, run, f"SELECT {by} AS part, {ids}, l_extendedprice AS key, row_number() OVER (ORDER BY l_extendedprice NULLS FIRST, {by}, {ids}) - 1 AS ordinal FROM lineitem")


lineitem_lists("mergem_flags", "l_returnflag", 1000)
lineitem_lists("mergem_ship_years", "year(l_shipdate)", 1000)


def merge_setops(spark: SparkSession, d: str) -> DataFrame:
    a, b = list_of(spark, d, 0, "customer", "c_custkey", "c_nationkey"), list_of(spark, d, 1, "supplier", "s_suppkey", "s_nationkey")
    parts = [merge.set_operation(a, b, Limits(50), k).select(F.lit(k).alias("kind"), "k") for k in ("union", "intersect", "except")]
    return parts[0].union(parts[1]).union(parts[2])


add("merge_setops", merge_setops, "SELECT 'union' AS kind, k FROM (SELECT c_nationkey AS k FROM customer UNION SELECT s_nationkey FROM supplier) UNION ALL SELECT 'intersect', k FROM (SELECT c_nationkey AS k FROM customer INTERSECT SELECT s_nationkey FROM supplier) UNION ALL SELECT 'except', k FROM (SELECT c_nationkey AS k FROM customer EXCEPT SELECT s_nationkey FROM supplier)")

# Trees of sums
S100 = Limits(100)
add("tree_sum_linenumber", lambda s, d: tree.tree_reduce(read(s, d, "lineitem", "l_linenumber"), "l_linenumber", S100), "SELECT CAST(sum(l_linenumber) AS BIGINT) AS value FROM lineitem")
add("tree_minmax_price", lambda s, d: tree.tree_reduce(read(s, d, "orders"), "o_totalprice", S100, "min", pos="o_orderkey").union(tree.tree_reduce(read(s, d, "orders"), "o_totalprice", S100, "max", pos="o_orderkey")), "SELECT min(o_totalprice) AS value FROM orders UNION ALL SELECT max(o_totalprice) FROM orders")
add("tree_sum_by_flag", lambda s, d: tree.tree_reduce(read(s, d, "lineitem", "l_returnflag", "l_linenumber"), "l_linenumber", S100, by=["l_returnflag"]), "SELECT l_returnflag, CAST(sum(l_linenumber) AS BIGINT) AS value FROM lineitem GROUP BY 1")
add("tree_count", lambda s, d: tree.tree_reduce(read(s, d, "orders"), "o_orderkey", S100, "count", pos="o_orderkey"), "SELECT count(*) AS value FROM orders")
add("sum_single_scan", lambda s, d: tree.sum_single_scan(read(s, d, "part"), "p_size"), "SELECT CAST(sum(p_size) AS BIGINT) AS value FROM part")


# Intermediate frames; p is the least whole number with p^3 >= n
def flagship(spark: SparkSession, d: str, **how):
    return stages(read(spark, d, "orders", "o_orderkey", "o_totalprice"), "o_totalprice", "o_orderkey", **how)


P_SQL = "p AS (SELECT min(i) AS p FROM range(1, 1000) r(i) WHERE i * i * i >= (SELECT count(*) FROM orders))"
L_SQL = f"""WITH {P_SQL}, l AS (SELECT o_orderkey // (p * p) AS line, o_orderkey AS id, o_totalprice AS k, p,
  row_number() OVER (PARTITION BY o_orderkey // (p * p) ORDER BY o_totalprice NULLS FIRST, o_orderkey) - 1 AS r,
  count(*) OVER (PARTITION BY o_orderkey // (p * p)) AS q FROM orders, p)"""
S_SQL = L_SQL + ", s AS (SELECT line, id, k, row_number() OVER (ORDER BY k NULLS FIRST, id) - 1 AS sentinel FROM l WHERE (r + 1) % p = 0 OR r = q - 1)"
M_SQL = S_SQL + """, u AS (SELECT line, id, k, 0 AS f FROM l UNION ALL SELECT line, id, k, 1 FROM s),
  m AS (SELECT line, id, k, f, CAST(coalesce(sum(f) OVER (ORDER BY k NULLS FIRST, id, f ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS interval FROM u),
  x AS (SELECT line, id, k, interval FROM m WHERE f = 0),
  z AS (SELECT interval, count(*) AS n FROM x GROUP BY 1), zb AS (SELECT interval, n, CAST(coalesce(sum(n) OVER (ORDER BY interval ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS base FROM z)"""
add("stage_line_ranks", lambda s, d: flagship(s, d).rows.select("line", F.col("o_orderkey").alias("id"), "r", "q"), L_SQL + " SELECT line, id, r, q FROM l")
add("stage_sentinels", lambda s, d: flagship(s, d).sentinels.select("line", F.col("o_orderkey").alias("id"), F.col("o_totalprice").alias("k"), "sentinel"), S_SQL + " SELECT line, id, k, sentinel FROM s")
add("stage_interval_sizes", lambda s, d: flagship(s, d).sizes(), M_SQL + " SELECT interval, n, base FROM zb")
add("stage_counts_below", lambda s, d: flagship(s, d).counts_below(), M_SQL + " SELECT interval AS sentinel, base + n - 1 AS below FROM zb")


def stage_groups(spark: SparkSession, d: str) -> DataFrame:
    st = flagship(spark, d)
    return group_intervals(st.sizes(), st.shape.line, st.shape.stride).select("interval", "n", "base", "group")


add("stage_groups", stage_groups, M_SQL + """, g AS (SELECT interval, n, base, interval // p AS b, CAST(coalesce(sum(n) OVER (PARTITION BY interval // p ORDER BY interval ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) // (p * p) AS h FROM zb, p)
  SELECT interval, n, base, min(interval) OVER (PARTITION BY b, h) AS "group" FROM g""")


def pair_lists(spark: SparkSession, d: str) -> DataFrame:
    a, b = list_of(spark, d, 0, "orders", "o_orderkey", "o_totalprice"), list_of(spark, d, 1, "part", "p_partkey", "p_retailprice")
    return a.unionByName(b).withColumn("pair", F.lit(0).cast("long")).withColumn("side", F.col("list_no").cast("int"))


def merge_cells_prices(spark: SparkSession, d: str) -> DataFrame:
    lists = pair_lists(spark, d)
    cells = merge.build_cells(merge.rank_sentinels(merge.merge_sentinels(lists, 100)))
    return cells.select("cell", F.col("lo.k.k0").alias("lo"), F.col("hi.k.k0").alias("hi"), F.col("own").cast("long").alias("own"), "seg_0", "seg_1")


CELL_SQL = """WITH e AS (SELECT 0 AS side, o_orderkey AS id, o_totalprice AS k, row_number() OVER (ORDER BY o_totalprice NULLS FIRST, o_orderkey) - 1 AS pos FROM orders
  UNION ALL SELECT 1, p_partkey, p_retailprice, row_number() OVER (ORDER BY p_retailprice NULLS FIRST, p_partkey) - 1 FROM part),
 s AS (SELECT *, row_number() OVER (ORDER BY k NULLS FIRST, side, id) - 1 AS cell, pos // 100 AS own_seg FROM e WHERE pos % 100 = 0),
 c AS (SELECT cell, k AS lo, lead(k) OVER (ORDER BY cell) AS hi, CAST(side AS BIGINT) AS own, CAST(CASE WHEN side = 0 THEN own_seg WHEN cell - own_seg > 0 THEN cell - own_seg - 1 END AS BIGINT) AS seg_0, CAST(CASE WHEN side = 1 THEN own_seg WHEN cell - own_seg > 0 THEN cell - own_seg - 1 END AS BIGINT) AS seg_1 FROM s)"""
add("merge_cells_prices", merge_cells_prices, CELL_SQL + " SELECT cell, lo, hi, own, seg_0, seg_1 FROM c")



def line_summaries(spark: SparkSession, d: str, udaf: bool) -> DataFrame:
    """line, n, place, price: the sentinels of each line of 625 orders, every 25th."""
    lines = read(spark, d, "orders", "o_orderkey", "o_totalprice").groupBy(F.expr("o_orderkey div 625").alias("line"))
    if udaf:
        got = lines.agg(summary.sentinel_udaf(25)(F.col("o_totalprice")).alias("sentinels"))
    else:
        got = lines.agg(summary.sentinel_summary(F.col("o_totalprice"), 25).alias("s")).select("line", "s.sentinels")
    return got.select("line", F.posexplode("sentinels").alias("place", "price")).select("line", F.col("place").cast("long").alias("place"), "price")


SUMMARY_SQL = "SELECT line, row_number() OVER (PARTITION BY line ORDER BY r) - 1 AS place, o_totalprice AS price FROM (SELECT CAST(o_orderkey // 625 AS BIGINT) AS line, o_totalprice, row_number() OVER (PARTITION BY o_orderkey // 625 ORDER BY o_totalprice) AS r, count(*) OVER (PARTITION BY o_orderkey // 625) AS q FROM orders) WHERE r % 25 = 0 OR r = q"
add("summary_sentinels", lambda s, d: line_summaries(s, d, False), SUMMARY_SQL)
add("summary_udaf", lambda s, d: line_summaries(s, d, True), SUMMARY_SQL)


def sample_orders(spark: SparkSession, d: str) -> DataFrame:
    """Whether a hash sample has about its share in each stratum and is the same when drawn again from rows dealt otherwise."""
    orders = read(spark, d, "orders", "o_orderkey", "o_orderstatus")
    shares = {"F": 0.5, "O": 0.25}
    drawn = baselines.sample_strata(orders, "o_orderkey", "o_orderstatus", shares)
    again = baselines.sample_strata(orders.repartition(7), "o_orderkey", "o_orderstatus", shares)
    count = lambda df, name: df.groupBy("o_orderstatus").agg(F.count("*").alias(name), F.sum(F.xxhash64("o_orderkey") % 1000003).alias(f"{name}_sum"))
    both = count(orders, "all").join(count(drawn, "one"), "o_orderstatus", "left").join(count(again, "two"), "o_orderstatus", "left").na.fill(0)
    share = F.when(F.col("o_orderstatus") == "F", 0.5).when(F.col("o_orderstatus") == "O", 0.25).otherwise(0.0)
    near = F.abs(F.col("one") - F.col("all") * share) <= 6 * F.sqrt("all")
    return both.select("o_orderstatus", near.alias("near_share"), ((F.col("one") == F.col("two")) & (F.col("one_sum") == F.col("two_sum"))).alias("same_again"))


add("sample_strata", sample_orders, "SELECT DISTINCT o_orderstatus, true AS near_share, true AS same_again FROM orders")

# Wires
add("wire_rotation", lambda s, d: read(s, d, "orders", "o_orderkey").select("o_orderkey", rotate_right(F.col("o_orderkey"), 2, 18).alias("rotated"), wire_home(F.col("o_orderkey"), 2).alias("home")), "SELECT o_orderkey, CAST((o_orderkey >> 2) | ((o_orderkey << 16) & 262143) AS BIGINT) AS rotated, CAST(((o_orderkey >> 3) << 2) | (o_orderkey & 3) AS BIGINT) AS home FROM orders")


def network_columns(spark: SparkSession, d: str) -> DataFrame:
    """Columns that a network needs for the orders of each priority."""
    depth = F.udf(lambda n, kind: len(networks.columns_of(n, kind)), "long")
    sizes = read(spark, d, "orders", "o_orderpriority").groupBy("o_orderpriority").agg(F.count("*").alias("n"))
    return sizes.select("o_orderpriority", "n", depth("n", F.lit("bitonic")).alias("bitonic"), depth("n", F.lit("odd_even")).alias("odd_even"))


add("network_columns", network_columns, "SELECT o_orderpriority, n, CAST(k * (k + 1) // 2 AS BIGINT) AS bitonic, CAST(k * (k + 1) // 2 AS BIGINT) AS odd_even FROM (SELECT o_orderpriority, count(*) AS n, CAST(ceil(log2(count(*))) AS BIGINT) AS k FROM orders GROUP BY 1)")

# Costs
COST_SQL = M_SQL + """, c AS (SELECT 1 AS col, q AS e FROM (SELECT DISTINCT line, q FROM l) UNION ALL SELECT 2, count(*) FROM s
  UNION ALL SELECT 3, q + (SELECT count(*) FROM s) FROM (SELECT DISTINCT line, q FROM l)
  UNION ALL SELECT 4, count(*) + count(DISTINCT line) FROM x GROUP BY interval)"""
add("cost_sort4_by_column", lambda s, d: ledger.by_column(ledger.of_four_stage(flagship(s, d))).withColumn("col", F.col("col").cast("long")), COST_SQL + " SELECT CAST(col AS BIGINT) AS col, count(*) AS processes, CAST(sum(e) AS BIGINT) AS elems_in, CAST(max(e) AS BIGINT) AS largest FROM c GROUP BY 1")
add("cost_sort4_total", lambda s, d: ledger.total(ledger.of_four_stage(flagship(s, d))).select("communication"), COST_SQL + " SELECT CAST(sum(e) AS BIGINT) AS communication FROM c")
add("cost_sort4_all_counts", lambda s, d: ledger.total(ledger.of_four_stage(flagship(s, d), False)).select("communication"), M_SQL + " SELECT CAST((SELECT count(*) FROM orders) * 3 + (SELECT count(*) FROM s) + 2 * (SELECT count(DISTINCT line) FROM l) * (SELECT count(*) FROM s) AS BIGINT) AS communication")


def cost_charged(spark: SparkSession, d: str) -> DataFrame:
    led = ledger.of_four_stage(flagship(spark, d)).checkpoint()
    p = cube_root(read(spark, d, "orders").count())
    parts = [ledger.total(led, b).select(F.lit(name).alias("block"), "charged") for name, b in (("1", 1), ("p", p), ("2p", 2 * p), ("p2", p * p))]
    return parts[0].union(parts[1]).union(parts[2]).union(parts[3])


add("cost_sort4_charged_b", cost_charged, COST_SQL + " SELECT b AS block, CAST(sum(greatest(e, v)) AS BIGINT) AS charged FROM c, (SELECT '1' AS b, 1 AS v UNION ALL SELECT 'p', p FROM p UNION ALL SELECT '2p', 2 * p FROM p UNION ALL SELECT 'p2', p * p FROM p) GROUP BY b")
add("cost_sort4_elapsed", lambda s, d: ledger.elapsed_four_stage(flagship(s, d)), COST_SQL + """, z4 AS (SELECT interval, count(*) + count(DISTINCT line) AS e FROM x GROUP BY 1)
  SELECT CAST((SELECT max(q) FROM l) + (SELECT count(*) FROM s) + (SELECT max(q + (SELECT count(*) FROM s) + e) FROM (SELECT DISTINCT x.line, q, e FROM x JOIN (SELECT DISTINCT line, q FROM l) USING (line) JOIN z4 USING (interval))) AS BIGINT) AS elapsed""")
add("cost_sort4_elapsed_bound", lambda s, d: ledger.elapsed_bound(ledger.of_four_stage(flagship(s, d))), COST_SQL + " SELECT CAST(sum(m) AS BIGINT) AS elapsed FROM (SELECT max(e) AS m FROM c GROUP BY col)")
add("skew_sort4", lambda s, d: ledger.skew(flagship(s, d)), M_SQL + " SELECT count(DISTINCT interval) AS intervals, CAST(max(n) AS BIGINT) AS largest, CAST(min(n) AS BIGINT) AS smallest, CAST((SELECT max(c) FROM (SELECT count(*) AS c FROM x GROUP BY line, interval)) AS BIGINT) AS most_of_a_line FROM z")
add("cost_violations", lambda s, d: ledger.violations(ledger.of_four_stage(flagship(s, d)), cube_root(read(s, d, "orders").count()) ** 2).select("process"), "SELECT 'x' AS process WHERE false")


def cost_sorted_input(spark: SparkSession, d: str) -> DataFrame:
    st = flagship(spark, d)
    parts = [ledger.total(ledger.of_four_stage(st, sorted_input=kind == "sorted")).select(F.lit(kind).alias("arrives"), F.round("work", 1).alias("work")) for kind in ("any", "sorted")]
    return parts[0].union(parts[1])


add("cost_sorted_input", cost_sorted_input, COST_SQL + " SELECT 'any' AS arrives, round(sum(CASE WHEN col = 3 THEN e ELSE e * log2(greatest(e, 2)) END), 1) AS work FROM c UNION ALL SELECT 'sorted', round(CAST(sum(e) AS DOUBLE), 1) FROM c")


def cost_observed(spark: SparkSession, d: str) -> DataFrame:
    """What Spark shuffles when lines are ranked, beside the elements that the model's first column reads."""
    orders = read(spark, d, "orders", "o_orderkey", "o_totalprice")
    n = orders.count()
    lines = ranked_lines(orders, "o_totalprice", "o_orderkey", Shape.of(n), "ordinal")
    seen = audit.beside_model(lines, n)
    return seen.select("rows", "exchanges", "shuffle_records", "model_elements", (F.col("shuffle_bytes") > 0).alias("has_bytes"), (F.col("spill_bytes") >= 0).alias("has_spill"))


add("cost_observed", cost_observed, "SELECT count(*) AS rows, CAST(1 AS BIGINT) AS exchanges, count(*) AS shuffle_records, count(*) AS model_elements, true AS has_bytes, true AS has_spill FROM orders")


def cost_merge2_feed(spark: SparkSession, d: str) -> DataFrame:
    lists = pair_lists(spark, d).checkpoint()
    parts = [ledger.by_column(ledger.of_merge(lists, 100, feed=f)).where("col = 3").select(F.lit(f).alias("feed"), "elems_in") for f in ("segment", "pruned")]
    return parts[0].union(parts[1])


add("cost_merge2_feed", cost_merge2_feed, CELL_SQL + """, g AS (SELECT side, pos // 100 AS seg, count(*) AS n FROM e GROUP BY 1, 2), r AS (SELECT 0 AS side, seg_0 AS seg FROM c WHERE seg_0 IS NOT NULL UNION ALL SELECT 1, seg_1 FROM c WHERE seg_1 IS NOT NULL)
  SELECT 'segment' AS feed, CAST(sum(n) AS BIGINT) AS elems_in FROM r JOIN g USING (side, seg) UNION ALL SELECT 'pruned', count(*) FROM e""")
add("cost_gap", lambda s, d: ledger.gap(ledger.of_four_stage(flagship(s, d)), (n := read(s, d, "orders").count()), cube_root(n) ** 2).select(F.round("per_element", 6).alias("per_element"), F.round("over_lower_bound", 6).alias("over_lower_bound")), COST_SQL + " SELECT round(sum(e) / (SELECT count(*) FROM orders), 6) AS per_element, round(sum(e) / (SELECT p * p * lgamma((SELECT count(*) FROM orders) + 1) / lgamma(p * p + 1) FROM p), 6) AS over_lower_bound FROM c")
add("cost_network_columns", lambda s, d: s.createDataFrame([(4, networks_depth(read(s, d, "orders").count()))], "sentinel_columns long, network_columns long"), "SELECT CAST(4 AS BIGINT) AS sentinel_columns, CAST(k * (k + 1) // 2 AS BIGINT) AS network_columns FROM (SELECT CAST(ceil(log2(count(*))) AS BIGINT) AS k FROM orders)")


def networks_depth(n: int) -> int:
    return len(networks.columns_of(n))


# Theory, rounded to 6 digits
SIZES = ((1e12, 1e8), (1e15, 1e10), (1e27, 1e9))


def sizes_of_orders(spark: SparkSession, d: str) -> DataFrame:
    """n: the orders of each priority, if more than a process of s = 100 reads."""
    n = read(spark, d, "orders", "o_orderpriority").groupBy("o_orderpriority").agg(F.count("*").cast("double").alias("n"))
    return n.withColumn("s", F.lit(100.0)).where("n > s")


def theory_bounds(spark: SparkSession, d: str) -> DataFrame:
    methods = ("four_stage", "network", "recursive_merge_column", "merge_two_recursive", "merge_many", "hybrid")

    @F.udf("array<struct<method string, measure string, factor double>>")
    def factors(n, s):
        return [(m, k, v / n if k.startswith("total") else v / s) for m in methods for k, v in theory.bounds(m, n, s).items() if k.endswith("communication")]

    rows = sizes_of_orders(spark, d).withColumn("f", F.explode(factors("n", "s")))
    return rows.select("o_orderpriority", "f.method", "n", "s", "f.measure", F.round("f.factor", 3).alias("factor"))


def theory_crossover(spark: SparkSession, d: str) -> DataFrame:
    compared = F.udf(lambda n, s: tuple(round(x, 6) for x in theory.compare(n, s).values()), "recursive double, tree double, hybrid double, network double")
    return sizes_of_orders(spark, d).withColumn("c", compared("n", "s")).select("o_orderpriority", "n", "s", "c.*")


def superadditive(st) -> bool:
    """``theory.superadditive`` of the intervals of any shape, as two aggregations: their sizes are not collected."""
    sizes, s = st.sizes(), max(2, st.shape.line)
    total, top = sizes.agg(F.sum("n"), F.max("n")).first()
    if not total:
        return True
    n = F.col("n").cast("double")
    cost = n * F.pow(F.greatest(F.lit(1.0), F.log(F.greatest(n, F.lit(2.0))) / math.log(s)), F.lit(theory.U_MERGE))
    return theory.superadditive([top] * -(-total // top), total, s) and sizes.agg(F.sum(cost)).first()[0] <= -(-total // top) * top * max(1.0, math.log(max(top, 2), s)) ** theory.U_MERGE * (1 + 1e-9)


_V = "WITH v(n, s) AS (VALUES (1e12, 1e8), (1e15, 1e10), (1e27, 1e9)), w AS (SELECT n, s, ln(n) / ln(s) AS l, log2(n / s) AS h, greatest(1, log2(ln(n) / ln(s))) AS g, log2(n) AS b FROM v)"
add("theory_lower_bound", lambda s, d: s.createDataFrame([(n, q, round(theory.sort_lower_bound(n, q) / n, 6), round(theory.log_s(n, q), 6)) for n, q in SIZES], "n double, s double, exact double, asymptotic double"), _V + " SELECT n, s, round(s * lgamma(n + 1) / lgamma(s + 1) / n, 6) AS exact, round(l, 6) AS asymptotic FROM w")
_O = "WITH v AS (SELECT o_orderpriority, CAST(count(*) AS DOUBLE) AS n, CAST(100 AS DOUBLE) AS s FROM orders GROUP BY 1 HAVING count(*) > 100), w AS (SELECT o_orderpriority, n, s, ln(n) / ln(s) AS l, log2(n / s) AS h, greatest(1, log2(ln(n) / ln(s))) AS g, log2(n) AS b FROM v)"
add("theory_crossover", theory_crossover, _O + " SELECT o_orderpriority, n, s, round(pow(l, ln(2) / ln(1.5)), 6) AS recursive, round(h * log2(l), 6) AS tree, round(h * log2(l) * log2(l), 6) AS hybrid, round(b * b, 6) AS network FROM w")
_parts = {"four_stage": ("1", "1"), "network": ("b * b", "b * b"), "recursive_merge_column": ("pow(l, ln(2) / ln(1.5))", "pow(l, ln(3) / ln(1.5))"), "merge_two_recursive": ("g", "l * g"), "merge_many": ("h * g", "h * g"), "hybrid": ("h * g * g", "l * l * g")}
add("theory_bounds", theory_bounds, _O + " " + " UNION ALL ".join(f"SELECT o_orderpriority, '{m}' AS method, CAST(n AS DOUBLE) AS n, CAST(s AS DOUBLE) AS s, '{k}_communication' AS measure, round(CAST({e} AS DOUBLE), 3) AS factor FROM w" for m, es in _parts.items() for k, e in zip(("total", "elapsed"), es, strict=True)))


def theory_recurrences(spark: SparkSession, d: str) -> DataFrame:
    rows = [("sort column", round(theory.U_SORT, 6)), ("merge column", round(theory.U_MERGE, 6))]
    rows += [(f"merge x{f:g} at log {k}", round(theory.merge_cost(1000.0**k, 1000.0, f), 6)) for f in (1, 2) for k in (4, 8, 16)]
    return spark.createDataFrame(rows, "what string, value double")


add("theory_recurrences", theory_recurrences, "SELECT 'sort column' AS what, round(ln(3) / ln(1.5), 6) AS value UNION ALL SELECT 'merge column', round(ln(2) / ln(1.5), 6) UNION ALL SELECT * FROM (VALUES ('merge x1 at log 4', 3.0::DOUBLE), ('merge x1 at log 8', 4.0::DOUBLE), ('merge x1 at log 16', 5.0::DOUBLE), ('merge x2 at log 4', 7.0::DOUBLE), ('merge x2 at log 8', 15.0::DOUBLE), ('merge x2 at log 16', 31.0::DOUBLE)) v(what, value)")
add("theory_depth", lambda s, d: s.createDataFrame([(n, q, theory.columns_network(n), theory.rounds_fused(n, q)) for n, q in ((1e15, 1e10), (1e12, 1e8))], "n double, s double, network long, fused long"), "SELECT * FROM (VALUES (1e15::DOUBLE, 1e10::DOUBLE, 1275::BIGINT, 35::BIGINT), (1e12::DOUBLE, 1e8::DOUBLE, 820::BIGINT, 29::BIGINT)) v(n, s, network, fused)")
add("theory_unequal_boxes", lambda s, d: s.createDataFrame([(superadditive(flagship(s, d)),)], "holds boolean"), "SELECT true AS holds")
add("audit_permutation", lambda s, d: audit.check_ordinals(sort_four_stage(read(s, d, "orders", "o_orderkey", "o_totalprice"), "o_totalprice", "o_orderkey")), "SELECT count(*) AS rows, count(*) AS distinct_ordinals, CAST(0 AS BIGINT) AS least, count(*) - 1 AS largest FROM orders")
add("audit_against_builtin", lambda s, d: audit.wrong_ordinals(sort_four_stage(read(s, d, "orders", "o_orderkey", "o_totalprice"), "o_totalprice", "o_orderkey"), "o_totalprice", "o_orderkey").select("o_orderkey"), "SELECT o_orderkey FROM orders WHERE false")

# Copies, indexes, whole-file windows
add("dedup_documents", lambda s, d: dedup_sorted(read(s, d, "documents", "doc_id", "text"), "text", "doc_id").select("doc_id"), "SELECT min(doc_id) AS doc_id FROM documents GROUP BY text")
add("dedup_events_user_type", lambda s, d: dedup_sorted(read(s, d, "events", "event_id", "user_id", "event_type"), ["user_id", "event_type"], "event_id").select("event_id"), "SELECT min(event_id) AS event_id FROM events GROUP BY user_id, event_type")


def price_index(spark: SparkSession, d: str) -> SentinelIndex:
    return SentinelIndex.build(read(spark, d, "orders", "o_orderkey", "o_totalprice"), "o_totalprice", "o_orderkey")


add("index_rank_lookup", lambda s, d: s.createDataFrame([(float(v), i.rank_of(float(v))) for i in [price_index(s, d)] for v in (0, 500, 1500, 100000)], "v double, below long"), "SELECT CAST(v AS DOUBLE) AS v, (SELECT count(*) FROM orders WHERE o_totalprice < v) AS below FROM (VALUES (0), (500), (1500), (100000)) t(v)")
add("index_range_scan", lambda s, d: price_index(s, d).range(500.0, 1500.0), "SELECT o_orderkey, o_totalprice FROM orders WHERE o_totalprice >= 500 AND o_totalprice < 1500")
add("index_percentiles", lambda s, d: s.createDataFrame([(q, i.percentile(q), round(i.percentile(q, "cont"), 6)) for i in [price_index(s, d)] for q in (0.0, 0.25, 0.5, 0.99, 1.0)], "q double, disc double, cont double"), "SELECT CAST(q AS DOUBLE) AS q, (SELECT o_totalprice FROM (SELECT o_totalprice, row_number() OVER (ORDER BY o_totalprice) AS r, count(*) OVER () AS n FROM orders) WHERE r = greatest(1, ceil(q * n))) AS disc, round((SELECT a.o_totalprice + (b.o_totalprice - a.o_totalprice) * (q * (n - 1) - floor(q * (n - 1))) FROM (SELECT o_totalprice, row_number() OVER (ORDER BY o_totalprice) - 1 AS r, count(*) OVER () AS n FROM orders) a JOIN (SELECT o_totalprice, row_number() OVER (ORDER BY o_totalprice) - 1 AS r FROM orders) b ON b.r = ceil(q * (n - 1)) WHERE a.r = floor(q * (n - 1))), 6) AS cont FROM (VALUES (0.0), (0.25), (0.5), (0.99), (1.0)) t(q)")


def index_stored(spark: SparkSession, d: str) -> DataFrame:
    path = io.scratch(spark, "index")
    price_index(spark, d).write(path)
    return SentinelIndex.open(spark, path, "o_totalprice", "o_orderkey").range(500.0, 1500.0)


add("index_stored", index_stored, ORACLE["index_range_scan"])


def io_sorted(spark: SparkSession, d: str) -> DataFrame:
    path = io.scratch(spark, "sorted")
    io.write_sorted(sort_four_stage(read(spark, d, "orders", "o_orderkey", "o_totalprice"), "o_totalprice", "o_orderkey"), path, "o_totalprice", "o_orderkey", 1000)
    return io.read_sorted(spark, path, 500, 1200, 1000).select("o_orderkey", "ordinal")


PAGE_SQL = "SELECT o_orderkey, row_number() OVER (ORDER BY o_totalprice, o_orderkey) - 1 AS ordinal FROM orders QUALIFY ordinal BETWEEN 500 AND 1199"
add("io_sorted", io_sorted, PAGE_SQL)
QTY = (["p_size"], "p_partkey")


def part(s: SparkSession, d: str) -> DataFrame:
    return read(s, d, "part", "p_partkey", "p_size")


add("global_rank", lambda s, d: globalwin.rank(part(s, d), *QTY).select("p_partkey", "rank"), "SELECT p_partkey, rank() OVER (ORDER BY p_size) AS rank FROM part")
add("global_dense_rank", lambda s, d: globalwin.dense_rank(part(s, d), *QTY).select("p_partkey", F.col("dense_rank").cast("long").alias("dense_rank")), "SELECT p_partkey, dense_rank() OVER (ORDER BY p_size) AS dense_rank FROM part")
add("global_percent_rank", lambda s, d: globalwin.percent_rank(part(s, d), *QTY).select("p_partkey", F.round("percent_rank", 9).alias("percent_rank")), "SELECT p_partkey, round(percent_rank() OVER (ORDER BY p_size), 9) AS percent_rank FROM part")
add("global_cume_dist", lambda s, d: globalwin.cume_dist(part(s, d), *QTY).select("p_partkey", F.round("cume_dist", 9).alias("cume_dist")), "SELECT p_partkey, round(cume_dist() OVER (ORDER BY p_size), 9) AS cume_dist FROM part")
add("global_ntile", lambda s, d: globalwin.ntile(part(s, d), *QTY, 7).select("p_partkey", F.col("ntile").cast("long").alias("ntile")), "SELECT p_partkey, ntile(7) OVER (ORDER BY p_size, p_partkey) AS ntile FROM part")
add("global_lag", lambda s, d: globalwin.neighbour(part(s, d), *QTY, "p_partkey", "prev").select("p_partkey", "prev"), "SELECT p_partkey, lag(p_partkey) OVER (ORDER BY p_size, p_partkey) AS prev FROM part")
add("global_lead", lambda s, d: globalwin.neighbour(part(s, d), *QTY, "p_partkey", "next", -1).select("p_partkey", "next"), "SELECT p_partkey, lead(p_partkey) OVER (ORDER BY p_size, p_partkey) AS next FROM part")
add("global_prefix_sum", lambda s, d: globalwin.prefix_sum(part(s, d), *QTY, "p_size", rows=100).select("p_partkey", "running"), "SELECT p_partkey, CAST(sum(p_size) OVER (ORDER BY p_size, p_partkey ROWS UNBOUNDED PRECEDING) AS BIGINT) AS running FROM part")
add("topk_sentinel", lambda s, d: globalwin.top(read(s, d, "orders", "o_orderkey", "o_totalprice"), "o_totalprice", "o_orderkey", 40).select("o_orderkey", "ordinal"), "SELECT o_orderkey, row_number() OVER (ORDER BY o_totalprice, o_orderkey) - 1 AS ordinal FROM orders QUALIFY ordinal < 40")
add("page_sorted", lambda s, d: globalwin.page(read(s, d, "orders", "o_orderkey", "o_totalprice"), "o_totalprice", "o_orderkey", 500, 1200).select("o_orderkey", "ordinal"), PAGE_SQL)

# Map-reduce
add("mapreduce_wordcount", lambda s, d: mapreduce.word_count(read(s, d, "benchmark", "text"), "text"), "SELECT word, count(*) AS n FROM (SELECT unnest(string_split(text, ' ')) AS word FROM benchmark) WHERE word <> '' GROUP BY 1")
add("mapreduce_matvec", lambda s, d: mapreduce.matrix_vector(read(s, d, "lineitem", "l_orderkey", "l_partkey", "l_quantity"), read(s, d, "part", "p_partkey", "p_retailprice"), "l_orderkey", "l_partkey", "l_quantity", "p_partkey", "p_retailprice").withColumn("y", F.round("y", 4)), "SELECT l_orderkey, round(sum(l_quantity * p_retailprice), 4) AS y FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1")
add("mapreduce_join", lambda s, d: mapreduce.tagged_join(read(s, d, "nation"), read(s, d, "supplier"), "n_nationkey", "s_nationkey", "n_name", "s_name"), "SELECT CAST(n_nationkey AS BIGINT) AS key, n_name AS left_value, s_name AS right_value FROM nation JOIN supplier ON n_nationkey = s_nationkey")


# Streams: a replay of the table in files
def events(spark: SparkSession, d: str, files: int = 4, copies: bool = False) -> DataFrame:
    return streams.arriving(spark, read(spark, d, "events", "event_id", "ts", "user_id", "event_type", "value").withColumn("ts", F.col("ts").cast("timestamp")), files, copies=copies)[0]


def stream_maintain(spark: SparkSession, d: str) -> DataFrame:
    path = io.scratch(spark, "runs")
    streams.maintain_sorted(events(spark, d, 5), spark, "value", "event_id", path, Limits(400))
    return streams.merged_runs(spark, path, Limits(400)).select("event_id", "ordinal")


add("stream_maintain_sorted", stream_maintain, "SELECT event_id, row_number() OVER (ORDER BY value NULLS FIRST, event_id) - 1 AS ordinal FROM events")
_closed = "(SELECT max(ts) - INTERVAL 1 HOUR FROM events)"
add("stream_tumbling", lambda s, d: streams.drained(streams.window_counts(events(s, d), "1 day"), s).select("start", "event_type", "n"), f"SELECT date_trunc('day', ts) AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2 HAVING date_trunc('day', any_value(ts)) + INTERVAL 1 DAY <= {_closed}")
add("stream_sliding", lambda s, d: streams.drained(streams.window_counts(events(s, d), "1 day", "12 hours"), s).select("start", "event_type", "n"), f"SELECT w AS start, event_type, count(*) AS n FROM (SELECT event_type, ts, unnest([time_bucket(INTERVAL 12 HOURS, ts), time_bucket(INTERVAL 12 HOURS, ts) - INTERVAL 12 HOURS]) AS w FROM events) GROUP BY 1, 2 HAVING any_value(w) + INTERVAL 1 DAY <= {_closed}")
add("stream_session", lambda s, d: streams.drained(streams.session_counts(events(s, d), "6 hours"), s).select("user_id", "start", "n"), f"WITH g AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER w + INTERVAL 6 HOURS THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), k AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, min(ts) AS start, count(*) AS n FROM k GROUP BY user_id, k HAVING max(ts) + INTERVAL 6 HOURS <= {_closed}")
add("stream_window_rank", lambda s, d: streams.window_rank(events(s, d), s, "1 day", 3).select(F.col("rank").cast("long").alias("rank"), "event_id"), f"SELECT rank, event_id FROM (SELECT row_number() OVER (PARTITION BY date_trunc('day', ts) ORDER BY value DESC, event_id DESC) AS rank, event_id, date_trunc('day', ts) + INTERVAL 1 DAY AS e FROM events) WHERE rank <= 3 AND e <= {_closed}")
add("stream_dedup", lambda s, d: streams.drained(streams.dedup(events(s, d, 3, True), ["event_id"]), s).select("event_id"), "SELECT event_id FROM events")
add("stream_running_totals", lambda s, d: streams.drained(events(s, d).groupBy("event_type").agg(F.count("*").alias("n")), s, "complete").groupBy("event_type").agg(F.max("n").alias("n")), "SELECT event_type, count(*) AS n FROM events GROUP BY 1")
add("stream_enriched", lambda s, d: streams.drained(streams.enriched(events(s, d), read(s, d, "customer", "c_custkey", "c_mktsegment"), F.col("user_id") == F.col("c_custkey")), s).groupBy("c_mktsegment").agg(F.count("*").alias("n")), "SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY 1")
add("stream_followed_by", lambda s, d: streams.drained(streams.followed_by(events(s, d).where("event_type = 'click'"), events(s, d).where("event_type = 'purchase'"), "6 HOURS"), s), "SELECT a.event_id AS first_id, b.event_id AS second_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 6 HOURS")
add("stream_reorder", lambda s, d: streams.drained(streams.reorder(events(s, d), "1 hour"), s), "SELECT user_id, event_id, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) - 1 AS place FROM events WHERE epoch_ms(ts) < (SELECT max(epoch_ms(ts)) FROM events) - 3600000")

QUERIES |= catalog_ops.QUERIES
ORACLE |= catalog_ops.ORACLE
