"""Supporting operators, each a thin use of Spark's own, with the SQL that says the same."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions import sql as surface
from ..operators import joins
from ..operators.lines import attach_ordinals
from ..sources import tables as io

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE: dict[str, str] = {}


def op(sql: str | None):
    """Registers a query under its function's name, beside its SQL."""

    def keep(f):
        QUERIES[f.__name__] = lambda spark, d: f(lambda name: spark.read.parquet(f"{d}/{name}.parquet"))
        if sql:
            ORACLE[f.__name__] = sql
        return f

    return keep


def same(name: str, sql: str, spark_sql: str | None = None, *used: str) -> None:
    """Registers a query that Spark SQL says itself."""

    def run(spark: SparkSession, d: str) -> DataFrame:
        text = spark_sql or sql
        for t in used:
            text = text.replace("{" + t + "}", f"parquet.`{d}/{t}.parquet`")
        return spark.sql(text)

    QUERIES[name], ORACLE[name] = run, sql.replace("{", "").replace("}", "")


c = F.col


@op("SELECT o_orderkey, o_totalprice * 2 AS double_price, CAST(o_custkey AS BIGINT) AS customer FROM orders")
def ops_project(t):
    return t("orders").select("o_orderkey", (c("o_totalprice") * 2).alias("double_price"), c("o_custkey").alias("customer"))


@op("SELECT o_orderkey FROM orders WHERE o_totalprice > 1000 AND (o_orderstatus = 'F' OR NOT o_orderstatus = 'O')")
def ops_filter_logic(t):
    return t("orders").where((c("o_totalprice") > 1000) & ((c("o_orderstatus") == "F") | ~(c("o_orderstatus") == "O"))).select("o_orderkey")


@op("SELECT p_partkey FROM part WHERE p_size IN (1, 5, 9) OR p_size BETWEEN 20 AND 30")
def ops_filter_sets(t):
    return t("part").where(c("p_size").isin(1, 5, 9) | c("p_size").between(20, 30)).select("p_partkey")


@op("SELECT c_custkey FROM customer WHERE c_name LIKE '%1%' AND regexp_matches(c_name, '[0-9]+$')")
def ops_filter_text(t):
    return t("customer").where(c("c_name").like("%1%") & c("c_name").rlike("[0-9]+$")).select("c_custkey")


@op("SELECT o_orderkey FROM orders WHERE o_orderstatus IS NOT NULL AND NOT (o_orderstatus IS NOT DISTINCT FROM 'O')")
def ops_filter_null(t):
    return t("orders").where(c("o_orderstatus").isNotNull() & ~c("o_orderstatus").eqNullSafe("O")).select("o_orderkey")


@op("SELECT o_orderkey FROM orders WHERE o_orderkey % 25 = 0")
def ops_filter_modulus(t):
    return t("orders").where(c("o_orderkey") % 25 == 0).select("o_orderkey")


@op("SELECT o_orderkey, CASE WHEN o_totalprice > 1000 THEN 'high' WHEN o_totalprice > 100 THEN 'mid' ELSE 'low' END AS band, coalesce(nullif(o_orderstatus, 'O'), 'open') AS state FROM orders")
def ops_case(t):
    return t("orders").select("o_orderkey", F.when(c("o_totalprice") > 1000, "high").when(c("o_totalprice") > 100, "mid").otherwise("low").alias("band"), F.coalesce(F.nullif(c("o_orderstatus"), F.lit("O")), F.lit("open")).alias("state"))


same("ops_range", "SELECT p_partkey, CAST(i AS BIGINT) AS i, CAST(i * i AS BIGINT) AS sq FROM (SELECT p_partkey, unnest(range(0, p_size)) AS i FROM {part})", "SELECT p_partkey, i, i * i AS sq FROM (SELECT p_partkey, explode(sequence(0L, p_size - 1L)) AS i FROM {part} WHERE p_size > 0)", "part")


@op("SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name")
def ops_join_broadcast(t):
    return joins.join(t("customer"), t("nation"), c("c_nationkey") == c("n_nationkey"), strategy="broadcast").groupBy("n_name").agg(F.count("*").alias("n"))


for _kind, _strategy in (("smj", "merge"), ("shj", "hash")):

    def _join(t, strategy=_strategy):
        return joins.join(t("lineitem"), t("orders"), c("l_orderkey") == c("o_orderkey"), strategy=strategy).groupBy("o_orderpriority").agg(F.count("*").alias("n"), F.sum("l_linenumber").alias("s"))

    _join.__name__ = f"ops_join_{_kind}"
    op("SELECT o_orderpriority, count(*) AS n, CAST(sum(l_linenumber) AS BIGINT) AS s FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")(_join)


@op("WITH b AS (SELECT range AS k FROM range(1, 20)), x AS (SELECT p_partkey, p_retailprice FROM part) SELECT p_partkey, CAST((SELECT count(*) FROM b WHERE b.k * 100 < p_retailprice) AS BIGINT) AS interval FROM x")
def ops_range_assign(t):
    p = t("part").select("p_partkey", "p_retailprice")
    bounds = p.sparkSession.range(1, 20).select((c("id") * 100.0).alias("bound"))
    return joins.range_assign(p, "p_retailprice", bounds, "bound").select("p_partkey", "interval")


@op("SELECT p_partkey, CAST(k AS BIGINT) AS band FROM part JOIN range(0, 30) r(k) ON p_retailprice >= k * 100 AND p_retailprice < (k + 1) * 100")
def ops_join_range(t):
    p = t("part")
    bands = p.sparkSession.range(0, 30).withColumnRenamed("id", "band")
    return p.join(F.broadcast(bands), (c("p_retailprice") >= c("band") * 100) & (c("p_retailprice") < (c("band") + 1) * 100)).select("p_partkey", "band")


@op("SELECT e.event_id, (SELECT max(o.o_orderdate) FROM orders o WHERE o.o_custkey = e.user_id AND o.o_orderdate <= e.ts) AS last_order FROM events e")
def ops_asof(t):
    o = t("orders").select("o_custkey", "o_orderdate")
    return joins.asof(t("events").select("event_id", "user_id", "ts"), o.withColumn("d", c("o_orderdate")), "ts", "o_orderdate", ("user_id", "o_custkey"), "d", "last_order").select("event_id", "last_order")


@op("WITH s AS (SELECT s_suppkey AS k, s_acctbal AS a, s_acctbal + 5 AS b FROM supplier) SELECT c_custkey, k FROM customer JOIN s ON c_acctbal >= a AND c_acctbal < b")
def ops_interval(t):
    spans = t("supplier").select(c("s_suppkey").alias("k"), c("s_acctbal").alias("a"), (c("s_acctbal") + 5).alias("b"))
    return joins.interval_join(t("customer").select("c_custkey", "c_acctbal"), spans, "c_acctbal", "a", "b", 5.0).select("c_custkey", "k")


for _how, _sql in (
    ("left", "SELECT c_custkey, CAST(count(o_orderkey) AS BIGINT) AS n FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY 1"),
    ("right", "SELECT c_custkey, CAST(count(o_orderkey) AS BIGINT) AS n FROM customer RIGHT JOIN orders ON c_custkey = o_custkey GROUP BY 1"),
    ("full", "SELECT c_custkey, CAST(count(o_orderkey) AS BIGINT) AS n FROM customer FULL JOIN orders ON c_custkey = o_custkey GROUP BY 1"),
    ("left_semi", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE c_custkey = o_custkey)"),
    ("left_anti", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE c_custkey = o_custkey AND o_orderpriority = '1-URGENT')"),
):

    def _outer(t, how=_how):
        on = c("c_custkey") == c("o_custkey")
        j = joins.join(t("customer"), t("orders"), on & (c("o_orderpriority") == "1-URGENT") if how == "left_anti" else on, how)
        return j.select("c_custkey") if "_" in how else j.groupBy("c_custkey").agg(F.count("o_orderkey").alias("n"))

    _outer.__name__ = f"ops_join_{_how.removeprefix('left_')}"
    op(_sql)(_outer)


@op("SELECT r_name, n_name FROM region CROSS JOIN nation")
def ops_join_cross(t):
    return t("region").crossJoin(t("nation")).select("r_name", "n_name")


@op("SELECT a.n_nationkey AS a, b.n_nationkey AS b FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")
def ops_join_self(t):
    a, b = t("nation").alias("a"), t("nation").alias("b")
    return a.join(b, (c("a.n_regionkey") == c("b.n_regionkey")) & (c("a.n_nationkey") < c("b.n_nationkey"))).select(c("a.n_nationkey").alias("a"), c("b.n_nationkey").alias("b"))


same("ops_join_lateral", "SELECT r_regionkey, n FROM {region}, LATERAL (SELECT count(*) AS n FROM {nation} WHERE n_regionkey = r_regionkey) x", None, "region", "nation")


@op("SELECT c_nationkey AS k FROM customer UNION ALL SELECT s_nationkey FROM supplier")
def ops_union(t):
    return t("customer").select(c("c_nationkey").alias("k")).unionByName(t("supplier").select(c("s_nationkey").alias("k")))


@op("SELECT c_nationkey AS k FROM customer INTERSECT ALL SELECT s_nationkey FROM supplier")
def ops_intersect(t):
    return t("customer").select(c("c_nationkey").alias("k")).intersectAll(t("supplier").select(c("s_nationkey").alias("k")))


@op("SELECT c_nationkey AS k FROM customer EXCEPT ALL SELECT s_nationkey FROM supplier")
def ops_except(t):
    return t("customer").select(c("c_nationkey").alias("k")).exceptAll(t("supplier").select(c("s_nationkey").alias("k")))


@op("SELECT l_returnflag, count(*) AS n, CAST(sum(l_linenumber) AS BIGINT) AS s, min(l_quantity) AS lo, max(l_quantity) AS hi, round(avg(l_quantity), 6) AS mean, round(stddev_samp(l_quantity), 6) AS sd FROM lineitem GROUP BY 1")
def ops_agg_basic(t):
    return t("lineitem").groupBy("l_returnflag").agg(F.count("*").alias("n"), F.sum("l_linenumber").alias("s"), F.min("l_quantity").alias("lo"), F.max("l_quantity").alias("hi"), F.round(F.avg("l_quantity"), 6).alias("mean"), F.round(F.stddev("l_quantity"), 6).alias("sd"))


@op("SELECT p_brand, max(p_name) AS last_name, min(p_name) AS first_name FROM part GROUP BY 1")
def ops_agg_sorted(t):
    return t("part").groupBy("p_brand").agg(F.max("p_name").alias("last_name"), F.min("p_name").alias("first_name"))


@op("SELECT count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM lineitem")
def ops_distinct(t):
    return t("lineitem").agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_suppkey").alias("suppliers"))


@op("SELECT count(DISTINCT l_partkey) AS parts, true AS near FROM lineitem")
def ops_distinct_approx(t):
    """The sketch is held to five times its standard error."""
    both = t("lineitem").agg(F.countDistinct("l_partkey").alias("parts"), F.approx_count_distinct("l_partkey", 0.02).alias("about"))
    return both.select("parts", (F.abs(F.col("about") - F.col("parts")) <= 0.1 * F.col("parts")).alias("near"))


for _name, _by in (("rollup", "ROLLUP (l_returnflag, l_linestatus)"), ("cube", "CUBE (l_returnflag, l_linestatus)")):

    def _grouped(t, kind=_name):
        return getattr(t("lineitem"), kind)("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.grouping_id().cast("long").alias("g"))

    _grouped.__name__ = f"ops_{_name}"
    op(f"SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(grouping_id(l_returnflag, l_linestatus) AS BIGINT) AS g FROM lineitem GROUP BY {_by}")(_grouped)


same("ops_gsets", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM {lineitem} GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())", None, "lineitem")
same("ops_having", "SELECT l_partkey, count(*) FILTER (WHERE l_quantity > 25) AS n FROM {lineitem} GROUP BY l_partkey HAVING count(*) > 30", None, "lineitem")


@op("SELECT l_returnflag, CAST(count(*) FILTER (WHERE l_linestatus = 'F') AS BIGINT) AS F, CAST(count(*) FILTER (WHERE l_linestatus = 'O') AS BIGINT) AS O FROM lineitem GROUP BY 1")
def ops_pivot(t):
    p = t("lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.count("l_orderkey"))
    return p.na.fill(0)


@op("SELECT c_custkey, 'c_nationkey' AS name, CAST(c_nationkey AS BIGINT) AS value FROM customer UNION ALL SELECT c_custkey, 'size', CAST(length(c_name) AS BIGINT) FROM customer")
def ops_unpivot(t):
    d = t("customer").select("c_custkey", c("c_nationkey").cast("long").alias("c_nationkey"), F.length("c_name").cast("long").alias("size"))
    return d.unpivot("c_custkey", ["c_nationkey", "size"], "name", "value")


@op("SELECT l_returnflag, quantile_cont(l_quantity, 0.5) AS median, quantile_cont(l_quantity, 0.9) AS p90 FROM lineitem GROUP BY 1")
def ops_percentile(t):
    return t("lineitem").groupBy("l_returnflag").agg(F.percentile("l_quantity", F.lit(0.5)).alias("median"), F.percentile("l_quantity", F.lit(0.9)).alias("p90"))


@op("SELECT c_nationkey, array_to_string(list_sort(list(c_custkey)), ',') AS ids FROM customer GROUP BY 1")
def ops_collect(t):
    return t("customer").groupBy("c_nationkey").agg(F.concat_ws(",", F.array_sort(F.collect_list("c_custkey")).cast("array<string>")).alias("ids"))


@op("SELECT c_custkey, row_number() OVER w AS rn, rank() OVER (PARTITION BY c_nationkey ORDER BY c_mktsegment) AS rk, dense_rank() OVER (PARTITION BY c_nationkey ORDER BY c_mktsegment) AS dr, CAST(ntile(4) OVER w AS BIGINT) AS nt, round(percent_rank() OVER w, 9) AS pr, round(cume_dist() OVER w, 9) AS cd FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_custkey)")
def ops_win_rank(t):
    w, v = Window.partitionBy("c_nationkey").orderBy("c_custkey"), Window.partitionBy("c_nationkey").orderBy("c_mktsegment")
    return t("customer").select("c_custkey", F.row_number().over(w).cast("long").alias("rn"), F.rank().over(v).cast("long").alias("rk"), F.dense_rank().over(v).cast("long").alias("dr"), F.ntile(4).over(w).cast("long").alias("nt"), F.round(F.percent_rank().over(w), 9).alias("pr"), F.round(F.cume_dist().over(w), 9).alias("cd"))


@op("SELECT event_id, lag(event_id) OVER w AS prev, lead(event_id, 2) OVER w AS next2, first_value(event_id) OVER w AS first_id, nth_value(event_id, 3) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS third FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id)")
def ops_win_lag(t):
    w = Window.partitionBy("user_id").orderBy("event_id")
    full = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return t("events").select("event_id", F.lag("event_id").over(w).alias("prev"), F.lead("event_id", 2).over(w).alias("next2"), F.first("event_id").over(w).alias("first_id"), F.nth_value("event_id", 3).over(full).alias("third"))


@op("SELECT o_orderkey, CAST(sum(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS BIGINT) AS run, CAST(count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS BETWEEN 2 PRECEDING AND 1 FOLLOWING) AS BIGINT) AS near FROM orders")
def ops_win_running(t):
    w = Window.partitionBy("o_custkey").orderBy("o_orderkey")
    return t("orders").select("o_orderkey", F.sum("o_orderkey").over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("run"), F.count("*").over(w.rowsBetween(-2, 1)).alias("near"))


@op("SELECT p_partkey, CAST(count(*) OVER (PARTITION BY p_brand ORDER BY p_size RANGE BETWEEN 5 PRECEDING AND 5 FOLLOWING) AS BIGINT) AS near FROM part")
def ops_win_range(t):
    return t("part").select("p_partkey", F.count("*").over(Window.partitionBy("p_brand").orderBy("p_size").rangeBetween(-5, 5)).alias("near"))


@op("SELECT o_orderkey FROM orders ORDER BY o_totalprice, o_orderkey LIMIT 10 OFFSET 5")
def ops_limit(t):
    return t("orders").orderBy("o_totalprice", "o_orderkey").offset(5).limit(10).select("o_orderkey")


@op("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25")
def ops_topk(t):
    return t("orders").orderBy(c("o_totalprice").desc(), "o_orderkey").limit(25).select("o_orderkey", "o_totalprice")


@op("SELECT o_custkey, o_orderkey FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS k FROM orders) WHERE k <= 2")
def ops_topk_group(t):
    k = F.row_number().over(Window.partitionBy("o_custkey").orderBy(c("o_totalprice").desc(), "o_orderkey"))
    return t("orders").withColumn("k", k).where("k <= 2").select("o_custkey", "o_orderkey")


same("ops_bits", "SELECT o_orderkey, CAST(o_orderkey >> 3 AS BIGINT) AS r, CAST((o_orderkey & 255) << 2 AS BIGINT) AS l, CAST(o_orderkey & 21 AS BIGINT) AS a, CAST(o_orderkey | 21 AS BIGINT) AS o, CAST(xor(o_orderkey, 21) AS BIGINT) AS x, CAST(bit_count(o_orderkey) AS BIGINT) AS n FROM orders", "SELECT o_orderkey, shiftright(o_orderkey, 3) AS r, shiftleft(o_orderkey & 255, 2) AS l, o_orderkey & 21L AS a, o_orderkey | 21L AS o, o_orderkey ^ 21L AS x, CAST(bit_count(o_orderkey) AS BIGINT) AS n FROM {orders}", "orders")
same("ops_math", "SELECT p_partkey, CAST(floor(p_retailprice) AS BIGINT) AS f, CAST(ceil(p_retailprice) AS BIGINT) AS c, round(log2(p_retailprice), 6) AS l, round(pow(p_size, 1.5), 6) AS p, round(sqrt(p_retailprice), 6) AS s, round(cbrt(p_retailprice), 6) AS q, greatest(p_size, 10) AS g, least(p_size, 10) AS m FROM part", "SELECT p_partkey, floor(p_retailprice) AS f, ceil(p_retailprice) AS c, round(log2(p_retailprice), 6) AS l, round(pow(p_size, 1.5), 6) AS p, round(sqrt(p_retailprice), 6) AS s, round(cbrt(p_retailprice), 6) AS q, greatest(p_size, 10) AS g, least(p_size, 10) AS m FROM {part}", "part")
same("ops_string", "SELECT c_custkey, upper(c_name) AS u, substring(c_name, 2, 5) AS s, lpad(CAST(c_custkey AS VARCHAR), 8, '0') AS l, regexp_extract(c_name, '[0-9]+') AS d, replace(c_name, 'C', 'k') AS r, md5(c_name) AS m, CAST(levenshtein(c_name, c_mktsegment) AS BIGINT) AS v, CAST(instr(c_name, '#') AS BIGINT) AS i, translate(c_mktsegment, 'AE', 'xy') AS t FROM customer", "SELECT c_custkey, upper(c_name) AS u, substring(c_name, 2, 5) AS s, lpad(CAST(c_custkey AS STRING), 8, '0') AS l, regexp_extract(c_name, '[0-9]+', 0) AS d, replace(c_name, 'C', 'k') AS r, md5(c_name) AS m, CAST(levenshtein(c_name, c_mktsegment) AS BIGINT) AS v, CAST(instr(c_name, '#') AS BIGINT) AS i, translate(c_mktsegment, 'AE', 'xy') AS t FROM {customer}", "customer")
same("ops_date", "SELECT o_orderkey, CAST(date_trunc('month', o_orderdate) AS TIMESTAMP) AS m, CAST(year(o_orderdate) AS BIGINT) AS y, CAST(datediff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS BIGINT) AS d, CAST(epoch_us(o_orderdate) AS BIGINT) AS us FROM orders", "SELECT o_orderkey, date_trunc('month', o_orderdate) AS m, CAST(year(o_orderdate) AS BIGINT) AS y, CAST(datediff(o_orderdate, DATE '1992-01-01') AS BIGINT) AS d, unix_micros(CAST(o_orderdate AS TIMESTAMP)) AS us FROM {orders}", "orders")
same("ops_array", "SELECT vec_id, CAST(len(embedding) AS BIGINT) AS n, CAST(list_max(embedding) AS DOUBLE) AS hi, CAST(list_min(embedding[1:8]) AS DOUBLE) AS lo, CAST(len(list_filter(embedding, lambda x: x > 0)) AS BIGINT) AS pos FROM embeddings", "SELECT vec_id, CAST(size(embedding) AS BIGINT) AS n, CAST(array_max(embedding) AS DOUBLE) AS hi, CAST(array_min(slice(embedding, 1, 8)) AS DOUBLE) AS lo, CAST(size(filter(embedding, x -> x > 0)) AS BIGINT) AS pos FROM {embeddings}", "embeddings")
same("ops_array_explode", "SELECT vec_id, CAST(i - 1 AS BIGINT) AS pos, CAST(embedding[i] AS DOUBLE) AS x FROM embeddings, range(1, 65) r(i)", "SELECT vec_id, CAST(pos AS BIGINT) AS pos, CAST(col AS DOUBLE) AS x FROM (SELECT vec_id, posexplode(embedding) FROM {embeddings})", "embeddings")
same("ops_json", "SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events", "SELECT event_id, CAST(get_json_object(props, '$.k') AS BIGINT) AS k FROM {events}", "events")
same("ops_json_struct", "SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events", "SELECT event_id, from_json(props, 'k BIGINT').k AS k FROM {events}", "events")
same("ops_map", "SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) + 1 AS k, CAST(2 AS BIGINT) AS n FROM events", "SELECT event_id, m['k'] AS k, CAST(size(map_concat(m, map('z', 0L))) AS BIGINT) AS n FROM (SELECT event_id, transform_values(from_json(props, 'map<string,bigint>'), (k, v) -> v + 1) AS m FROM {events})", "events")
same("ops_minmax_by", "SELECT o_custkey, arg_max(o_orderkey, struct_pack(p := o_totalprice, k := o_orderkey)) AS best, arg_min(o_orderkey, struct_pack(p := o_totalprice, k := o_orderkey)) AS least, CAST(count_if(o_totalprice > 1000) AS BIGINT) AS n FROM orders GROUP BY 1", "SELECT o_custkey, max_by(o_orderkey, struct(o_totalprice, o_orderkey)) AS best, min_by(o_orderkey, struct(o_totalprice, o_orderkey)) AS least, count_if(o_totalprice > 1000) AS n FROM {orders} GROUP BY 1", "orders")
same("ops_struct", "SELECT o_orderkey FROM orders WHERE (o_orderpriority, o_orderkey) < ('2', 100)", "SELECT o_orderkey FROM {orders} WHERE struct(o_orderpriority AS a, o_orderkey AS b) < struct('2' AS a, 100L AS b)", "orders")


def _round_trip(fmt: str, table: str, schema: str, **options: str):
    def run(spark: SparkSession, d: str) -> DataFrame:
        df = spark.read.parquet(f"{d}/{table}.parquet")
        path = io.scratch(spark, fmt)
        io.write(df, fmt, path, **options)
        return io.read(spark, fmt, path, T.StructType.fromDDL(schema), **options)

    QUERIES[f"io_{fmt}"], ORACLE[f"io_{fmt}"] = run, f"SELECT * FROM {table}"


_round_trip("csv", "nation", "n_nationkey int, n_name string, n_regionkey int", header="true")
_round_trip("json", "region", "r_regionkey int, r_name string")
_round_trip("orc", "part", "p_partkey long, p_name string, p_brand string, p_type string, p_size int, p_retailprice double")
_round_trip("parquet", "supplier", "s_suppkey long, s_name string, s_nationkey int, s_acctbal double")


def io_text(spark: SparkSession, d: str) -> DataFrame:
    path = io.scratch(spark, "text")
    spark.read.parquet(f"{d}/nation.parquet").select("n_name").write.text(path)
    return spark.read.text(path).withColumnRenamed("value", "n_name")


def io_bucketed(spark: SparkSession, d: str) -> DataFrame:
    io.write_bucketed(spark.read.parquet(f"{d}/customer.parquet"), "bucketed_customer", "c_custkey", 4)
    return spark.table("bucketed_customer").groupBy("c_mktsegment").agg(F.count("*").alias("n"))


def io_permutation(spark: SparkSession, d: str) -> DataFrame:
    """The orders dealt to places in adversarial order: every order gets one, and every place is taken once."""
    orders = attach_ordinals(spark.read.parquet(f"{d}/orders.parquet").select("o_orderkey"), "place")
    n = orders.count()
    p = io.permutation(spark, n, "random", 3, max(4, n >> 18))
    dealt = orders.join(p, F.col("place") == F.col("id"))
    return dealt.agg(F.countDistinct("x").alias("values"), F.countDistinct("o_orderkey").alias("orders"), F.min("x").alias("lo"), F.max("x").alias("hi"))


def udtf_network(spark: SparkSession, d: str) -> DataFrame:
    surface.register(spark)
    return spark.sql("SELECT CAST(col AS BIGINT) AS col, count(*) AS comparators FROM network_columns(16) GROUP BY col")


def udtf_shuffle(spark: SparkSession, d: str) -> DataFrame:
    surface.register(spark)
    return spark.sql("SELECT wire, home FROM k_shuffle(8, 2)")


def udtf_sort(spark: SparkSession, d: str) -> DataFrame:
    surface.register(spark)
    spark.read.parquet(f"{d}/customer.parquet").selectExpr("c_mktsegment AS box", "c_acctbal AS key", "c_custkey AS id").createOrReplaceTempView("boxes_")
    return spark.sql("SELECT id, ordinal FROM sort_ordinals(TABLE(boxes_) PARTITION BY box ORDER BY (key, id))")


def sql_functions(spark: SparkSession, d: str) -> DataFrame:
    surface.register(spark)
    return spark.sql(f"SELECT o_orderkey, wire_rotate(o_orderkey, 3, 40) AS home, line_of(o_orderkey, 25) AS line FROM parquet.`{d}/orders.parquet`")


QUERIES |= {f.__name__: f for f in (io_text, io_bucketed, io_permutation, udtf_network, udtf_shuffle, udtf_sort, sql_functions)}
ORACLE |= {
    "io_text": "SELECT n_name FROM nation",
    "io_bucketed": "SELECT c_mktsegment, count(*) AS n FROM customer GROUP BY 1",
    "io_permutation": "SELECT count(*) AS values, count(DISTINCT o_orderkey) AS orders, CAST(min(i) AS BIGINT) AS lo, CAST(max(i) AS BIGINT) AS hi FROM (SELECT o_orderkey, row_number() OVER () - 1 AS i FROM orders)",
    "udtf_network": "SELECT CAST(i AS BIGINT) AS col, CAST(8 AS BIGINT) AS comparators FROM range(10) r(i)",
    "udtf_shuffle": "SELECT CAST(i AS BIGINT) AS wire, CAST((i >> 2) | ((i << 1) & 7) AS BIGINT) AS home FROM range(8) r(i)",
    "udtf_sort": "SELECT c_custkey AS id, row_number() OVER (PARTITION BY c_mktsegment ORDER BY c_acctbal, c_custkey) - 1 AS ordinal FROM customer",
    "sql_functions": "SELECT o_orderkey, CAST((o_orderkey >> 3) + ((o_orderkey & 7) << 37) AS BIGINT) AS home, CAST(o_orderkey // 625 AS BIGINT) AS line FROM orders",
}
