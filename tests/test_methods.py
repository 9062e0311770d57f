"""Merges, recursion, networks, baselines and trees against plain sorting; theory against its worked figures."""

import random
import re

import pytest
from pyspark.sql import functions as F

from procnet.functions import summary, theory
from procnet.functions.wires import rotate_right, wire_home
from procnet.operators import baselines, globalwin, merge, networks, tree
from procnet.operators.index import SentinelIndex, dedup_sorted
from procnet.operators.four_stage import sort_four_stage
from procnet.operators.recursive import levels, sort_recursive
from procnet.plans import audit
from procnet.plans.limits import Limits
from procnet.plans.network import Network
from procnet.sources.tables import permutation


def lists(spark, a, b):
    left = merge.as_list(spark.createDataFrame([(v, i) for i, v in enumerate(a)], "key long, id long"), "key", "id", 0)
    return left, merge.as_list(spark.createDataFrame([(v, i) for i, v in enumerate(b)], "key long, id long"), "key", "id", 1)


@pytest.mark.parametrize("case", ["random", "empty", "disjoint", "equal", "unequal"])
@pytest.mark.parametrize("how", [{}, {"base": "shortcut"}, {"base": "prefix"}, {"feed": "pruned"}, {"recursive": True}, {"recursive": True, "feed": "segment"}])
def test_merge_two(spark, case, how):
    r = random.Random(4)
    a = [r.randrange(40) for _ in range(45)]
    b = {"random": [r.randrange(40) for _ in range(45)], "empty": [], "disjoint": [100 + i for i in range(30)], "equal": a, "unequal": [5, 5]}[case]
    got = merge.merge_two(*lists(spark, a, b), Limits(4), **how).orderBy("ordinal").collect()
    want = sorted([(v, 0, i) for i, v in enumerate(a)] + [(v, 1, i) for i, v in enumerate(b)])
    assert [(x.key, x.list_no, x.id) for x in got] == want and [x.ordinal for x in got] == list(range(len(want)))


def test_merge_cells_hold_all_their_elements(spark):
    left, right = lists(spark, list(range(0, 90, 2)), list(range(30, 60)))
    both = left.unionByName(right).withColumn("pair", F.lit(0).cast("long")).withColumn("side", F.col("list_no").cast("int")).checkpoint()
    cells = merge.build_cells(merge.rank_sentinels(merge.merge_sentinels(both, 5))).checkpoint()
    fed = merge.feed_segments(both, cells, 5)
    assert fed.groupBy("cell").count().agg(F.max("count")).first()[0] <= 10
    assert fed.where("member").count() == both.count() == fed.where("member").select("x").distinct().count()
    assert fed.count() <= 2 * both.count() + 20


@pytest.mark.parametrize("m", [1, 2, 5])
def test_merge_many(spark, m):
    df = spark.range(60).select((F.xxhash64("id") % 50).alias("key"), "id", (F.col("id") % m).alias("no"))
    out = merge.merge_many(merge.as_list(df, "key", "id", F.col("no")), Limits(6)).orderBy("ordinal").collect()
    assert [(r.key, r.no, r.id) for r in out] == sorted((r.key, r.no, r.id) for r in df.collect())


@pytest.mark.parametrize("cols", [("merge", "sort"), ("sort", "sort"), ("merge", "merge_tree")])
def test_recursive(spark, cols):
    df = spark.range(150).select((F.xxhash64("id") % 40).alias("x"), "id")
    got = sort_recursive(df, "x", "id", Limits(30), *cols).orderBy("ordinal").collect()
    assert [(r.x, r.id) for r in got] == sorted((r.x, r.id) for r in df.collect())
    assert levels(15000, 100) == 2 and levels(15000, 36) == 3 and levels(10, 100) == 0


@pytest.mark.parametrize("how", [{}, {"kind": "odd_even"}, {"fuse": 3}])
@pytest.mark.parametrize("n", [1, 11])
def test_networks(spark, how, n):
    df = spark.range(n).select((F.xxhash64("id") % 5).alias("x"), "id")
    got = networks.sort_network(df, "x", "id", **how).orderBy("ordinal").collect()
    assert [(r.x, r.id) for r in got] == sorted((r.x, r.id) for r in df.collect())


def test_zero_one_principle():
    """Every 0/1 input of 8 wires is sorted by the columns' comparators."""
    for bits in range(256):
        v = [bits >> i & 1 for i in range(8)]
        for stage, bit in networks.columns_of(8):
            for low in range(8):
                if not low >> bit & 1:
                    a, b = low, low | 1 << bit
                    if (v[a] > v[b]) == ((low >> stage) % 2 == 0):
                        v[a], v[b] = v[b], v[a]
        assert v == sorted(v)
    assert len(networks.columns_of(1 << 14)) == 105


def test_gaps_and_baselines(spark):
    df = spark.range(40).select((F.xxhash64("id") % 9).alias("x"), "id").checkpoint()
    want = sorted((r.x, r.id) for r in df.collect())
    frames = [networks.sort_gaps(df, "x", "id"), baselines.sort_single_reducer(df, "x", "id"), baselines.sort_sampled_ranges(df, "x", "id"), baselines.sort_builtin(df, "x", "id"), baselines.sort_oversampled(df, "x", "id", 4, 4)]
    frames.append(merge.sort_merge_runs(df, "x", "id", Limits(7)))
    for f in frames:
        assert [(r.x, r.id) for r in f.orderBy("ordinal").collect()] == want
    assert [len(networks.gaps(n)) for n in (6000, 60000, 600000)] == [60, 93, 133]


def test_pivots_degrade_on_sorted_input(spark):
    df = permutation(spark, 30, "sorted").checkpoint()
    first, rounds, capped = baselines.sort_pivot_rounds(df, "x", "id", 4, "first", cap=10)
    assert capped and rounds == 10 and [r.x for r in first.orderBy("ordinal").collect()] == list(range(30))
    _, rounds, capped = baselines.sort_pivot_rounds(df, "x", "id", 4, "median3", cap=25)
    assert not capped and rounds < 10


@pytest.mark.parametrize("kind", ["random", "sorted", "reversed", "organ-pipe"])
def test_permutations(spark, kind):
    assert sorted(r.x for r in permutation(spark, 101, kind, 5).collect()) == list(range(101))


def test_tree(spark):
    df = spark.range(1000).select("id", (F.col("id") % 7).alias("k"))
    assert tree.tree_reduce(df, "id", Limits(10), pos="id").first().value == 499500
    assert {r.k: r.value for r in tree.tree_reduce(df, "id", Limits(10), "count", ["k"]).collect()} == {k: sum(i % 7 == k for i in range(1000)) for k in range(7)}
    assert tree.tree_levels(1000, 10) == 3 and tree.tree_levels(1, 10) == 0


def test_wires(spark):
    r = spark.range(8).select("id", rotate_right(F.col("id"), 2, 3).alias("w"), wire_home(F.col("id"), 2).alias("h")).collect()
    at = {x.id: (x.w, x.h) for x in r}
    assert at[5][0] == 3 and at[1][0] == 2 and at[5][1] == at[1][1] == 1


def test_theory():
    assert round(theory.U_SORT, 4) == 2.7095 and round(theory.U_MERGE, 4) == 1.7095
    assert theory.columns_network(1e15) == 1275 and theory.rounds_fused(1e15, 1e10) == 35
    c = theory.compare(1e27, 1e9)
    assert 6.4 < c["recursive_merge_column"] < 6.6 and 94 < c["merge_many"] < 96
    assert [round(theory.sort_lower_bound(n, s) / n, 3) for n, s in ((1e12, 1e8), (1e15, 1e10), (1e27, 1e9))] == [1.529, 1.523, 3.101]
    assert theory.superadditive([5, 3, 8, 1], 64, 16)


def test_network_object():
    n = Network()
    for j in range(3):
        n.create(f"line {j}", "sort", 100)
        n.push(f"line {j}", "sentinels", 10)
        n.push(f"line {j}", f"split {j}", 100)
        n.push("sentinels", f"split {j}", 30)
    n.create("line 0", "sort", 100)
    assert n.shape() == (3, 7, 9) and n.total(n.communication()) == 300 + 30 + 3 * 130
    assert n.elapsed(n.communication()) == 100 + 30 + 130 and n.total(n.charged(200)) == 7 * 200
    n.push("split 0", "line 0", 1)
    with pytest.raises(ValueError):
        n.validate()


def test_index_and_windows(spark):
    df = spark.range(200).select((F.xxhash64("id") % 30).cast("double").alias("x"), "id").checkpoint()
    rows = sorted((r.x, r.id) for r in df.collect())
    i = SentinelIndex.build(df, "x", "id", 20)
    assert i.rank_of(3.0) == sum(x < 3 for x, _ in rows) and i.select_rank(77).first().id == rows[77][1]
    assert i.range(-5.0, 5.0).count() == sum(-5 <= x < 5 for x, _ in rows) and i.percentile(0.5) == rows[99][0]
    assert sorted(r.id for r in dedup_sorted(df, "x", "id").collect()) == sorted({x: k for x, k in reversed(rows)}.values())
    assert [r.id for r in globalwin.page(df, "x", "id", 50, 60).orderBy("ordinal").collect()] == [k for _, k in rows[50:60]]


def test_recursive_three_levels_keep_small_estimates(spark):
    n, s = 600, 16
    assert levels(n, s) == 3
    df = spark.range(n).select("id", (F.xxhash64("id") % 97).alias("x"))
    out = sort_recursive(df, "x", "id", Limits(s))
    assert len(str(out._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())) < 60
    got = [(r.x, r.id) for r in out.orderBy("ordinal").collect()]
    assert got == sorted(got) and len(got) == n


def test_merge_of_sorted_input_and_of_long_lists(spark):
    """Positions given by the input, by a window and by the four-stage sort are the same, and plan no window over a whole list."""
    from procnet.operators.merge import as_list

    df = spark.range(500).select("id", (F.xxhash64("id") % 50).alias("key"))
    want = {r.id: r.pos for r in as_list(df, "key", "id", 0).collect()}
    numbered = sort_four_stage(df, "key", "id")
    assert {r.id: r.pos for r in as_list(numbered, "key", "id", 0, ordinal="ordinal").collect()} == want
    both = as_list(df, "key", "id", F.col("id") % 2, most=100)
    assert not re.search(r"windowspecdefinition\(list_no#\d+L?, x#", both._jdf.queryExecution().analyzed().toString())
    got = both.groupBy("list_no").agg(F.count("*").alias("n"), F.countDistinct("pos").alias("d"), F.min("pos").alias("a"), F.max("pos").alias("b")).collect()
    assert {(r.list_no, r.n, r.d, r.a, r.b) for r in got} == {(0, 250, 250, 0, 249), (1, 250, 250, 0, 249)}
    rows = both.orderBy("list_no", "pos").collect()
    assert all((a.key, a.id) < (b.key, b.id) for a, b in zip(rows, rows[1:], strict=False) if a.list_no == b.list_no)


def test_sorted_input_numbers_what_arrives_in_order(spark):
    df = permutation(spark, 120, "random", 5).select(F.col("id"), (F.col("x") % 17).alias("k"))
    for rule in ("followers", "leaders"):
        out = sort_four_stage(df, "k", "id", Limits(30, sorted_input=True), rule=rule)
        got = [(r.k, r.id) for r in out.orderBy("ordinal").collect()]
        assert got == sorted((r.k, r.id) for r in df.collect())
        plan = re.sub(r"(?s)== Initial Plan ==.*", "", audit.plan_text(out))
        assert "REPARTITION_BY_COL" in plan
        above = plan[: plan.index("REPARTITION_BY_COL")]
        assert len(re.findall(r"[-+ ]Sort \[", above)) == 1  # the sort of the delivery; the window adds none


def test_measured_counts_what_an_exchange_carries(spark):
    df = spark.range(1000).withColumn("g", F.col("id") % 10)
    got = audit.measured(df.repartition(8, "g"))
    assert got["rows"] == 1000 and got["exchanges"] == 1 and got["shuffle_records"] == 1000 and got["records_a_task"] == 125
    assert got["shuffle_bytes"] > 0 and got["spill_bytes"] == 0
    assert audit.measured(df)["exchanges"] == 0
    assert audit.beside_model(df, 7).first().model_elements == 7


def test_sentinel_summaries_agree(spark):
    df = spark.createDataFrame([(1, float(v)) for v in (5, 3, 9, 1, 7)] + [(1, None), (2, 4.0), (3, None)], "line long, x double")
    plain = {r.line: (r.s.n, r.s.sentinels) for r in df.groupBy("line").agg(summary.sentinel_summary(F.col("x"), 2).alias("s")).collect()}
    assert plain == {1: (5, [3.0, 7.0, 9.0]), 2: (1, [4.0]), 3: (0, [])}
    grouped = {r.line: r.s for r in df.groupBy("line").agg(summary.sentinel_udaf(2)(F.col("x")).alias("s")).collect()}
    assert grouped == {line: s for line, (_, s) in plain.items()}


def test_strata_are_drawn_by_id_alone(spark):
    df = spark.range(4000).withColumn("g", F.when(F.col("id") % 3 == 0, "a").when(F.col("id") % 3 == 1, "b"))
    drawn = baselines.sample_strata(df, "id", "g", {"a": 1.0, "b": 0.5})
    counts = {r.g: r["count"] for r in drawn.groupBy("g").count().collect()}
    assert counts["a"] == df.where("g = 'a'").count() and 550 < counts["b"] < 780 and None not in counts
    assert {r.id for r in drawn.collect()} == {r.id for r in baselines.sample_strata(df.repartition(5), "id", "g", {"a": 1.0, "b": 0.5}).collect()}
    assert baselines.sample_strata(df, "id", "g", {None: 1.0}).count() == df.where("g is null").count()


def test_boxes_that_fit_a_process_do_not_recurse(spark, monkeypatch):
    from procnet.operators import recursive

    df = spark.range(150).select((F.xxhash64("id") % 40).alias("x"), "id")
    want, made, store = sorted((r.x, r.id) for r in df.collect()), [], recursive.stored
    monkeypatch.setattr(recursive, "stored", lambda f: made.append(1) or store(f))
    got = sort_recursive(df, "x", "id", Limits(30, slack=5)).orderBy("ordinal").collect()
    assert [(r.x, r.id) for r in got] == want and len(made) <= 1
    monkeypatch.setattr(recursive, "MOST", 20)  # boxes are numbered anew
    got = sort_recursive(df, "x", "id", Limits(30), "merge", "merge_tree").orderBy("ordinal").collect()
    assert [(r.x, r.id) for r in got] == want


def test_boxes_in_a_task_sort_as_boxes_in_tables(spark, monkeypatch):
    from procnet.operators import boxes, recursive

    df = spark.range(200).select("id", F.when(F.col("id") % 11 > 0, F.xxhash64("id") % 97 / F.lit(8.0)).alias("x"), F.date_add(F.lit("2020-01-01").cast("date"), (F.col("id") % 9).cast("int")).alias("d"))
    df = df.withColumn("x", F.when(F.col("id") % 50 == 3, float("nan")).when(F.col("id") % 50 == 4, -0.0).otherwise(F.col("x"))).withColumn("t", F.col("x").cast("string"))
    store, made = recursive.stored, []
    monkeypatch.setattr(recursive, "stored", lambda f: made.append(1) or store(f))
    for keys, order in ((["x"], "x, id"), (["-d", "x"], "d desc, x, id"), (["t"], "t, id")):
        want = [r.id for r in df.orderBy(*[F.expr(c.removesuffix(" desc")).desc() if c.endswith(" desc") else c for c in order.split(", ")]).collect()]
        for task in (1 << 17, 120) if keys == ["x"] else (1 << 17,):
            made.clear()
            monkeypatch.setattr(recursive, "TASK", task)
            got = sort_recursive(df, keys, "id", Limits(50), "sort", "sort")
            assert got.columns == [*df.columns, "ordinal"] and [r.id for r in got.orderBy("ordinal").collect()] == want
            assert (len(made) <= 1) == (task > 200 and keys != ["t"])  # strings recurse through tables
    monkeypatch.setattr(boxes, "BUNCH", 70)  # boxes of a task that come in several bunches
    frame = df.select((F.col("id") % 7).alias("box"), F.struct("x", "id").alias("x"), F.struct("t").alias("load"))
    got = recursive.in_tasks(frame.coalesce(1), recursive.How(10, 20, "sort", "sort", "tree")).collect()
    assert len(got) == 200 and all(r.size == sum(q.box == r.box for q in got) for r in got)
    want = recursive.ranked(frame).collect()
    assert {(r.box, r.x.id): r.pos for r in got} == {(r.box, r.x.id): r.pos for r in want}


def test_processes_of_a_task_read_no_more_than_their_limit(monkeypatch):
    import numpy as np

    from procnet.operators import boxes

    random, read, rank = np.random.default_rng(3), [], boxes.rank
    monkeypatch.setattr(boxes, "rank", lambda box, keys: read.append(int(np.bincount(box).max())) or rank(box, keys))
    box = np.sort(random.integers(0, 5, 6000))
    for x in (random.random(6000), random.integers(0, 20, 6000), np.arange(6000), np.zeros(6000)):
        keys, n = [x, np.arange(6000)], np.bincount(box)
        want = np.empty(6000, np.int64)
        want[np.lexsort([*keys[::-1], box])] = boxes.counted(n)
        read.clear()
        assert (boxes.places(box, keys, 16, 32) == want).all()
        assert max(read) <= 32 and len(read) > 10  # lines, sentinels, lines with sentinels and intervals of several levels
    read.clear()
    boxes.places(np.zeros(500, np.int64), [random.random(500), np.arange(500)], 50, 100)
    assert len(read) == 4  # a line and all sentinels of its box fit a process, so that column 3 does not recurse


def test_wires_beyond_the_width(spark):
    """Numbers of more bits than the width, as order keys of larger tables have."""
    ids = [5, (1 << 18) - 1, 1 << 18, (1 << 18) + 7, 8_999_999]
    got = spark.createDataFrame([(i,) for i in ids], "id long").select("id", rotate_right(F.col("id"), 2, 18).alias("w")).collect()
    assert {r.id: r.w for r in got} == {i: (i >> 2) | ((i << 16) & 262143) for i in ids}


@pytest.mark.parametrize("name", ["io_permutation", "network_columns", "ops_range", "theory_bounds", "theory_crossover"])
def test_queries_follow_their_table(spark, tmp_path, name):
    import __spark_entry__ as entry

    spark.range(300).select(F.col("id").alias("o_orderkey"), F.when(F.col("id") < 130, "high").otherwise("low").alias("o_orderpriority")).write.parquet(f"{tmp_path}/orders.parquet")
    spark.createDataFrame([(1, 3), (2, 0), (3, 1)], "p_partkey long, p_size int").write.parquet(f"{tmp_path}/part.parquet")
    got = sorted(tuple(r) for r in entry.queries()[name](spark, str(tmp_path)).collect())
    if name == "io_permutation":
        assert got == [(300, 300, 0, 299)]
    elif name == "network_columns":
        assert got == [("high", 130, 36, 36), ("low", 170, 36, 36)]
    elif name == "ops_range":
        assert got == [(1, 0, 0), (1, 1, 1), (1, 2, 4), (3, 0, 0)]
    elif name == "theory_crossover":
        assert [r[:3] for r in got] == [("high", 130.0, 100.0), ("low", 170.0, 100.0)] and round(got[0][3], 5) == round(theory.log_s(130, 100) ** theory.U_MERGE, 5)
    else:
        assert len(got) == 24 and ("low", "four_stage", 170.0, 100.0, "total_communication", 1.0) in got


def test_networks_broadcast_no_rows(spark):
    """After many columns the rows still meet their wires by a merge join, and the planner knows how large they are."""
    df = spark.range(60).select((F.xxhash64("id") % 5).alias("x"), "id")
    for out in (networks.sort_network(df, "x", "id", fuse=2), networks.sort_network(df, "x", "id"), networks.sort_gaps(df, "x", "id")):
        plan = out._jdf.queryExecution().toString()
        assert "SortMergeJoin" in plan and "Broadcast" not in plan
        assert [(r.x, r.id) for r in out.orderBy("ordinal").collect()] == sorted((r.x, r.id) for r in df.collect())
