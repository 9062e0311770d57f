"""The worked example of four lines of sixteen, bounds on every process, variants, plans and odd sizes."""

import math
import random

import pytest
from pyspark.sql import functions as F

from procnet.functions.keys import OrderKey, unique
from procnet.operators.four_stage import group_intervals, sort_four_stage, stages
from procnet.plans import audit, ledger
from procnet.plans.limits import Limits, Shape, cube_root

LINES = [
    [501, 1001, 1501, 2000, 2501, 3001, 3501, 4000, 4501, 5001, 5501, 6000, 6501, 7001, 7501, 8000],
    [252, 502, 752, 1000, 1502, 2002, 2502, 3000, 4002, 5002, 6002, 7000, 7752, 8502, 9252, 10000],
    [2753, 5503, 8253, 11000, 11503, 12003, 12503, 13000, 13253, 13503, 13753, 14000, 14503, 15003, 15503, 16000],
    [1254, 2504, 3754, 5000, 5504, 7004, 8004, 9000, 9754, 10504, 11254, 12000, 12754, 13504, 14254, 15000],
]


@pytest.fixture(scope="module")
def example(spark):
    rows = [(x, 16 * j + i) for j, line in enumerate(LINES) for i, x in enumerate(line)]
    random.Random(1).shuffle(rows)
    return spark.createDataFrame(rows, "x long, id long")


def test_worked_example(example):
    st = stages(example, "x", "id", p=4)
    sizes = {r.interval: r.n for r in st.sizes().collect()}
    assert [sizes[i] for i in range(16)] == [5, 5, 6, 4, 3, 6, 3, 5, 4, 3, 2, 3, 4, 5, 3, 3]
    below = {r.sentinel: r.below for r in st.counts_below().collect()}
    assert [below[i] for i in range(16)] == [4, 9, 15, 19, 22, 28, 31, 36, 40, 43, 45, 48, 52, 57, 60, 63]
    fifth = {r.x for r in st.members.where("interval = 5").collect()}
    assert fifth == {5001, 5501, 6000, 5002, 5503, 5504}
    assert {r.x for r in st.members.where("interval = 0").collect()} == {252, 502, 752, 1000, 501}
    owners = [r.line for r in st.sentinels.orderBy("sentinel").collect()]
    assert owners == [1, 0, 1, 0, 3, 0, 1, 0, 3, 1, 2, 3, 2, 2, 3, 2]
    assert st.members.where("line = 0 and interval >= 8").count() == 0
    out = sort_four_stage(example, "x", "id", p=4).orderBy("ordinal").collect()
    assert [r.x for r in out] == sorted(x for line in LINES for x in line)


@pytest.mark.parametrize("how", [{"rule": "leaders"}, {"split": "search"}, {"split": "rank_diff"}, {"split": "theta"}, {"line_by": "hash"}, {"line_by": "partition"}, {"grouping": "blocked"}, {"grouping": "greedy"}, {"carry": "late"}, {"stride": 3}])
def test_variants_agree(example, how):
    want = sorted(x for line in LINES for x in line)
    got = sort_four_stage(example, "x", "id", **how).orderBy("ordinal").collect()
    assert [(r.x, r.ordinal) for r in got] == list(zip(want, range(64), strict=True))


@pytest.mark.parametrize("n", [0, 1, 2, 26, 27, 28])
@pytest.mark.parametrize("kind", ["sorted", "reversed", "equal"])
def test_odd_sizes(spark, n, kind):
    x = {"sorted": "id", "reversed": f"{n} - id", "equal": "7L"}[kind]
    df = spark.range(n).selectExpr(f"{x} as x", "id")
    got = sort_four_stage(df, "x", "id").orderBy("ordinal").collect()
    want = sorted((r.x, r.id) for r in df.collect())
    assert [(r.x, r.id) for r in got] == want and [r.ordinal for r in got] == list(range(n))


def test_nulls_nan_directions(spark):
    values = [None, float("nan"), 0.0, -0.0, float("inf"), -float("inf"), 1.5, None, 2.5, 1.5]
    df = spark.createDataFrame([(v, i) for i, v in enumerate(values)], "x double, id long")
    for key in ("x", "-x", OrderKey("x", False, False), OrderKey("x", True, False)):
        want = [r.id for r in df.orderBy(OrderKey.parse(key).order(), "id").collect()]
        assert [r.id for r in sort_four_stage(df, key, "id").orderBy("ordinal").collect()] == want


def test_refusals(spark):
    df = spark.createDataFrame([({"a": 1}, 1)], "m map<string,int>, id long")
    with pytest.raises(TypeError):
        sort_four_stage(df, "m", "id")
    with pytest.raises(ValueError):
        sort_four_stage(df, "none", "id")
    with pytest.raises(ValueError):
        sort_four_stage(spark.range(5000).withColumn("x", F.col("id")), "x", "id", Limits(10))
    assert unique(spark.createDataFrame([(1,), (1,), (2,)], "id long"), "id").count() == 1


@pytest.mark.parametrize("kind", ["sorted", "reversed", "random", "ties"])
def test_bounds_hold_for_any_order(spark, kind):
    n = 1000
    x = {"sorted": "id", "reversed": "-id", "random": "xxhash64(id)", "ties": "id % 3"}[kind]
    st = stages(spark.range(n).selectExpr(f"{x} as x", "id"), "x", "id")
    p = cube_root(n)
    top = ledger.skew(st).first()
    assert top.most_of_a_line <= p and top.largest <= p * p
    led = ledger.of_four_stage(st).checkpoint()
    assert ledger.violations(led, p * p, 2).count() == 0
    total = ledger.total(led).first()
    assert total.communication <= 5 * n + p * p and total.charged == total.communication
    assert ledger.elapsed_four_stage(st).first().elapsed <= ledger.elapsed_bound(led).first().elapsed <= 5 * p * p + p
    assert ledger.gap(led, n, p * p).first().over_lower_bound >= 1
    groups = group_intervals(st.sizes(), p * p, p).groupBy("group").agg(F.sum("n").alias("n")).collect()
    assert max(g.n for g in groups) <= 2 * p * p and sum(g.n for g in groups) == n


def test_plan_has_no_single_task_over_rows(spark):
    st = stages(spark.range(1000).selectExpr("xxhash64(id) as x", "id"), "x", "id", n=1000)
    facts = audit.plan_facts(st.members)
    assert facts["single"] == 0 and facts["nested_loops"] <= 1
    ranked = spark.range(1000).selectExpr("id div 100 as line", "id").repartition(4, "line")
    from procnet.operators.lines import rank_within

    assert audit.plan_facts(rank_within(ranked, ["line"], "id", "id"))["exchanges"] == 1


def test_shape():
    s = Shape.of(15000)
    assert (s.line, s.stride, s.lines, s.sentinels) == (625, 25, 24, 600)
    assert s.largest_bucket() == 625 and cube_root(10**12) == 10**4 and math.isqrt(Shape.of(10**12).line) == 10**4
