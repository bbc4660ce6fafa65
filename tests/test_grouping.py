import pytest
from pyspark.sql import functions as F

from colocate.operators import prefix_groups as P

MATRIX = [(1, 1, 1, 1), (2, 1, 1, 2), (3, 1, 2, 1), (4, 1, 2, 1), (5, 2, 1, 1), (6, 3, 3, 3), (7, 3, 3, 3), (8, 3, 3, 3)]


@pytest.fixture
def signed(spark):
    return spark.createDataFrame([(r, 1, a, b, c) for r, a, b, c in MATRIX], "record_id long, weight long, h1 long, h2 long, h3 long")


def brute(threshold, columns):
    out = {}
    for row in MATRIX:
        for j in range(1, columns + 1):
            size = sum(o[1 : j + 1] == row[1 : j + 1] for o in MATRIX)
            if size < threshold or j == columns:
                out[row[0]] = (j, size)
                break
    return out


@pytest.mark.parametrize("plan", ["windows", "rollup", "survivors"])
@pytest.mark.parametrize(("rule", "columns"), [("all_columns", 3), ("skip_last", 2)])
@pytest.mark.parametrize("threshold", [2, 3, 9])
def test_plans_agree_with_brute_force(signed, plan, rule, columns, threshold):
    got = {r.record_id: (r.depth, r.group_size) for r in P.group_by_prefix(signed, threshold, plan, rule).collect()}
    assert got == brute(threshold, columns)


def test_small_sets_stay_whole_unless_forced(signed):
    assert {r.depth for r in P.group_by_prefix(signed, 9, force_first_column=False).collect()} == {0}
    assert {r.depth for r in P.group_by_prefix(signed, 9).collect()} == {1}


def test_numbers_follow_matrix_order(signed):
    by = sorted({(tuple(r.prefix), r.group_no) for r in P.number_groups(P.group_by_prefix(signed, 2)).collect()})
    assert [n for _, n in by] == list(range(len(by)))


def test_one_exchange_serves_all_depths(signed):
    plan = P.group_by_prefix(signed, 2)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning") <= 1 and "SinglePartition" not in plan


def test_large_equal_block_splits_at_the_second_column(spark):
    df = spark.range(200_000).select(F.col("id").alias("record_id"), F.lit(1).cast("long").alias("weight"), F.lit(5).cast("long").alias("h1"), (F.col("id") % 100_000).alias("h2"))
    assert {r[0] for r in P.group_by_prefix(df, 100).select("depth").distinct().collect()} == {2}
