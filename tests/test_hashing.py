import random
from collections import Counter
from itertools import combinations

import pytest
from pyspark.sql import functions as F

from colocate.functions import hashing as H
from colocate.plans.methods import proportional_bins


def records(spark, rows):
    return spark.createDataFrame(rows, "record_id long, items array<bigint>")


def test_column_and_arrow_forms_agree_and_match_python(spark):
    random.seed(3)
    rows = [(n, sorted(random.sample(range(1 << 28), random.randint(0, 40)))) for n in range(50)] + [(99, [])]
    df = records(spark, rows)
    a = {r.record_id: tuple(r)[2:] for r in H.MinHash(8).sign(df).collect()}
    b = {r.record_id: tuple(r)[2:] for r in H.MinHash(8, base="arrow").sign(df).collect()}
    want = {n: tuple(min(((x * p + q) % H.PRIME for x in items), default=H.EMPTY) for p, q in H.affine_seeds(8, 1)) for n, items in rows}
    assert a == b == want


def test_agreement_estimates_jaccard():
    random.seed(5)
    errors, seeds = [], H.affine_seeds(64, 2)
    for _ in range(60):
        base, cut = random.sample(range(1 << 28), 100), random.randint(0, 100)
        x, y = set(base), set(base[cut:]) | set(random.sample(range(1 << 28), cut))
        same = sum(min((v * a + b) % H.PRIME for v in x) == min((v * a + b) % H.PRIME for v in y) for a, b in seeds) / 64
        errors.append(abs(len(x & y) / len(x | y) - same))
    assert sum(errors) / len(errors) < 3 * (1 / (4 * 64)) ** 0.5


def test_k_is_checked():
    with pytest.raises(ValueError):
        H.affine_seeds(65)


def test_item_histogram_against_brute_force(spark):
    random.seed(9)
    pool = [*range(30), *((1 << 20) + k for k in range(-15, 15)), *random.sample(range(1 << 31), 40)]
    rows = [(n, sorted(random.sample(pool, random.randint(0, 12)))) for n in range(60)]
    uses = Counter(x for _, items in rows for x in items)
    ranked, want, before = sorted(uses.items(), key=lambda x: (-x[1], x[0])), {}, 0
    for rank, (item, n) in enumerate(ranked):
        want[item] = (n, rank, before)
        before += n
    assert {r.item: (r.n, r.rank, r.before) for r in H.item_histogram(records(spark, rows)).collect()} == want
    assert H.item_ranks(records(spark, [(1, [])])).count() == 0


def test_items_beyond_a_million_keep_their_rank(spark):
    rows = spark.range(1201).select(F.col("id").alias("record_id"), F.when(F.col("id") == 1200, F.array(F.lit(1_199_999))).otherwise(F.sequence(F.col("id") * 1000, F.col("id") * 1000 + 999)).alias("items"))
    got = H.item_ranks(rows)
    assert got.count() == 1_200_000 and got.filter(F.col("rank") != F.when(F.col("item") == 1_199_999, 0).otherwise(F.col("item") + 1)).count() == 0
    assert H.FrequencyRank(1).ranked(rows).filter(F.element_at("ranks", -1) > 1_199_999).count() == 0
    assert proportional_bins(rows, 16).count() == 1201


def test_geometric_bins_give_the_most_frequent_item_the_first_half(spark):
    df = spark.createDataFrame([("a", [0]), ("ab", [0, 1]), ("b", [1]), ("c", [2]), ("none", [])], "name string, ranks array<bigint>")
    got = dict(df.select("name", H.geometric_bin(F.col("ranks"), 16).alias("b")).collect())
    assert got["a"] < 8 and got["ab"] < 4 and 8 <= got["b"] < 12 and 12 <= got["c"] < 14


def test_bins_follow_lexicographic_rank_order(spark):
    sets = [list(c) for n in range(1, 5) for c in combinations(range(9), n)]
    df = spark.createDataFrame(list(enumerate(sets)), "k int, ranks array<bigint>")
    for bins in (7, 16, 64):
        lows: dict[int, list[int]] = {}
        for k, b in df.select("k", H.geometric_bin(F.col("ranks"), bins)).collect():
            lows.setdefault(sets[k][0], []).append(b)
            assert 0 <= b < bins
        firsts = [min(v) for _, v in sorted(lows.items())]
        assert firsts == sorted(firsts)


def test_custom_family_must_give_k_columns(spark):
    with pytest.raises(ValueError):
        H.CustomHash(lambda items, meta, k: [F.lit(1)], 2).sign(records(spark, [(1, [1])]))
