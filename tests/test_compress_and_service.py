import random
from itertools import combinations

import pytest
from pyspark.sql import functions as F

from colocate.operators import compress, itemsets, locator, measures, policies
from colocate.service import PlacementService
from colocate.sources import flatrec


@pytest.fixture
def copies(spark):
    random.seed(2)
    base = sorted(random.sample(range(100_000), 50))
    rows = [(n, base) for n in range(100)] + [(100 + n, sorted(random.sample(range(100_000), 10))) for n in range(10)] + [(200, [])]
    return spark.createDataFrame(rows, "record_id long, items array<bigint>")


def sets(df):
    return {r.record_id: r["items"] for r in df.collect()}


def test_compressor_round_trip_and_ratio(spark, copies):
    encoded = compress.encode(copies, policies.place_round_robin(copies, 4), 4).cache()
    assert sets(compress.decode(encoded)) == sets(copies)
    assert compress.decode_record(encoded, 5) == sets(copies)[5]
    assert compress.compression_ratio(encoded, copies).first().ratio_data > 3
    for lost in range(4):
        assert set(sets(compress.recover(encoded, lost, 4))) == {n for n in [*range(110), 200] if n % 4 == lost}


def test_vectors_are_refused(spark):
    df = spark.createDataFrame([(1, [1.0])], "record_id long, items array<double>")
    with pytest.raises(ValueError):
        compress.encode(df, df, 2)


def test_losses():
    assert compress.survives({0, 2}, 4) and not compress.survives({0, 1}, 4) and not compress.survives({3, 0}, 4)


def test_closed_itemsets_against_brute_force():
    rows = [(1, 2, 3), (1, 2), (1, 2, 3, 4), (2, 3), (1, 4)]
    got, cut = itemsets.mine_closed([(1, r) for r in rows], 2, 1000)
    support = {c: sum(set(c) <= set(r) for r in rows) for n in range(1, 5) for c in combinations(range(1, 5), n)}
    assert set(got) == {(s, c) for c, s in support.items() if s >= 2 and not any(support[d] == s for d in support if set(c) < set(d))} and not cut


def test_percent_cut_example(spark):
    edges = spark.createDataFrame([(0, 1), (1, 0), (0, 2), (0, 3)], "src long, dst long")
    placed = spark.createDataFrame([(0, 0), (1, 0), (2, 0), (3, 1)], "record_id long, machine_id int")
    row = measures.edge_cut(edges, placed).first()
    assert (row.percent_cut, row.local_share) == (25.0, 0.75)


def test_one_machine_keeps_all_neighbors(spark, copies):
    assert measures.neighborhood_retention(copies, policies.place_single(copies), 20, 5).first().retention == 1.0


@pytest.mark.parametrize("name", ["single", "random", "round_robin", "serial", "ring", "bins", "minhash", "approximate"])
def test_policies_place_each_record_once(spark, copies, name):
    rows = policies.place(copies, name, 4).collect()
    assert sorted(r.record_id for r in rows) == sorted(sets(copies)) and all(0 <= r.machine_id < 4 for r in rows)


def test_index_rules():
    for policy, mode in (("random", "range"), ("minhash", "none")):
        with pytest.raises(ValueError):
            locator.check_mode(policy, mode)
    locator.check_mode("round_robin", "none")
    locator.check_mode("serial", "range")


@pytest.mark.parametrize("kind", list(flatrec.ITEM_TYPES))
def test_flat_records_keep_all_item_types(spark, tmp_path, kind):
    flatrec.register(spark)
    sql, path = flatrec.ITEM_TYPES[kind][1], str(tmp_path / kind)
    df = spark.createDataFrame([(1, [1, 2, 3], "<a>&"), (2, [], None), (3, [7], "x")], "record_id long, items array<int>, meta string").select("record_id", F.col("items").cast(f"array<{sql}>").alias("items"), "meta")
    df.coalesce(1).write.format("flatrec").option("path", path).option("itemType", kind).mode("append").save()
    back = spark.read.format("flatrec").option("path", path).option("itemType", kind).load()
    seen = lambda d: {(r.record_id, tuple(r["items"]), r.meta or "") for r in d.collect()}
    assert seen(back) == seen(df)


def test_service_life(spark, copies, tmp_path):
    with PlacementService(spark, str(tmp_path), 4, "me") as s:
        s.add("x", copies, "minhash", "global", threshold=5)
        assert s.exists("x") and s.verify_data("x") and s.verify_files("x") and s.verify_machines("x", 4) and not s.verify_machines("x", 3)
        with pytest.raises(ValueError):
            s.add("x", copies)
        s.replicate("x")
        machine = s.retrieve("x").groupBy("machine_id").count().orderBy("count").first()[0]
        s.retrieve("x", machine).limit(0).drop("machine_id").write.mode("overwrite").parquet(f"{tmp_path}/data/x/records/machine_id={machine}")
        assert not s.verify_data("x")
        s.recover("x", machine)
        assert s.verify_data("x")
        assert PlacementService(spark, str(tmp_path), 4, "me").catalog().count() == 1
        s.delete("x")
        assert not s.exists("x")
