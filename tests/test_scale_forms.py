"""Forms that large inputs take, held against the plain ones and against brute force; nested, long and cut cases."""

import random
from itertools import combinations

import pytest

from colocate.operators import assign, compress, itemsets, locator, measures, policies
from colocate.operators import prefix_groups as P
from colocate.operators.thinning import merged_signatures, thinning_signatures
from colocate.service import PlacementService
from colocate.session import ensure_checkpoint_dir
from colocate.sources import flatrec


def records_of(spark, rows):
    return spark.createDataFrame(rows, "record_id long, items array<bigint>")


def sets(df):
    return {r.record_id: r["items"] for r in df.collect()}


# compression


def test_long_rows_negative_ids_and_nested_pointers(spark):
    """Shared sets of far more than 64 items, ids below zero and of 2^43 on, and pointers inside pointers."""
    base = list(range(1000, 1700))
    rows = [(n - 20, base + [n]) for n in range(40)] + [((1 << 43) + n, base[:350] + list(range(5000, 5200)) + [9000 + n]) for n in range(30)] + [(1 << 62, [])]
    records = records_of(spark, [(r, sorted(x)) for r, x in rows])
    encoded = compress.encode(records, policies.place_round_robin(records, 3), 3).cache()
    assert sets(compress.decode(encoded)) == sets(records)
    assert compress.decode_record(encoded, -20) == sorted(rows[0][1])
    assert compress.compression_ratio(encoded, records).first().ratio_data > 8
    pointers = compress.POINTER
    nested = spark.createDataFrame(
        [(0, 1, 5, "record", 1, [pointers + 9]), *[(0, 1, 5, "pattern", pointers + k, [k, pointers + k - 1] if k else [100]) for k in range(10)], (0, 1, 6, "record", 2, [pointers]), (0, 1, 6, "pattern", pointers, [7])], compress.ENCODED
    )
    assert sets(compress.decode(nested)) == {1: [*range(1, 10), 100], 2: [7]}


def test_block_compressor_keeps_what_it_replaces():
    random.seed(5)
    for _ in range(30):
        rows = [(n, sorted(random.sample(range(30), random.randint(0, 20)))) for n in range(random.randint(1, 15))]
        packed, patterns = compress.compress_block(rows, 4)
        assert {r: compress.decode_items(x, patterns) for r, x in packed.items()} == dict(rows)


def test_global_scope_decodes_on_each_machine(spark):
    base = list(range(1000, 1100))
    records = records_of(spark, [(n, sorted(base + [n])) for n in range(60)] + [(90, [])])
    placed = policies.place_round_robin(records, 6)
    own, wide = (compress.encode(records, placed, 6, threshold=1000, scope=s).cache() for s in compress.SCOPES)
    assert sets(compress.decode(wide)) == sets(records) == sets(compress.decode(own))
    for lost in range(6):
        assert sets(compress.recover(wide, lost, 6)) == {r: x for r, x in sets(records).items() if r % 6 == lost}


def test_blocks_of_equal_records_are_bounded(spark, monkeypatch):
    monkeypatch.setattr(compress, "MOST_RECORDS", 50)
    records = records_of(spark, [(n, [1, 2, 3, 4, 5, 6]) for n in range(600)])
    blocks = compress.blocks_of(records, policies.place_single(records), threshold=10)
    assert max(r["count"] for r in blocks.groupBy("block").count().collect()) < 100
    assert sets(compress.decode(compress.encode(records, policies.place_single(records), 1, threshold=10))) == sets(records)


def test_lz_streams_round_trip(spark):
    random.seed(6)
    records = records_of(spark, [(n - 5, sorted(random.sample(range(1 << 40), random.randint(0, 30)))) for n in range(200)])
    placed = policies.place_random(records, 3)
    streams = compress.lz_encode(records, placed, 3, 500)
    assert streams.count() > 10 and sets(compress.lz_decode(streams)) == sets(records)
    assert {(r.machine_id, r.host) for r in streams.collect()} == {(m, (m + 1) % 3) for m in range(3)}


def test_layouts_order(spark):
    records = records_of(spark, [(n, list(range(n, n + 40))) for n in range(100)])
    size = {r.layout: r.bytes for r in compress.layout_sizes(compress.encode(records, policies.place_single(records), 1)).collect()}
    assert size["packed"] < size["lengths"] < size["indexed"] and size["delta_varint"] < size["indexed"]


# patterns


@pytest.mark.parametrize("shards", [1, 3, 16])
def test_sharded_miner_gives_all_closed_sets(spark, shards):
    random.seed(7)
    rows = [(n, sorted({50, *random.sample(range(9), random.randint(0, 7))})) for n in range(40)]
    records = records_of(spark, rows)
    placed = policies.place_round_robin(records, 2)
    got = {(r.machine_id, r.support, r.itemset) for r in itemsets.closed_itemsets(records, 0.3, placed, shards=shards).collect()}
    want = set()
    for m in (0, 1):
        mine = [set(x) for n, x in rows if n % 2 == m]
        items = sorted(set().union(*mine))
        support = {c: sum(set(c) <= x for x in mine) for k in range(1, len(items) + 1) for c in combinations(items, k)}
        often = {c: s for c, s in support.items() if s >= 6}
        want |= {(m, s, ",".join(map(str, c))) for c, s in often.items() if not any(t == s and set(c) < set(d) for d, t in often.items())}
    assert got == want


def test_cut_short_counts_say_so(spark):
    records = records_of(spark, [(n, [x for x in range(12) if x != n % 12]) for n in range(24)])
    assert itemsets.pattern_counts(itemsets.closed_itemsets(records, 0.2, most=5, shards=2)).first().truncated
    assert not itemsets.pattern_counts(itemsets.closed_itemsets(records, 0.2)).first().truncated


def test_reachability_estimates(spark):
    chain = spark.createDataFrame([(n, n + 1) for n in range(40)] + [(100, 101), (101, 100)], "src long, dst long")
    got = {r.v: r.estimate for r in itemsets.reachability_sizes(chain, 64).collect()}
    for v, size in ((0, 41), (20, 21), (38, 3), (100, 2)):
        assert abs(got[v] - size) < 0.5 * size
    assert got[40] < 1.6


# neighbors


def test_block_neighbors_against_brute_force(spark, monkeypatch):
    random.seed(3)
    rows = [(n, sorted(random.sample(range(40), random.randint(0, 12)))) for n in range(150)]
    monkeypatch.setattr(measures, "BLOCK_QUERIES", 7)
    records = records_of(spark, rows).repartition(5)
    queries, placed = measures.every_nth(records, 7), policies.place_round_robin(records, 4)
    known = dict(rows)

    def best(q, near):
        found = [(len(set(known[q]) & set(x)) * 1_000_000 // len(set(known[q]) | set(x)), -r) for r, x in rows if r != q and set(known[q]) & set(x) and near(r)]
        return [(q, -r, s) for s, r in sorted(found, reverse=True)[:5]]

    want = [p for q in known if q % 7 == 0 for p in best(q, lambda r: True)]
    assert sorted((r.q, r.r, r.score) for r in measures.knn_jaccard(queries, records, 5).collect()) == sorted(want)
    local = [p for q in known if q % 7 == 0 for p in best(q, lambda r, q=q: r % 4 == q % 4)]
    assert sorted((r.q, r.r, r.score) for r in measures.local_knn(queries, records, placed, 5).collect()) == sorted(local)
    kept = measures.neighborhood_retention(records, placed, 150, 5).first()
    assert kept.global_sum == sum(p[2] for q in known for p in best(q, lambda r: True)) and kept.local_sum == sum(p[2] for q in known for p in best(q, lambda r, q=q: r % 4 == q % 4))


# indexes and numbering


def test_runs_across_partitions(spark):
    random.seed(2)
    machines, at = [], 0
    while len(machines) < 3000:
        machines += [at := random.choice([m for m in range(4) if m != at])] * random.choice([1, 2, 5, 900])
    placed = spark.createDataFrame(list(enumerate(machines)), "record_id long, machine_id int")
    want, first = [], 0
    for n in range(1, len(machines) + 1):
        if n == len(machines) or machines[n] != machines[first]:
            want.append((first, n - 1, machines[first]))
            first = n
    index = locator.range_index(placed)
    assert sorted((r.first_id, r.last_id, r.machine_id) for r in index.collect()) == want
    ids = placed.select("record_id")
    by_range = sorted(locator.look_up_ranges(ids, index).collect())
    assert by_range == sorted(placed.collect()) == sorted(locator.look_up_cells(ids, index, 7).collect())


def test_survivors_equal_windows_on_skew(spark):
    random.seed(4)
    rows = [(n, 1, 1 if n % 3 else random.randint(0, 5), random.randint(0, 3), 9) for n in range(2000)]
    signed = spark.createDataFrame(rows, "record_id long, weight long, h1 long, h2 long, h3 long")
    shape = lambda plan: sorted((r.record_id, r.depth, r.group_size, tuple(r.prefix)) for r in P.group_by_prefix(signed, 300, plan).collect())
    assert shape("survivors") == shape("windows") == shape("rollup")


# waves


def test_merged_signatures_equal_those_of_all_items(spark):
    random.seed(1)
    rows = [(random.randrange(3), random.randrange(100_000)) for _ in range(6000)]
    whole = spark.createDataFrame(rows, "machine_id int, item long")
    early, late = (spark.createDataFrame(part, "machine_id int, item long") for part in (rows[:2500], rows[2500:]))
    merged = merged_signatures(thinning_signatures(early, 100), late, 100)
    assert sorted(merged.collect()) == sorted(thinning_signatures(whole, 100).collect())


def test_thinning_state_of_many_parts_and_replayed_rows(spark, tmp_path):
    import pyarrow as pa
    import pyarrow.parquet as pq

    from colocate.streaming import streams

    random.seed(15)
    ids = [random.randrange(1 << 40) for _ in range(1500)]
    rows = [(x, x % 7) for x in ids + ids[:700]]
    columns = [pa.array([x for x, _ in rows]), pa.array([0] * len(rows), pa.timestamp("us")), pa.array([u for _, u in rows]), pa.array(["view"] * len(rows)), pa.array([0.0] * len(rows)), pa.array(["{}"] * len(rows))]
    pq.write_table(pa.Table.from_arrays(columns, ["event_id", "ts", "user_id", "event_type", "value", "props"]), tmp_path / "events.parquet")
    before = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", 64)
    try:
        got = {r.machine_id: (r.level, r["size"]) for r in streams.thinning_state(spark, str(tmp_path), 4, 100).collect()}
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", before)
    native = thinning_signatures(spark.createDataFrame([(u % 4, x) for x, u in rows], "machine_id int, item long"), 100).collect()
    assert got == {m: (next(r.level for r in native if r.machine_id == m), sum(r.machine_id == m for r in native)) for m in range(4)}
    assert min(level for level, _ in got.values()) > 0


def test_waves_of_one_group_equal_the_exact_content_assigner(spark):
    random.seed(2)
    groups = spark.createDataFrame([(n, n // 2) for n in range(24)], "record_id long, group_no long")
    records = records_of(spark, [(n, sorted(random.sample(range(30), 4))) for n in range(24)])
    exact = dict(assign.assign_by_content(groups, records, 3, bound=1 << 30).collect())
    waves = dict(assign.assign_by_content(groups, records, 3, bound=1 << 30, mode="waves", waves=12).collect())
    links = dict(assign.assign_by_links(groups, records, 3, mode="waves", waves=12).collect())
    assert links == dict(assign.assign_by_links(groups, records, 3).collect())
    # groups that share nothing with any machine go to the least loaded one in both forms
    assert set(waves) == set(exact) and len({waves[n] for n in range(24)}) == 3


def test_theta_waves_follow_content(spark):
    records = records_of(spark, [(n, list(range(1000 * (n % 3), 1000 * (n % 3) + 50))) for n in range(60)])
    groups = spark.createDataFrame([(n, n) for n in range(60)], "record_id long, group_no long")
    placed = dict(assign.assign_by_content(groups, records, 3, cap_factor=3, mode="waves", waves=20, signature_impl="theta").collect())
    assert all(placed[n] == placed[n % 3] for n in range(60)) and len(set(placed.values())) == 3
    with pytest.raises(ValueError):
        assign.assign_by_content(groups, records, 3, signature_impl="theta")


def test_large_inputs_take_other_plans(spark, monkeypatch):
    records = records_of(spark, [(n, [n % 50, 60 + n % 7]) for n in range(400)])
    used = []
    monkeypatch.setattr(policies, "assigner_mode", lambda groups, kind: used.append((groups, kind)) or "shards")
    monkeypatch.setattr(policies, "grouping_plan", lambda n, t: used.append(n) or "survivors")
    assert policies.place(records, "minhash", 4).count() == 400 and used[0] == 400 and used[1][1] == "transactions"


# flat records


def test_flat_records_of_many_splits_and_failed_jobs(spark, tmp_path, monkeypatch):
    flatrec.register(spark)
    path = "file://" + str(tmp_path / "flat")
    frame = lambda low, high: spark.range(low, high, 1, 2).selectExpr("id AS record_id", "sequence(id, id + id % 5) AS items", "concat('<m', id, ' é\n>') AS meta")
    save = lambda df, mode: df.write.format("flatrec").option("path", path).mode(mode).save()
    read = lambda: sorted((r.record_id, tuple(r["items"]), r.meta) for r in spark.read.format("flatrec").option("path", path).load().collect())
    save(frame(0, 120_000), "append")
    want = [(n, tuple(range(n, n + n % 5 + 1)), f"<m{n} é\n>") for n in range(120_000)]
    assert read() == want
    files = sorted(p.name for p in (tmp_path / "flat").iterdir())
    bad = frame(0, 10).selectExpr("record_id", "if(record_id = 9, array(cast(raise_error('no') AS bigint)), items) AS items", "meta")
    with pytest.raises(Exception, match="no"):
        save(bad, "overwrite")
    assert sorted(p.name for p in (tmp_path / "flat").iterdir()) == files and len(read()) == 120_000
    save(frame(5, 9), "overwrite")
    assert read() == want[5:9]


# service


def test_replica_as_main_file_and_lost_files(spark, tmp_path):
    random.seed(3)
    records = records_of(spark, [(n, sorted(random.sample(range(500), 6))) for n in range(300)])
    for codec in ("itemsets", "lz77"):
        with PlacementService(spark, str(tmp_path / codec), 4, "me") as s:
            s.add("x", records, "minhash", "global")
            s.replicate("x", codec)
            want = sets(s.retrieve("x"))
            machine = s.retrieve("x").first().machine_id
            next((tmp_path / codec / "data/x/records" / f"machine_id={machine}").glob("*.parquet")).unlink()
            assert not s.verify_files("x")
            s.recover("x", machine)
            assert s.verify_files("x") and s.verify_data("x") and sets(s.retrieve("x")) == want
            s.keep_replica_only("x")
            assert not (tmp_path / codec / "data/x/records").exists() and s.verify_data("x") and s.verify_files("x")
            assert sets(s.retrieve("x")) == want and set(sets(s.retrieve("x", machine))) < set(want) and s.retrieve_record("x", 7) == want[7]


def test_two_writers_take_two_versions(spark, tmp_path):
    a, b = (PlacementService(spark, str(tmp_path), 2, u) for u in ("ann", "ben"))
    records = records_of(spark, [(n, [n]) for n in range(10)])
    a.add("x", records, "round_robin", "none")
    b.add("y", records, "round_robin", "none")
    assert sorted(p.name for p in (tmp_path / "catalog").glob("*.json")) == ["000000000001.json", "000000000002.json"]
    assert {(r.user, r.name) for r in a.catalog().collect()} == {("ann", "x"), ("ben", "y")}


def test_no_local_folder_on_a_cluster():
    class Session:
        class conf:
            get = staticmethod(lambda name, default=None: None)

        class sparkContext:
            master = "spark://elsewhere:7077"

            class _jsc:
                sc = staticmethod(lambda: Session)

        class getCheckpointDir:
            isDefined = staticmethod(lambda: False)

    with pytest.raises(RuntimeError):
        ensure_checkpoint_dir(Session)




def test_signed_pairs_are_scored_without_a_shuffle(spark, sf):
    """Estimate and exact similarity of a pair come from one pass: pairs, whose number is that of queries times records, are neither joined nor exchanged."""
    from colocate.plans import catalogue, methods

    pairs = catalogue.queries()["m_signature_similarity"](spark, sf)
    plan = pairs._jdf.queryExecution().executedPlan().toString()
    assert "Join" not in plan and "Exchange" not in plan
    found = pairs.collect()
    sums = catalogue.queries()["m_minhash_error_vs_jaccard"](spark, sf).first()
    assert sums.pairs == len(found) and abs(sums.mean_error - sum(abs(r.estimate - r.exact / 1_000_000) for r in found) / len(found)) < 1e-5
    empty = spark.createDataFrame([], "record_id long, items array<bigint>, signature array<bigint>")
    assert methods.measures.signature_errors(empty, empty).first().pairs == 0


def test_frequent_items_are_counted_by_products(monkeypatch):
    import numpy as np

    random.seed(12)
    rows = [(n, sorted({x for x in range(60) if random.random() < 0.9 / (1 + x / 6)})) for n in range(80)]
    sizes, items = np.array([len(x) for _, x in rows]), np.concatenate([np.array(x, dtype=np.int64) for _, x in rows])
    want = [[len(set(x) & set(y)) for _, y in rows] for _, x in rows]
    for often, most in ((1, 4096), (20, 4096), (20, 3), (1000, 4096)):
        monkeypatch.setattr(measures, "OFTEN", often)
        monkeypatch.setattr(measures, "MOST_OFTEN", most)
        assert measures.QueryBlock(rows).common(sizes, items).tolist() == want


def test_one_pass_measures_all_placements(spark, monkeypatch):
    """Several placements at once, small batches and ties at the k-th place give what each placement gives alone."""
    random.seed(13)
    monkeypatch.setattr(measures, "ROWS_AT_ONCE", 9)
    rows = [(n, sorted(random.sample(range(12), 4))) for n in range(90)] + [(n, [1, 2, 3]) for n in range(90, 150)]
    random.shuffle(rows)
    records = records_of(spark, rows).repartition(3)
    places = [policies.place_round_robin(records, 3), policies.place_random(records, 4), policies.place_round_robin(records, 2).filter("record_id % 7 > 0")]
    known, homes = dict(rows), [dict(p.collect()) for p in places]

    def kept(near):
        score = lambda q, r: len(set(known[q]) & set(known[r])) * 1_000_000 // len(set(known[q]) | set(known[r]))
        return sum(sum(sorted((score(q, r) for r in known if r != q and near(q, r)), reverse=True)[:5]) for q in known if q % 50 == 0)

    for home, got in zip(homes, measures.neighborhood_retentions(records, places, None, 5), strict=True):
        row = got.first()
        assert (row.global_sum, row.local_sum) == (kept(lambda q, r: True), kept(lambda q, r, h=home: q in h and r in h and h[q] == h[r]))


def test_cuts_of_many_placements_in_one_pass(spark, monkeypatch):
    random.seed(14)
    records = records_of(spark, [(n * 3, []) for n in range(50)])
    edges = spark.createDataFrame([(random.randrange(60) * 3, random.randrange(60) * 3) for _ in range(400)], "src long, dst long").repartition(3)  # some ends are no records
    places = [policies.place_round_robin(records, 4), policies.place_random(records, 3), policies.place_round_robin(records, 2).filter("record_id < 100")]
    want = [measures.edge_cut(edges, p).collect() for p in places]
    assert [r.collect() for r in measures.edge_cuts(edges, places)] == want
    monkeypatch.setattr(measures, "LOOKED_UP", 0)
    assert [r.collect() for r in measures.edge_cuts(edges, places)] == want


def test_transactions_of_the_miner_are_bits(monkeypatch):
    """Many transactions become one bit set an item, part by part, in time and memory that follow their items."""
    import time

    import numpy as np

    monkeypatch.setattr(itemsets, "ROWS_AT_ONCE", 64)
    random.seed(15)
    rows = [sorted(random.sample(range(9), random.randint(0, 6))) for _ in range(333)]
    got = itemsets.rows_by_item(np.array([x for r in rows for x in r], dtype=np.int32), np.array([len(r) for r in rows]))
    assert got == {x: sum(1 << n for n, r in enumerate(rows) if x in r) for x in range(9)}
    assert itemsets.rows_by_item(np.zeros(0, dtype=np.int32), np.zeros(3, dtype=np.int64)) == {}
    monkeypatch.undo()
    sizes = np.full(600_000, 3)
    flat = (np.arange(600_000)[:, None] % 7 + np.array([0, 10, 20])).astype(np.int32).reshape(-1)
    began = time.thread_time()
    assert len(itemsets.mine_closed_bits(itemsets.rows_by_item(flat, sizes), np.full(600_000, 2), 1000)[0]) == 7
    assert time.thread_time() - began < 20  # a long integer that grows by one transaction at a time takes minutes


def test_thinned_batches_place_groups_as_whole_ones_do(monkeypatch):
    """Exact content assignment against a plain form of itself, with batches whose low levels were left out."""
    import numpy as np
    import pyarrow as pa

    from colocate.operators import assign
    from colocate.operators.thinning import ThinningSignature

    random.seed(12)
    rows = sorted((g, r, sorted({int(random.paretovariate(0.3)) % 5000 for _ in range(random.randint(0, 40))})) for r in range(600) for g in [random.randrange(150)])
    total, n, bound = sum(len(x) for _, _, x in rows), 5, 60
    weight, signatures, want = [0] * n, [ThinningSignature(bound) for _ in range(n)], []
    for g in sorted({g for g, _, _ in rows}):
        mine = [x for h, _, x in rows if h == g]
        union = set().union(*mine)
        open_ = [m for m in range(n) if weight[m] < 1.1 * total / n] or range(n)
        full = len(open_) == n and min(weight) >= 1.1 * total / n
        best = min(open_, key=lambda m: (0 if full else -len(union & signatures[m].items.keys()), weight[m], m))
        for x in mine:
            signatures[best].offer(x)
        weight[best] += sum(map(len, mine))
        want.append(best)
    monkeypatch.setattr(assign, "THINNED", 16)
    batch = pa.RecordBatch.from_arrays([pa.array([0] * len(rows), pa.int32()), pa.array([g for g, _, _ in rows]), pa.array([r for _, r, _ in rows]), pa.array([len(x) for _, _, x in rows], pa.int64()), pa.array([x for _, _, x in rows], pa.list_(pa.int64()))], names=["shard", "group_no", "record_id", "weight", "items"])
    assigner, seen, got = assign.ContentAssigner(n, 1.1 * total / n, bound), 0, []
    for (_, g), group in assign._groups_of([batch.slice(0, 250), batch.slice(250)], lambda shard: assigner.least_level()):
        got.append(assigner.place(g, group))
        seen += len(group.items)
    assert got == want and seen < total and np.array_equal(assigner.weight, weight)
    assert [(s.level, s.size, s.items) for s in assigner.signatures] == [(s.level, s.size, s.items) for s in signatures]


@pytest.mark.parametrize("fraction", [1.0, 0.4])
def test_ranks_of_items_go_to_the_tasks(spark, fraction):
    from colocate.functions.hashing import FrequencyRank

    random.seed(13)
    rows = [(r, sorted(random.sample(range(80), random.randint(0, 6)))) for r in range(120)] + [(500, None)]
    df = spark.createDataFrame(rows, "record_id long, items array<bigint>")
    family = FrequencyRank(3, fraction)
    signed = family.sign(df)
    assert sorted(map(tuple, signed.drop("weight").collect())) == sorted(map(tuple, family.sign_joined(df).drop("weight").collect()))
    assert "Exchange" not in signed._jdf.queryExecution().executedPlan().toString()


def test_loads_of_many_placements_in_one_pass(spark, sf):
    from colocate.operators import measures, policies
    from colocate.sources import records as R

    records = R.doc_tokens(spark, sf).select("record_id", "items").cache()
    sizes = [3, 8, 300]  # more machines than records
    placed = [policies.place_round_robin(records, n) for n in sizes]
    every = {r.at: r for r in measures.load_table(placed, records, sizes).collect()}
    for at, n in enumerate(sizes):
        row = measures.load_stats(placed[at], records, n).first()
        assert {c: every[at][c] for c in row.asDict()} == row.asDict()


def test_shared_prefixes_against_all_prefixes():
    """(support, prefix) of every branching, against a count of all prefixes; the tree of the rows is never held."""
    from collections import Counter

    random.seed(14)
    for _ in range(40):
        rows = {r: {int(random.paretovariate(0.7)) % 25 - 3 for _ in range(random.randint(0, 12))} for r in range(random.randint(0, 30))}
        counts = Counter(x for items in rows.values() for x in items)
        paths = [tuple(sorted((x for x in items if counts[x] > 1), key=lambda x: (-counts[x], x))) for items in rows.values()]
        support = Counter(p[:n] for p in paths for n in range(2, len(p) + 1))
        longer = {(p[:-1], n) for p, n in support.items()}
        assert sorted(compress.frequent_prefixes(rows)) == sorted((n, p) for p, n in support.items() if n > 1 and (p, n) not in longer)


def test_one_machine_is_compressed_once(spark, sf, monkeypatch):
    from colocate.plans import workloads as W
    from colocate.sources import records as R

    calls, encode = [], compress.encode
    monkeypatch.setattr(compress, "encode", lambda *a, **k: calls.append(a[2]) or encode(*a, **k))
    rows = W.compression(R.page_links(spark, sf), (1, 2)).collect()
    assert sorted(calls) == [1, 2, 2] and len({tuple(r)[2:5] for r in rows if r.machines == 1}) == 1 and len(rows) == 4
