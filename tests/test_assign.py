import random
from collections import Counter

import pytest

from colocate.operators import assign
from colocate.operators.thinning import ThinningSignature, item_hash, thinning_signatures

GRAPH = {0: [1, 2], 1: [0, 2], 2: [0, 1, 3], 3: [2, 4, 5], 4: [3, 5], 5: [3, 4]}


def frames(spark, groups, records):
    g = spark.createDataFrame([(r, n) for n, rows in enumerate(groups) for r in rows], "record_id long, group_no long")
    return g, spark.createDataFrame(list(records.items()), "record_id long, items array<bigint>")


def reference_links(groups, records, n, cap_factor=1.1):
    cap = cap_factor * sum(map(len, records.values())) / n
    weight, where = [0] * n, {}
    for rows in groups:
        votes = Counter(where[x] for r in rows for x in records[r] if x in where)
        open_ = {m: v for m, v in votes.items() if weight[m] < cap}
        best = min(open_, key=lambda m: (-open_[m], weight[m], m)) if open_ else min(range(n), key=lambda m: (weight[m], m))
        for r in rows:
            where[r] = best
            weight[best] += len(records[r])
    return where


def test_links_exact_and_waves_of_one_group_equal_the_reference(spark):
    groups = [[0], [1], [3], [2], [4, 5]]
    g, r = frames(spark, groups, GRAPH)
    want = reference_links(groups, GRAPH, 2)
    assert dict(assign.assign_by_links(g, r, 2).collect()) == want
    assert dict(assign.assign_by_links(g, r, 2, mode="waves", waves=len(groups)).collect()) == want


def test_links_on_random_graphs(spark):
    random.seed(8)
    records = {n: sorted(random.sample(range(60), random.randint(0, 6))) for n in range(60)}
    groups = [[n, n + 1] for n in range(0, 60, 2)]
    g, r = frames(spark, groups, records)
    assert dict(assign.assign_by_links(g, r, 4).collect()) == reference_links(groups, records, 4)


def test_balance_zero_levels_the_load(spark):
    g, r = frames(spark, [[n] for n in GRAPH], GRAPH)
    loads = Counter()
    for n, m in assign.assign_by_links(g, r, 3, balance=0.0).collect():
        loads[m] += len(GRAPH[n])
    assert max(loads.values()) - min(loads.values()) <= 3


def test_content_prefers_shared_items_and_respects_full_machines(spark):
    records = {0: [1, 2, 3], 1: [7, 8, 9], 2: [1, 2, 4], 3: [7, 8, 1], 4: [1, 2, 3], 5: [50]}
    g, r = frames(spark, [[0], [1], [2], [3], [4], [5]], records)
    placed = dict(assign.assign_by_content(g, r, 2, cap_factor=10).collect())
    assert placed[0] == placed[2] == placed[4] and placed[1] == placed[3] != placed[0]
    assert len(set(dict(assign.assign_by_content(g, r, 2, cap_factor=0.4).collect()).values())) == 2
    low = dict(assign.assign_by_content(g, r, 2, cap_factor=10, tie_break="lowest_id").collect())
    assert low[0] == low[1] == 0


@pytest.mark.parametrize("mode", ["shards", "waves"])
def test_other_modes_place_every_record_once_and_keep_groups(spark, mode):
    random.seed(9)
    groups = [[n, n + 1] for n in range(0, 40, 2)]
    g, r = frames(spark, groups, {n: sorted(random.sample(range(40), 5)) for n in range(40)})
    rows = assign.assign_by_content(g, r, 4, mode=mode).collect()
    placed = dict(rows)
    assert len(rows) == 40 and all(placed[a] == placed[b] for a, b in groups)


def test_thinning_is_bounded_mergeable_and_native_form_agrees(spark):
    items, s = list(range(2000)), ThinningSignature(100, "set")
    for k in range(0, 2000, 50):
        s.offer(items[k : k + 50])
    assert s.size <= 150
    while s.size > 100:
        s.offer([])
    assert set(s.items) == {x for x in items if item_hash(x) % (1 << s.level) == 0}
    native = thinning_signatures(spark.createDataFrame([(0, x) for x in items], "machine_id int, item long"), 100).collect()
    assert {r["item"] for r in native} == set(s.items) and {r.level for r in native} == {s.level}


def test_variants_share_a_pass_and_equal_the_single_runs(spark):
    """Signatures that are thinned often, groups that reach over batches and ids beside the dense range, in one pass for all variants."""
    random.seed(10)
    base = 1 << 40
    records = {base + n if n % 3 else n - 90: sorted(random.sample(range(400), random.randint(0, 60))) for n in range(300)}
    ids = list(records)
    groups = [ids[n : n + 7] for n in range(0, 300, 7)]
    g, r = frames(spark, groups, records)
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", 5)
    try:
        variants = [{"n_machines": 3, "bound": 40}, {"n_machines": 5, "bound": 100, "signature_kind": "set"}, {"n_machines": 4, "cap_factor": 1.5, "balance": 0.5}]
        for v, got in zip(variants, assign.assign_each(g, r, variants), strict=True):
            assert dict(got.collect()) == dict(assign.assign_by_content(g, r, **v).collect()) == reference_content(groups, records, **v)
        links = {x: sorted(random.sample(ids, 5)) for x in ids}
        _, adjacent = frames(spark, groups, links)
        for n, got in zip((2, 6), assign.assign_each(g, adjacent, [{"n_machines": 2}, {"n_machines": 6}], "graph"), strict=True):
            assert dict(got.collect()) == reference_links(groups, links, n)
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")


def reference_content(groups, records, n_machines, cap_factor=1.1, bound=5000, signature_kind="multiset", balance=1.0):
    cap = cap_factor * sum(map(len, records.values())) / n_machines
    weight, held, where = [0] * n_machines, [ThinningSignature(bound, signature_kind) for _ in range(n_machines)], {}
    for number, rows in enumerate(groups):
        rows = sorted(rows)
        union = {x for r in rows for x in records[r]}
        open_ = [m for m in range(n_machines) if weight[m] < cap]
        if open_ and assign.follows(number, balance):
            best = min(open_, key=lambda m: (-held[m].intersect(union), weight[m], m))
        else:
            best = min(range(n_machines), key=lambda m: (weight[m], m))
        for r in rows:
            held[best].offer(records[r])
            where[r], weight[best] = best, weight[best] + len(records[r])
    return where
