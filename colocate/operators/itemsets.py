"""Closed frequent itemsets, globally and for each machine, and related-work mining methods."""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from colocate.functions.hashing import affine_seeds
from colocate.session import cut_lineage, sized

SCHEMA = "machine_id int, support long, itemset string, truncated boolean"
#: Closed itemsets that one task of the miner gives before it stops and marks its rows as truncated.
MOST = 2_000_000


#: Transactions whose items are sorted at once.
ROWS_AT_ONCE = 1 << 18


def _bits(marks: np.ndarray) -> bytes:
    return np.packbits(marks, bitorder="little").tobytes()


class BitSupport:
    """Supports of row sets held as bits; the rows' weights are cut into binary places, so a support is a few bit counts."""

    def __init__(self, weights):
        weights = np.asarray(weights, dtype=np.int64)
        places = int(weights.max()).bit_length() if len(weights) else 0
        self.masks = [int.from_bytes(_bits(weights >> p & 1), "little") for p in range(places)]

    def __call__(self, rows: int) -> int:
        return sum((rows & mask).bit_count() << p for p, mask in enumerate(self.masks))


def rows_by_item(items: np.ndarray, sizes: np.ndarray) -> dict[int, int]:
    """item -> its transactions as bits; ``items`` of all transactions one after the other. No transaction is an object of its own."""
    out: dict[int, bytearray] = {}
    end = np.cumsum(sizes)
    for low in range(0, len(sizes), ROWS_AT_ONCE):
        part = sizes[low : low + ROWS_AT_ONCE]
        mine = items[end[low] - sizes[low] : end[low + len(part) - 1]]
        row, order = np.repeat(np.arange(len(part)), part), np.argsort(mine, kind="stable")
        found, first = np.unique(mine[order], return_index=True)
        for x, rows in zip(found.tolist(), np.split(row[order], first[1:]), strict=True) if len(found) else ():
            marks = np.zeros(len(part), dtype=bool)
            marks[rows] = True
            held = _bits(marks)
            out.setdefault(x, bytearray(-(-len(sizes) // 8)))[low // 8 : low // 8 + len(held)] = held
    return {x: int.from_bytes(held, "little") for x, held in out.items()}


def mine_closed(transactions: list[tuple[int, tuple[int, ...]]], least: int, most: int | None = None) -> tuple[list[tuple[int, tuple[int, ...]]], bool]:
    """Closed itemsets (support, items) of weighted transactions; stops at ``most``."""
    sizes = np.array([len(items) for _, items in transactions], dtype=np.int64)
    flat = np.array([x for _, items in transactions for x in items], dtype=np.int64)
    return mine_closed_bits(rows_by_item(flat, sizes), [w for w, _ in transactions], least, most)


def mine_closed_bits(rows_of: dict[int, int], weights, least: int, most: int | None = None, frequent: list[int] | None = None, root: tuple[int, ...] | None = None, branches: set[int] | None = None) -> tuple[list[tuple[int, tuple[int, ...]]], bool]:
    """Closed itemsets (support, items) of weighted transactions, given by item as bit sets, by prefix-preserving closure; stops at ``most``.

    With ``branches`` only the itemsets are given that grow from these items of ``frequent`` out of ``root``, the items that all
    records of the machine have; the transactions need be those alone that hold one of them.
    """
    support = BitSupport(weights)
    every = (1 << len(weights)) - 1
    if frequent is None:
        frequent = sorted(x for x, rows in rows_of.items() if support(rows) >= least)
    found: list[tuple[int, tuple[int, ...]]] = []
    if root is None:
        root = tuple(x for x in frequent if rows_of[x] & every == every) if len(weights) else ()
        if root and support(every) >= least:
            found.append((support(every), root))
    stack = [(root, every, -1)]
    while stack:
        closed, rows, core = stack.pop()
        inside = set(closed)
        for n in range(core + 1, len(frequent)):
            x = frequent[n]
            if x in inside or core < 0 and branches is not None and x not in branches:
                continue
            sub = rows & rows_of.get(x, 0)
            n_sub = support(sub)
            if n_sub < least:
                continue
            grown = tuple(y for y in frequent if rows_of.get(y, 0) & sub == sub)
            if all(y in inside for y in grown if y < x):
                if most is not None and len(found) >= most:
                    return found, True
                found.append((n_sub, grown))
                stack.append((grown, sub, n))
    return found, False


def closed_itemsets(records: DataFrame, support: float, placement: DataFrame | None = None, most: int | None = MOST, shards: int = 16) -> DataFrame:
    """machine_id, support, itemset ('a,b,...'), truncated. Without a placement all records are one machine, 0.

    Items below a machine's minimum go first, and equal projected transactions are counted before they are shuffled. A machine's
    frequent items are dealt to ``shards``; a shard gets the transactions that hold one of its items and mines what grows from
    them, so a machine is mined by several tasks. A shard that would give more than ``most`` itemsets marks its rows as truncated.
    """
    placed = records.select("record_id", "items", F.lit(0).alias("machine_id")) if placement is None else records.join(placement, "record_id").select("record_id", "items", "machine_id")
    sizes = placed.groupBy("machine_id").agg(F.count("*").alias("n"))
    items = placed.select("machine_id", "record_id", F.explode("items").alias("item"))
    counts = items.groupBy("machine_id", "item").agg(F.count("*").alias("c")).join(F.broadcast(sizes), "machine_id")
    frequent = counts.filter(F.col("c") >= F.ceil(F.round(F.col("n") * F.lit(support), 9)))
    # a frequent item is known by its number in its machine's list
    frequent = cut_lineage(frequent.withColumn("at", F.row_number().over(Window.partitionBy("machine_id").orderBy("item")) - 1))
    kept = items.join(sized(frequent.select("machine_id", "item", "at", "n")), ["machine_id", "item"]).groupBy("machine_id", "record_id", "n").agg(F.array_sort(F.collect_list("at")).alias("items"))
    weighted = kept.groupBy("machine_id", "n", "items").agg(F.count("*").alias("w"))
    # items that all records have grow nothing; a machine that has no other items is one shard
    growing = frequent.withColumn("shard", F.when(F.col("c") < F.col("n"), F.pmod("at", F.lit(shards))))
    homes = F.array_distinct(F.transform("items", lambda x: F.pmod(x, F.lit(shards))))
    dealt = weighted.withColumn("shard", F.explode(homes))
    held = growing.groupBy("machine_id").agg(F.array_sort(F.collect_list(F.struct("at", "item", "c", "shard"))).alias("every"), F.max("n").alias("n"))
    lists = held.select(F.col("machine_id").alias("machine"), "n", "every", F.explode(F.sequence(F.lit(0), F.lit(shards - 1))).alias("part"))

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        found, cut, machine = [], False, None
        if right.num_rows:
            machine, n, shard = (right.column(c)[0].as_py() for c in ("machine", "n", "part"))
            every = right.column("every")[0].as_py()
            root = tuple(e["at"] for e in every if e["c"] == n)
            if shard == 0 and root:
                found.append((n, root))
            branches = {e["at"] for e in every if e["shard"] == shard}
            column = left.column("items")
            sizes = np.concatenate([np.zeros(0, dtype=np.int64), *[np.diff(c.offsets.to_numpy()).astype(np.int64) for c in column.chunks]])
            flat = np.concatenate([np.zeros(0, dtype=np.int32), *[c.flatten().to_numpy(zero_copy_only=False) for c in column.chunks]])
            grown, cut = mine_closed_bits(rows_by_item(flat, sizes), left.column("w").to_numpy(), max(1, math.ceil(round(n * support, 9))), most, [e["at"] for e in every], root, branches)
            found = [(s, [every[x]["item"] for x in items]) for s, items in found + grown]
        return pa.table(
            {
                "machine_id": pa.array([machine] * len(found), pa.int32()),
                "support": pa.array([s for s, _ in found], pa.int64()),
                "itemset": pa.array([",".join(map(str, x)) for _, x in found], pa.string()),
                "truncated": pa.array([cut] * len(found), pa.bool_()),
            }
        )

    return dealt.groupBy("machine_id", "shard").cogroup(lists.groupBy("machine", "part")).applyInArrow(run, SCHEMA)


def pattern_counts(found: DataFrame) -> DataFrame:
    """local_total, local_distinct, and whether a shard stopped early, which makes both counts lower bounds."""
    return found.agg(F.count("*").alias("local_total"), F.countDistinct("itemset").alias("local_distinct"), F.coalesce(F.bool_or("truncated"), F.lit(False)).alias("truncated"))


def count_distribution(records: DataFrame, placement: DataFrame, support: float, levels: int = 2) -> DataFrame:
    """Level-wise mining that sends counts, not data: itemset, support, messages (one count of each machine for each candidate)."""
    n = records.count()
    least = math.ceil(round(n * support, 9))
    items = records.join(placement, "record_id").select("machine_id", "record_id", F.explode("items").alias("item"))
    local = items.groupBy("machine_id", "item").agg(F.count("*").alias("c"))
    ones = local.groupBy("item").agg(F.sum("c").alias("support"), F.count("*").alias("messages")).filter(F.col("support") >= least)
    out = ones.select(F.col("item").cast("string").alias("itemset"), "support", "messages")
    if levels > 1:
        kept = items.join(F.broadcast(ones.select("item")), "item")
        other = kept.select("record_id", F.col("item").alias("other"))
        pairs = kept.join(other, "record_id").filter("item < other").groupBy("machine_id", "item", "other").agg(F.count("*").alias("c"))
        twos = pairs.groupBy("item", "other").agg(F.sum("c").alias("support"), F.count("*").alias("messages")).filter(F.col("support") >= least)
        out = out.unionByName(twos.select(F.concat_ws(",", "item", "other").alias("itemset"), "support", "messages"))
    return out


def item_signatures(records: DataFrame, k: int, seed: int = 17, least: int = 1) -> DataFrame:
    """item, n, m1..mk: min-hash over the ids of the records that hold an item."""
    from colocate.functions.hashing import affine

    rows = records.select("record_id", F.explode("items").alias("item"))
    return rows.groupBy("item").agg(F.count("*").alias("n"), *[F.min(affine(F.col("record_id"), a, b)).alias(f"m{j + 1}") for j, (a, b) in enumerate(affine_seeds(k, seed))]).filter(F.col("n") >= least)


def pair_rules(records: DataFrame, k: int = 4, band: int = 2, least: int = 3, similarity: float = 0.5) -> DataFrame:
    """Item pairs of low support but high similarity: min-hash of columns, candidates by bands, verified on the records."""
    signed = item_signatures(records, k, least=least)
    bands = F.explode(F.array(*[F.struct(F.lit(b).alias("b"), *[F.col(f"m{b * band + t + 1}").alias(f"v{t}") for t in range(band)]) for b in range(k // band)]))
    cells = signed.select("item", "n", bands.alias("cell"))
    other = cells.select(F.col("item").alias("other"), F.col("n").alias("other_n"), "cell")
    found = cells.join(other, "cell").filter("item < other").select("item", "n", "other", "other_n").distinct()
    rows = records.select("record_id", F.explode("items").alias("item"))
    both = found.join(rows, "item").join(rows.select(F.col("item").alias("other"), "record_id"), ["other", "record_id"]).groupBy("item", "other", "n", "other_n").agg(F.count("*").alias("common"))
    score = F.expr("(common * 1000000) div (n + other_n - common)")
    return both.select("item", "other", "common", score.alias("score")).filter(F.col("score") >= int(similarity * 1_000_000))


def lsh_candidates(records: DataFrame, k: int = 8, band: int = 2, seed: int = 1) -> DataFrame:
    """Record pairs that agree in one band of min-hash entries at least."""
    from colocate.functions.hashing import MinHash

    signed = MinHash(k, seed).sign(records.filter(F.size("items") > 0))
    bands = F.explode(F.array(*[F.struct(F.lit(b).alias("b"), *[F.col(f"h{b * band + t + 1}").alias(f"v{t}") for t in range(band)]) for b in range(k // band)]))
    cells = signed.select(F.col("record_id").alias("a"), bands.alias("cell"))
    return cells.join(cells.select(F.col("a").alias("b"), "cell"), "cell").filter("a < b").select("a", "b").distinct()


def shingle_communities(records: DataFrame, c: int = 3) -> DataFrame:
    """Two-level shingling: records that share one of c minima form first-level sets; minima of these sets' record lists join sets to communities.

    community, n_records.
    """
    from colocate.functions.hashing import MinHash, affine

    signed = MinHash(c, 31).sign(records.filter(F.size("items") > 0))
    first = signed.select("record_id", F.explode(F.array(*[F.struct(F.lit(j).alias("j"), F.col(f"h{j + 1}").alias("h")) for j in range(c)])).alias("shingle"))
    a, b = affine_seeds(1, 53)[0]
    second = first.groupBy("shingle").agg(F.min(affine(F.col("record_id"), a, b)).alias("community"))
    return first.join(second, "shingle").groupBy("community").agg(F.countDistinct("record_id").alias("n_records")).filter("n_records > 1")


def data_distribution(records: DataFrame, placement: DataFrame, support: float, levels: int = 3) -> DataFrame:
    """Level-wise mining that deals candidates to machines: itemset, support, level, candidates (of the level, left after pruning).

    The candidates of a level are the joins of its frequent sets one shorter; those with an infrequent subset are pruned. Each
    candidate is counted where it is dealt to, over the records of all machines, which all travel: the cost that counts
    instead of data (``count_distribution``) avoid.
    """
    n = records.count()
    least = math.ceil(round(n * support, 9))
    items = records.join(placement, "record_id").select("record_id", F.explode("items").alias("item"))
    level = cut_lineage(items.groupBy("item").agg(F.count("*").alias("support")).filter(F.col("support") >= least).select(F.array("item").alias("itemset"), "support"))
    kept = cut_lineage(items.join(sized(level.select(F.get("itemset", F.lit(0)).alias("item"))), "item"))
    out, candidates = [level.withColumn("level", F.lit(1)).withColumn("candidates", F.lit(None).cast("long"))], None
    for k in range(2, levels + 1):
        head = F.slice("itemset", 1, k - 2)
        left = level.select(head.alias("head"), F.element_at("itemset", -1).alias("a"))
        right = level.select(head.alias("head"), F.element_at("itemset", -1).alias("b"))
        candidates = left.join(right, "head").filter("a < b").select(F.concat("head", F.array("a", "b")).alias("itemset"))
        if k > 2:  # every subset one shorter must be frequent
            parts = candidates.withColumn("part", F.explode(F.transform(F.sequence(F.lit(1), F.lit(k)), lambda i: F.filter("itemset", lambda x, j: j != i - 1))))
            whole = parts.join(level.select(F.col("itemset").alias("part")), "part").groupBy("itemset").agg(F.count("*").alias("held"))
            candidates = whole.filter(F.col("held") == k).select("itemset")
        candidates = cut_lineage(candidates)
        size = candidates.count()
        if not size:
            break
        # a candidate meets the records by its rarest path: its first item, then the whole set inside the record
        rows = kept.groupBy("record_id").agg(F.array_sort(F.collect_list("item")).alias("items"))
        first = candidates.withColumn("item", F.get("itemset", F.lit(0)))
        met = rows.withColumn("item", F.explode("items")).join(sized(first), "item").filter(F.size(F.array_intersect("items", "itemset")) == k)
        level = cut_lineage(met.groupBy("itemset").agg(F.count("*").alias("support")).filter(F.col("support") >= least))
        out.append(level.withColumn("level", F.lit(k)).withColumn("candidates", F.lit(size).cast("long")))
    found = out[0]
    for rows in out[1:]:
        found = found.unionByName(rows)
    return found.select(F.array_join(F.transform("itemset", lambda x: x.cast("string")), ",").alias("itemset"), "support", "level", "candidates")


def tid_lists(records: DataFrame, support: float, levels: int = 2) -> DataFrame:
    """Vertical mining: itemset, support, level from intersections of record-id lists, without a pass over the records after the first.

    A list is split into blocks of ids, so the lists of a frequent item are never held as one row.
    """
    n = records.count()
    least = math.ceil(round(n * support, 9))
    rows = records.select("record_id", F.explode("items").alias("item"))
    block = F.expr("record_id div 4096")
    lists = rows.groupBy("item", block.alias("block")).agg(F.array_sort(F.collect_set("record_id")).alias("tids"))
    often = cut_lineage(lists.groupBy("item").agg(F.sum(F.size("tids")).alias("support")).filter(F.col("support") >= least))
    ones = cut_lineage(lists.join(sized(often.select("item")), "item"))
    out = often.select(F.col("item").cast("string").alias("itemset"), "support", F.lit(1).alias("level"))
    level = ones.select(F.array("item").alias("itemset"), "block", "tids")
    for k in range(2, levels + 1):
        grown = level.join(ones.withColumnRenamed("tids", "other"), "block").filter(F.col("item") > F.element_at("itemset", -1))
        grown = grown.select(F.concat("itemset", F.array("item")).alias("itemset"), "block", F.array_intersect("tids", "other").alias("tids")).filter(F.size("tids") > 0)
        grown = cut_lineage(grown)
        found = cut_lineage(grown.groupBy("itemset").agg(F.sum(F.size("tids")).alias("support")).filter(F.col("support") >= least))
        out = out.unionByName(found.select(F.array_join(F.transform("itemset", lambda x: x.cast("string")), ",").alias("itemset"), "support", F.lit(k).alias("level")))
        level = grown.join(sized(found.select("itemset")), "itemset")
    return out


def reachability_sizes(edges: DataFrame, k: int = 32, seed: int = 71, most_rounds: int = 64) -> DataFrame:
    """v, estimate: how many vertices each vertex reaches over directed edges, itself included, by min-hash.

    Each vertex draws k uniform coins and keeps the smallest that it reaches; the smallest coins travel against the edges until none
    changes, so a round sends k numbers an edge, however many vertices are reached. The mean of the k minima of r draws is 1 / (r + 1).
    """
    from colocate.functions.hashing import PRIME, affine

    seeds = affine_seeds(k, seed)
    vertices = edges.select(F.col("src").alias("v")).unionByName(edges.select(F.col("dst").alias("v"))).distinct()
    coin = lambda a, b: affine(F.pmod(F.xxhash64("v"), F.lit(PRIME)), a, b)
    state = cut_lineage(vertices.select("v", *[coin(a, b).alias(f"m{j}") for j, (a, b) in enumerate(seeds)]))
    edges = cut_lineage(edges.select("src", "dst").distinct())
    names = [f"m{j}" for j in range(k)]
    for _ in range(most_rounds):
        reached = edges.join(state.withColumnRenamed("v", "dst"), "dst").groupBy(F.col("src").alias("v")).agg(*[F.min(m).alias(f"n{m}") for m in names])
        both = state.join(reached, "v", "left")
        grown = F.lit(False)
        for m in names:
            grown = grown | (F.coalesce(F.col(f"n{m}"), F.col(m)) < F.col(m))
        state = cut_lineage(both.select("v", *[F.least(m, F.coalesce(F.col(f"n{m}"), F.col(m))).alias(m) for m in names], grown.alias("grown")))
        if not state.filter("grown").limit(1).count():
            break
        state = state.drop("grown")
    total = F.lit(0.0)
    for m in names:
        total = total + F.col(m) / float(PRIME)
    return state.select("v", F.greatest(F.lit(1.0), F.lit(float(k)) / total - 1).alias("estimate"))
