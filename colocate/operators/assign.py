"""Group assigners: whole groups go to machines by link affinity (graphs) or content affinity (transactions).

'exact' is one ordered stream over the groups and the anchor of the tests. 'shards' cuts the group order into ranges that are
assigned side by side, each with its share of the capacity: one shuffle, state n/S. 'waves' (both assigners) keeps global state in tables: each
wave of groups votes by joins against what earlier waves placed, and its running weights are trimmed to the capacity. Which one
fits a size says plans.planner, which policies.place_hashed asks.
"""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from colocate.functions.hashing import PRIME, affine_seeds, record_coin
from colocate.operators.thinning import TOP, ThinningSignature, item_hashes, merged_signatures, thinning_signatures
from colocate.session import cut_lineage, sized

OUT = "record_id long, machine_id int"


def follows(group_no: int, balance: float, seed: int = 41) -> bool:
    """The balance coin of a group: whether it follows its best machine."""
    a, b = affine_seeds(1, seed)[0]
    return (group_no % PRIME * a + b) % PRIME < balance * PRIME


class Machines:
    """Weights under a soft cap: a machine is full when its weight has reached the cap."""

    def __init__(self, n: int, cap: float):
        self.weight, self.cap = [0] * n, cap

    def open(self, m: int) -> bool:
        return self.weight[m] < self.cap

    def least(self) -> int:
        return min(range(len(self.weight)), key=lambda m: (self.weight[m], m))


@dataclass
class Group:
    """Records of one group: ids, weights, numbers of items, and the items one after the other; items of levels that no assigner looks at may be left out."""

    ids: np.ndarray
    weights: np.ndarray
    sizes: np.ndarray
    items: np.ndarray
    hashes: np.ndarray

    @cached_property
    def weight(self) -> int:
        return int(self.weights.sum())


class Located:
    """Machine of each record placed so far: an array for ids from 0 on, a dictionary for all others."""

    DENSE = 1 << 24

    def __init__(self):
        self.near, self.far = np.full(1024, -1, dtype=np.int32), {}

    def put(self, ids: np.ndarray, machine: int) -> None:
        near = (ids >= 0) & (ids < self.DENSE)
        if near.any():
            most = int(ids[near].max())
            if most >= len(self.near):
                self.near = np.r_[self.near, np.full(max(most + 1, 2 * len(self.near)) - len(self.near), -1, dtype=np.int32)]
            self.near[ids[near]] = machine
        for x in ids[~near].tolist():
            self.far[x] = machine

    def votes(self, items: np.ndarray) -> dict[int, int]:
        """machine -> number of the items that it holds."""
        near = (items >= 0) & (items < len(self.near))
        held = self.near[items[near]]
        out = Counter({m: v for m, v in enumerate(np.bincount(held[held >= 0]).tolist()) if v})
        if self.far:
            out.update(self.far[x] for x in items[~near].tolist() if x in self.far)
        return out


class LinkAssigner:
    """Group -> the open machine that holds most of its located out-links; none located: the least loaded machine."""

    def __init__(self, n: int, cap: float, balance: float = 1.0, fallback: str = "least_loaded"):
        self.machines, self.balance, self.fallback, self.where, self.turn = Machines(n, cap), balance, fallback, Located(), 0

    def place(self, group_no: int, rows: Group) -> int:
        votes = self.where.votes(rows.items)
        state = self.machines
        open_ = {m: v for m, v in votes.items() if state.open(m)}
        if open_ and follows(group_no, self.balance):
            best = min(open_, key=lambda m: (-open_[m], state.weight[m], m))
        elif self.fallback == "round_robin":
            best, self.turn = self.turn % len(state.weight), self.turn + 1
        else:
            best = state.least()
        self.where.put(rows.ids, best)
        state.weight[best] += rows.weight
        return best

    def least_level(self) -> int:
        return 0


class ContentAssigner:
    """Group -> the open machine whose bounded signature shares most items with the group's union.

    ``holders`` has the machines whose signatures hold an item as the bits of a number.
    """

    def __init__(self, n: int, cap: float, bound: int = 5000, kind: str = "multiset", tie_break: str = "least_loaded", balance: float = 1.0):
        self.weight, self.cap, self.tie_break, self.balance = np.zeros(n, dtype=np.int64), cap, tie_break, balance
        self.signatures = [ThinningSignature(bound, kind) for _ in range(n)]
        self.levels, self.level = np.full(n, TOP), 0  # of the signatures that hold anything, and the lowest of them
        self.holders: dict[int, int] = {}

    def least_level(self) -> int:
        """No signature holds an item below this level, or will."""
        return min(s.level for s in self.signatures)

    def place(self, group_no: int, rows: Group) -> int:
        votes, open_ = np.zeros(len(self.weight), dtype=np.int64), self.weight < self.cap
        if self.holders:
            # no signature holds an item below the lowest level of those that hold any
            items = rows.items[rows.hashes & (1 << self.level) - 1 == 0] if self.level else rows.items
            width = -(-len(votes) // 8)
            found = [self.holders[x].to_bytes(width, "little") for x in set(items.tolist()) if x in self.holders]
            if found:
                votes = np.unpackbits(np.frombuffer(b"".join(found), dtype=np.uint8).reshape(-1, width), axis=1, count=len(votes), bitorder="little").sum(axis=0, dtype=np.int64)
        if not open_.any() or not follows(group_no, self.balance):
            best = int(self.weight.argmin())
        else:
            shared = np.where(open_, votes, -1)
            most = shared == shared.max()
            best = int(most.argmax() if self.tie_break == "lowest_id" else np.where(most, self.weight, np.iinfo(np.int64).max).argmin())
        signature, holders, bit = self.signatures[best], self.holders, 1 << best
        for dropped, kept in signature.offer_rows(rows.items, rows.sizes, rows.hashes):
            for x in dropped:
                holders[x] ^= bit
                if not holders[x]:
                    del holders[x]
            for x in kept:
                holders[x] = holders.get(x, 0) | bit
        level = signature.level if signature.items else TOP
        if level != self.levels[best]:
            self.levels[best] = level
            self.level = int(self.levels.min())
        self.weight[best] += rows.weight
        return best


#: Records whose items are hashed and thinned at once.
THINNED = 1000


def _groups_of(batches, least_level=lambda shard: 0):
    """((shard, group_no), Group) of ordered rows (shard, group_no, record_id, weight, items); a group may reach over batches.

    ``least_level(shard)``: items below this level are left out. It may only rise inside a shard.
    """
    key, held = None, []

    def whole() -> Group:
        return Group(*held[0]) if len(held) == 1 else Group(*(np.concatenate(c) for c in zip(*held, strict=True)))

    for batch in (whole_.slice(low, THINNED) for whole_ in batches for low in range(0, whole_.num_rows, THINNED)):
        shard, group, ids, weight = (batch.column(c).to_numpy(zero_copy_only=False) for c in range(4))
        lists = batch.column(4)
        edge, items = lists.offsets.to_numpy().astype(np.int64), lists.flatten().to_numpy(zero_copy_only=False)
        edge = edge - edge[0]
        hashes, level = item_hashes(items), least_level(int(shard[0])) if shard[0] == shard[-1] else 0
        if level:
            kept = hashes & (1 << level) - 1 == 0
            edge, items, hashes = np.r_[0, np.cumsum(kept)][edge], items[kept], hashes[kept]
        sizes = np.diff(edge)
        cut = (np.flatnonzero((shard[1:] != shard[:-1]) | (group[1:] != group[:-1])) + 1).tolist()
        for a, b in zip([0, *cut], [*cut, batch.num_rows], strict=True):
            now = (int(shard[a]), int(group[a]))
            if held and now != key:
                yield key, whole()
                held = []
            key = now
            held.append((ids[a:b], weight[a:b], sizes[a:b], items[edge[a] : edge[b]], hashes[edge[a] : edge[b]]))
    if held:
        yield key, whole()


#: Records of one batch that an assigner gives back.
GIVEN = 10_000


def _stream(rows: DataFrame, keys: list[str], make) -> DataFrame:
    """Feed rows (shard, group_no, record_id, weight, items), in order, to the assigners that ``make()`` gives for each shard; m0, m1, ... are their machines."""
    names = [f"m{j}" for j in range(len(make()))]

    def run(batches):
        shard, assigners, ids, machines = None, [], [], []

        def given():
            repeat = [len(x) for x in ids]
            columns = [pa.array(np.repeat(np.array([m[j] for m in machines], dtype=np.int32), repeat)) for j in range(len(names))]
            return pa.RecordBatch.from_arrays([pa.array(np.concatenate(ids), pa.int64()), *columns], names=["record_id", *names])

        size = 0
        for (s, g), group in _groups_of(batches, lambda s: min(a.least_level() for a in assigners) if s == shard else 0):
            if s != shard:
                shard, assigners = s, make()
            ids.append(group.ids)
            machines.append([a.place(g, group) for a in assigners])
            size += len(group.ids)
            if size >= GIVEN:
                yield given()
                ids, machines, size = [], [], 0
        if ids:
            yield given()

    return rows.sortWithinPartitions(*keys).mapInArrow(run, ", ".join(["record_id long", *[f"{m} int" for m in names]]))


def _assign(groups: DataFrame, records: DataFrame, makes: list, n_machines: list[int], cap_factors: list[float], mode: str, shards: int, weight: str) -> DataFrame:
    """record_id, m0, m1, ...: the machines by each of the assigners, which share one ordered pass; ``makes[j](n, cap)`` gives the j-th."""
    unit = 8 if weight == "bytes" else 1
    numbers = groups.select("record_id", "group_no")
    sizes = numbers.join(records.select("record_id", (F.size("items") * unit).cast("long").alias("weight")), "record_id")  # without the items, which need not move for it
    total, last = sizes.agg(F.sum("weight"), F.max("group_no")).first()
    rows = numbers.join(records.select("record_id", "items"), "record_id").select("group_no", "record_id", (F.size("items") * unit).cast("long").alias("weight"), "items")
    caps = [f * (total or 0) / n for n, f in zip(n_machines, cap_factors, strict=True)]
    every = lambda share: [make(n, cap / share) for make, n, cap in zip(makes, n_machines, caps, strict=True)]
    if mode == "exact":
        rows = rows.select(F.lit(0).alias("shard"), "*").repartition(1)
        return _stream(rows, ["group_no", "record_id"], lambda: every(1))
    if mode == "shards":
        width = -(-((last or 0) + 1) // shards)
        rows = rows.select(F.floor(F.col("group_no") / width).cast("int").alias("shard"), "*").repartitionByRange(shards, "shard")
        return _stream(rows, ["shard", "group_no", "record_id"], lambda: every(shards))
    raise ValueError("mode must be exact, shards or waves")


def _links(balance: float = 1.0, fallback: str = "least_loaded"):
    return lambda n, cap: LinkAssigner(n, cap, balance, fallback)


def _content(bound: int = 5000, signature_kind: str = "multiset", tie_break: str = "least_loaded", balance: float = 1.0):
    return lambda n, cap: ContentAssigner(n, cap, bound, signature_kind, tie_break, balance)


def assign_each(groups, records, variants: list[dict], kind: str = "transactions", mode: str = "exact", shards: int = 4, weight: str = "items") -> list[DataFrame]:
    """record_id, machine_id by each variant, a dictionary of n_machines, cap_factor and the assigner's parameters; one pass over the ordered groups serves them all."""
    variants, make = [dict(v) for v in variants], _links if kind in ("graph", "tree") else _content
    counts, caps = [v.pop("n_machines") for v in variants], [v.pop("cap_factor", 1.1) for v in variants]
    placed = cut_lineage(_assign(groups, records, [make(**v) for v in variants], counts, caps, mode, shards, weight))
    return [placed.select("record_id", F.col(f"m{j}").alias("machine_id")) for j in range(len(variants))]


def assign_by_links(groups, records, n_machines: int, cap_factor: float = 1.1, mode: str = "exact", shards: int = 4, waves: int = 8, balance: float = 1.0, fallback: str = "least_loaded", weight: str = "items") -> DataFrame:
    """record_id, machine_id for numbered groups of an adjacency (record_id, items = out-links)."""
    if mode == "waves":
        return _waves(groups, records, n_machines, cap_factor, waves, balance, LinkVotes, fallback=fallback)
    return _assign(groups, records, [_links(balance, fallback)], [n_machines], [cap_factor], mode, shards, weight).withColumnRenamed("m0", "machine_id")


def assign_by_content(groups, records, n_machines: int, cap_factor: float = 1.1, bound: int = 5000, mode: str = "exact", shards: int = 4, waves: int = 8, tie_break: str = "least_loaded", signature_kind: str = "multiset", balance: float = 1.0, weight: str = "items", signature_impl: str = "thinning") -> DataFrame:
    """record_id, machine_id for numbered groups of transactions. signature_impl 'theta' (waves only): machines are known by theta sketches."""
    if signature_impl not in ("thinning", "theta") or signature_impl == "theta" and mode != "waves":
        raise ValueError("signature_impl must be thinning, or theta in mode waves")
    if mode == "waves":
        return _waves(groups, records, n_machines, cap_factor, waves, balance, ThetaVotes if signature_impl == "theta" else lambda rows: ContentVotes(rows, bound))
    return _assign(groups, records, [_content(bound, signature_kind, tie_break, balance)], [n_machines], [cap_factor], mode, shards, weight).withColumnRenamed("m0", "machine_id")


def assign_groups(groups, records, n_machines: int, kind: str = "transactions", assigner: str = "auto", **options) -> DataFrame:
    """The assigner by the kind of data, unless named."""
    links = assigner == "links" or assigner == "auto" and kind in ("graph", "tree")
    return assign_by_links(groups, records, n_machines, **options) if links else assign_by_content(groups, records, n_machines, **options)


def group_links(rows: DataFrame) -> DataFrame:
    """group_no, dst_group, votes: the links of numbered groups (record_id, group_no, items), each edge joined once."""
    links = rows.select("group_no", F.explode("items").alias("record_id")).groupBy("group_no", "record_id").agg(F.count("*").alias("n"))
    return links.join(rows.select("record_id", F.col("group_no").alias("dst_group")), "record_id").groupBy("group_no", "dst_group").agg(F.sum("n").alias("votes"))


class LinkVotes:
    """Votes of a wave: links to groups of earlier waves, by machine. Edges are joined once; a wave reads its own groups' counts alone."""

    def __init__(self, rows: DataFrame):
        self.links = cut_lineage(group_links(rows).repartitionByRange("group_no"))
        self.where = None

    def votes(self, first: int, last: int) -> DataFrame | None:
        if self.where is None:
            return None
        mine = self.links.filter(F.col("group_no").between(first, last))
        return mine.join(self.where.withColumnRenamed("group_no", "dst_group"), "dst_group").groupBy("group_no", "machine_id").agg(F.sum("votes").alias("votes"))

    def placed(self, chosen: DataFrame) -> None:
        now = chosen.select("group_no", "machine_id")
        self.where = cut_lineage(now if self.where is None else self.where.unionByName(now))


class ContentVotes:
    """Votes of a wave: items of a group's union that stand in the machines' bounded signatures, which grow by each wave's items alone."""

    def __init__(self, rows: DataFrame, bound: int):
        self.items = cut_lineage(rows.select("group_no", F.explode("items").alias("item")).distinct().repartitionByRange("group_no"))
        self.bound, self.signature = bound, None

    def votes(self, first: int, last: int) -> DataFrame | None:
        if self.signature is None:
            return None
        mine = self.items.filter(F.col("group_no").between(first, last))
        return mine.join(sized(self.signature.select("machine_id", "item")), "item").groupBy("group_no", "machine_id").agg(F.count("*").alias("votes"))

    def placed(self, chosen: DataFrame) -> None:
        first, last = chosen.agg(F.min("group_no"), F.max("group_no")).first()
        held = self.items.filter(F.col("group_no").between(first, last)).join(chosen.select("group_no", "machine_id"), "group_no").select("machine_id", "item")
        self.signature = cut_lineage(thinning_signatures(held, self.bound) if self.signature is None else merged_signatures(self.signature, held, self.bound))


class ThetaVotes:
    """Votes of a wave by theta sketches: the estimated number of items that a group's union and a machine have in common.

    A machine's sketch is the union of its groups' sketches, so a wave reads its own items alone; there is one sketch a machine.
    """

    def __init__(self, rows: DataFrame, entries_log2: int = 10):
        self.log2 = entries_log2
        items = rows.select("group_no", F.explode("items").alias("item"))
        self.sketches = cut_lineage(items.groupBy("group_no").agg(F.theta_sketch_agg("item", entries_log2).alias("sketch")).repartitionByRange("group_no"))
        self.held = None

    def votes(self, first: int, last: int) -> DataFrame | None:
        if self.held is None:
            return None
        mine = self.sketches.filter(F.col("group_no").between(first, last))
        both = mine.crossJoin(F.broadcast(self.held.withColumnRenamed("sketch", "other")))  # one row a machine
        votes = F.theta_sketch_estimate(F.theta_intersection("sketch", "other"))
        return both.select("group_no", "machine_id", votes.alias("votes")).filter("votes > 0")

    def placed(self, chosen: DataFrame) -> None:
        now = self.sketches.join(chosen.select("group_no", "machine_id"), "group_no").select("machine_id", "sketch")
        every = now if self.held is None else self.held.unionByName(now)
        self.held = cut_lineage(every.groupBy("machine_id").agg(F.theta_union_agg("sketch", self.log2).alias("sketch")))


def _waves(groups, records, n: int, cap_factor: float, waves: int, balance: float, voting, fallback: str = "least_loaded") -> DataFrame:
    """State between waves: the machine of each group, and what ``voting`` keeps; records are read for their sizes, and at the end."""
    rows = cut_lineage(groups.select("record_id", "group_no").join(records.select("record_id", "items"), "record_id"))
    sizes = cut_lineage(rows.groupBy("group_no").agg(F.sum(F.size("items").cast("long")).alias("weight")).repartitionByRange("group_no"))
    total, last = sizes.agg(F.sum("weight"), F.max("group_no")).first()
    spark, cap = rows.sparkSession, cap_factor * (total or 0) / n
    if last is None:
        return spark.createDataFrame([], OUT)
    vote, where, width = voting(rows), None, -(-(last + 1) // waves)
    loads = {m: 0 for m in range(n)}  # one number for each machine
    for first in range(0, last + 1, width):
        wave = sizes.filter(F.col("group_no").between(first, first + width - 1))
        state = F.broadcast(spark.createDataFrame([(m, w) for m, w in loads.items()], "machine_id int, load long"))
        votes, chosen = vote.votes(first, first + width - 1), wave.withColumn("machine_id", F.lit(None).cast("int"))
        if votes is not None:
            coin = record_coin(F.col("group_no"), 41) < F.lit(balance * PRIME)
            open_ = votes.join(state, "machine_id").filter((F.col("load") < cap) & coin)
            best = open_.groupBy("group_no").agg(F.min(F.struct((-F.col("votes")).alias("v"), "load", "machine_id")).alias("b")).select("group_no", F.col("b.machine_id").alias("machine_id"), F.col("b.load").alias("load"))
            running = F.sum("weight").over(Window.partitionBy("machine_id").orderBy("group_no").rowsBetween(Window.unboundedPreceding, -1))
            fits = F.col("machine_id").isNotNull() & (F.col("load") + F.coalesce(running, F.lit(0)) < cap)
            # groups without a vote have no running weight to sum: they stay out of the window
            voted = wave.join(best, "group_no").withColumn("machine_id", F.when(fits, F.col("machine_id"))).drop("load")
            chosen = voted.unionByName(wave.join(best, "group_no", "left_anti").withColumn("machine_id", F.lit(None).cast("int")))
        chosen = cut_lineage(chosen)
        # the rest to the machines in turn, by their place in the wave, the least loaded first
        after = dict(loads)
        for m, w in chosen.filter("machine_id IS NOT NULL").groupBy("machine_id").agg(F.sum("weight")).collect():
            after[m] += w
        order = sorted(range(n), key=lambda m: (after[m], m)) if fallback == "least_loaded" else list(range(n))
        turn = F.element_at(F.array(*[F.lit(m) for m in order]), (F.pmod(F.col("group_no") - first, F.lit(n)) + 1).cast("int"))
        chosen = cut_lineage(chosen.withColumn("machine_id", F.coalesce("machine_id", turn).cast("int")))
        vote.placed(chosen)
        for m, w in chosen.groupBy("machine_id").agg(F.sum("weight")).collect():
            loads[m] += w
        where = chosen.select("group_no", "machine_id") if where is None else cut_lineage(where.unionByName(chosen.select("group_no", "machine_id")))
    return rows.select("record_id", "group_no").join(where, "group_no").select("record_id", "machine_id")
