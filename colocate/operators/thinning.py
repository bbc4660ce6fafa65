"""Bounded, mergeable item signatures of machines.

Level l keeps the items whose hash has l trailing zero bits, which is a sample at rate 2^-l. Thinning raises the level until at
most W items are left; the kept set depends on the items alone, not on their order, so signatures of parts merge.
"""

from __future__ import annotations

from collections import Counter

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from colocate.functions.hashing import PRIME, affine, affine_seeds

SEED = 99
TOP = 31


_A, _B = affine_seeds(1, SEED)[0]


def item_hash(item: int) -> int:
    return (item % PRIME * _A + _B) % PRIME


def item_hashes(items: np.ndarray) -> np.ndarray:
    return (items % PRIME * _A + _B) % PRIME


def zeros_of(item: Column) -> Column:
    """Trailing zero bits of an item's hash (TOP for hash 0)."""
    a, b = affine_seeds(1, SEED)[0]
    h = affine(F.pmod(item, F.lit(PRIME)), a, b)
    return F.when(h == 0, F.lit(TOP)).otherwise(F.length(F.regexp_extract(F.bin(h), "(0*)$", 1))).cast("int")


class ThinningSignature:
    """Signature of one machine inside a sequential assigner; kind 'set' or 'multiset' says what counts against the bound."""

    def __init__(self, bound: int = 5000, kind: str = "multiset"):
        self.bound, self.kind, self.level, self.items, self.size = bound, kind, 0, Counter(), 0

    def offer(self, items) -> list[int]:
        """Thin while the bound is exceeded, then add a record's items. Items dropped by thinning are returned."""
        items = np.asarray(items, dtype=np.int64)
        return self.offer_hashed(items, item_hashes(items))[0]

    def offer_hashed(self, items: np.ndarray, hashes: np.ndarray) -> tuple[list[int], list[int]]:
        """The same where the items' hashes are known; items dropped, and those of the record that are kept."""
        dropped = []
        while self.size > self.bound and self.level < TOP:
            self.level += 1
            held = np.fromiter(self.items, dtype=np.int64, count=len(self.items))
            gone = held[item_hashes(held) & (1 << self.level) - 1 != 0].tolist()
            for x in gone:
                self.size -= self.items.pop(x) if self.kind == "multiset" else bool(self.items.pop(x))
            dropped += gone
        kept = (items[hashes & (1 << self.level) - 1 == 0] if self.level else items).tolist()
        self.size += len(kept) if self.kind == "multiset" else len(set(kept) - self.items.keys())
        self.items.update(kept)
        return dropped, kept

    def offer_rows(self, items: np.ndarray, sizes: np.ndarray, hashes: np.ndarray):
        """Offer records whose items stand one after the other; yields items dropped and kept. Records that are followed by no thinning go in together."""
        if self.size + len(items) <= self.bound:
            yield self.offer_hashed(items, hashes)
            return
        edge, at = np.concatenate([[0], np.cumsum(sizes)]), 0
        while at < len(sizes):
            to = at + 1
            if self.kind == "multiset" and self.size <= self.bound:
                before = np.cumsum(hashes[edge[at] : edge[-1]] & (1 << self.level) - 1 == 0)
                before = np.concatenate([[0], before])[edge[at + 1 : -1] - edge[at]]  # kept items ahead of each record but the first
                over = np.flatnonzero(self.size + before > self.bound)
                to = at + 1 + int(over[0]) if len(over) else len(sizes)
            first, last, at = edge[at], edge[to], to
            yield self.offer_hashed(items[first:last], hashes[first:last])

    def intersect(self, items) -> int:
        """Distinct shared items."""
        return sum(1 for x in set(items) if x in self.items)

    def estimate_size(self) -> int:
        return self.size << self.level


def _thinned(distinct: DataFrame, bound: int, key: str, floor: DataFrame | None = None) -> DataFrame:
    """(key, item, zeros) rows, each once, at each key's lowest level that leaves at most ``bound``; never below ``floor`` (key, floor)."""
    counts = distinct.groupBy(key, "zeros").agg(F.count("*").alias("n"))
    down = Window.partitionBy(key).orderBy(F.desc("zeros")).rowsBetween(Window.unboundedPreceding, 0)
    kept = counts.withColumn("kept", F.sum("n").over(down))
    # the lowest level that fits lies just above the highest class that no longer does
    level = kept.groupBy(key).agg(F.coalesce(F.max(F.when(F.col("kept") > bound, F.col("zeros"))) + 1, F.lit(0)).cast("int").alias("level"))
    if floor is not None:
        level = level.join(floor, key, "left").select(key, F.greatest("level", F.coalesce("floor", F.lit(0))).alias("level"))
    return distinct.join(level, key).filter("zeros >= level").select(key, "level", "item")


def thinning_signatures(placed_items: DataFrame, bound: int, key: str = "machine_id") -> DataFrame:
    """key, level, item: of each machine's distinct items those at the lowest level that leaves at most ``bound`` of them.

    Input (key, item), repeats allowed. Counts per level are combined before the shuffle; the kept part is at most bound rows a machine.
    """
    return _thinned(placed_items.select(key, "item").distinct().withColumn("zeros", zeros_of(F.col("item"))), bound, key)


def merged_signatures(signature: DataFrame, placed_items: DataFrame, bound: int, key: str = "machine_id") -> DataFrame:
    """The signature of all items from that of the earlier ones (key, level, item) and the later ones (key, item) alone."""
    levels = signature.groupBy(key).agg(F.max("level").alias("floor"))  # one row for each machine
    later = placed_items.select(key, "item").withColumn("zeros", zeros_of(F.col("item"))).join(F.broadcast(levels), key, "left").filter("zeros >= coalesce(floor, 0)")
    every = later.select(key, "item", "zeros").unionByName(signature.select(key, "item", zeros_of(F.col("item")).alias("zeros"))).distinct()
    return _thinned(every, bound, key, levels)


def reservoir_sample(df: DataFrame, size: int, key: str = "record_id", seed: int = 3) -> DataFrame:
    """A uniform sample of ``size`` rows: the smallest coins, so repeated runs and merged parts agree."""
    a, b = affine_seeds(1, seed)[0]
    return df.orderBy(affine(F.pmod(F.col(key), F.lit(PRIME)), a, b), key).limit(size)
