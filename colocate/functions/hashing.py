"""Hash families: a record's items become K signature entries, by projection only.

Every family gives K columns, so the optimizer can prune them and group by prefixes of them. Item sets are sorted distinct
arrays of BIGINT below 2^31; an empty record gets EMPTY in every entry, so empty records form one block.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from colocate.session import cut_lineage

PRIME = (1 << 31) - 1
EMPTY = PRIME
#: Entry for a missing k-th item, and the base of the ranks of items that were not sampled.
PAD, UNRANKED = 1 << 62, 1 << 40
#: Ranks (16 bytes each) that go to every task; more are joined.
SENT_RANKS = 4_000_000
#: Items of one frequency are numbered in ranges of so many bits.
RANGE_BITS = 20


def affine_seeds(k: int, seed: int = 1) -> list[tuple[int, int]]:
    """k pairs (a, b) from a multiplicative generator; the same numbers serve the SQL twins."""
    if not 1 <= k <= 64:
        raise ValueError("k must be between 1 and 64")
    x, out = (seed * 2654435761 + 12345) % PRIME or 1, []
    for _ in range(k):
        a = x = x * 48271 % PRIME
        b = x = x * 48271 % PRIME
        out.append((a, b))
    return out


def affine(x: Column, a: int, b: int) -> Column:
    return F.pmod(x * F.lit(a) + F.lit(b), F.lit(PRIME))


def affine_sql(x: str, a: int, b: int) -> str:
    return f"(({x} * {a} + {b}) % {PRIME})"


def record_coin(x: Column, seed: int = 77) -> Column:
    """A repeatable pseudo-random number of a record or group number, in [0, 2^31-1)."""
    a, b = affine_seeds(1, seed)[0]
    return affine(F.pmod(x, F.lit(PRIME)), a, b)


def record_coin_sql(x: str, seed: int = 77) -> str:
    a, b = affine_seeds(1, seed)[0]
    return affine_sql(f"({x} % {PRIME})", a, b)


class HashFamily:
    """signature_columns(items, meta) gives k columns h1..hk."""

    k: int

    def signature_columns(self, items: Column, meta: Column | None = None) -> list[Column]:
        raise NotImplementedError

    def sign(self, records: DataFrame) -> DataFrame:
        """record_id, weight (items), h1..hk."""
        meta = F.col("meta") if "meta" in records.columns else None
        columns = self.signature_columns(F.col("items"), meta)
        return records.select("record_id", F.size("items").cast("long").alias("weight"), *[c.alias(f"h{j + 1}") for j, c in enumerate(columns)])


def _smallest(items: Column, hashed: Callable[[Column], Column]) -> Column:
    return F.coalesce(F.array_min(F.transform(items, lambda x: hashed(x))), F.lit(EMPTY).cast("long"))


class MinHash(HashFamily):
    """k-way min-hash: entries of two records agree with the probability of their Jaccard similarity.

    base: 'affine31' (exact in SQL too), 'xxhash64' (fast), 'arrow' (affine31 values, all k in one vectorised pass).
    """

    def __init__(self, k: int = 8, seed: int = 1, base: str = "affine31"):
        self.k, self.seed, self.base, self.seeds = k, seed, base, affine_seeds(k, seed)

    def signature_columns(self, items, meta=None):
        if self.base == "xxhash64":
            return [_smallest(items, lambda x: F.xxhash64(x, F.lit(j + 1000 * self.seed))) for j in range(self.k)]
        if self.base == "arrow":
            packed = minhash_udf(self.seeds)(items)
            return [packed[j] for j in range(self.k)]
        return [_smallest(items, lambda x: affine(x, a, b)) for a, b in self.seeds]


def minhash_udf(seeds: list[tuple[int, int]]):
    """Arrow twin of MinHash: minima over the flat item buffer, all k at once."""
    from pyspark.sql.functions import arrow_udf

    @arrow_udf("array<bigint>")
    def signature(items: pa.Array) -> pa.Array:
        items = items.fill_null(pa.scalar([], items.type)) if items.null_count else items
        flat = items.flatten().to_numpy(zero_copy_only=False).astype(np.int64)
        size = items.value_lengths().to_numpy(zero_copy_only=False).astype(np.int64)
        start, full = np.cumsum(size) - size, np.flatnonzero(size > 0)
        out = np.full((len(size), len(seeds)), EMPTY, dtype=np.int64)
        for j, (a, b) in enumerate(seeds):
            if len(full):
                out[full, j] = np.minimum.reduceat((flat * a + b) % PRIME, start[full])
        offsets = pa.array(np.arange(0, (len(size) + 1) * len(seeds), len(seeds), dtype=np.int32))
        return pa.ListArray.from_arrays(offsets, pa.array(out.reshape(-1)))

    return signature


class JackknifeHash(HashFamily):
    """Min-hash of the record without the k-th slice of its items (our reading of a leave-out robust hash)."""

    def __init__(self, k: int = 8, seed: int = 1):
        self.k, (self.a, self.b) = k, affine_seeds(1, seed)[0]

    def signature_columns(self, items, meta=None):
        rest = lambda j: F.filter(items, lambda x: F.pmod(x, F.lit(self.k)) != j)
        return [_smallest(rest(j), lambda x: affine(x, self.a, self.b)) for j in range(self.k)]


class CosineHash(HashFamily):
    """Signs of random projections of a vector, ``bits`` packed in each entry; the projections are +-1, from a repeatable coin."""

    def __init__(self, k: int = 8, bits: int = 4, dim: int = 64, seed: int = 1):
        self.k, self.bits, self.dim, self.seed = k, bits, dim, seed

    def planes(self) -> list[list[int]]:
        a, b = affine_seeds(1, self.seed)[0]
        return [[1 if ((a * (p * self.dim + d) + b) % PRIME) & 1024 else -1 for d in range(self.dim)] for p in range(self.k * self.bits)]

    def signature_columns(self, items, meta=None):
        planes = self.planes()

        def sign(p: int) -> Column:
            plane = F.array(*[F.lit(float(x)) for x in planes[p]])
            return F.when(F.aggregate(F.zip_with(items, plane, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x) >= 0, F.lit(1)).otherwise(F.lit(0))

        entry = lambda j: sum((sign(j * self.bits + t) * F.lit(1 << t) for t in range(1, self.bits)), sign(j * self.bits)).cast("long")
        return [entry(j) for j in range(self.k)]


class CustomHash(HashFamily):
    """A user's family: fn(items, meta, k) -> k columns."""

    def __init__(self, fn: Callable[[Column, Column | None, int], list[Column]], k: int = 8):
        self.k, self.fn = k, fn

    def signature_columns(self, items, meta=None):
        columns = self.fn(items, meta, self.k)
        if len(columns) != self.k:
            raise ValueError("the family must give k columns")
        return columns


def sampled(records: DataFrame, fraction: float) -> DataFrame:
    """A repeatable sample by a coin of the record id."""
    return records if fraction >= 1 else records.filter(record_coin(F.col("record_id")) < int(fraction * PRIME))


def item_histogram(records: DataFrame, fraction: float = 1.0) -> DataFrame:
    """item, n, rank (0: most frequent in the sample; ties by item) and before, the uses of all items of lower rank.

    No task orders all items: an item's rank is the number of more frequent ones, of equally frequent ones in lower item
    ranges, and of those below it in its range. Only the distinct frequencies, at most the root of twice the uses, are in one task.
    """
    from pyspark.sql import Window

    counts = sampled(records, fraction).select(F.explode("items").alias("item")).groupBy("item").agg(F.count("*").alias("n"))
    counts = cut_lineage(counts).withColumn("range", F.shiftright("item", RANGE_BITS))  # used twice here, and often by callers
    before = lambda what, w: F.coalesce(F.sum(what).over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    ranges = counts.groupBy("n", "range").agg(F.count("*").alias("size"))
    levels = ranges.groupBy("n").agg(F.sum("size").alias("size"))
    levels = levels.select("n", before("size", Window.orderBy(F.desc("n"))).alias("items_above"), before(F.col("n") * F.col("size"), Window.orderBy(F.desc("n"))).alias("uses_above"))
    ranges = ranges.select("n", "range", before("size", Window.partitionBy("n").orderBy("range")).alias("below")).join(levels, "n")
    inside = F.row_number().over(Window.partitionBy("n", "range").orderBy("item")).cast("long") - 1
    level = counts.withColumn("inside", inside).join(ranges, ["n", "range"]).withColumn("level", F.col("below") + F.col("inside"))
    return level.select("item", "n", (F.col("items_above") + F.col("level")).alias("rank"), (F.col("uses_above") + F.col("n") * F.col("level")).alias("before"))


def item_ranks(records: DataFrame, fraction: float = 1.0) -> DataFrame:
    """item, n, rank (0: most frequent in the sample; ties by item) of every item."""
    return item_histogram(records, fraction).drop("before")


class FrequencyRank(HashFamily):
    """The k-th entry is the k-th most frequent item of the record, as its rank in a sample's item histogram."""

    def __init__(self, k: int = 8, sample_fraction: float = 1.0):
        self.k, self.fraction = k, sample_fraction

    def ranked(self, records: DataFrame) -> DataFrame:
        """record_id, weight, ranks (ascending). The histogram has a rank for every item of the sample; it is broadcast only where it is found small."""
        ranks = item_ranks(records, self.fraction).select("item", "rank")
        flat = records.select("record_id", F.size("items").cast("long").alias("weight"), F.explode_outer("items").alias("item"))
        rank = F.coalesce("rank", F.col("item") + F.lit(UNRANKED))
        return flat.join(ranks, "item", "left").groupBy("record_id", "weight").agg(F.sort_array(F.collect_list(rank)).alias("ranks"))

    def sign(self, records):
        ranks = cut_lineage(item_ranks(records, self.fraction).select("item", "rank"))
        if ranks.count() > SENT_RANKS:
            return self.sign_joined(records)
        held = ranks.orderBy("item").toArrow()
        shared = records.sparkSession.sparkContext.broadcast(tuple(held.column(c).to_numpy() for c in ("item", "rank")))
        k = self.k

        def run(batches):
            known, ranks = shared.value
            for batch in batches:
                lists = batch.column(2)
                lists = lists.fill_null(pa.scalar([], lists.type)) if lists.null_count else lists
                edge = np.r_[0, np.cumsum(lists.value_lengths().to_numpy(zero_copy_only=False).astype(np.int64))]
                items = lists.flatten().to_numpy(zero_copy_only=False).astype(np.int64)
                at = np.minimum(np.searchsorted(known, items), max(len(known) - 1, 0))
                rank = np.where(known[at] == items, ranks[at], items + UNRANKED) if len(known) else items + UNRANKED
                out = np.full((batch.num_rows, k), PAD, dtype=np.int64)
                for row, (a, b) in enumerate(zip(edge[:-1].tolist(), edge[1:].tolist(), strict=True)):
                    out[row, : b - a] = np.sort(rank[a:b])[:k]
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), *(pa.array(out[:, j]) for j in range(k))], names=["record_id", "weight", *(f"h{j + 1}" for j in range(k))])

        return records.select(F.col("record_id").cast("long"), F.size("items").cast("long").alias("weight"), "items").mapInArrow(run, ", ".join(["record_id long", "weight long", *(f"h{j + 1} long" for j in range(k))]))

    def sign_joined(self, records):
        """``sign`` where the ranks are too many to go to every task."""
        entries = [F.coalesce(F.get("ranks", F.lit(j)), F.lit(PAD)).alias(f"h{j + 1}") for j in range(self.k)]
        return self.ranked(records).select("record_id", "weight", *entries)


def geometric_bin(ranks: Column, bins: int) -> Column:
    """Recursive halving of ``bins`` by a record's ascending ranks: each rank, counted from behind the one before it, takes its half of the range."""
    init = F.struct(F.lit(0).cast("long").alias("low"), F.lit(bins).cast("long").alias("width"), F.lit(-1).cast("long").alias("last"))

    def halve(s: Column, rank: Column) -> Column:
        q = F.least(rank - s["last"] - 1, F.lit(61)).cast("int")
        shift = lambda n: F.call_function("shiftright", s["width"], n)
        begin = F.least(s["width"] - shift(q), s["width"] - 1)
        width = F.greatest(F.least(s["width"] - shift(q + 1), s["width"]) - begin, F.lit(1).cast("long"))
        done = s["width"] <= 1
        return F.struct(
            F.when(done, s["low"]).otherwise(s["low"] + begin).alias("low"), F.when(done, s["width"]).otherwise(width).alias("width"), F.when(done, s["last"]).otherwise(rank).alias("last")
        )

    return F.aggregate(ranks, init, halve, lambda s: s["low"])


def signature_similarity(left: list[Column], right: list[Column]) -> Column:
    """Share of equal entries, an estimate of the Jaccard similarity."""
    return sum((F.when(a == b, 1).otherwise(0) for a, b in zip(left[1:], right[1:], strict=True)), F.when(left[0] == right[0], 1).otherwise(0)) / F.lit(len(left))


def jaccard(a: Column, b: Column) -> Column:
    inter = F.size(F.array_intersect(a, b))
    union = F.size(a) + F.size(b) - inter
    return F.when(union == 0, F.lit(0.0)).otherwise(inter / union)
