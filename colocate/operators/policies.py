"""Placement policies on one interface: place(records, policy, n_machines, ...) -> record_id, machine_id."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from colocate.functions.hashing import PRIME, FrequencyRank, HashFamily, MinHash, affine_seeds, geometric_bin, record_coin
from colocate.operators.assign import assign_groups
from colocate.operators.prefix_groups import group_by_prefix, number_groups
from colocate.plans.planner import assigner_mode, grouping_plan
from colocate.session import cut_lineage, ordered_parts
from colocate.sources.records import record_numbers

POLICIES = ("single", "random", "round_robin", "minhash", "hashed", "approximate", "sorted", "serial", "euclidean", "ring", "bins")


def url_key(url: Column) -> Column:
    """Host labels from right to left, then the path, without query and fragment: pages of a site stand together."""
    host = F.regexp_extract(url, "^[a-zA-Z]+://([^/?#]+)", 1)
    path = F.regexp_extract(url, "^[a-zA-Z]+://[^/?#]+([^?#]*)", 1)
    return F.concat(F.array_join(F.reverse(F.split(F.lower(host), "\\.")), "."), path)


def place_single(records: DataFrame) -> DataFrame:
    return records.select("record_id", F.lit(0).alias("machine_id"))


def place_random(records: DataFrame, n: int, seed: int = 77) -> DataFrame:
    return records.select("record_id", (record_coin(F.col("record_id"), seed) % n).cast("int").alias("machine_id"))


def place_round_robin(records: DataFrame, n: int, dense_ids: bool = True) -> DataFrame:
    """Record number modulo machines; ids that are not dense are numbered first."""
    if dense_ids:
        return records.select("record_id", F.pmod("record_id", F.lit(n)).cast("int").alias("machine_id"))
    return record_numbers(records.select("record_id")).select("record_id", (F.col("record_no") % n).cast("int").alias("machine_id"))


def place_serial(records: DataFrame, n: int) -> DataFrame:
    total = max(records.count(), 1)
    return record_numbers(records.select("record_id")).select("record_id", F.floor(F.col("record_no") * n / total).cast("int").alias("machine_id"))


def place_sorted(records: DataFrame, n: int, key: Column) -> DataFrame:
    """Order by key and id, cut evenly by cumulative bytes at record borders: range partitions are summed, then summed on inside."""
    rows = records.select("record_id", key.alias("key"), (F.size("items") * 8).cast("long").alias("bytes"))
    ordered = ordered_parts(rows, "key", "record_id")
    sums = ordered.groupBy("part").agg(F.sum("bytes").alias("b"))
    starts = sums.withColumn("start", F.coalesce(F.sum("b").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).select("part", "start")
    total = F.broadcast(sums.agg(F.greatest(F.sum("b"), F.lit(1)).alias("total")))
    inside = F.coalesce(F.sum("bytes").over(Window.partitionBy("part").orderBy("key", "record_id").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    placed = ordered.withColumn("inside", inside).join(F.broadcast(starts), "part").crossJoin(total)
    return placed.select("record_id", F.least(F.expr(f"((start + inside) * {n}) div total"), F.lit(n - 1)).cast("int").alias("machine_id"))


def signature_groups(records: DataFrame, family: HashFamily | None = None, threshold: int = 20, **options) -> DataFrame:
    """Signature, prefix groups and their numbers in matrix order."""
    return number_groups(group_by_prefix((family or MinHash()).sign(records), threshold, **options))


def place_hashed(records: DataFrame, n: int, family: HashFamily | None = None, threshold: int = 20, kind: str = "transactions", plan: str = "auto", mode: str = "auto", **options) -> DataFrame:
    """Hash family -> prefix groups -> assigner; plan and mode 'auto' follow the sizes (``plans.planner``)."""
    if "auto" in (plan, mode):
        records = cut_lineage(records)
    plan = grouping_plan(records.count(), threshold) if plan == "auto" else plan
    groups = signature_groups(records, family, threshold, plan=plan)
    if mode == "auto":
        groups = cut_lineage(groups)
        mode = mode_of(groups, kind)
    return assign_groups(groups, records, n, kind, mode=mode, **options)


def mode_of(groups: DataFrame, kind: str = "transactions") -> str:
    """The planner's assigner for (checkpointed) groups."""
    return assigner_mode((groups.agg(F.max("group_no")).first()[0] or 0) + 1, kind)


def place_bins(records: DataFrame, n: int, bins: int = 256, fraction: float = 1.0) -> DataFrame:
    """Geometric bins of the frequency ranks, then bins to machines by cumulative weight."""
    # three numbers a record, read twice: the ranking behind them runs once
    binned = cut_lineage(FrequencyRank(1, fraction).ranked(records).select("record_id", "weight", geometric_bin(F.col("ranks"), bins).alias("bin")))
    sums = binned.groupBy("bin").agg(F.sum("weight").alias("w"))  # at most ``bins`` rows
    down = Window.orderBy("bin").rowsBetween(Window.unboundedPreceding, -1)
    placed = sums.withColumn("before", F.coalesce(F.sum("w").over(down), F.lit(0))).withColumn("total", F.greatest(F.sum("w").over(Window.partitionBy(F.lit(0))), F.lit(1)))
    placed = placed.select("bin", F.expr(f"(before * {n}) div total").cast("int").alias("machine_id"))
    return binned.join(F.broadcast(placed), "bin").select("record_id", "machine_id")


def ring_points(n: int, virtual: int, seed: int = 13) -> list[tuple[int, int]]:
    a, b = affine_seeds(1, seed)[0]
    return sorted((((m * virtual + v + 1) * a + b) % PRIME, m) for m in range(n) for v in range(virtual))


def place_ring(records: DataFrame, n: int, virtual: int = 8, seed: int = 13) -> DataFrame:
    """Consistent hashing: the next of n * virtual points on a ring."""
    points = ring_points(n, virtual, seed)
    coin = record_coin(F.col("record_id"), seed + 1)

    def search(lo: int, hi: int) -> Column:
        if lo == hi:
            return F.lit(points[lo % len(points)][1])
        mid = (lo + hi) // 2
        return F.when(coin <= points[mid][0], search(lo, mid)).otherwise(search(mid + 1, hi))

    return records.select("record_id", search(0, len(points)).cast("int").alias("machine_id"))


def kmeans(vectors: DataFrame, k: int, rounds: int = 20, tolerance: float = 1e-6) -> tuple[DataFrame, np.ndarray]:
    """Lloyd's algorithm from the k vectors with the smallest coins; a round sends k centers and gets k sums a task."""
    data = vectors.select("record_id", F.transform("items", lambda x: x.cast("double")).alias("v"))
    first = data.orderBy(record_coin(F.col("record_id"), 3), "record_id").limit(k).collect()
    centers = np.array([r.v for r in first])

    def assign(centers):
        def run(batches):
            for batch in batches:
                if batch.num_rows:
                    v = np.stack(batch.column(1).to_numpy(zero_copy_only=False))
                    best = ((v * v).sum(axis=1)[:, None] - 2 * v @ centers.T + (centers * centers).sum(axis=1)[None, :]).argmin(axis=1)
                    yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(best.astype(np.int32))], names=["record_id", "machine_id"])

        return data.mapInArrow(run, "record_id long, machine_id int")

    def sums(centers):
        def run(batches):
            total, count = np.zeros_like(centers), np.zeros(len(centers), dtype=np.int64)
            for batch in batches:
                if batch.num_rows:
                    v = np.stack(batch.column(1).to_numpy(zero_copy_only=False))
                    best = ((v * v).sum(axis=1)[:, None] - 2 * v @ centers.T + (centers * centers).sum(axis=1)[None, :]).argmin(axis=1)
                    np.add.at(total, best, v)
                    count += np.bincount(best, minlength=len(centers))
            yield pa.RecordBatch.from_arrays([pa.array(range(len(centers)), pa.int32()), pa.array(count), pa.array(list(total), pa.list_(pa.float64()))], names=["m", "n", "s"])

        parts = data.mapInArrow(run, "m int, n long, s array<double>")
        dim = centers.shape[1]
        return parts.groupBy("m").agg(F.sum("n").alias("n"), *[F.sum(F.get("s", F.lit(d))).alias(f"s{d}") for d in range(dim)]).collect()

    for _ in range(rounds if len(centers) else 0):
        new = centers.copy()
        for row in sums(centers):
            if row.n:
                new[row.m] = np.array(row[2:]) / row.n
        moved, centers = float(np.abs(new - centers).max()), new
        if moved < tolerance:
            break
    return assign(centers), centers


def indicator_vectors(records: DataFrame, dim: int = 64) -> DataFrame:
    """Item sets as counts of their items in hashed slots, for the Euclidean policy."""

    def run(batches):
        for batch in batches:
            rows = [np.bincount(np.mod(np.asarray(x, dtype=np.int64), dim), minlength=dim).astype(float) for x in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(rows, pa.list_(pa.float64()))], names=["record_id", "items"])

    return records.select("record_id", "items").mapInArrow(run, "record_id long, items array<double>")


def place(records: DataFrame, policy: str, n_machines: int, **options) -> DataFrame:
    """record_id, machine_id by a named policy; see POLICIES."""
    if policy not in POLICIES:
        raise ValueError(f"policy must be one of {POLICIES}")
    if n_machines < 1:
        raise ValueError("at least one machine is needed")
    if policy == "single":
        return place_single(records)
    if policy == "random":
        return place_random(records, n_machines, **options)
    if policy == "round_robin":
        return place_round_robin(records, n_machines, **options)
    if policy == "serial":
        return place_serial(records, n_machines)
    if policy == "sorted":
        return place_sorted(records, n_machines, options["key"])
    if policy == "ring":
        return place_ring(records, n_machines, **options)
    if policy == "bins":
        return place_bins(records, n_machines, **options)
    if policy == "euclidean":
        return kmeans(records, n_machines, **options)[0]
    if policy == "approximate":
        options.setdefault("family", FrequencyRank(options.pop("k", 8), options.pop("sample_fraction", 1.0)))
    if policy == "minhash":
        options.setdefault("family", MinHash(options.pop("k", 8)))
    if policy == "hashed" and "family" not in options:
        raise ValueError("a custom family is needed")
    return place_hashed(records, n_machines, **options)


def materialize(placement: DataFrame, records: DataFrame, path: str, n_machines: int) -> None:
    """One directory for each machine, sorted by record id so that file statistics serve as an index; all data moves once."""
    joined = records.join(placement, "record_id").repartition(n_machines, "machine_id").sortWithinPartitions("machine_id", "record_id")
    joined.write.mode("overwrite").partitionBy("machine_id").parquet(path)


__all__ = ["POLICIES", "indicator_vectors", "kmeans", "materialize", "place", "place_bins", "place_hashed", "place_random", "place_ring", "place_round_robin", "place_serial", "place_single", "place_sorted", "ring_points", "signature_groups", "url_key"]
