"""Prefix grouping of a signature matrix: a record's group is the shortest prefix of its entries that fewer than T records share."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from colocate.session import BROADCAST_ROWS, cut_lineage, ordered_parts

DEPTH_RULES = ("all_columns", "skip_last")


def entries(signatures: DataFrame) -> list[str]:
    return sorted((c for c in signatures.columns if c[0] == "h" and c[1:].isdigit()), key=lambda c: int(c[1:]))


def _deepest(columns: list[str], depth_rule: str) -> int:
    if depth_rule not in DEPTH_RULES:
        raise ValueError(f"depth_rule must be one of {DEPTH_RULES}")
    return len(columns) if depth_rule == "all_columns" or len(columns) == 1 else len(columns) - 1


def group_by_prefix(signatures: DataFrame, threshold: int = 20, plan: str = "windows", depth_rule: str = "all_columns", force_first_column: bool = True, chunk: str | None = None) -> DataFrame:
    """record_id, weight, depth, prefix (array of entries), group_size.

    plan 'windows': one exchange on the first entry serves the counts of all depths. 'rollup': counts of distinct signatures,
    rolled up, then joined. 'survivors': depth j counts only rows of blocks still too large, so later rounds shrink; for large data.
    chunk: a column that keeps matrices apart which don't fit together.
    """
    columns = entries(signatures)
    columns = columns[: _deepest(columns, depth_rule)]
    keys = [chunk] if chunk else []
    if not force_first_column and signatures.count() < threshold:
        return signatures.select("record_id", "weight", *keys, F.lit(0).alias("depth"), F.array().cast("array<bigint>").alias("prefix"), F.count("*").over(Window.partitionBy(F.lit(0))).alias("group_size"))
    if plan == "windows":
        sized = signatures.repartition(*keys, columns[0]) if not keys else signatures
        for j in range(len(columns), 0, -1):  # deepest first: one sort serves them all
            sized = sized.withColumn(f"n{j}", F.count("*").over(Window.partitionBy(*keys, *columns[:j])))
        return _chosen(sized, columns, threshold, keys)
    if plan == "rollup":
        distinct = signatures.groupBy(*keys, *columns).agg(F.count("*").alias("n"))
        out = distinct
        for j in range(len(columns), 0, -1):
            out = out.withColumn(f"n{j}", F.sum("n").over(Window.partitionBy(*keys, *columns[:j])))
        return _chosen(signatures.join(out.drop("n"), [*keys, *columns]), columns, threshold, keys)
    if plan == "survivors":
        return _survivors(signatures, columns, threshold, keys)
    raise ValueError("plan must be windows, rollup or survivors")


def _chosen(sized: DataFrame, columns: list[str], threshold: int, keys: list[str]) -> DataFrame:
    depth, size = F.lit(len(columns)), F.col(f"n{len(columns)}")
    for j in range(len(columns) - 1, 0, -1):
        small = F.col(f"n{j}") < threshold
        depth, size = F.when(small, j).otherwise(depth), F.when(small, F.col(f"n{j}")).otherwise(size)
    return sized.select("record_id", "weight", *keys, depth.alias("depth"), F.slice(F.array(*columns), F.lit(1), depth).alias("prefix"), size.cast("long").alias("group_size"))


def _survivors(signatures: DataFrame, columns: list[str], threshold: int, keys: list[str]) -> DataFrame:
    """Signatures are computed once, and each level reads only the rows that the level before left; a large block, which later levels cut, is never joined by its key."""
    done, left = None, cut_lineage(signatures)
    for j in range(1, len(columns) + 1):
        head, last = [*keys, *columns[:j]], j == len(columns)
        blocks = left.groupBy(*head).agg(F.count("*").alias("group_size"))
        large = cut_lineage(blocks.filter(F.col("group_size") >= threshold))  # at most n / threshold rows
        n_large = large.count()
        large = F.broadcast(large) if n_large <= BROADCAST_ROWS else large
        found = [left.join(large.drop("group_size"), head, "left_anti").join(blocks.filter(F.col("group_size") < threshold), head)]
        if last:  # equal signatures stay together, however many they are
            found.append(left.join(large, head))
        for rows in found:
            rows = rows.select("record_id", "weight", *keys, F.lit(j).alias("depth"), F.array(*columns[:j]).alias("prefix"), "group_size")
            done = rows if done is None else done.unionByName(rows)
        if last or not n_large:
            break
        left = cut_lineage(left.join(large.drop("group_size"), head, "left_semi"))
    return done


def number_groups(groups: DataFrame, keys: tuple[str, ...] = ()) -> DataFrame:
    """group_no from 0 in matrix order: distinct prefixes are range-partitioned, counted, and numbered behind the partitions before."""
    distinct = ordered_parts(groups.select(*keys, "prefix").distinct(), *keys, "prefix")
    counts = distinct.groupBy("part").agg(F.count("*").alias("n"))
    starts = counts.withColumn("start", F.coalesce(F.sum("n").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).select("part", "start")
    inside = F.row_number().over(Window.partitionBy("part").orderBy(*keys, "prefix"))
    numbered = distinct.withColumn("inside", inside).join(F.broadcast(starts), "part").select(*keys, "prefix", (F.col("start") + F.col("inside") - 1).cast("long").alias("group_no"))
    return groups.join(numbered, [*keys, "prefix"])


def split_heavy(groups: DataFrame, most: int) -> DataFrame:
    """Groups of more than ``most`` equal-prefix records, cut by record id so that no machine must take one whole."""
    part = F.floor((F.row_number().over(Window.partitionBy("prefix").orderBy("record_id")) - 1) / most)
    return groups.withColumn("prefix", F.when(F.col("group_size") > most, F.concat("prefix", F.array(part.cast("long")))).otherwise(F.col("prefix")))


def grouping_profile(groups: DataFrame) -> DataFrame:
    """depth, n_groups, n_records, largest: how far to the right the matrix is used."""
    return groups.groupBy("depth").agg(F.countDistinct("prefix").alias("n_groups"), F.count("*").alias("n_records"), F.max("group_size").alias("largest"))
