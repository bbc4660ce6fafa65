"""Sharding by histogram sort (DataFrame functions only).

The sort key of a row is (xxhash64 of its text, doc_id), so equal texts stand together. Splitters are found by
rounds of exact byte counts: every round counts the bytes below a set of probes, keeps for each of the n-1
targets the interval that still holds it, and lays new probes into these intervals only, until each splitter is
within tolerance of its target or a single row decides. Then every row moves once, to its shard and slot.
A splitter falls between two groups of equal texts wherever one such border is within tolerance; only a
group larger than that is cut, by doc_id, since the law of this operator is equal bytes. Slots follow the key, but for the cells of
large groups, which several tasks number part by part.

Defined results: null text has 0 bytes; null doc_id sorts first; an empty table gives an empty result; fewer
rows than shards leave shards empty; repeated rows are separate rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import HOT_ROWS, pick, stored, text_or_empty

BITS = 12
#: A cell with more rows than this many times the mean is dealt to several tasks when slots are numbered.
HOT_MEANS = 4
LOW = -(1 << 63)


def keyed(docs: DataFrame) -> DataFrame:
    text = text_or_empty(F.col("text"))
    return pick(docs, "doc_id", "text").select(
        "doc_id", (F.octet_length(text) + F.lit(16)).cast("long").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"), F.xxhash64(text).alias("h")
    )


def _histogram(rows: DataFrame, key: Column) -> list:
    """Exact bytes and rows per probe interval, at most 2^BITS rows for each interval asked for."""
    return sorted(rows.groupBy(key.alias("k")).agg(F.sum("size").alias("b"), F.count("*").alias("n")).collect(), key=lambda r: r[0])


def find_splitters(keys: DataFrame, shards: int, tolerance: float) -> list[tuple[int, int]]:
    """shards-1 borders (h, doc_id): a row is below a border when its (h, doc_id) is smaller. Borders may repeat."""
    total = keys.agg(F.sum("size")).first()[0] or 0
    slack = tolerance * total / shards
    done: dict[int, tuple[int, int]] = {}
    # an interval of the first key: (shift, prefix) -> (bytes before it, targets inside); then of doc_id for one h
    open_h, shift = {None: (0, list(range(1, shards)))}, 64
    single: dict[int, tuple[int, int, list[int]]] = {}
    best: dict[int, tuple[float, tuple[int, int]]] = {}

    def offer(j: int, border: tuple[int, int], below: int) -> bool:
        off = abs(below - total * j / shards)
        if j not in best or off < best[j][0]:
            best[j] = (off, border)
        return off <= slack

    while open_h and total:
        step = min(BITS, shift)
        rows = keys if shift == 64 else keys.filter(F.shiftright("h", shift).isin(list(open_h)))
        seen: dict = {}
        for k, b, n in _histogram(rows, F.shiftright("h", shift - step)):
            seen.setdefault(None if shift == 64 else k >> step, []).append((k, b, n))
        after: dict = {}
        shift -= step
        for prefix, (below, targets) in open_h.items():
            for k, b, n in seen[prefix]:
                mine = [j for j in targets if below <= total * j / shards <= below + b]
                for j in mine:
                    near = [offer(j, (k << shift, LOW), below), offer(j, ((k + 1) << shift, LOW), below + b)]
                    if not any(near) and j not in done and n > 1:
                        after.setdefault(k, (below, []))[1].append(j)
                    else:
                        done[j] = best[j][1]
                below += b
        after = {k: (below, rest) for k, (below, js) in after.items() if (rest := [j for j in js if j not in done])}
        if shift == 0:
            single = {k: (below, 0, js) for k, (below, js) in after.items()}
            break
        open_h = after
    for h, (below, _, targets) in single.items():
        _split_group(keys.filter(F.col("h") == h), h, below, targets, offer, lambda j: total * j / shards)
    return [min(max(best[j][1], (LOW, LOW)), (1 << 63, LOW)) for j in range(1, shards)] if total else []


def _split_group(rows: DataFrame, h: int, below: int, targets: list[int], offer, total_at) -> None:
    """Refine by doc_id inside one group of equal texts, again by rounds of exact counts."""
    low, high = rows.agg(F.min("doc_id"), F.max("doc_id")).first()
    if low is None:
        return
    todo = [(low, high + 1, below, targets)]
    while todo:
        rest = []
        for a, b, before, js in todo:
            width = max(1, -(-(b - a) // (1 << BITS)))
            inside = rows.filter((F.col("doc_id") >= a) & (F.col("doc_id") < b))
            for k, got, n in _histogram(inside, F.floor((F.col("doc_id") - F.lit(a)) / F.lit(width)).cast("long")):
                left = [j for j in js if not any([offer(j, (h, a + k * width), before), offer(j, (h, a + (k + 1) * width), before + got)])]
                left = [j for j in left if before <= total_at(j) <= before + got]
                if left and width > 1 and n > 1:
                    rest.append((a + k * width, a + (k + 1) * width, before, left))
                before += got
        todo = rest


def shard_of(splitters: list[tuple[int, int]]) -> Column:
    """Number of splitters that are not above the row's key, as a balanced tree of comparisons."""

    def below(s: tuple[int, int]) -> Column:
        h, d = s
        if h >= 1 << 63:
            return F.lit(True)
        first = F.col("h") < F.lit(h)
        return first if d == LOW else first | ((F.col("h") == F.lit(h)) & (F.col("doc_id").isNull() | (F.col("doc_id") < F.lit(d))))

    def tree(lo: int, hi: int) -> Column:
        if lo == hi:
            return F.lit(lo)
        mid = (lo + hi) // 2
        return F.when(below(splitters[mid]), tree(lo, mid)).otherwise(tree(mid + 1, hi))

    return tree(0, len(splitters)).cast("int")


def histogram_shards(docs: DataFrame, shards: int = 40, tolerance: float = 0.005) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard: shards are contiguous in key order and near equal in bytes."""
    keys = stored(keyed(docs).withColumn("row", F.monotonically_increasing_id()))
    splitters = find_splitters(keys, shards, tolerance)
    placed = keys.withColumn("shard", shard_of(splitters)).withColumn("cell", F.shiftright("h", 64 - BITS))
    # at most 2^BITS + shards cells, whatever the input: small enough to broadcast
    cells = stored(placed.groupBy("shard", "cell").agg(F.count("*").alias("n")))
    # a cell of many times the mean (a large group of equal texts) is dealt to several tasks; there are less than 2^BITS parts more
    most = max(HOT_ROWS, HOT_MEANS * keys.count() // (1 << BITS))
    hot = cells.filter(F.col("n") > most).select("shard", "cell", F.ceil(F.col("n") / most).alias("parts"))
    placed = placed.join(F.broadcast(hot), ["shard", "cell"], "left").withColumn("part", F.coalesce(F.pmod("row", "parts"), F.lit(0)))
    parts = placed.groupBy("shard", "cell", "part").agg(F.count("*").alias("n"))
    starts = parts.withColumn("start", F.sum("n").over(Window.partitionBy("shard").orderBy("cell", "part").rowsBetween(Window.unboundedPreceding, -1)))
    starts = starts.select("shard", "cell", "part", F.coalesce("start", F.lit(0)).alias("start"))
    inside = F.row_number().over(Window.partitionBy("shard", "cell", "part").orderBy("h", "doc_id"))
    return (
        placed.withColumn("inside", inside)
        .join(F.broadcast(starts), ["shard", "cell", "part"])
        .select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", (F.col("start") + F.col("inside") - 1).cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard"))
    )
