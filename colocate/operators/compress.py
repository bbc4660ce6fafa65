"""Record-addressable itemset compression, ring replicas and recovery, and a whole-file LZ77 codec.

A machine's records are cut into blocks of similar records (prefix groups of the machine's signatures), so every block fits a task. Inside a
block a prefix tree of items in frequency order proposes itemsets; the greedy choice by saved words becomes a dictionary, and every
occurrence is one pointer. Passes repeat with pointers as items. Pointers are numbered inside their block. A record decodes from its own row and its block's dictionary.

The LZ77 codec packs a machine's records, in id order, as streams of a bounded size each; a stream is read as a whole.
"""

from __future__ import annotations

import zlib
from collections import defaultdict
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from colocate.functions.hashing import MinHash
from colocate.operators.prefix_groups import group_by_prefix
from colocate.session import cut_lineage

WORD = 4
#: Items lie below this number, pointers are counted from it.
POINTER = 1 << 62
ENCODED = "machine_id int, host int, block long, kind string, id long, words array<bigint>"


def frequent_prefixes(rows: dict[int, set[int]]) -> list[tuple[int, tuple[int, ...]]]:
    """(support, items) of the prefixes that two rows or more share, items by falling frequency; of prefixes with one support the longest.

    The tree is not built: its branchings are the stretches of sorted rows with a longer common prefix than their neighbors.
    """
    sizes = [len(items) for items in rows.values()]
    flat = np.fromiter(chain.from_iterable(rows.values()), dtype=np.int64, count=sum(sizes))
    items, at, counts = np.unique(flat, return_inverse=True, return_counts=True)
    by_count = np.lexsort((items, -counts))
    rank, order, width = np.empty_like(by_count), items[by_count].tolist(), max(len(items), 1)
    rank[by_count] = np.arange(len(items))
    often = counts[at] > 1
    key = np.sort(np.repeat(np.arange(len(sizes)), sizes)[often] * width + rank[at[often]])
    ranks, edge = (key % width).tolist(), np.searchsorted(key, np.arange(len(sizes) + 1) * width).tolist()
    paths = sorted(ranks[a:b] for a, b in zip(edge[:-1], edge[1:], strict=True))
    out, open_ = [], []  # open_: length of the common prefix and first row of the stretches that reach the row at hand
    for k, (path, after) in enumerate(zip(paths, [*paths[1:], []], strict=False)):
        n = next((j for j, (a, b) in enumerate(zip(path, after, strict=False)) if a != b), min(len(path), len(after)))
        first = k
        while open_ and open_[-1][0] > n:
            length, first = open_.pop()
            if length > 1:
                out.append((k + 1 - first, tuple(order[x] for x in path[:length])))
        if n and (not open_ or open_[-1][0] < n):
            open_.append((n, first))
    return out


def compress_block(records: list[tuple[int, list[int]]], passes: int = 3) -> tuple[dict[int, list[int]], dict[int, list[int]]]:
    """(record -> items and pointers, pointer -> items and earlier pointers)."""
    rows = {r: set(items) for r, items in records}
    patterns: dict[int, list[int]] = {}
    for _ in range(passes):
        prefixes = frequent_prefixes(rows)
        proposed = {x for _, p in prefixes for x in p}
        holders_of: dict[int, set[int]] = defaultdict(set)
        for r, items in rows.items():
            for x in items & proposed:
                holders_of[x].add(r)
        # a dictionary entry costs its items and one word; each use saves its items but one
        worth = sorted(((s * len(p) - s - len(p) - 1, p) for s, p in prefixes), key=lambda v: (-v[0], v[1]))
        used = 0
        for saving, pattern in worth:
            if saving <= 0:
                break
            holders = set.intersection(*sorted((holders_of[x] for x in pattern), key=len))
            if len(holders) * len(pattern) - len(holders) - len(pattern) - 1 <= 0:
                continue
            pointer = POINTER + len(patterns)
            patterns[pointer] = sorted(pattern)
            for r in holders:
                rows[r].difference_update(pattern)
                rows[r].add(pointer)
            for x in pattern:
                holders_of[x] -= holders
            used += 1
        if not used:
            break
    return {r: sorted(items) for r, items in rows.items()}, patterns


def decode_items(items, dictionary: dict[int, list[int]]) -> list[int]:
    out: set[int] = set()
    todo = list(items)
    while todo:
        x = todo.pop()
        if x >= POINTER:
            todo += dictionary[x]
        else:
            out.add(x)
    return sorted(out)


SCOPES = ("machine", "global")
#: Records of one block.
MOST_RECORDS = 20_000


def blocks_of(records: DataFrame, placement: DataFrame, threshold: int = 200, k: int = 4, scope: str = "machine", signed: DataFrame | None = None) -> DataFrame:
    """machine_id, block, record_id, items: blocks of similar records of one machine, or of all machines. ``signed``: the records' signatures of k entries, where they are known."""
    if scope not in SCOPES:
        raise ValueError(f"scope must be one of {SCOPES}")
    placed = records.join(placement, "record_id")
    signed = (MinHash(k).sign(placed) if signed is None else signed).join(placement, "record_id")
    groups = group_by_prefix(signed, threshold, chunk="machine_id" if scope == "machine" else None)
    # records of one signature stay together only as far as a task holds them
    part = F.pmod(F.xxhash64("record_id"), F.ceil(F.col("group_size") / MOST_RECORDS))
    groups = groups.select("record_id", F.when(F.col("group_size") > MOST_RECORDS, F.xxhash64("prefix", part)).otherwise(F.xxhash64("prefix")).alias("block"))
    return placed.join(groups, "record_id").select("machine_id", "block", "record_id", "items")


def _used(words, patterns: dict[int, list[int]]) -> set[int]:
    """The patterns that words need, at any depth."""
    out, todo = set(), [x for x in words if x >= POINTER]
    while todo:
        x = todo.pop()
        if x not in out:
            out.add(x)
            todo += [y for y in patterns[x] if y >= POINTER]
    return out


def encode(records: DataFrame, placement: DataFrame, n_machines: int, threshold: int = 200, passes: int = 3, scope: str = "machine", signed: DataFrame | None = None) -> DataFrame:
    """machine_id, host (its ring successor), block, kind ('record'|'pattern'), id, words: one row for each record and dictionary entry.

    scope 'machine': patterns of each machine's own records. 'global': patterns of similar records wherever they lie, as if there
    were one machine; an entry then lies on every machine whose records need it, so that each still decodes alone.
    """
    if dict(records.dtypes)["items"] in ("array<float>", "array<double>"):
        raise ValueError("ordered vectors are not item sets; use the LZ77 replica")

    def run(table: pa.Table) -> pa.Table:
        rows = sorted(zip(*(table.column(c).to_pylist() for c in ("record_id", "items", "machine_id")), strict=True))
        if any(x >= POINTER for _, items, _ in rows for x in items):
            raise ValueError("items must be below 2^62")
        encoded, patterns = compress_block([r[:2] for r in rows], passes)
        out, block = [], table.column("block")[0].as_py()
        for machine in sorted({m for _, _, m in rows}):
            mine = [(r, encoded[r]) for r, _, m in rows if m == machine]
            out += [(machine, "record", r, words) for r, words in mine]
            out += [(machine, "pattern", x, patterns[x]) for x in sorted(_used((x for _, words in mine for x in words), patterns))]
        machines, kinds, ids, words = (list(c) for c in zip(*out, strict=True))
        return pa.table(
            {
                "machine_id": pa.array(machines, pa.int32()),
                "host": pa.array([(m + 1) % n_machines for m in machines], pa.int32()),
                "block": pa.array([block] * len(out), pa.int64()),
                "kind": pa.array(kinds, pa.string()),
                "id": pa.array(ids, pa.int64()),
                "words": pa.array(words, pa.list_(pa.int64())),
            }
        )

    keys = ["machine_id", "block"] if scope == "machine" else ["block"]
    return blocks_of(records, placement, threshold, scope=scope, signed=signed).groupBy(*keys).applyInArrow(run, ENCODED)


def flat_dictionary(encoded: DataFrame) -> DataFrame:
    """machine_id, block, word, item: what each pointer stands for in the end; pointers inside entries are expanded until none is left."""
    entries = encoded.filter("kind = 'pattern'").select("machine_id", "block", F.col("id").alias("word"), F.explode("words").alias("item"))
    done, open_ = None, cut_lineage(entries)
    while True:
        plain = open_.filter(F.col("item") < POINTER)
        done = plain if done is None else done.unionByName(plain)
        nested = open_.filter(F.col("item") >= POINTER)
        if not nested.limit(1).count():
            return done
        inner = entries.select("machine_id", "block", F.col("word").alias("item"), F.col("item").alias("inner"))
        open_ = cut_lineage(nested.join(inner, ["machine_id", "block", "item"]).select("machine_id", "block", "word", F.col("inner").alias("item")))


def decode(encoded: DataFrame) -> DataFrame:
    """record_id, machine_id, items: pointers are looked up in the dictionary of their block, at whatever depth they are nested."""
    words = encoded.filter("kind = 'record'").select("machine_id", "block", F.col("id").alias("record_id"), F.explode_outer("words").alias("word"))
    plain = words.filter(F.col("word").isNull() | (F.col("word") < POINTER)).select("machine_id", "record_id", F.col("word").alias("item"))
    grown = words.filter(F.col("word") >= POINTER).join(flat_dictionary(encoded), ["machine_id", "block", "word"]).select("machine_id", "record_id", "item")
    return plain.unionByName(grown).groupBy("record_id", "machine_id").agg(F.array_sort(F.collect_set("item")).alias("items"))


def decode_record(encoded: DataFrame, record_id: int) -> list[int]:
    """One record, from its own row and the dictionary entries it needs."""
    row = encoded.filter((F.col("kind") == "record") & (F.col("id") == record_id)).select("machine_id", "block", "words").first()
    if row is None:
        raise KeyError(record_id)
    dictionary: dict[int, list[int]] = {}
    need = {x for x in row.words if x >= POINTER}
    while need:
        here = (F.col("kind") == "pattern") & (F.col("machine_id") == row.machine_id) & (F.col("block") == row.block)
        got = encoded.filter(here & F.col("id").isin(list(need))).select("id", "words").collect()
        dictionary.update({r.id: r.words for r in got})
        need = {x for r in got for x in r.words if x >= POINTER} - set(dictionary)
    return decode_items(row.words, dictionary)


def compression_ratio(encoded: DataFrame, records: DataFrame) -> DataFrame:
    """original, data and index bytes, ratio_data, ratio_with_index (an 8-byte offset for each record and entry)."""
    packed = encoded.agg(F.sum((F.size("words") + F.when(F.col("kind") == "pattern", 1).otherwise(0)) * WORD).alias("data_bytes"), (F.count("*") * 8).alias("index_bytes"))
    plain = records.agg(F.sum(F.size("items") * WORD).alias("original_bytes"))
    both = plain.crossJoin(packed)
    return both.select("original_bytes", "data_bytes", "index_bytes", F.round(F.col("original_bytes") / F.col("data_bytes"), 6).alias("ratio_data"), F.round(F.col("original_bytes") / (F.col("data_bytes") + F.col("index_bytes")), 6).alias("ratio_with_index"))


def layout_sizes(encoded: DataFrame) -> DataFrame:
    """layout, bytes: packed words alone; with each pattern written out where it is used first instead of in a dictionary, which saves that pointer; with an 8-byte offset a record and entry (records are found without a scan); with a length word instead (read in order); and with delta-coded variable-length words."""
    plain = F.transform("words", lambda w: F.when(w >= POINTER, w - POINTER).otherwise(w))
    encoded = encoded.select("kind", "words", plain.alias("plain"))
    deltas = F.transform("plain", lambda w, k: w - F.coalesce(F.get("plain", k - 1), F.lit(0)))
    width = F.aggregate(deltas, F.lit(0), lambda s, d: s + F.greatest(F.lit(1), F.ceil(F.log2(F.abs(d) + 1) / 7).cast("int")))
    entry = F.when(F.col("kind") == "pattern", 1).otherwise(0)
    sums = encoded.agg(F.sum((F.size("words") + entry) * WORD).alias("packed"), (F.count("*") * 8).alias("index"), (F.count("*") * WORD).alias("lengths"), F.sum(entry * WORD).alias("entries"), F.sum(width + entry * WORD).alias("varint"))
    rows = F.explode(F.array(*[F.struct(F.lit(n).alias("layout"), b.cast("long").alias("bytes")) for n, b in (("packed", F.col("packed")), ("inline_first", F.col("packed") - F.col("entries")), ("indexed", F.col("packed") + F.col("index")), ("lengths", F.col("packed") + F.col("lengths")), ("delta_varint", F.col("varint") + F.col("index")))]))
    return sums.select(rows.alias("r")).select("r.*")


def degradation(ratios: DataFrame) -> DataFrame:
    """(policy, machines, ratio) -> and degradation: a ratio's share of the same policy's on its fewest machines."""
    first = ratios.groupBy("policy").agg(F.min_by("ratio", "machines").alias("one"))
    return ratios.join(F.broadcast(first), "policy").select("policy", "machines", "ratio", F.round(F.col("ratio") / F.col("one"), 6).alias("degradation"))


def pair_patterns(records: DataFrame, placement: DataFrame, threshold: int = 50) -> DataFrame:
    """machine_id, block, a, b, support, saving of two-item patterns: the set-based cross-check of the compressor."""
    rows = blocks_of(records, placement, threshold).select("machine_id", "block", "record_id", F.explode("items").alias("a"))
    other = rows.select("machine_id", "block", "record_id", F.col("a").alias("b"))
    pairs = rows.join(other, ["machine_id", "block", "record_id"]).filter("a < b").groupBy("machine_id", "block", "a", "b").agg(F.count("*").alias("support"))
    return pairs.withColumn("saving", F.col("support") - 3).filter("saving > 0")


def lz_sizes(records: DataFrame, placement: DataFrame) -> DataFrame:
    """machine_id, original, compressed bytes of each machine's records, in id order, as one LZ77 stream of 4-byte items."""
    rows = records.join(placement, "record_id").select("machine_id", "record_id", "items").repartition("machine_id").sortWithinPartitions("machine_id", "record_id")

    def run(batches):
        now, stream, size, packed, out = None, None, 0, 0, []

        def close():
            if now is not None:
                out.append((now, size, packed + len(stream.flush())))

        for batch in batches:
            lists = batch.column(2)
            edge = lists.offsets.to_numpy()
            low = lists.flatten().to_numpy(zero_copy_only=False).astype(np.int64).astype("<u4")
            for machine, first, last in zip(batch.column(0).to_pylist(), (edge[:-1] - edge[0]).tolist(), (edge[1:] - edge[0]).tolist(), strict=True):
                if machine != now:
                    close()
                    now, stream, size, packed = machine, zlib.compressobj(6), 0, 0
                raw = low[first:last].tobytes()
                size, packed = size + len(raw), packed + len(stream.compress(raw))
        close()
        yield pa.RecordBatch.from_arrays([pa.array([o[0] for o in out], pa.int32()), pa.array([o[1] for o in out], pa.int64()), pa.array([o[2] for o in out], pa.int64())], names=["machine_id", "original", "compressed"])

    return rows.mapInArrow(run, "machine_id int, original long, compressed long")


def lz_ratio(records: DataFrame, placement: DataFrame) -> DataFrame:
    return lz_sizes(records, placement).agg(F.sum("original").alias("original_bytes"), F.sum("compressed").alias("data_bytes")).withColumn("ratio", F.round(F.col("original_bytes") / F.col("data_bytes"), 6))


#: Raw bytes of one LZ77 stream of a machine's file.
STREAM_BYTES = 16 << 20
STREAMS = "machine_id int, host int, stream int, first_id long, last_id long, raw_bytes long, data binary"


def lz_encode(records: DataFrame, placement: DataFrame, n_machines: int, stream_bytes: int = STREAM_BYTES) -> DataFrame:
    """machine_id, host, stream, first_id, last_id, raw_bytes, data: a machine's records in id order as LZ77 streams of bounded size."""
    placed = records.join(placement, "record_id").select("machine_id", "record_id", "items").repartition("machine_id").sortWithinPartitions("machine_id", "record_id")

    def run(batches):
        now, held, number = None, None, 0  # held: first id, last id, raw bytes, packer, parts

        def close():
            first, last, raw, packer, parts = held
            return pa.RecordBatch.from_pydict(
                {"machine_id": pa.array([now], pa.int32()), "host": pa.array([(now + 1) % n_machines], pa.int32()), "stream": pa.array([number], pa.int32()), "first_id": [first], "last_id": [last], "raw_bytes": [raw], "data": pa.array([b"".join(parts) + packer.flush()], pa.binary())}
            )

        for batch in batches:
            for machine, record, items in zip(*(batch.column(c).to_pylist() for c in range(3)), strict=True):
                if held and (machine != now or held[2] >= stream_bytes):
                    yield close()
                    number, held = number + 1 if machine == now else 0, None
                if held is None:
                    now, held = machine, [record, record, 0, zlib.compressobj(6), []]
                raw = b"".join(x.to_bytes(8, "little", signed=True) for x in (record, len(items), *items))
                held[1], held[2] = record, held[2] + len(raw)
                held[4].append(held[3].compress(raw))
        if held:
            yield close()

    return placed.mapInArrow(run, STREAMS)


def lz_decode(streams: DataFrame) -> DataFrame:
    """record_id, machine_id, items of all records of the streams."""

    def run(batches):
        for batch in batches:
            for machine, data in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                words = memoryview(zlib.decompress(data.as_py())).cast("q")
                ids, items, at = [], [], 0
                while at < len(words):
                    n = words[at + 1]
                    ids.append(words[at])
                    items.append(words[at + 2 : at + 2 + n].tolist())
                    at += 2 + n
                yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array([machine] * len(ids), pa.int32()), pa.array(items, pa.list_(pa.int64()))], names=["record_id", "machine_id", "items"])

    return streams.select("machine_id", "data").mapInArrow(run, "record_id long, machine_id int, items array<bigint>")


def ring_replica(placement: DataFrame, n_machines: int) -> DataFrame:
    """record_id, machine_id, host: a machine's data lies also on its ring successor."""
    return placement.select("record_id", "machine_id", F.pmod(F.col("machine_id") + 1, F.lit(n_machines)).cast("int").alias("host"))


def recover(encoded: DataFrame, lost: int, n_machines: int) -> DataFrame:
    """The records of a lost machine, decoded from the replica on its successor alone."""
    return decode(encoded.filter((F.col("host") == (lost + 1) % n_machines) & (F.col("machine_id") == lost)))


def losses(replicas: DataFrame, records: DataFrame, n_machines: int) -> DataFrame:
    """a, b, records_lost, items_lost, survives: what is gone if two machines are lost at once, by where each record and its replica lie."""
    sizes = records.select("record_id", F.size("items").cast("long").alias("n"))
    held = replicas.join(sizes, "record_id").groupBy("machine_id", "host").agg(F.count("*").alias("records"), F.sum("n").alias("items"))  # at most one row for each two machines
    machine = replicas.sparkSession.range(n_machines)
    pairs = machine.select(F.col("id").alias("a")).crossJoin(machine.select(F.col("id").alias("b"))).filter("a < b")
    gone = pairs.join(F.broadcast(held), (F.col("machine_id").isin(F.col("a"), F.col("b"))) & (F.col("host").isin(F.col("a"), F.col("b"))), "left")
    sums = gone.groupBy("a", "b").agg(F.coalesce(F.sum("records"), F.lit(0)).alias("records_lost"), F.coalesce(F.sum("items"), F.lit(0)).alias("items_lost"))
    return sums.withColumn("survives", F.col("records_lost") == 0)


def survives(lost: set[int], n_machines: int) -> bool:
    """Whether every lost machine's successor is still there."""
    return all((m + 1) % n_machines not in lost for m in lost)
