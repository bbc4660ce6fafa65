"""N-gram Jaccard self-join with PartEnum signatures, and its link components.

A document is the set of its 5-word shingles. Sets are banded by size so that similar sets stand in the same or in
neighbouring bands; for a band the Jaccard bound is a bound k on the symmetric difference. The shingle domain is cut into
n1 parts of 3 sub-parts; a signature is what a set has in 2 of the 3 sub-parts of one part. With n1 > k // 2 parts, at
least one part of two similar sets differs in at most one sub-part, so they share a signature. Signatures without any
shingle are left out where a set has enough parts with shingles in two sub-parts (more than k // 2 of them), which keeps
the guarantee; a set that has not gets signatures of further, independent cuts, and empty ones in the last.

Equal sets are one class. Signatures travel packed, to buckets of bounded size; a bucket emits, for each signature
that several sets share, the pairs of one centre with the others, and the members where there are three or more. Pairs are
verified on the texts (unless counts of shingles per cell of the hash space, a lower bound of their difference, rule them out) and
links are contracted to components. Only groups whose members still stand in different components are looked at again: block by
block, inside a task, all pairs across components are held against the same bound, and what it allows is verified; of groups with very
many such pairs the best partner of each member comes first, and what is left then once components have grown. Every pair that shares a signature is thus verified, ruled out or connected already, and no link is lost.

Defined results: null, empty and word-less texts have n_shingles 0 and are their own component; texts of fewer than five
words are one shingle; repeated rows are equal sets; a null doc_id counts as the largest; empty tables give empty results.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bytewise import U, batches_of, lengths, mix, release, set_id, shingle_sets
from .common import BROADCAST_ROWS, kept_rows, lookup, pick, sized, stored

WIDTH = 5
#: Jaccard bound as a ratio.
OVER, UNDER = 80, 100
#: Sets of fewer shingles are similar to no other set: m of m + 1 is the most that two sets of different size share.
SMALLEST = -(-OVER // (UNDER - OVER))
SUBPARTS = 3
CUTS = 12
TEXT_BYTES = 2 << 20
#: Bytes of text whose signatures share a bucket.
BUCKET_BYTES = 8 << 20
#: Of a signature; its bucket is known beside them, and what still collides is only one more pair to verify.
SIGNATURE_BITS = 29
#: Sets of one pack that share a signature, from which on one of them stands for all in the signature's bucket.
LOCAL_HOT = 24
#: Of a set's identity, in buckets; names that collide stand for all their sets.
NAME_BYTES = 5
#: Signatures that are packed at once.
PACKED_SIGNATURES = 300_000
#: Rows of a bucket that are sorted at once.
SLICE_ROWS = 300_000
#: Partners of one centre that are verified in one stretch, to which the centre's text goes once.
CENTRE_PAIRS = 256
#: Links that one task contracts.
EDGES_A_PARTITION = 300_000
#: Members of a group of sets with one signature that a task compares with as many others.
BLOCK_MEMBERS = 1000
#: Groups from this size on are merged where they overlap, to at most so many times the largest.
LARGE_GROUP, MERGE_GROWTH = 200, 5
#: Plausible pairs across components for each member of a group, beyond which only the best are tried first; and rounds of that.
MOST_PAIRS, BEST_ROUNDS = 2, 4


def size_bands(most: int) -> np.ndarray:
    """Smallest size of each band; a band's largest size is floor(smallest * UNDER / OVER)."""
    low = [1]
    while low[-1] <= most:
        low.append(low[-1] * UNDER // OVER + 1)
    return np.array(low)


BANDS = size_bands(1 << 40)


def band_of(size: int) -> int:
    return int(np.searchsorted(BANDS, size, side="right")) - 1


def parts_of(band: int) -> tuple[int, int]:
    """(k, n1) of the comparisons whose larger set is in this band."""
    largest = int(BANDS[band]) * UNDER // OVER
    k = 2 * largest * (UNDER - OVER) // (UNDER + OVER)
    return k, k // 2 + 1 + (k // 2 + 19) // 20


def signatures(shingles: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """All signatures of a set, for its own band and the next one, and whether each is of its own band.

    Sets of fewer than SMALLEST shingles are similar to no other set and have none.
    """
    if len(shingles) < SMALLEST:
        return np.zeros(0, dtype=U), np.zeros(0, dtype=bool)
    band, out, own = band_of(len(shingles)), [], []
    with np.errstate(over="ignore"):
        for tag in (band, band + 1):
            k, n1 = parts_of(tag)
            for cut in range(CUTS):
                placed = shingles if cut == 0 else np.sort(mix(shingles + U(cut * 0x632BE59BD9B4E019 & (1 << 64) - 1)))
                cells = n1 * SUBPARTS
                edges = np.arange(1, cells, dtype=U) * U(((1 << 64) - 1) // cells)
                at = np.r_[0, np.searchsorted(placed, edges), len(placed)]
                cum = np.zeros(len(placed) + 1, dtype=U)
                np.cumsum(mix(placed ^ U(0xA0761D6478BD642F)), out=cum[1:])
                inside = (cum[at[1:]] - cum[at[:-1]]).reshape(n1, SUBPARTS)
                count = np.diff(at).reshape(n1, SUBPARTS)
                value = inside.sum(axis=1, dtype=U)[:, None] - inside
                held = (count.sum(axis=1)[:, None] - count) > 0
                name = np.arange(cells, dtype=U).reshape(n1, SUBPARTS) + U((tag * CUTS + cut) << 40)
                sig = mix(value + mix(name + U(0xE7037ED1A0B428DB)))
                enough = int(((count > 0).sum(axis=1) >= 2).sum()) > k // 2
                out.append(sig[held] if enough or cut < CUTS - 1 else sig.reshape(-1))
                own.append(np.full(len(out[-1]), tag == band))
                if enough:
                    break
    return np.concatenate(out), np.concatenate(own)


def cell_counts(shingles: np.ndarray) -> bytes:
    """The size of a set, and its shingles in each of 2^j equal cells of the hash space, two counts (15 at most) a byte.

    The summed differences of two sets' counts are a lower bound of their symmetric difference; a cut-off count only lowers it.
    """
    j = max(6, (len(shingles) // 2).bit_length() + 1)
    counts = np.minimum(np.bincount((shingles >> U(64 - j)).astype(np.int64), minlength=1 << j), 15)
    return len(shingles).to_bytes(4, "little") + (counts[::2] | counts[1::2] << 4).astype(np.uint8).tobytes()


def difference_bound(x: bytes, y: bytes) -> int | None:
    """A lower bound of the symmetric difference of two sets by their cell counts; None if it rules a link out."""
    a, b = (np.frombuffer(v, dtype=np.uint8, offset=4) for v in (x, y))
    a, b = (np.stack([v & 15, v >> 4], axis=1).reshape(-1).astype(np.int32) for v in (a, b))
    n = min(len(a), len(b))
    a, b = a.reshape(n, -1).sum(axis=1), b.reshape(n, -1).sum(axis=1)
    size = [int.from_bytes(v[:4], "little") for v in (x, y)]
    bound = max(int(np.abs(a - b).sum()), abs(size[0] - size[1]))
    return bound if bound * (UNDER + OVER) <= sum(size) * (UNDER - OVER) else None


def plausible(pairs: DataFrame, classes: DataFrame) -> DataFrame:
    """(a, b, bound) of the pairs whose cell counts do not rule them out; the texts of the others need not move."""
    of = lambda side: classes.select(F.col("num").alias(side), F.col("cells").alias(f"cells_{side}"))

    def run(batches):
        for batch in batches:
            bounds = [difference_bound(p.as_py(), q.as_py()) for p, q in zip(batch.column(2), batch.column(3), strict=True)]
            whole = pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(bounds, pa.int64())], names=["a", "b", "bound"])
            yield whole.filter(whole.column(2).is_valid())

    return lookup(pairs, of("a"), "a").join(of("b"), "b").select("a", "b", "cells_a", "cells_b").mapInArrow(run, "a long, b long, bound long")


def document_sets(docs: DataFrame) -> DataFrame:
    """doc_id, sid (128-bit identity of the shingle set, null if empty), n_shingles, cells (its cell counts)."""

    def run(batches):
        for batch in batches:
            texts = batch.column(1)
            for a, b in batches_of(lengths(texts), TEXT_BYTES):
                part = texts.slice(a, b - a).to_pylist()
                sets = shingle_sets(part, WIDTH)
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(a, b - a), pa.array([set_id(s, t, WIDTH) for s, t in zip(sets, part, strict=True)], pa.binary()), pa.array([len(s) for s in sets], pa.int64()), pa.array([cell_counts(s) if len(s) else None for s in sets], pa.binary())],
                    names=["doc_id", "sid", "n_shingles", "cells"],
                )
            release()

    return pick(docs, "doc_id", "text").mapInArrow(run, "doc_id long, sid binary, n_shingles long, cells binary")


def packed_signatures(docs: DataFrame, buckets: int) -> DataFrame:
    """bucket, payload: for each signature 29 bits and three marks (of the set's own band, first of its set, standing for several), then the five-byte names of the sets."""

    def run(batches):
        seen: set[bytes] = set()
        for batch in batches:
            texts, held, waiting = batch.column(0), 0, ([], [], [])
            for a, b in batches_of(lengths(texts), TEXT_BYTES):
                part = texts.slice(a, b - a).to_pylist()
                for s, t in zip(shingle_sets(part, WIDTH), part, strict=True):
                    if len(s) >= SMALLEST and (sid := set_id(s, t, WIDTH)) not in seen:
                        seen.add(sid)
                        sig, own = signatures(s)
                        for column, value in zip(waiting, (sid[:NAME_BYTES], sig, own), strict=True):
                            column.append(value)
                        held += len(sig)
                        if held >= PACKED_SIGNATURES:
                            yield from pack(*waiting)
                            held, waiting = 0, ([], [], [])
            yield from pack(*waiting)
            release()

    def pack(names, sigs, owns):
        if not names:
            return
        sig, own, owner = np.concatenate(sigs), np.concatenate(owns), np.repeat(np.arange(len(names)), [len(s) for s in sigs])
        all_names = np.frombuffer(b"".join(names), dtype=np.uint8).reshape(-1, NAME_BYTES)
        bucket = (sig >> U(32)) * U(buckets) >> U(32)
        key = bucket << U(32) | sig & U((1 << SIGNATURE_BITS) - 1)
        kept, hot, local = local_groups(key, own, _numbers(all_names)[owner])
        key, own, owner, hot = key[kept], own[kept], owner[kept], hot[kept]
        order = np.argsort(key >> U(32), kind="stable")
        key, own, owner, hot = (x[order] for x in (key, own, owner, hot))
        bucket = (key >> U(32)).astype(np.int32)
        fresh = np.r_[True, (bucket[1:] != bucket[:-1]) | (owner[1:] != owner[:-1])]
        word = key.astype("<u4")  # its low half
        for mark, flags in enumerate((own, fresh, hot)):
            word |= flags.astype("<u4") << SIGNATURE_BITS + mark
        edge = np.flatnonzero(np.r_[True, bucket[1:] != bucket[:-1], True])
        ids, blobs = bucket[edge[:-1]].tolist(), []
        for a, b in zip(edge[:-1].tolist(), edge[1:].tolist(), strict=True):
            blobs.append((b - a).to_bytes(4, "little") + word[a:b].tobytes() + all_names[owner[a:b][fresh[a:b]]].tobytes())
        if len(local[0]):
            # what is known here only passes through a bucket, any bucket
            ids.append(int(mix(key[:1])[0] % U(buckets)))
            blobs.append(bytes(4) + b"".join(c.astype("<i8").tobytes() for c in local))
        for at in range(0, len(ids), 256):
            yield pa.RecordBatch.from_arrays([pa.array(ids[at : at + 256], pa.int32()), pa.array(blobs[at : at + 256], pa.binary())], names=["bucket", "payload"])

    return pick(docs, "text").mapInArrow(run, "bucket int, payload binary")


def _numbers(names: np.ndarray) -> np.ndarray:
    wide = np.zeros((len(names), 8), dtype=np.uint8)
    wide[:, 8 - NAME_BYTES :] = names
    return wide.view(">i8").reshape(-1).astype(np.int64)


def local_groups(key: np.ndarray, own: np.ndarray, name: np.ndarray) -> tuple[np.ndarray, np.ndarray, list[np.ndarray]]:
    """Signatures that LOCAL_HOT sets or more of one pack share: which rows are still sent to their bucket, which of these stand for
    several, and (kind, a, b) rows as ``shared_signatures`` gives them.

    Of such a signature one row is sent, the centre, and the sets are members of the group that the signature (not its members) names, so that a
    bucket gets few rows a pack however many sets share a signature.
    """
    order = np.argsort(key, kind="stable")
    edge = np.flatnonzero(np.r_[True, key[order][1:] != key[order][:-1], True])
    size = np.diff(edge)
    kept, hot, rows = np.ones(len(key), dtype=bool), np.zeros(len(key), dtype=bool), [[], [], []]
    for run in np.flatnonzero(size >= LOCAL_HOT).tolist():
        at = order[edge[run] : edge[run + 1]]
        at = at[np.lexsort((name[at], ~own[at]))]
        group = mix(key[at[:1]]).view(np.int64)[0]
        kept[at[1:]], hot[at[0]] = False, True
        others = at[1:] if own[at[0]] else at[:0]
        centre = name[at[0]]
        for column, pairs, members in zip(rows, (0, np.minimum(centre, name[others]), np.maximum(centre, name[others])), (1, group, name[at]), strict=True):
            column += [np.broadcast_to(pairs, len(others)), np.broadcast_to(members, len(at))]
    return kept, hot, [np.concatenate(c).astype(np.int64) if c else np.zeros(0, dtype=np.int64) for c in rows]


def unpacked_signatures(payloads: list[bytes]) -> tuple[list[np.ndarray], np.ndarray]:
    """[signature, name, own band or not, several or not] of all rows of a bucket, and the (kind, a, b) rows that only pass through."""
    rows, local = [], [np.zeros((3, 0), dtype=np.int64)]
    for raw in payloads:
        n = int.from_bytes(raw[:4], "little")
        if not n:
            local.append(np.frombuffer(raw, "<i8", offset=4).reshape(3, -1))
            continue
        word = np.frombuffer(raw, "<u4", n, 4)
        own, fresh, hot = (word >> SIGNATURE_BITS + mark & 1 == 1 for mark in range(3))
        name = _numbers(np.frombuffer(raw, np.uint8, offset=4 + 4 * n).reshape(-1, NAME_BYTES))
        rows.append((word & ((1 << SIGNATURE_BITS) - 1), name[np.cumsum(fresh) - 1], own, hot))
    if not rows:
        none = np.zeros(0, dtype=np.int64)
        return [none.astype("<u4"), none, none > 0, none > 0], np.concatenate(local, axis=1)
    return [np.concatenate(c) for c in zip(*rows, strict=True)], np.concatenate(local, axis=1)


def shared_rows(bucket: int, sig: np.ndarray, sid: np.ndarray, own: np.ndarray, hot: np.ndarray) -> np.ndarray:
    """The (kind, a, b) rows of the signatures of a bucket, or of a part of them."""
    order = np.argsort(sig, kind="stable")
    sig = sig[order]
    same = sig[1:] == sig[:-1]
    keep = np.r_[same, False] | np.r_[False, same] if len(sig) else np.zeros(0, dtype=bool)
    sig, order = sig[keep], order[keep]
    sid, own, hot = sid[order], own[order], hot[order]
    order = np.lexsort((sid, ~own, sig))
    sig, sid, own, hot = (c[order] for c in (sig, sid, own, hot))

    def edges() -> np.ndarray:
        return np.flatnonzero(np.r_[True, sig[1:] != sig[:-1], True]) if len(sig) else np.zeros(1, dtype=np.int64)

    edge = edges()
    size = np.diff(edge)
    useful, several = (np.repeat(c, size) for c in (own[edge[:-1]], np.logical_or.reduceat(hot, edge[:-1]) if len(sig) else own))
    keep = useful & np.r_[True, (sig[1:] != sig[:-1]) | (sid[1:] != sid[:-1])][: len(sig)]
    sig, sid, several = sig[keep], sid[keep], several[keep]
    edge = edges()
    size = np.diff(edge)
    centre = np.repeat(sid[edge[:-1]], size)
    pairs = np.stack([centre, sid], axis=1)[centre != sid]
    pairs = np.unique(np.sort(pairs, axis=1), axis=0)
    several = several[edge[:-1]]
    with np.errstate(over="ignore"):
        cum = np.r_[np.zeros(1, dtype=U), np.cumsum(mix(sid.view(U)))]
        group = mix(cum[edge[1:]] - cum[edge[:-1]]).view(np.int64) if len(size) else np.zeros(0, dtype=np.int64)
        # a group that packs have members of has the signature's name, as local_groups gives it
        named = mix(U(bucket) << U(32) | sig[edge[:-1]].astype(U)).view(np.int64)
    group = np.where(several, named, group)
    large = np.flatnonzero((size >= 3) | several)
    _, once = np.unique(group[large], return_index=True)
    large = large[once]
    rows = np.concatenate([np.arange(edge[g], edge[g + 1]) for g in large]) if len(large) else np.zeros(0, dtype=np.int64)
    return np.stack([np.r_[np.zeros(len(pairs), dtype=np.int64), np.ones(len(rows), dtype=np.int64)], np.r_[pairs[:, 0], np.repeat(group[large], size[large])], np.r_[pairs[:, 1], sid[rows]]]).astype(np.int64)


def shared_signatures(packed: DataFrame) -> DataFrame:
    """kind 0: a candidate pair (a, b) of set names; kind 1: set b is a member of the group a of sets that share a signature.

    Sets that share a signature of the band above their own need it only where a set of that band has it too. A bucket is worked
    through in slices of about SLICE_ROWS rows.
    """

    def run(table: pa.Table) -> pa.Table:
        columns, local = unpacked_signatures([blob.as_py() for blob in table.column("payload")])
        bucket, slices, out = table.column("bucket")[0].as_py(), 1 + len(columns[0]) // SLICE_ROWS, [local]
        part = columns[0] % np.uint32(slices)
        for k in range(slices):
            rows = np.flatnonzero(part == k)
            out.append(shared_rows(bucket, *(c[rows] for c in columns)))
        del columns, part
        kind, a, b = np.concatenate(out, axis=1)
        release()
        return pa.table({"kind": pa.array(kind.astype(np.int32)), "a": pa.array(a), "b": pa.array(b)})

    return packed.groupBy("bucket").applyInArrow(run, "kind int, a long, b long")


def _unpacked(raw: list[bytes]) -> tuple[np.ndarray, dict[int, np.ndarray], np.ndarray, np.ndarray]:
    """Cell counts by number of cells: that number for each row, the counts, a row's place in them, and its size."""
    level = np.array([2 * (len(r) - 4) for r in raw], dtype=np.int64)
    size = np.array([int.from_bytes(r[:4], "little") for r in raw], dtype=np.int64)
    counts, place = {}, np.zeros(len(raw), dtype=np.int64)
    for n in np.unique(level).tolist():
        rows = np.flatnonzero(level == n)
        packed = np.frombuffer(b"".join(raw[r][4:] for r in rows.tolist()), dtype=np.uint8).reshape(len(rows), -1)
        counts[n] = np.stack([packed & 15, packed >> 4], axis=2).reshape(len(rows), n).astype(np.int16)
        place[rows] = np.arange(len(rows))
    return level, counts, place, size


def _allowed(x: np.ndarray, y: np.ndarray, cells) -> tuple[np.ndarray, np.ndarray]:
    """Lower bound of the difference of each pair of rows, and whether it allows a link."""
    level, counts, place, size = cells
    bound = np.abs(size[x] - size[y])
    fits = bound * (UNDER + OVER) <= (size[x] + size[y]) * (UNDER - OVER)
    kind = np.where(fits, level[x] * (1 << 24) + level[y], -1)
    for k in np.unique(kind[kind >= 0]).tolist():
        rows, (lx, ly) = np.flatnonzero(kind == k), divmod(k, 1 << 24)
        to = min(lx, ly)
        for at in range(0, len(rows), max(1, (1 << 22) // max(lx, ly))):
            part = rows[at : at + max(1, (1 << 22) // max(lx, ly))]
            p, q = counts[lx][place[x[part]]], counts[ly][place[y[part]]]
            p, q = (v if v.shape[1] == to else v.reshape(len(v), to, -1).sum(axis=2, dtype=np.int16) for v in (p, q))
            bound[part] = np.maximum(bound[part], np.abs(p - q).sum(axis=1, dtype=np.int64))
    return bound, fits & (bound * (UNDER + OVER) <= (size[x] + size[y]) * (UNDER - OVER))


def _mates(sizes: list[int], own: np.ndarray, i: np.ndarray, j: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The pairs of rows to compare in consecutive groups of rows: block i with block j, or within a block."""
    xs, ys, at = [], [], 0
    for n in sizes:
        if i[at] == j[at]:
            x, y = np.triu_indices(n, 1)
        else:
            x, y = (v.reshape(-1) for v in np.meshgrid(np.flatnonzero(own[at : at + n] == i[at]), np.flatnonzero(own[at : at + n] == j[at]), indexing="ij"))
        xs.append(x + at)
        ys.append(y + at)
        at += n
    return np.concatenate(xs), np.concatenate(ys)


def across_components(members: DataFrame, classes: DataFrame, everything: bool) -> DataFrame:
    """Pairs (a, b) of members of one group (g, v, comp, size) in different components whose cell counts allow a link.

    A group with more such pairs than MOST_PAIRS for each member gives, unless everything is asked for, only the best partner of
    each member outside its largest component, and a row (null, null, g) that says there is more. Groups are
    compared in blocks of BLOCK_MEMBERS, so a task holds two blocks however large its group is.
    """
    blocks = F.ceil(F.col("size") / BLOCK_MEMBERS).cast("int")
    spread = members.withColumn("blocks", blocks).withColumn("own", F.pmod(F.xxhash64("v"), blocks).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    spread = spread.select("g", "v", "comp", "own", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"))
    held = spread.join(classes.select(F.col("num").alias("v"), "cells"), "v").select("g", "i", "j", "v", "comp", "own", "cells")
    held = held.repartition("g", "i", "j").sortWithinPartitions("g", "i", "j")

    def solve(columns, raw):
        g, i, j, v, comp, own = columns
        edge = np.flatnonzero(np.r_[True, (g[1:] != g[:-1]) | (i[1:] != i[:-1]) | (j[1:] != j[:-1]), True])
        x, y = _mates(np.diff(edge).tolist(), own, i, j)
        other = comp[x] != comp[y]
        x, y = x[other], y[other]
        bound, fits = _allowed(x, y, _unpacked(raw))
        x, y, bound = x[fits], y[fits], bound[fits]
        group = np.searchsorted(edge, x, side="right") - 1
        many = np.bincount(group, minlength=len(edge) - 1) > MOST_PAIRS * np.diff(edge)
        marks = []
        if many.any() and not everything:
            keep = ~many[group]
            for k in np.flatnonzero(many).tolist():
                marks.append(int(g[edge[k]]))
                rows = np.arange(edge[k], edge[k + 1])
                names, counted = np.unique(comp[rows], return_counts=True)
                largest = names[counted.argmax()]
                mine = np.flatnonzero(group == k)
                ends = np.concatenate([np.stack([x[mine], mine, bound[mine]], axis=1), np.stack([y[mine], mine, bound[mine]], axis=1)])
                ends = ends[comp[ends[:, 0]] != largest]
                ends = ends[np.lexsort((ends[:, 2], ends[:, 0]))]
                keep[ends[np.r_[True, ends[1:, 0] != ends[:-1, 0]], 1] if len(ends) else []] = True
            x, y = x[keep], y[keep]
        return np.stack([np.minimum(v[x], v[y]), np.maximum(v[x], v[y])], axis=1), marks

    def run(batches):
        kept, raw, seen = None, [], set()

        def out(columns, raw):
            pairs, marks = solve(columns, raw)
            fresh = [p for p in map(tuple, np.unique(pairs, axis=0).tolist()) if p not in seen]
            if len(seen) < 1_000_000:
                seen.update(fresh)
            a, b = [p[0] for p in fresh] + [None] * len(marks), [p[1] for p in fresh] + [None] * len(marks)
            return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64()), pa.array([None] * len(fresh) + marks, pa.int64())], names=["a", "b", "g"])

        for whole in batches:
            for at in range(0, whole.num_rows, 2000):
                batch = whole.slice(at, 2000)
                now = [np.asarray(batch.column(c).to_numpy(zero_copy_only=False)).astype(np.int64) for c in range(6)]
                kept = now if kept is None else [np.r_[p, q] for p, q in zip(kept, now, strict=True)]
                raw += batch.column(6).to_pylist()
                g, i, j = kept[:3]
                cut = np.flatnonzero((g[1:] != g[:-1]) | (i[1:] != i[:-1]) | (j[1:] != j[:-1]))
                if len(cut):  # the last group may go on
                    n = int(cut[-1]) + 1
                    yield out([c[:n] for c in kept], raw[:n])
                    kept, raw = [c[n:] for c in kept], raw[n:]
        if raw:
            yield out(kept, raw)

    return held.mapInArrow(run, "a long, b long, g long")


def merged_groups(groups: DataFrame, n: int) -> DataFrame:
    """(g, v) of the n rows with large, overlapping groups as one: many signatures of a cluster of near copies have nearly the same members.

    Large groups with the same member of smallest hash become their union, unless it is more than MERGE_GROWTH times the largest of them
    (groups around one common member only). Every two members of a group stay together.
    """
    sizes = groups.groupBy("g").agg(F.count("*").alias("n"), F.min(F.struct(F.xxhash64("v").alias("x"), "v")).alias("c")).select("g", "n", F.col("c.v").alias("m"))
    large = stored(sizes.filter(F.col("n") >= LARGE_GROUP), n // LARGE_GROUP)
    if not large.limit(1).count():
        return groups
    inside = stored(groups.join(sized(large), "g").select("m", "v").distinct(), n)
    fits = inside.groupBy("m").agg(F.count("*").alias("union")).join(large.groupBy("m").agg(F.max("n").alias("most")), "m").filter(F.col("union") <= MERGE_GROWTH * F.col("most")).select("m")
    fits = stored(fits, n // LARGE_GROUP)
    gone = large.join(fits, "m").select("g")
    return stored(groups.join(sized(gone), "g", "left_anti").unionByName(inside.join(sized(fits), "m").select(F.col("m").alias("g"), "v")), n)


def verified(pairs: DataFrame, docs: DataFrame, classes: DataFrame) -> DataFrame:
    """The pairs (a, b) of class numbers whose sets are similar, by their shingles; a stored table.

    A text goes once to each stretch of at most about CENTRE_PAIRS pairs around one centre ``a``; the rows of a stretch are
    read one after the other, the centre first.
    """
    n = pairs.count()
    if not n:
        return pairs.select("a", "b")
    many = stored(pairs.groupBy("a").count().filter(F.col("count") > CENTRE_PAIRS), n)
    stretch = pairs.join(F.broadcast(many) if n <= BROADCAST_ROWS * CENTRE_PAIRS else many, "a", "left").select("a", "b", F.coalesce(F.pmod(F.xxhash64("b"), F.ceil(F.col("count") / CENTRE_PAIRS)), F.lit(0)).alias("salt"))
    stretch = stored(stretch, n)
    roles = stretch.select("a", "salt", F.col("b").alias("num"), F.lit(1).alias("role")).unionByName(stretch.select("a", "salt", F.col("a").alias("num"), F.lit(0).alias("role")).distinct())
    routes = roles.join(classes.select("num", "sid", F.col("doc_id").alias("of")), "num").withColumnRenamed("num", "b")
    routes = stored(routes, 2 * n)
    routes = F.broadcast(routes) if 2 * n <= BROADCAST_ROWS else routes
    rows = pick(docs, "doc_id", "text")
    moved = rows.join(routes, rows["doc_id"].eqNullSafe(routes["of"])).select("a", "salt", "role", "b", "sid", "text")
    moved = moved.repartition("a", "salt").sortWithinPartitions("a", "salt", "role")

    def run(batches):
        centre, left = None, None
        for batch in batches:
            a, salt, role, b, sid, texts = (batch.column(k) for k in range(6))
            a, salt, role, b, sid = (c.to_pylist() for c in (a, salt, role, b, sid))
            for lo, hi in batches_of(lengths(texts), TEXT_BYTES):
                part, good = texts.slice(lo, hi - lo).to_pylist(), []
                sets = shingle_sets(part, WIDTH)
                for k in range(lo, hi):
                    mine = sets[k - lo]
                    if set_id(mine, part[k - lo], WIDTH) != sid[k]:
                        continue  # another text under the same doc_id
                    if not role[k]:
                        centre, left = (a[k], salt[k]), mine
                    elif centre == (a[k], salt[k]):
                        common = len(np.intersect1d(left, mine, assume_unique=True))
                        if UNDER * common >= OVER * (len(left) + len(mine) - common):
                            good.append(k)
                if good:
                    yield pa.RecordBatch.from_arrays([pa.array([a[k] for k in good], pa.int64()), pa.array([b[k] for k in good], pa.int64())], names=["a", "b"])

    return stored(moved.mapInArrow(run, "a long, b long").distinct(), n)


def contracted(edges: DataFrame) -> DataFrame:
    """v, comp: in each partition of the edges (a, b) every vertex with the smallest one it is connected with there."""

    def run(batches):
        up: dict[int, int] = {}

        def root(x: int) -> int:
            top = x
            while (y := up.setdefault(top, top)) != top:
                top = y
            while up[x] != top:
                up[x], x = top, up[x]
            return top

        for batch in batches:
            for a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                x, y = root(a), root(b)
                up[max(x, y)] = min(x, y)
        names = list(up)
        for at in range(0, len(names), 10_000):
            part = names[at : at + 10_000]
            yield pa.RecordBatch.from_arrays([pa.array(part, pa.int64()), pa.array([root(x) for x in part], pa.int64())], names=["v", "comp"])

    return edges.select("a", "b").mapInArrow(run, "v long, comp long")


def components(edges: DataFrame, n: int) -> DataFrame:
    """v, comp: the smallest vertex each vertex of an edge list (a, b) of n rows is connected with.

    Every EDGES_A_PARTITION edges are contracted by one task; what several tasks hold goes on by minimum labels with pointer jumping. Vertices of very many
    links and labels of very many vertices are looked up by broadcast (``lookup``).
    """
    parts = 1 + n // EDGES_A_PARTITION
    local = stored(contracted(edges.coalesce(1) if parts == 1 else edges.repartition(parts, "a")))
    if parts == 1:
        return local
    edges = local.filter("v <> comp").select(F.col("v").alias("a"), F.col("comp").alias("b")).distinct()
    both = stored(edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))), 2 * n)
    labels = stored(both.groupBy(F.col("a").alias("v")).agg(F.least(F.first("a"), F.min("b")).alias("comp")), 2 * n)
    while True:
        near = lookup(both, labels.select(F.col("v").alias("b"), "comp"), "b").groupBy(F.col("a").alias("v")).agg(F.min("comp").alias("near"))
        step = stored(labels.join(near, "v").select("v", F.col("comp").alias("old"), F.least("comp", "near").alias("comp")), 2 * n)
        far = step.select(F.col("v").alias("comp"), F.col("comp").alias("far"))
        labels = stored(lookup(step, far, "comp").select("v", "old", F.least("comp", "far").alias("comp")), 2 * n)
        if not labels.filter("comp <> old").limit(1).count():
            return labels.select("v", "comp")
        labels = labels.select("v", "comp")


def set_classes(sets: DataFrame, n: int) -> DataFrame:
    """num (fixed where it is stored), sid, name (in buckets), doc_id (the smallest), n, cells of each distinct set that is not empty."""
    one = sets.filter("sid IS NOT NULL").groupBy("sid").agg(F.min("doc_id").alias("doc_id"), F.first("n_shingles").alias("n"), F.first("cells").alias("cells"))
    name = F.conv(F.hex(F.substring("sid", 1, NAME_BYTES)), 16, 10).cast("long")
    return stored(one.select(F.monotonically_increasing_id().alias("num"), "sid", name.alias("name"), "doc_id", "n", "cells"), n)


def across(pairs: DataFrame, labels: DataFrame, n: int) -> DataFrame:
    """The (n) pairs whose two ends are not in one component yet."""
    at = lambda side: labels.select(F.col("v").alias(side), F.col("comp").alias(f"comp_{side}"))
    placed = lookup(pairs, at("a"), "a", "left", n).join(at("b"), "b", "left")
    return placed.filter(~F.coalesce("comp_a", "a").eqNullSafe(F.coalesce("comp_b", "b"))).select("a", "b")


def similarity_components(docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles, component_id: the smallest doc_id reachable over links of at least 80 % Jaccard similarity."""
    sets = stored(document_sets(docs))
    rows = sets.count()
    classes = set_classes(sets, rows)
    size = pick(docs, "text").agg(F.sum(F.octet_length("text"))).first()[0] or 0
    found = stored(shared_signatures(packed_signatures(docs, max(8, size // BUCKET_BYTES + 1))).distinct())
    n = {r.kind: r["count"] for r in found.groupBy("kind").count().collect()}
    n_pairs, n_members = n.get(0, 0), n.get(1, 0)
    named = lambda side: classes.filter(F.col("n") >= SMALLEST).select(F.col("name").alias(side), F.col("num").alias(f"num_{side}"), F.col("n").alias(f"n_{side}"))
    pairs = lookup(found.filter("kind = 0").select("a", "b"), named("a"), "a", n=n_pairs).join(named("b"), "b")
    near = F.least("n_a", "n_b") * UNDER >= F.greatest("n_a", "n_b") * OVER
    pairs = stored(pairs.filter(near).select(F.col("num_a").alias("a"), F.col("num_b").alias("b")))
    pairs = stored(plausible(pairs, classes))
    n_pairs = pairs.count()
    groups = found.filter("kind = 1").select(F.col("a").alias("g"), "b").join(named("b"), "b").select("g", F.col("num_b").alias("v"))
    groups = merged_groups(stored(groups, n_members), n_members)
    # the most similar partner of each set first: what that connects needs no more texts
    best = stored(pairs.groupBy("b").agg(F.min(F.struct("bound", "a")).alias("x")).select(F.col("x.a").alias("a"), "b"), n_pairs)
    links = verified(best, docs, classes)
    n_links = links.count()
    labels = components(links, n_links)
    rest = stored(across(stored(pairs.select("a", "b").join(best, ["a", "b"], "left_anti"), n_pairs), labels, n_pairs), n_pairs)
    tried, grown = best.unionByName(rest), True

    def link(more: DataFrame) -> bool:
        nonlocal links, n_links, labels
        new = verified(more, docs, classes)
        n_new = new.count()
        if n_new:
            links, n_links = links.unionByName(new), n_links + n_new
            labels = components(links, n_links)
        return n_new > 0

    link(rest)
    for turn in range(BEST_ROUNDS + 1):
        everything = turn == BEST_ROUNDS or not grown
        placed = groups.join(labels, "v", "left").select("g", "v", F.coalesce("comp", "v").alias("comp"))
        open_ = placed.groupBy("g").agg(F.count("*").alias("size"), F.min("comp").alias("lo"), F.max("comp").alias("hi")).filter("lo <> hi").select("g", "size")
        found = stored(across_components(placed.join(stored(open_, n_members), "g"), classes, everything).distinct())
        n_found = found.count()
        if not n_found:
            break
        more = stored(found.filter("a IS NOT NULL").select("a", "b").join(tried, ["a", "b"], "left_anti"), n_found)
        tried = tried.unionByName(more)
        grown = link(more)
        again = stored(found.filter("g IS NOT NULL").select("g").distinct(), n_found)
        if everything or not again.limit(1).count():
            break
        groups = stored(groups.join(sized(again), "g", "left_semi"), n_members)
    placed = stored(classes.select("num", "sid", "doc_id").join(labels.withColumnRenamed("v", "num"), "num", "left").select("sid", F.col("doc_id").alias("own"), F.coalesce("comp", "num").alias("comp")), rows)
    smallest = placed.groupBy("comp").agg(F.min("own").alias("component_id"))
    answers = stored(lookup(placed, stored(smallest, rows), "comp", n=rows).select("sid", "component_id"), rows)
    return lookup(sets.select("doc_id", "sid", "n_shingles"), answers, "sid", "left", rows).select("doc_id", "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id"))


def drop_near_duplicates(docs: DataFrame) -> DataFrame:
    """Of each component the document with the smallest doc_id stays."""
    return kept_rows(docs, similarity_components(docs).filter("doc_id <=> component_id"))


ORACLE = r"""
WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS (SELECT DISTINCT doc_id, array_to_string(w[i:i + least(len(w), 5) - 1], ' ') AS g FROM (SELECT doc_id, w, unnest(range(1, len(w) - least(len(w), 5) + 2)) AS i FROM w WHERE len(w) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
p AS (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS c FROM s x JOIN s y ON x.g = y.g AND x.doc_id < y.doc_id GROUP BY 1, 2),
l AS (SELECT a, b FROM p JOIN n na ON na.doc_id = a JOIN n nb ON nb.doc_id = b WHERE 100 * c >= 80 * (na.n + nb.n - c)),
e AS (SELECT a, b FROM l UNION SELECT b, a FROM l),
r(v, t) AS (SELECT doc_id, doc_id FROM w UNION SELECT r.v, e.b FROM r JOIN e ON r.t = e.a)
SELECT w.doc_id, coalesce(n.n, 0) AS n_shingles, min(r.t) AS component_id FROM w JOIN r ON r.v = w.doc_id LEFT JOIN n ON n.doc_id = w.doc_id GROUP BY ALL
"""
