"""Removal of repeated 50-byte strings with column-wise suffix arrays of document collections.

Candidates first: of every 50-byte string the smallest hashed 24-byte piece is looked up over the whole corpus (only five bytes of it
travel); a string whose piece stands in one document alone cannot repeat. What is left of a document is cut into stretches of start
positions with the same smallest hashed 12-byte piece (32 starts at most), so all occurrences of a string meet in the bucket of that piece.

A bucket is a collection of many short documents; equal stretches enter it once, and of those that lie in one part of the rows only the
smallest document's is sent to it, so that a passage of very many documents gives a bucket one stretch a part. Its Burrows-Wheeler order is built by columns: from the
right, each round puts one more symbol of every document in front and moves the suffixes to their places by one sequential, stable
pass over the preceding symbols; in the last 50 rounds the borders between common prefixes move along, one symbol deeper each round,
so that in the end neighbours without a border are equal in 50 bytes. A bucket's columns are bounded, so the sequential files of the
method stay in the task's memory, and a lost executor loses no file that another task needs. A stretch none of whose 40-byte pieces
stands in another distinct stretch needs no order: its strings are its own. The first document of a string is the smallest.

What later documents lose travels back as packed spans to the rows of ``docs``, which are dealt out once, by doc_id and text.

Defined results: null text has 0 bytes, texts under 50 bytes lose nothing, rows of one doc_id do not remove from each other,
a null doc_id counts as the largest, empty tables give empty results.
"""

from __future__ import annotations

import hashlib
import zlib

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bytewise import BASE, BYTE, U, batches_of, lengths, mix, powers, release
from .common import pick

SPAN, PIECE, DEEP, DEEPER, MOST_STARTS = 50, 12, 24, 40, 32
TEXT_BYTES = 4 << 20
#: Bytes of text behind one bucket of pieces, one of stretches, and in one part of the documents.
PIECE_BUCKET, STRETCH_BUCKET, DOC_BUCKET = 16 << 20, 8 << 20, 3 << 20
#: Bytes of stretches ordered at once; a bucket is worked through in such collections, cut by the smallest piece too.
COLLECTION_BYTES = 1 << 20
LOW_BYTES, LOW_MASK = 5, (1 << 40) - 1
#: Documents of one pack that have a piece, from which on one of them stands for all in the piece's bucket.
LOCAL_HOT = 24
LAST = (1 << 63) - 1


def rolling(data: np.ndarray, m: int) -> np.ndarray:
    """A hash of the m bytes at each place; from pieces of powers of two."""
    h, have, out, done = BYTE[data], 1, None, 0
    while True:
        if m & have:
            if out is None:
                out = h[: len(data) - have + 1]
            else:
                n = max(len(data) - done - have + 1, 0)
                out = out[:n] * U(pow(BASE, have, 1 << 64)) + h[done : done + n]
            done += have
        if 2 * have > m:
            return mix(out)
        n = max(len(h) - have, 0)
        h = h[:n] * U(pow(BASE, have, 1 << 64)) + h[have : have + n]
        have *= 2


def sliding_min(x: np.ndarray, w: int) -> np.ndarray:
    have = 1
    while 2 * have <= w:
        x = np.minimum(x[:-have], x[have:]) if len(x) > have else x[:0]
        have *= 2
    rest = w - have
    return x if not rest else np.minimum(x[:-rest], x[rest:]) if len(x) > rest else x[:0]


def ranges(start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """start[0], ..., start[0]+size[0]-1, start[1], ..."""
    before = np.cumsum(size) - size
    return np.repeat(start - before, size) + np.arange(int(size.sum()), dtype=np.int64)


def start_positions(edges: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Every place where a 50-byte string starts in concatenated documents, and its document's index."""
    size = np.diff(edges)
    long = np.flatnonzero(size >= SPAN)
    counts = size[long] - SPAN + 1
    return ranges(edges[:-1][long], counts), np.repeat(long, counts)


def smallest_pieces(data: np.ndarray, m: int) -> np.ndarray:
    """Smallest hashed piece of m bytes of the string at each place."""
    h = rolling(data, m)
    return sliding_min((h >> U(32)).astype(np.uint32) if m == PIECE else h, SPAN - m + 1)


def piece_keys(data: np.ndarray, at: np.ndarray) -> np.ndarray:
    """A well-mixed key of the deep piece of each start position."""
    return mix(smallest_pieces(data, DEEP)[at])


def stretches(data: np.ndarray, at: np.ndarray, doc: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """place, number of starts, document index and smallest piece of the stretches that hold the given start positions."""
    if not len(at):
        none = np.zeros(0, dtype=np.int64)
        return none, none, none, none.astype(np.uint32)
    value = smallest_pieces(data, PIECE)[at]
    new = np.flatnonzero(np.r_[True, (value[1:] != value[:-1]) | (doc[1:] != doc[:-1]) | (np.diff(at) != 1)])
    run = np.diff(np.r_[new, len(at)])
    pieces = -(-run // MOST_STARTS)
    head = ranges(np.zeros(len(run), dtype=np.int64), pieces) * MOST_STARTS
    first = np.repeat(new, pieces) + head
    length = np.minimum(np.repeat(run, pieces) - head, MOST_STARTS)
    return at[first], length, doc[first], value[first]


def collect_bytes(data: np.ndarray, start: np.ndarray, size: np.ndarray) -> np.ndarray:
    return data[ranges(start, size)]


def distinct_strings(data: np.ndarray, start: np.ndarray, size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Index of the first of each distinct string, and which of these every string is; by a hash that is verified on the bytes."""
    if not len(start):
        return np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int64)
    inner = ranges(np.zeros(len(size), dtype=np.int64), size)
    own = data[ranges(start, size)]
    summed = np.add.reduceat(BYTE[own] * powers(BASE, int(size.max()) + 1)[inner], np.cumsum(size) - size)
    _, first, which = np.unique(mix(summed + size.astype(U) * U(0x9E3779B97F4A7C15)), return_index=True, return_inverse=True)
    which = which.reshape(-1)
    like = first[which]
    if not (np.array_equal(size, size[like]) and np.array_equal(own, data[ranges(start[like], size)])):
        names: dict[bytes, int] = {}  # two strings have one hash: by their bytes
        which = np.array([names.setdefault(data[a : a + n].tobytes(), len(names)) for a, n in zip(start.tolist(), size.tolist(), strict=True)])
        first = np.unique(which, return_index=True)[1]
    return first, which


def collection_order(text: np.ndarray, start: np.ndarray, end: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted suffixes (places in ``text``) of the documents text[start:end], shorter first; and whether each differs from the one before it in the first ``depth`` symbols."""
    before = np.empty(len(text) + 1, dtype=np.int16)  # symbol in front of each place, -1 at a document's begin
    before[0], before[1:] = -1, text
    before[start] = -1
    ends = end.astype(np.int32)
    order, border = ends, np.zeros(len(ends), dtype=bool)
    flat, rounds = border, max(int((end - start).max()) if len(start) else 0, depth)
    for turn in range(rounds):
        symbol = before[order]
        open_ = np.flatnonzero(symbol >= 0).astype(np.int32)
        symbol = symbol[open_].astype(np.uint8)
        by = np.argsort(symbol, kind="stable")
        came = open_[by]
        placed = order[came] - 1
        if turn >= rounds - depth and len(placed):
            symbol, upto = symbol[by], np.cumsum(border, dtype=np.int32)[came]
            border = np.concatenate([flat, [True], (symbol[1:] != symbol[:-1]) | (upto[1:] != upto[:-1])])
        order = np.concatenate([ends, placed])
        if len(border) != len(order):
            border = np.zeros(len(order), dtype=bool)
    return order, border


def first_documents(data: np.ndarray, start: np.ndarray, starts: np.ndarray, doc: np.ndarray) -> np.ndarray:
    """For each start position of the strings, in order: the smallest document with the same 50 bytes, by the collection's suffixes."""
    size = starts + SPAN - 1
    first, which = distinct_strings(data, start, size)
    owner = np.full(len(first), LAST)
    np.minimum.at(owner, which, doc)
    n, length = starts[first], size[first]
    place = np.cumsum(length + 1) - (length + 1)
    text = np.zeros(int((length + 1).sum()), dtype=np.uint8)
    text[ranges(place, length)] = data[ranges(start[first], length)]
    order, border = collection_order(text, place, place + length, SPAN)
    of = np.full(len(text) + 1, -1, dtype=np.int64)  # start position -> its number
    of[ranges(place, n)] = np.arange(int(n.sum()))
    number = of[order]
    group = np.cumsum(border)
    full = np.flatnonzero(number >= 0)
    number, group = number[full], group[full]
    docs = np.repeat(owner, n)[number]
    new = np.flatnonzero(np.r_[True, group[1:] != group[:-1]])
    least = np.minimum.reduceat(docs, new)
    found = np.empty(len(number), dtype=np.int64)
    found[number] = np.repeat(least, np.diff(np.r_[new, len(number)]))
    return found[ranges((np.cumsum(n) - n)[which], starts)]


def bucket_spans(data: np.ndarray, starts: np.ndarray, doc: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(stretch, first byte, byte behind the last), inside the stretch, of what a smaller document has too."""
    none = np.zeros(0, dtype=np.int64)
    size = starts + SPAN - 1
    start = np.cumsum(size) - size
    first, which = distinct_strings(data, start, size)
    least = np.full(len(first), LAST)
    np.minimum.at(least, which, doc)
    n = starts[first]
    begin = np.cumsum(n) - n
    # deeper pieces: strings of different stretches can only be equal if their smallest one is
    inside, length = start[first], size[first]
    own = collect_bytes(data, inside, length)
    base = np.cumsum(length) - length
    deep = smallest_pieces(own, DEEPER)[ranges(base, n)]
    string = np.repeat(np.arange(len(n)), n)
    new = np.flatnonzero(np.r_[True, (deep[1:] != deep[:-1]) | (string[1:] != string[:-1])])
    value, who = deep[new], string[new]
    by = np.argsort(value, kind="stable")
    edge = np.flatnonzero(np.r_[True, value[by][1:] != value[by][:-1]])
    mixed = np.minimum.reduceat(who[by], edge) != np.maximum.reduceat(who[by], edge)
    good = np.empty(len(new), dtype=bool)
    good[by] = np.repeat(mixed, np.diff(np.r_[edge, len(new)]))
    keep = np.repeat(good, np.diff(np.r_[new, len(deep)]))
    owner = np.repeat(least, n)  # of each start position of each distinct stretch
    at = np.flatnonzero(keep)
    if len(at):
        cut = np.flatnonzero(np.r_[True, (np.diff(at) != 1) | (string[at][1:] != string[at][:-1])])
        run = np.diff(np.r_[cut, len(at)])
        head = at[cut]
        s = string[head]
        owner[at] = first_documents(own, base[s] + head - begin[s], run, least[s])
    # every stretch that holds a start position of an earlier document
    lowest = np.minimum.reduceat(owner, begin)
    rows = np.flatnonzero(lowest[which] < doc)
    if not len(rows):
        return none, none, none
    flag = owner[ranges(begin[which[rows]], starts[rows])] < np.repeat(doc[rows], starts[rows])
    row, inner = np.repeat(rows, starts[rows])[flag], ranges(np.zeros(len(rows), dtype=np.int64), starts[rows])[flag]
    cut = np.flatnonzero(np.r_[True, (row[1:] != row[:-1]) | (np.diff(inner) != 1)])
    last = np.r_[cut[1:] - 1, len(row) - 1]
    return row[cut], inner[cut], inner[last] + SPAN


def _pack(*columns: np.ndarray) -> bytes:
    n = len(columns[0])
    return zstandard.ZstdCompressor(level=1).compress(n.to_bytes(4, "little") + b"".join(c.tobytes() for c in columns))


def _unpack(blob: bytes, *types: str) -> list[np.ndarray]:
    raw = zstandard.ZstdDecompressor().decompress(blob)
    n, at, out = int.from_bytes(raw[:4], "little"), 4, []
    for t in types:
        out.append(np.frombuffer(raw, t, n, at))
        at += out[-1].nbytes
    return [*out, np.frombuffer(raw, np.uint8, offset=at)]


def _raw(texts) -> tuple[list[bytes], np.ndarray, np.ndarray]:
    raw = [(x or "").encode("utf-8", "surrogatepass") for x in texts.to_pylist()]
    return raw, np.cumsum([0] + [len(x) for x in raw]), np.frombuffer(b"".join(raw), dtype=np.uint8)


def part_of(ids: np.ndarray, check: np.ndarray, parts: int) -> np.ndarray:
    """Where a document's row lies, by its doc_id and text: neither null or strided ids nor copies of one text meet in one part."""
    return np.mod(np.mod(ids, parts) + check.astype(np.int64), parts)


def _ids(column) -> np.ndarray:
    return np.array([LAST if x is None else x for x in column.to_pylist()], dtype=np.int64)


def _checks(raw: list[bytes]) -> np.ndarray:
    return np.array([zlib.crc32(x) for x in raw], dtype=np.uint32)


def _by_bucket(bucket: np.ndarray, columns: list[np.ndarray]):
    """(bucket, columns of its rows), in order."""
    order = np.argsort(bucket, kind="stable")
    bucket, columns = bucket[order], [c[order] for c in columns]
    edge = np.flatnonzero(np.r_[True, bucket[1:] != bucket[:-1], True]) if len(bucket) else [0]
    for x, y in zip(edge[:-1], edge[1:], strict=True):
        yield int(bucket[x]), [c[x:y] for c in columns]


def _low(keys: np.ndarray) -> np.ndarray:
    return np.ascontiguousarray(keys).view(np.uint8).reshape(-1, 8)[:, :LOW_BYTES]


def _wide(raw: np.ndarray) -> np.ndarray:
    out = np.zeros((len(raw) // LOW_BYTES, 8), dtype=np.uint8)
    out[:, :LOW_BYTES] = raw.reshape(-1, LOW_BYTES)
    return out.view("<u8").reshape(-1)


def _listed(ids: np.ndarray, check: np.ndarray, keys: np.ndarray) -> bytes:
    """Rows in order of document: each document once, how many keys it has, and five bytes of each."""
    new = np.flatnonzero(np.r_[True, (ids[1:] != ids[:-1]) | (check[1:] != check[:-1])])
    return len(new).to_bytes(4, "little") + ids[new].tobytes() + check[new].tobytes() + np.diff(np.r_[new, len(ids)]).astype("<u4").tobytes() + _low(keys).tobytes()


def _unlisted(blob: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    n = int.from_bytes(blob[:4], "little")
    counts = np.frombuffer(blob, "<u4", n, 4 + 12 * n)
    return np.repeat(np.frombuffer(blob, "<i8", n, 4), counts), np.repeat(np.frombuffer(blob, "<u4", n, 4 + 8 * n), counts), _wide(np.frombuffer(blob, np.uint8, offset=4 + 16 * n))


def _batches(names: str, rows):
    ids, blobs = [], []
    for name, blob in rows:
        ids.append(name)
        blobs.append(blob)
        if len(ids) == 512:
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int32()), pa.array(blobs, pa.binary())], names=[names, "payload"])
            ids, blobs = [], []
    if ids:
        yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int32()), pa.array(blobs, pa.binary())], names=[names, "payload"])


def local_pieces(ids: np.ndarray, check: np.ndarray, key: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Pieces that LOCAL_HOT documents or more of one pack have: the rows that are still sent to buckets (of such a piece one), and the rows, in
    order of document, that are known to be shared."""
    by = np.argsort(key, kind="stable")
    edge = np.flatnonzero(np.r_[True, key[by][1:] != key[by][:-1], True])
    size = np.diff(edge)
    many = (size >= LOCAL_HOT) & (np.minimum.reduceat(ids[by], edge[:-1]) != np.maximum.reduceat(ids[by], edge[:-1]))
    sent, known = np.ones(len(key), dtype=bool), np.zeros(len(key), dtype=bool)
    known[by] = np.repeat(many, size)
    sent[known] = False
    sent[by[edge[:-1][many]]] = True
    at = np.flatnonzero(known)
    return np.flatnonzero(sent), at[np.lexsort((check[at], ids[at]))]


def packed_pieces(docs: DataFrame, buckets: int) -> DataFrame:
    """bucket, payload: the deep pieces of documents, as doc_id, checksum and keys."""

    def rows(batches):
        for batch in batches:
            texts, all_ids, held = batch.column(1), _ids(batch.column(0)), []

            def flush(held):
                columns = [np.concatenate(c) for c in zip(*held, strict=True)]
                sent, known = local_pieces(*columns)
                if len(known):
                    # what is known here only passes through a bucket, any bucket
                    yield int(mix(columns[2][:1])[0] % U(buckets)), bytes(4) + _listed(*(c[known] for c in columns))
                columns = [c[sent] for c in columns]
                bucket = (columns[2] >> U(32)) * U(buckets) >> U(32)
                for name, got in _by_bucket(bucket, columns):
                    yield name, _listed(*got)

            for a, b in batches_of(lengths(texts), TEXT_BYTES):
                raw, edges, data = _raw(texts.slice(a, b - a))
                at, doc = start_positions(edges)
                if not len(at):
                    continue
                key = piece_keys(data, at)
                new = np.flatnonzero(np.r_[True, (key[1:] != key[:-1]) | (doc[1:] != doc[:-1])])
                held.append((all_ids[a + doc[new]], _checks(raw)[doc[new]], key[new]))
                if len(held) == 4:
                    yield from flush(held)
                    held = []
            if held:
                yield from flush(held)

    return pick(docs, "doc_id", "text").mapInArrow(lambda batches: _batches("bucket", rows(batches)), "bucket int, payload binary")


def shared_pieces(packed: DataFrame, parts: int) -> DataFrame:
    """part, payload: the pieces of each document that another one has too."""

    def run(table: pa.Table) -> pa.Table:
        blobs = [x.as_py() for x in table.column("payload")]
        known = [_unlisted(b[4:]) for b in blobs if b[:4] == bytes(4)]
        open_ = [_unlisted(b) for b in blobs if b[:4] != bytes(4)]
        ids, check, key = (np.concatenate(c) for c in zip(*open_, *known, strict=True))
        n = sum(len(c[0]) for c in open_)
        keep = np.ones(len(key), dtype=bool)
        if n:
            by = np.argsort(key[:n], kind="stable")
            edge = np.flatnonzero(np.r_[True, key[by][1:] != key[by][:-1]])
            both = np.minimum.reduceat(ids[by], edge) != np.maximum.reduceat(ids[by], edge)
            keep[by] = np.repeat(both, np.diff(np.r_[edge, n]))
        at = np.flatnonzero(keep)
        at = at[np.lexsort((check[at], ids[at]))]
        got = [(name, _listed(*rows)) for name, rows in _by_bucket(part_of(ids[at], check[at], parts), [ids[at], check[at], key[at]])]
        return pa.table({"part": pa.array([n for n, _ in got], pa.int32()), "payload": pa.array([b for _, b in got], pa.binary())})

    return packed.groupBy("bucket").applyInArrow(run, "part int, payload binary")


def packed_stretches(rows: DataFrame, shared: DataFrame, buckets: int) -> DataFrame:
    """bucket, payload: doc_id, checksum, place, number of starts and a tag of candidate stretches, and their bytes.

    No starts: the stretch is known to be repeated, has no bytes here, and its length is the tag.
    """

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        got = [_unlisted(x.as_py()) for x in right.column("payload")]
        found = []
        if got and left.num_rows:
            ids, check, key = (np.concatenate(c) for c in zip(*got, strict=True))
            raw, edges, data = _raw(left.column("text"))
            own, sums = _ids(left.column("doc_id")), _checks(raw)
            index: dict[tuple[int, int], int] = {}
            same = np.array([index.setdefault(x, k) for k, x in enumerate(zip(own.tolist(), sums.tolist(), strict=True))])
            new = np.flatnonzero(np.r_[True, (ids[1:] != ids[:-1]) | (check[1:] != check[:-1])])
            number = np.array([index.get(x, -1) for x in zip(ids[new].tolist(), check[new].tolist(), strict=True)], dtype=np.int64)
            number = np.repeat(number, np.diff(np.r_[new, len(ids)]))
            at, doc = start_positions(edges)
            if not len(at):
                return pa.table({"bucket": pa.array([], pa.int32()), "payload": pa.array([], pa.binary())})
            ours = piece_keys(data, at)
            turn = np.flatnonzero(np.r_[True, (ours[1:] != ours[:-1]) | (doc[1:] != doc[:-1])])
            keep = np.isin(same[doc[turn]].astype(U) << U(40) | ours[turn] & U(LOW_MASK), np.unique(number.astype(U) << U(40) | key))
            keep = np.repeat(keep, np.diff(np.r_[turn, len(at)]))
            place, starts, doc, value = stretches(data, at[keep], doc[keep])
            size = starts + SPAN - 1
            # a stretch that a smaller document of this part has as a whole is repeated whatever the other parts hold
            first, which = distinct_strings(data, place, size)
            least = np.full(len(first), LAST)
            np.minimum.at(least, which, own[doc])
            known = own[doc] > least[which]
            mixed = mix(value.astype(U))
            # so its verdict only passes through a bucket, any bucket
            spread = np.where(known, mix(place.astype(U) ^ (sums[doc].astype(U) << U(32))), mixed)
            bucket = (spread >> U(32)) * U(buckets) >> U(32)
            local = (place - edges[doc]).astype("<u4")
            n_sent = np.where(known, 0, starts).astype(np.uint8)
            tag = np.where(known, size.astype(U), mixed & U(0xFFFF)).astype("<u2")
            for name, (i, c, p, n, x, w) in _by_bucket(bucket, [own[doc], sums[doc], local, n_sent, tag, place]):
                found.append((name, _pack(i, c, p, n, x, collect_bytes(data, w, np.where(n > 0, n.astype(np.int64) + SPAN - 1, 0)))))
        return pa.table({"bucket": pa.array([n for n, _ in found], pa.int32()), "payload": pa.array([b for _, b in found], pa.binary())})

    return rows.groupBy("part").cogroup(shared.groupBy("part")).applyInArrow(run, "bucket int, payload binary")


def repeated_spans(packed: DataFrame, doc_buckets: int) -> DataFrame:
    """part (as part_of has it), payload: doc_id, checksum, first byte and byte behind the last of repeated spans."""

    def run(table: pa.Table) -> pa.Table:
        got = [_unpack(x.as_py(), "<i8", "<u4", "<u4", "u1", "<u2") for x in table.column("payload")]
        ids, check, place, starts, mixed, data = (np.concatenate(c) for c in zip(*got, strict=True))
        del got
        starts = starts.astype(np.int64)
        size = np.where(starts > 0, starts + SPAN - 1, 0)
        begin, sets = np.cumsum(size) - size, min((1 << 16) - 1, len(data) // COLLECTION_BYTES + 1)
        known = np.flatnonzero(starts == 0)
        found = [(known, np.zeros(len(known), dtype=np.int64), mixed[known].astype(np.int64))]
        for j in range(sets):
            rows = np.flatnonzero((mixed % np.uint16(sets) == j) & (starts > 0))
            if len(rows):
                r, x, y = bucket_spans(collect_bytes(data, begin[rows], size[rows]), starts[rows], ids[rows])
                found.append((rows[r], x, y))
        row, lo, hi = (np.concatenate(c) for c in zip(*found, strict=True))
        release()
        by_part = _by_bucket(part_of(ids[row], check[row], doc_buckets), [row, lo, hi])
        got = [(name, _pack(ids[r], check[r], (place[r] + x).astype("<u4"), (place[r] + y).astype("<u4"))) for name, (r, x, y) in by_part]
        names, blobs = [n for n, _ in got], [b for _, b in got]
        return pa.table({"part": pa.array(names, pa.int32()), "payload": pa.array(blobs, pa.binary())})

    return packed.groupBy("bucket").applyInArrow(run, "part int, payload binary")


def remove_repeats(docs: DataFrame) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256, and the removed spans as text ``first-last,...`` (byte offsets, last excluded)."""
    size = pick(docs, "text").agg(F.sum(F.octet_length("text"))).first()[0] or 0
    parts = size // DOC_BUCKET + 13
    by_id = F.pmod(F.coalesce("doc_id", F.lit(LAST)), F.lit(parts))
    rows = pick(docs, "doc_id", "text").withColumn("part", F.pmod(by_id + F.crc32(F.coalesce("text", F.lit("")).cast("binary")), F.lit(parts)).cast("int"))
    shared = shared_pieces(packed_pieces(docs, max(8, size // PIECE_BUCKET + 1)), parts)
    spans = repeated_spans(packed_stretches(rows, shared, max(8, size // STRETCH_BUCKET + 1)), parts)

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        got = [_unpack(x.as_py(), "<i8", "<u4", "<u4", "<u4")[:4] for x in right.column("payload")]
        of: dict[tuple[int, int], list] = {}
        if got:
            ids, check, lo, hi = (np.concatenate(c) for c in zip(*got, strict=True))
            order = np.lexsort((lo, check, ids))
            ids, check, lo, hi = ids[order], check[order], lo[order].astype(np.int64), hi[order].astype(np.int64)
            edge = np.flatnonzero(np.r_[True, (ids[1:] != ids[:-1]) | (check[1:] != check[:-1]), True])
            for x, y in zip(edge[:-1].tolist(), edge[1:].tolist(), strict=True):
                upto = np.maximum.accumulate(hi[x:y])
                new = np.flatnonzero(np.r_[True, lo[x + 1 : y] > upto[:-1]])
                of[int(ids[x]), int(check[x])] = list(zip(lo[x:y][new].tolist(), upto[np.r_[new[1:] - 1, y - x - 1]].tolist(), strict=True))
        out = []
        for doc_id, text in zip(left.column("doc_id").to_pylist(), left.column("text"), strict=True):
            raw = (text.as_py() or "").encode("utf-8", "surrogatepass")
            cut = of.get((LAST if doc_id is None else doc_id, zlib.crc32(raw)), [])
            kept, at = hashlib.sha256(), 0
            for lo_, hi_ in cut:
                kept.update(raw[at:lo_])
                at = hi_
            kept.update(raw[at:])
            out.append((doc_id, len(raw), sum(h - x for x, h in cut), len(cut), kept.hexdigest(), ",".join(f"{x}-{h}" for x, h in cut)))
        types = [pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.string()]
        names = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "spans"]
        columns = list(zip(*out, strict=True)) if out else [[]] * 6
        return pa.table({n: pa.array(c, type=t) for n, c, t in zip(names, columns, types, strict=True)})

    return rows.groupBy("part").cogroup(spans.groupBy("part")).applyInArrow(run, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, spans string")


ORACLE = r"""
WITH d AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS x FROM documents),
s AS (SELECT doc_id, i, substr(x, 2 * i - 1, 100) AS g FROM (SELECT doc_id, x, unnest(range(1, cast(length(x) / 2 AS BIGINT) - 48)) AS i FROM d WHERE length(x) >= 100)),
m AS (SELECT g, min(doc_id) AS first FROM s GROUP BY g HAVING min(doc_id) <> max(doc_id)),
r AS (SELECT doc_id, i FROM s JOIN m USING (g) WHERE doc_id > first),
k AS (SELECT doc_id, i, CASE WHEN i - lag(i) OVER (PARTITION BY doc_id ORDER BY i) <= 50 THEN 0 ELSE 1 END AS new FROM r),
p AS (SELECT doc_id, min(i) AS lo, max(i) + 50 AS hi, n FROM (SELECT doc_id, i, sum(new) OVER (PARTITION BY doc_id ORDER BY i) AS n FROM k) GROUP BY doc_id, n),
q AS (SELECT doc_id, lo, hi, coalesce(lag(hi) OVER (PARTITION BY doc_id ORDER BY lo), 1) AS since FROM p),
o AS (SELECT q.doc_id, sum(hi - lo) AS n_removed, count(*) AS n_spans, string_agg(substr(x, 2 * since - 1, 2 * (lo - since)), '' ORDER BY lo) || substr(min(x), 2 * max(hi) - 1) AS kept
      FROM q JOIN d USING (doc_id) GROUP BY q.doc_id)
SELECT d.doc_id, cast(length(x) / 2 AS BIGINT) AS n_bytes, cast(coalesce(n_removed, 0) AS BIGINT) AS n_removed, coalesce(n_spans, 0) AS n_spans, sha256(unhex(coalesce(kept, x))) AS kept_sha256
FROM d LEFT JOIN o USING (doc_id)
"""
