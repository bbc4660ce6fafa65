"""Benchmark decontamination with suffix arrays over shards of the corpus.

Words are mapped to the benchmark's vocabulary; a shard (one Arrow batch of documents) keeps the runs of benchmark
words that are long enough to hold a window, builds the suffix array of these runs, and every benchmark suffix is
binary-searched in it, symbol by symbol, which gives its longest verbatim match and all its places. A window is 13
consecutive words of an item, or the whole item if it is shorter; document words inside any occurrence are hit. The
matches of a document are its longest stretches, for each item, that hold a window and stand verbatim in the item.

The corpus is read once and never moves. The benchmark is sent to the executors in blocks of bounded size, as many
as it needs; a task works through them one after the other.

Defined results: null or word-less texts have 0 words and are clean; items without words match nothing; a null
item_id is written as ``null``; repeated items and repeated documents are separate rows; empty tables give
no hits or no rows; other columns are never read.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bytewise import batches_of, lengths
from .common import filter_in_place, pick

#: Lower-cases A-Z and turns every ASCII byte that is no letter or digit into a space.
FOLD = bytes(c + 32 if 65 <= c <= 90 else c if c > 127 or 48 <= c <= 57 or 97 <= c <= 122 else 32 for c in range(256))
#: Bytes of benchmark text in one broadcast block.
BLOCK_BYTES = 32 << 20
#: Pairs of benchmark suffix and place that are looked at together.
PAIRS_AT_ONCE = 1 << 20
SCHEMA = "doc_id long, n_words long, n_hit long, n_items long, items_sha256 string, contaminated boolean, longest_match long, matches array<struct<item:string,word:long,length:long>>"


def words_of(text: str | None) -> list[bytes]:
    return text.encode("utf-8", "surrogatepass").translate(FOLD).split() if text else []


@dataclass
class TestBlock:
    """Benchmark items as one id sequence, 0 behind each item; all suffixes, and the windows that start at some."""

    vocabulary: dict[bytes, int]
    symbols: np.ndarray
    starts: np.ndarray
    window: np.ndarray  # words of the window that starts at this suffix, 0 if none
    owner: np.ndarray  # index of the item of a suffix
    names: list[str]
    shortest: int
    longest: int


def test_block(items: list[tuple[object, str | None]], span: int) -> TestBlock:
    vocabulary: dict[bytes, int] = {}
    symbols, starts, window, owner, names = [], [], [], [], []
    shortest, longest = 0, 0
    for item_id, text in items:
        ids = [vocabulary.setdefault(w, len(vocabulary) + 1) for w in words_of(text)]
        if not ids:
            continue
        n = len(ids)
        use = min(n, span)
        for j in range(n):
            starts.append(len(symbols) + j)
            window.append(use if j + use <= n and (n >= span or j == 0) else 0)
            owner.append(len(names))
        symbols += [*ids, 0]
        names.append("null" if item_id is None else str(item_id))
        shortest, longest = min(shortest or use, use), max(longest, n)
    as_int = lambda x: np.asarray(x, dtype=np.int64)
    return TestBlock(vocabulary, np.asarray(symbols + [0], dtype=np.int32), as_int(starts), as_int(window), as_int(owner), names, shortest, longest)


def suffix_array(symbols: np.ndarray, depth: int) -> np.ndarray:
    """Suffixes in the order of their first ``depth`` symbols at least, by prefix doubling."""
    n = len(symbols)
    rank, have = symbols.astype(np.int64), 1
    order = np.argsort(rank, kind="stable")
    while have < depth and n:
        behind = np.zeros(n, dtype=np.int64)
        behind[: max(0, n - have)] = rank[have:] + 1
        key = rank * (int(rank.max()) + 2) + behind
        order = np.argsort(key, kind="stable")
        key = key[order]
        fresh = np.empty(n, dtype=np.int64)
        fresh[order] = np.cumsum(np.r_[False, key[1:] != key[:-1]])
        rank, have = fresh, 2 * have
        if rank[order[-1]] == n - 1:
            break
    return order


def _border(text: np.ndarray, order: np.ndarray, lo: np.ndarray, hi: np.ndarray, depth: int, symbol: np.ndarray, upper: bool) -> np.ndarray:
    """First place in order[lo:hi] whose symbol at ``depth`` is not below (or, upper, above) the wanted one; all queries at once."""
    lo, hi = lo.copy(), hi.copy()
    while (open_ := np.flatnonzero(lo < hi)).size:
        mid = (lo[open_] + hi[open_]) >> 1
        there = text[order[mid] + depth]
        right = there <= symbol[open_] if upper else there < symbol[open_]
        lo[open_[right]] = mid[right] + 1
        hi[open_[~right]] = mid[~right]
    return lo


def search(text: np.ndarray, order: np.ndarray, block: TestBlock) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """For every benchmark suffix: longest match, and the interval of ``order`` that holds its window (empty if none)."""
    n = len(block.starts)
    longest, w_lo, w_hi = np.zeros(n, dtype=np.int64), np.zeros(n, dtype=np.int64), np.zeros(n, dtype=np.int64)
    live = np.arange(n)
    lo, hi = np.zeros(n, dtype=np.int64), np.full(n, len(order), dtype=np.int64)
    padded = np.concatenate([text, np.zeros(block.longest + 2, dtype=text.dtype)])
    depth = 0
    while live.size:
        symbol = block.symbols[block.starts[live] + depth]
        going = symbol > 0
        live, lo, hi, symbol = live[going], lo[going], hi[going], symbol[going]
        a = _border(padded, order, lo, hi, depth, symbol, False)
        b = _border(padded, order, a, hi, depth, symbol, True)
        found = a < b
        live, lo, hi = live[found], a[found], b[found]
        depth += 1
        longest[live] = depth
        whole = block.window[live] == depth
        w_lo[live[whole]], w_hi[live[whole]] = lo[whole], hi[whole]
    return longest, w_lo, w_hi


def stretches(text: np.ndarray, order: np.ndarray, block: TestBlock, hits: np.ndarray, lo: np.ndarray, hi: np.ndarray):
    """(place in the text, item, length) arrays: each occurrence of a window that no match reaches from the left, as far as it goes to the right."""
    ends = np.cumsum(hi[hits] - lo[hits])
    a = 0
    while a < len(hits):
        b = max(a + 1, int(np.searchsorted(ends, (ends[a - 1] if a else 0) + PAIRS_AT_ONCE, side="right")))
        part = hits[a:b]
        n = hi[part] - lo[part]
        suffix = np.repeat(part, n)
        p = order[np.arange(int(n.sum())) + np.repeat(lo[part] - np.r_[0, np.cumsum(n)[:-1]], n)]
        before = block.symbols[block.starts[suffix] - 1]  # a 0 stands in front of each item (at -1 for the first)
        first = (before == 0) | (before != text[p - 1])
        suffix, p = suffix[first], p[first]
        length, live = block.window[suffix].copy(), np.arange(len(p))
        while live.size:
            symbol = block.symbols[block.starts[suffix[live]] + length[live]]
            live = live[(symbol > 0) & (symbol == text[p[live] + length[live]])]
            length[live] += 1
        yield p, block.owner[suffix], length
        a = b


def longest_stretches(found: dict[str, set]) -> list[tuple[str, int, int]]:
    """(item, word, length) without those that lie in another one of the same item, in order."""
    out = []
    for item in sorted(found):
        end = -1
        for word, n in sorted(found[item], key=lambda m: (m[0], -m[1])):
            if word + n > end:
                out.append((item, word, n))
                end = word + n
    return out


def scan_shard(sequences: list[list[bytes]], block: TestBlock, hit: np.ndarray, offsets: np.ndarray, items: list[dict]) -> None:
    """Mark hit words, and the (word, length) of matches by item name, of one shard's documents for one benchmark block."""
    if not block.names:
        return
    get, total = block.vocabulary.get, int(offsets[-1])
    ids = np.zeros(total + len(sequences) + 1, dtype=np.int32)  # a 0 behind each document
    place = offsets[:-1] + np.arange(len(sequences))
    for k, seq in enumerate(sequences):
        ids[place[k] : place[k] + len(seq)] = np.fromiter(map(get, seq, repeat(0)), dtype=np.int32, count=len(seq))
    zero = np.flatnonzero(ids == 0)
    begin, end = np.r_[0, zero[:-1] + 1], zero
    enough = end - begin >= block.shortest
    begin, end = begin[enough], end[enough]
    if not begin.size:
        return
    size = end - begin + 1  # with its 0
    shift = np.repeat(begin - np.r_[0, np.cumsum(size)[:-1]], size)
    where = np.arange(int(size.sum())) + shift
    text = ids[where]
    order = suffix_array(text, block.longest)
    _, lo, hi = search(text, order, block)
    doc_of_place = lambda p: np.searchsorted(place, p, side="right") - 1
    hits = np.flatnonzero(hi > lo)
    if not hits.size:
        return
    for p, owner, length in stretches(text, order, block, hits, lo, hi):
        docs = doc_of_place(where[p])
        for d, o, word, n in zip(docs.tolist(), owner.tolist(), (where[p] - place[docs]).tolist(), length.tolist(), strict=True):
            items[d].setdefault(block.names[o], set()).add((word, n))
    # equal windows share one interval: take each interval once
    spans = np.unique(np.stack([lo[hits], hi[hits], block.window[hits]], axis=1), axis=0)
    marks = np.zeros(len(ids) + 1, dtype=np.int64)
    for a, b, n in spans.tolist():
        at = where[order[a:b]]
        np.add.at(marks, at, 1)
        np.add.at(marks, at + n, -1)
    covered = np.cumsum(marks[:-1]) > 0
    for k in range(len(sequences)):
        hit[offsets[k] : offsets[k + 1]] |= covered[place[k] : place[k] + len(sequences[k])]


def judge(ids: list, texts: list, blocks: list[TestBlock]) -> list[tuple]:
    sequences = [words_of(t) for t in texts]
    offsets = np.r_[0, np.cumsum([len(s) for s in sequences])].astype(np.int64)
    hit, items = np.zeros(int(offsets[-1]), dtype=bool), [{} for _ in texts]
    for block in blocks:
        scan_shard(sequences, block, hit, offsets, items)
    out = []
    for k, doc_id in enumerate(ids):
        n, matches, got = len(sequences[k]), longest_stretches(items[k]), int(hit[offsets[k] : offsets[k + 1]].sum())
        out.append((doc_id, n, got, len(items[k]), hashlib.sha256(",".join(sorted(items[k])).encode()).hexdigest(), got > 0 and 20 * got >= n, max((m[2] for m in matches), default=0), matches))
    return out


def _blocks(benchmark: DataFrame, span: int) -> list:
    """The benchmark as broadcast blocks; only one block at a time is in the driver."""
    spark = benchmark.sparkSession
    rows = pick(benchmark, "item_id", "text")
    size = rows.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n = max(1, -(-size // BLOCK_BYTES))
    return [
        spark.sparkContext.broadcast(test_block([tuple(r) for r in rows.filter(F.pmod(F.xxhash64("item_id", "text"), F.lit(n)) == b).collect()], span)) for b in range(n)
    ]


def _read(block) -> TestBlock:
    """One block of several: the worker keeps none while it uses the next one."""
    value = block.value
    block.__dict__.pop("_value", None)
    return value


def _judged(batch, shared, shard_bytes: int):
    """judge() over a batch of (doc_id, text), in shards of bounded size."""
    blocks = [b.value for b in shared] if len(shared) == 1 else None
    ids, texts = batch.column(0).to_pylist(), batch.column(1)
    for a, b in batches_of(lengths(texts), shard_bytes):
        yield judge(ids[a:b], texts.slice(a, b - a).to_pylist(), blocks or map(_read, shared))


def contamination(docs: DataFrame, benchmark: DataFrame, span: int = 13, shard_bytes: int = 2 << 20) -> DataFrame:
    """One row per document: word, hit and item counts, digest of the item ids, verdict, length of its longest match, and all matches (item, first document word, length)."""
    shared = _blocks(benchmark, span)
    names = [f.split()[0] for f in SCHEMA.split(", ")]
    types = [pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.bool_(), pa.int64(), pa.list_(pa.struct([("item", pa.string()), ("word", pa.int64()), ("length", pa.int64())]))]

    def run(batches):
        for batch in batches:
            for rows in _judged(batch, shared, shard_bytes):
                yield pa.RecordBatch.from_arrays([pa.array(c, type=t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names=names)

    return pick(docs, "doc_id", "text").mapInArrow(run, SCHEMA)


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, span: int = 13, shard_bytes: int = 2 << 20) -> DataFrame:
    """The clean rows, each judged where it lies; no row moves."""
    shared = _blocks(benchmark, span)
    return filter_in_place(docs, ("doc_id", "text"), lambda batch: pa.array([not row[5] for rows in _judged(batch, shared, shard_bytes) for row in rows], pa.bool_()))


ORACLE = r"""
WITH low AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
bench AS (SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark),
win AS (SELECT DISTINCT item_id, least(len(w), 13) AS n, array_to_string(w[i:i + least(len(w), 13) - 1], ' ') AS gram FROM (SELECT item_id, w, unnest(range(1, len(w) - least(len(w), 13) + 2)) AS i FROM bench WHERE len(w) > 0)),
sizes AS (SELECT DISTINCT n FROM win),
grams AS (SELECT doc_id, n, i, array_to_string(w[i:i + n - 1], ' ') AS gram FROM (SELECT doc_id, w, n, unnest(range(1, len(w) - n + 2)) AS i FROM low, sizes WHERE len(w) >= n)),
met AS (SELECT doc_id, item_id, i, n FROM grams JOIN win USING (n, gram)),
hits AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + n)) AS p FROM met) GROUP BY doc_id),
its AS (SELECT doc_id, count(*) AS n_items, string_agg(s, ',' ORDER BY s) AS ids FROM (SELECT DISTINCT doc_id, cast(item_id AS VARCHAR) AS s FROM met) GROUP BY doc_id)
SELECT low.doc_id, len(w) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(ids, '')) AS items_sha256,
       coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(w) AS contaminated
FROM low LEFT JOIN hits USING (doc_id) LEFT JOIN its USING (doc_id)
"""
