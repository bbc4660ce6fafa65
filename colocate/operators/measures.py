"""Quality and cost measures of placements.

Nearest neighbors are found for a set of queries of counted size: blocks of queries go to every task as an inverted index, and
each task reads its part of the corpus once, counting the items that each of its records shares with each query of the block.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from colocate.functions.hashing import record_coin
from colocate.session import cut_lineage

#: Items and queries of one block.
BLOCK_ITEMS, BLOCK_QUERIES = 2_000_000, 1000
#: Items of so many queries of a block are counted by a matrix product, the most frequent ones first, up to a bound for its size.
OFTEN, MOST_OFTEN = 20, 4096
#: Machines (records times placements) that go to every task, where edges are looked up.
LOOKED_UP = 24_000_000
#: Rows of the corpus that are compared with a block at once.
ROWS_AT_ONCE = 1000


def pick_queries(records: DataFrame, n: int, seed: int = 21) -> DataFrame:
    """The n records with the smallest coins."""
    return records.orderBy(record_coin(F.col("record_id"), seed), "record_id").limit(n)


def every_nth(records: DataFrame, n: int = 50) -> DataFrame:
    """The agreed query set that grows with the data: ids divisible by n."""
    return records.filter(F.col("record_id") % n == 0)


class QueryBlock:
    """Inverted index of a block of queries; the items of many queries are also columns of a dense matrix."""

    def __init__(self, rows: list[tuple]):
        self.ids = np.array([r[0] for r in rows], dtype=np.int64)
        self.sizes = np.array([len(r[1]) for r in rows], dtype=np.int64)
        self.extra = np.array([r[2] for r in rows], dtype=np.int64).reshape(len(rows), -1) if rows and len(rows[0]) > 2 else None
        items = np.concatenate([np.asarray(r[1], dtype=np.int64) for r in rows]) if rows else np.zeros(0, dtype=np.int64)
        order = np.argsort(items, kind="stable")
        self.items, first = np.unique(items[order], return_index=True)
        self.edge = np.r_[first, len(items)]
        self.query = np.repeat(np.arange(len(rows)), self.sizes)[order]
        uses = np.diff(self.edge)
        often = np.flatnonzero(uses >= OFTEN)
        often = often[np.argsort(-uses[often], kind="stable")][:MOST_OFTEN]
        self.slot = np.full(len(self.items), -1)
        self.slot[often] = np.arange(len(often))
        self.n_often, self._dense = len(often), None

    def dense(self) -> np.ndarray:
        """Frequent items x queries; built where it is used, so that the index alone travels."""
        if self._dense is None:
            self._dense = np.zeros((self.n_often, len(self.ids)), dtype=np.float32)
            at = np.repeat(self.slot, np.diff(self.edge))
            self._dense[at[at >= 0], self.query[at >= 0]] = 1
        return self._dense

    def common(self, sizes: np.ndarray, items: np.ndarray) -> np.ndarray:
        """Matrix rows x queries of the number of shared items; ``items`` of all rows one after the other, each once a row."""
        row = np.repeat(np.arange(len(sizes)), sizes)
        at = np.minimum(np.searchsorted(self.items, items), max(len(self.items) - 1, 0))
        known = np.flatnonzero(self.items[at] == items) if len(self.items) else np.zeros(0, dtype=np.int64)
        row, at = row[known], at[known]
        often, q = self.slot[at] >= 0, len(self.ids)
        out = np.zeros(len(sizes) * q, dtype=np.int32)
        if often.any():
            held = np.zeros((len(sizes), self.n_often), dtype=np.float32)
            held[row[often], self.slot[at[often]]] = 1
            out += (held @ self.dense()).astype(np.int32).reshape(-1)  # counts below 2^24, which float32 holds exactly
        row, at = row[~often], at[~often]
        n = self.edge[at + 1] - self.edge[at]
        upto = np.cumsum(n)
        for a in range(0, len(n), 200_000):  # a bounded number of (row, query) hits at a time
            b = min(a + 200_000, len(n))
            step = a
            while step < b:
                to = max(step + 1, int(np.searchsorted(upto, (upto[step - 1] if step else 0) + 8_000_000, side="right")))
                to = min(to, b)
                size = n[step:to]
                hits = np.repeat(self.edge[at[step:to]] - (np.cumsum(size) - size), size) + np.arange(int(size.sum()))
                out += np.bincount(np.repeat(row[step:to], size) * q + self.query[hits], minlength=len(out)).astype(np.int32)
                step = to
        return out.reshape(len(sizes), q)


def query_blocks(queries: DataFrame, extra: str | None = None) -> list:
    """Broadcast blocks of the queries; the driver holds one block at a time. ``extra``: an array column that travels with them."""
    queries = cut_lineage(queries.select("record_id", "items", *([extra] if extra else [])))
    total, count = queries.agg(F.coalesce(F.sum(F.size("items")), F.lit(0)), F.count("*")).first()
    n, spark = max(1, -(-total // BLOCK_ITEMS), -(-count // BLOCK_QUERIES)), queries.sparkSession
    return [spark.sparkContext.broadcast(QueryBlock(sorted(tuple(r) for r in queries.filter(F.pmod(F.xxhash64("record_id"), F.lit(n)) == b).collect()))) for b in range(n)]


def _score_matrices(blocks: list, batches):
    """Number of the block, block, score matrix rows x queries (-1: no common item, or the query itself), record ids and extra rows."""
    for whole in batches:
        for low in range(0, whole.num_rows, ROWS_AT_ONCE):
            batch = whole.slice(low, ROWS_AT_ONCE)
            ids = batch.column(0).to_numpy(zero_copy_only=False).astype(np.int64)
            lists = batch.column(1)
            sizes = np.diff(lists.offsets.to_numpy()) if not lists.null_count else np.array([len(x or ()) for x in lists.to_pylist()])
            items = lists.flatten().to_numpy(zero_copy_only=False)
            extra = batch.column(2).flatten().to_numpy(zero_copy_only=False).astype(np.int64).reshape(len(ids), -1) if batch.num_columns > 2 else None
            for n, shared in enumerate(blocks):
                block = shared.value
                if len(blocks) > 1:
                    shared.__dict__.pop("_value", None)  # a worker keeps one block at a time
                common = block.common(sizes, items).astype(np.int64)
                score = np.where(common > 0, common * 1_000_000 // np.maximum(sizes[:, None] + block.sizes[None, :] - common, 1), -1)
                score[ids[:, None] == block.ids[None, :]] = -1
                yield n, block, score, ids, extra


def shared_items(queries: DataFrame, corpus: DataFrame) -> DataFrame:
    """q, r, score: Jaccard in whole millionths of every pair with a common item, self excluded."""
    blocks = query_blocks(queries)

    def run(batches):
        for _, block, score, ids, _ in _score_matrices(blocks, batches):
            row, q = np.nonzero(score >= 0)
            yield pa.RecordBatch.from_arrays([pa.array(block.ids[q]), pa.array(ids[row]), pa.array(score[row, q])], names=["q", "r", "score"])

    return corpus.select("record_id", "items").mapInArrow(run, "q long, r long, score long")


def _equal_entries(block: QueryBlock, extra: np.ndarray, row: np.ndarray, q: np.ndarray) -> np.ndarray:
    equal = np.zeros(len(row), dtype=np.int64)
    for j in range(block.extra.shape[1]):
        equal += extra[row, j] == block.extra[q, j]
    return equal


def shared_items_signed(queries: DataFrame, corpus: DataFrame) -> DataFrame:
    """q, r, score, equal: ``shared_items`` and the number of equal entries of both ``signature`` arrays, in the same pass, so no pair is shuffled."""
    blocks = query_blocks(queries, "signature")

    def run(batches):
        for _, block, score, ids, extra in _score_matrices(blocks, batches):
            row, q = np.nonzero(score >= 0)
            yield pa.RecordBatch.from_arrays([pa.array(block.ids[q]), pa.array(ids[row]), pa.array(score[row, q]), pa.array(_equal_entries(block, extra, row, q))], names=["q", "r", "score", "equal"])

    return corpus.select("record_id", "items", "signature").mapInArrow(run, "q long, r long, score long, equal long")


def signature_errors(queries: DataFrame, corpus: DataFrame) -> DataFrame:
    """pairs, error: of the pairs of ``shared_items_signed`` their number and the sum of |equal / entries - score|, added up inside the tasks."""
    blocks = query_blocks(queries, "signature")

    def run(batches):
        pairs, error = 0, 0.0
        for _, block, score, _, extra in _score_matrices(blocks, batches):
            row, q = np.nonzero(score >= 0)
            estimate = _equal_entries(block, extra, row, q) / block.extra.shape[1]
            pairs, error = pairs + len(row), error + float(np.abs(np.round(estimate, 6) - score[row, q] / 1_000_000).sum())
        yield pa.RecordBatch.from_arrays([pa.array([pairs], pa.int64()), pa.array([error], pa.float64())], names=["pairs", "error"])

    return corpus.select("record_id", "items", "signature").mapInArrow(run, "pairs long, error double").agg(F.coalesce(F.sum("pairs"), F.lit(0)).alias("pairs"), F.sum("error").alias("error"))


class BestRows:
    """The best k rows of each query of a block among the batches offered so far, ties to the smaller id."""

    def __init__(self, n_queries: int, k: int):
        self.k, self.least = k, np.zeros(n_queries, dtype=np.int64)
        self.last = np.full(n_queries, np.iinfo(np.int64).max)  # id of the k-th row
        self.q, self.r, self.score = (np.zeros(0, dtype=np.int64) for _ in range(3))

    def offer(self, score: np.ndarray, ids: np.ndarray, where: np.ndarray | None = None) -> None:
        marked = score >= self.least[None, :]
        if where is not None:
            marked &= where
        if len(score) > self.k and np.count_nonzero(marked) > 4 * self.k * len(self.least):
            inside = np.where(marked, score, -1)
            marked &= score >= np.partition(inside, len(score) - self.k, axis=0)[len(score) - self.k][None, :]
        row, q = np.nonzero(marked)
        value, r = score[row, q], ids[row]
        better = (value > self.least[q]) | (r < self.last[q])
        if not better.any():
            return
        q, r, value = (np.r_[old, new[better]] for old, new in ((self.q, q), (self.r, r), (self.score, value)))
        order = np.lexsort((r, -value, q))
        q, r, value = q[order], r[order], value[order]
        place = np.arange(len(q)) - np.searchsorted(q, q)
        full, kept = place == self.k - 1, place < self.k
        self.least[q[full]], self.last[q[full]] = value[full], r[full]
        self.q, self.r, self.score = q[kept], r[kept], value[kept]


def top_k(pairs: DataFrame, k: int, *keys: str) -> DataFrame:
    w = Window.partitionBy("q", *keys).orderBy(F.desc("score"), "r")
    return pairs.withColumn("pos", F.row_number().over(w)).filter(F.col("pos") <= k)


def knn_placed(queries: DataFrame, corpus: DataFrame, k: int, n_placements: int, everywhere: bool = True) -> DataFrame:
    """at, q, r, score, pos: the k nearest neighbors of each query inside its machine of placement ``at``, and with ``everywhere`` of all records (at = -1).

    ``machines`` of both sides is an array of one machine a placement; all placements are served by one pass over the corpus, and
    a task sends the best k of all its rows alone.
    """
    blocks = query_blocks(queries, "machines" if n_placements else None)
    numbers = [*([-1] if everywhere else []), *range(n_placements)]

    def run(batches):
        best: dict[tuple[int, int], BestRows] = {}
        names: dict[int, np.ndarray] = {}
        for n, block, score, ids, extra in _score_matrices(blocks, batches):
            names[n] = block.ids
            for at in numbers:
                kept = best.setdefault((n, at), BestRows(len(block.ids), k))
                kept.offer(score, ids, None if at < 0 else extra[:, at][:, None] == block.extra[:, at][None, :])
        for (n, at), kept in best.items():
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(kept.q), at), pa.int32()), pa.array(names[n][kept.q]), pa.array(kept.r), pa.array(kept.score)], names=["at", "q", "r", "score"])

    found = corpus.select("record_id", "items", *(["machines"] if n_placements else [])).mapInArrow(run, "at int, q long, r long, score long")
    return top_k(found, k, "at")


def knn_jaccard(queries: DataFrame, corpus: DataFrame, k: int = 20) -> DataFrame:
    """q, r, score, pos: exact nearest neighbors; pairs without a common item score 0 and are not listed. Each task sends the best k of its rows alone."""
    return knn_placed(queries, corpus, k, 0).drop("at")


def with_machines(records: DataFrame, placements: list[DataFrame]) -> DataFrame:
    """record_id and the array ``machines``: one machine a placement, -1 where a placement lacks the record, or all do."""
    long = None
    for at, placement in enumerate(placements):
        rows = placement.select("record_id", F.lit(at).alias("at"), F.col("machine_id").cast("long").alias("machine_id"))
        long = rows if long is None else long.unionByName(rows)
    wide = long.groupBy("record_id").agg(F.array(*[F.coalesce(F.max(F.when(F.col("at") == at, F.col("machine_id"))), F.lit(-1)) for at in range(len(placements))]).alias("machines"))
    return records.join(wide, "record_id", "left").withColumn("machines", F.coalesce("machines", F.array(*[F.lit(-1).cast("long") for _ in placements])))


def local_pairs(pairs: DataFrame, placement: DataFrame) -> DataFrame:
    """Pairs on one machine."""
    q = placement.select(F.col("record_id").alias("q"), F.col("machine_id").alias("q_machine"))
    r = placement.select(F.col("record_id").alias("r"), F.col("machine_id").alias("r_machine"))
    return pairs.join(q, "q").join(r, "r").filter("q_machine = r_machine").drop("q_machine", "r_machine")


def local_knn(queries: DataFrame, corpus: DataFrame, placement: DataFrame, k: int = 20) -> DataFrame:
    """q, r, score, pos: the k nearest neighbors inside a query's machine."""
    machine = placement.select("record_id", F.array(F.col("machine_id").cast("long")).alias("machines"))
    asked, placed = (rows.select("record_id", "items").join(machine, "record_id") for rows in (queries, corpus))
    return knn_placed(asked, placed, k, 1, everywhere=False).drop("at")


def retention_table(records: DataFrame, placements: list[DataFrame], n_queries: int | None = 1000, k: int = 20) -> DataFrame:
    """at, global_sum, local_sum, retention of each placement: what the best k neighbors inside a record's machine keep of the best k of all.

    ``n_queries`` None: every id divisible by 50. One pass over the records serves all placements.
    """
    queries = pick_queries(records, n_queries) if n_queries is not None else every_nth(records)
    every = with_machines(records.select("record_id", "items"), placements)
    asked = with_machines(queries.select("record_id", "items"), placements)
    asked = asked.withColumn("machines", F.transform("machines", lambda m: F.when(m < 0, F.lit(-2).cast("long")).otherwise(m)))  # a query that a placement lacks is on no machine of it
    sums = cut_lineage(knn_placed(asked, every, k, len(placements)).groupBy("at").agg(F.sum("score").alias("s")))  # one row a placement
    every = records.sparkSession.range(len(placements)).select(F.col("id").cast("int").alias("at"))
    local = every.join(F.broadcast(sums), "at", "left").select("at", F.coalesce("s", F.lit(0)).alias("local_sum"))
    both = local.crossJoin(F.broadcast(sums.filter("at = -1").agg(F.coalesce(F.sum("s"), F.lit(0)).alias("global_sum"))))
    return both.select("at", "global_sum", "local_sum", F.round(F.col("local_sum") / F.greatest("global_sum", F.lit(1)), 6).alias("retention"))


def neighborhood_retentions(records: DataFrame, placements: list[DataFrame], n_queries: int | None = 1000, k: int = 20) -> list[DataFrame]:
    """``retention_table`` as one row for each placement."""
    every = retention_table(records, placements, n_queries, k)
    return [every.filter(F.col("at") == at).drop("at") for at in range(len(placements))]


def neighborhood_retention(records: DataFrame, placement: DataFrame, n_queries: int | None = 1000, k: int = 20) -> DataFrame:
    """global_sum, local_sum, retention of one placement."""
    records = cut_lineage(records.select("record_id", "items"))
    return neighborhood_retentions(records, [placement], n_queries, k)[0]


def edge_cut(edges: DataFrame, placement: DataFrame) -> DataFrame:
    """edges, cut, percent_cut, local_share."""
    src = placement.select(F.col("record_id").alias("src"), F.col("machine_id").alias("src_machine"))
    dst = placement.select(F.col("record_id").alias("dst"), F.col("machine_id").alias("dst_machine"))
    both = edges.join(src, "src").join(dst, "dst")
    sums = both.agg(F.count("*").alias("edges"), F.coalesce(F.sum((F.col("src_machine") != F.col("dst_machine")).cast("long")), F.lit(0)).alias("cut"))
    share = F.col("cut") / F.greatest("edges", F.lit(1))
    return sums.select("edges", "cut", F.round(share * 100, 6).alias("percent_cut"), F.round(1 - share, 6).alias("local_share"))


def edge_cuts(edges: DataFrame, placements: list[DataFrame]) -> list[DataFrame]:
    """``edge_cut`` of each placement. While all machines of all records are few numbers they go to every task and one pass over the edges serves them all."""
    wide = cut_lineage(with_machines(placements[0].select("record_id"), placements))
    names = [f"m{at}" for at in range(len(placements))]
    if wide.count() * len(placements) > LOOKED_UP:
        return [edge_cut(edges, p) for p in placements]
    held = wide.select("record_id", *[F.get("machines", F.lit(at)).cast("int").alias(m) for at, m in enumerate(names)]).orderBy("record_id").toArrow()
    ids = held.column("record_id").to_numpy()
    machines = np.stack([held.column(m).to_numpy() for m in names], axis=1) if len(ids) else np.zeros((0, len(names)), dtype=np.int32)
    shared = edges.sparkSession.sparkContext.broadcast((ids, machines))

    def run(batches):
        ids, machines = shared.value
        every, cut = np.zeros(len(names), dtype=np.int64), np.zeros(len(names), dtype=np.int64)
        for batch in batches:
            src, dst = (batch.column(c).to_numpy(zero_copy_only=False) for c in (0, 1))
            at = [np.minimum(np.searchsorted(ids, x), max(len(ids) - 1, 0)) for x in (src, dst)]
            known = (ids[at[0]] == src) & (ids[at[1]] == dst) if len(ids) else np.zeros(len(src), dtype=bool)
            a, b = machines[at[0][known]], machines[at[1][known]]
            both = (a >= 0) & (b >= 0)
            every += both.sum(axis=0)
            cut += (both & (a != b)).sum(axis=0)
        yield pa.RecordBatch.from_arrays([pa.array(range(len(names)), pa.int32()), pa.array(every), pa.array(cut)], names=["at", "edges", "cut"])

    known = edges.select("src", "dst").filter("src IS NOT NULL AND dst IS NOT NULL")
    sums = cut_lineage(known.mapInArrow(run, "at int, edges long, cut long").groupBy("at").agg(F.sum("edges").alias("edges"), F.sum("cut").alias("cut")))  # one row a placement
    share = F.col("cut") / F.greatest("edges", F.lit(1))
    out = []
    for at in range(len(placements)):
        row = sums.filter(F.col("at") == at).agg(F.coalesce(F.sum("edges"), F.lit(0)).alias("edges"), F.coalesce(F.sum("cut"), F.lit(0)).alias("cut"))
        out.append(row.select("edges", "cut", F.round(share * 100, 6).alias("percent_cut"), F.round(1 - share, 6).alias("local_share")))
    return out


def machine_loads(placement: DataFrame, records: DataFrame, n: int) -> DataFrame:
    """machine_id, load (items); machines without records have 0."""
    held = placement.join(records.select("record_id", F.size("items").cast("long").alias("w")), "record_id").groupBy("machine_id").agg(F.sum("w").alias("load"))
    every = placement.sparkSession.range(n).select(F.col("id").cast("int").alias("machine_id"))
    return every.join(held, "machine_id", "left").select("machine_id", F.coalesce("load", F.lit(0)).alias("load"))


def load_stats(placement: DataFrame, records: DataFrame, n: int) -> DataFrame:
    return _load_stats(machine_loads(placement, records, n)).drop("at")


def load_table(placements: list[DataFrame], records: DataFrame, n: list[int]) -> DataFrame:
    """at and ``load_stats`` of each placement; ``n``: their numbers of machines. One pass over the sizes serves all placements."""
    sizes, long = records.select("record_id", F.size("items").cast("long").alias("w")), None
    for at, placement in enumerate(placements):
        rows = placement.select("record_id", F.lit(at).alias("at"), "machine_id")
        long = rows if long is None else long.unionByName(rows)
    held = long.join(sizes, "record_id").groupBy("at", "machine_id").agg(F.sum("w").alias("load"))
    machines = F.explode(F.sequence(F.lit(0), F.element_at(F.array(*[F.lit(x) for x in n]), (F.col("id") + 1).cast("int")) - 1)).alias("machine_id")
    every = records.sparkSession.range(len(n)).select(F.col("id").cast("int").alias("at"), machines)
    return _load_stats(every.join(held, ["at", "machine_id"], "left").select("at", "machine_id", F.coalesce("load", F.lit(0)).alias("load")))


def _load_stats(loads: DataFrame) -> DataFrame:
    if "at" not in loads.columns:
        loads = loads.withColumn("at", F.lit(0))
    got = loads.groupBy("at").agg(F.sum("load").alias("total"), F.max("load").alias("most"), F.avg("load").alias("mean"), F.stddev_pop("load").alias("sd"))
    mean = F.greatest("mean", F.lit(1e-9))
    return got.select("at", "total", "most", F.round("mean", 6).alias("mean"), F.round("sd", 6).alias("stddev"), F.round(F.col("sd") / mean, 6).alias("spread"), F.round(F.col("most") / mean, 6).alias("max_ratio"))


def knn_classify(records: DataFrame, labels: DataFrame, k: int = 20, placement: DataFrame | None = None, n_queries: int = 1000) -> DataFrame:
    """n, hits, accuracy of the majority label of the k nearest labelled records (of the same machine, if a placement is given); ties go to the larger label."""
    known = records.join(labels, "record_id")
    known = cut_lineage(known)
    asked = pick_queries(known, n_queries)
    best = knn_jaccard(asked, known, k) if placement is None else local_knn(asked, known, placement, k)
    near = best.join(labels.select(F.col("record_id").alias("r"), F.col("label").alias("vote")), "r")
    counts = near.groupBy("q", "vote").agg(F.count("*").alias("n"))
    best = counts.groupBy("q").agg(F.max(F.struct("n", "vote")).alias("b")).select("q", F.col("b.vote").alias("guess"))
    asked = asked.select(F.col("record_id").alias("q"), "label").join(best, "q", "left")
    sums = asked.agg(F.count("*").alias("n"), F.sum((F.col("guess").eqNullSafe(F.col("label"))).cast("long")).alias("hits"))
    return sums.withColumn("accuracy", F.round(F.col("hits") / F.greatest("n", F.lit(1)), 6))


def communication_cost(records: DataFrame, edges: DataFrame, placement: DataFrame, n: int) -> DataFrame:
    """items moved from a serial start, edges cut, and remote look-ups of all edges by index mode."""
    cut = edge_cut(edges, placement).select("edges", "cut")
    moved = placement.join(records.select("record_id", F.size("items").cast("long").alias("w")), "record_id").agg(F.sum(F.when(F.col("machine_id") != 0, F.col("w")).otherwise(0)).alias("items_moved"))
    return moved.crossJoin(cut).select("items_moved", "cut", F.col("cut").alias("messages_global"), (F.col("cut") * (n - 1)).alias("messages_local_lists"))


def migration(old: DataFrame, new: DataFrame) -> DataFrame:
    """record_id, from_machine, to_machine of the records that two placements hold differently."""
    both = old.select("record_id", F.col("machine_id").alias("from_machine")).join(new.select("record_id", F.col("machine_id").alias("to_machine")), "record_id")
    return both.filter("from_machine <> to_machine")
