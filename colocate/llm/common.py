"""Shared helpers of the text operators."""

from __future__ import annotations

import uuid

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from colocate.session import cut_lineage, ensure_checkpoint_dir, table

from .bytewise import release

#: Rows that a filter judges and passes on at once.
ROWS_AT_ONCE = 2000

#: Rows of a side that may be broadcast; a larger side is joined by shuffle.
BROADCAST_ROWS = 1_000_000
#: A key with more rows than this, and than a HOT_SHARE-th of all, is looked up by broadcast; there are at most HOT_SHARE of them.
HOT_ROWS, HOT_SHARE = 300, 100_000
#: Rows that one task may join whatever their keys are, and rows of a file of a small table.
FEW_ROWS, ROWS_A_FILE = 30_000, 200_000

__all__ = ["cut_lineage", "ensure_checkpoint_dir", "table", "text_or_empty", "pick", "kept_rows", "filter_in_place", "stored", "sized", "hot_keys", "lookup"]


def text_or_empty(text: Column) -> Column:
    return F.coalesce(text, F.lit(""))


def by_place(docs: DataFrame) -> DataFrame:
    """The same columns under names that cannot clash, ``_0`` and so on in their order."""
    return docs.toDF(*[f"_{k}" for k in range(len(docs.columns))])


def column_number(docs: DataFrame, name: str) -> int:
    names = docs.columns
    return names.index(name) if name in names else [n.lower() for n in names].index(name.lower())


def place_of(docs: DataFrame, name: str) -> str:
    """The name in ``by_place`` of the (first) column of exactly this name, or else of this name in other case."""
    return f"_{column_number(docs, name)}"


def pick(docs: DataFrame, *names: str) -> DataFrame:
    """Only the named columns, by exact name (the first where it is repeated), so that extra columns never matter, also of names that differ in case alone."""
    return by_place(docs).select(*[F.col(place_of(docs, n)).alias(n) for n in names])


def kept_rows(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """Rows of ``docs`` whose doc_id (null too) is in ``ids``; rows that repeat a doc_id stay together; all columns stay as they are."""
    wanted = ids.select(F.col("doc_id").alias("__wanted")).distinct()
    rows = by_place(docs)
    return rows.join(wanted, F.col(place_of(docs, "doc_id")).eqNullSafe(F.col("__wanted")), "left_semi").toDF(*docs.columns)


def filter_in_place(docs: DataFrame, columns: tuple[str, ...], judge) -> DataFrame:
    """Rows for which ``judge(record batch of columns)`` gives true, without moving any; judge sees the columns in the given order."""
    at_place = [column_number(docs, c) for c in columns]

    def run(batches):
        for whole in batches:
            for at in range(0, whole.num_rows, ROWS_AT_ONCE):
                batch = whole.slice(at, ROWS_AT_ONCE)
                yield batch.filter(judge(pa.RecordBatch.from_arrays([batch.column(k) for k in at_place], names=list(columns))))
            release()

    rows = by_place(docs)
    return rows.mapInArrow(run, rows.schema).toDF(*docs.columns)


def stored(df: DataFrame, rows: int | None = None) -> DataFrame:
    """Cut lineage by a table in the shared checkpoint folder: columnar, compressed, read again by as few columns and tasks as its size asks for.

    Unlike a checkpoint it keeps no partitioning; after many joins of checkpoints the planner's list of equivalent partitionings grows
    exponentially. Where the number of rows is known not to be above ``rows``, the table has a file for each ROWS_A_FILE of them.
    """
    path = f"{ensure_checkpoint_dir(df.sparkSession)}/stored-{uuid.uuid4().hex}"
    (df if rows is None else df.coalesce(1 + rows // ROWS_A_FILE)).write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def sized(side: DataFrame) -> DataFrame:
    """Broadcast a (checkpointed) side that is counted and small, leave a larger one to a shuffle join."""
    return F.broadcast(side) if side.count() <= BROADCAST_ROWS else side


def hot_keys(rows: DataFrame, key: str, n: int | None = None) -> DataFrame:
    """The keys that hold very many of the (n) rows, at most HOT_SHARE of them."""
    n = rows.count() if n is None else n
    least = max(HOT_ROWS, n // HOT_SHARE)
    return stored(rows.groupBy(key).count().filter(F.col("count") > least).select(key), n)


def lookup(rows: DataFrame, values: DataFrame, key: str, how: str = "inner", n: int | None = None) -> DataFrame:
    """Join many (checkpointed) rows, n of them, with few values a key; those of hot keys by broadcast, so that none makes a hot task."""
    n = rows.count() if n is None else n
    if n < FEW_ROWS:  # one task could hold them all
        return rows.join(values, key, how)
    if how == "left":  # rows without a key have nothing to meet
        bare = rows.filter(F.col(key).isNull()).select("*", *[F.lit(None).cast(t).alias(c) for c, t in values.dtypes if c != key])
        return _lookup(rows.filter(F.col(key).isNotNull()), values, key, how, n).unionByName(bare)
    return _lookup(rows, values, key, how, n)


def _lookup(rows: DataFrame, values: DataFrame, key: str, how: str, n: int) -> DataFrame:
    hot = hot_keys(rows, key, n)
    if not hot.limit(1).count():
        return rows.join(values, key, how)
    beside = F.broadcast(values.join(F.broadcast(hot), key, "left_semi"))
    rest = rows.join(F.broadcast(hot), key, "left_anti").join(values, key, how)
    return rest.unionByName(rows.join(F.broadcast(hot), key, "left_semi").join(beside, key, how))
