"""Location indexes of a placement and look-ups in them."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from colocate.functions.hashing import record_coin
from colocate.session import BROADCAST_ROWS, cut_lineage, ordered_parts

MODES = ("range", "local", "global", "none")
#: Policies whose records have no order that ranges could describe, and those that need no index at all.
NO_RANGE, COMPUTED = {"random", "minhash", "hashed", "approximate", "euclidean", "ring", "bins"}, {"round_robin", "single", "ring", "random"}


def check_mode(policy: str, mode: str) -> None:
    if mode not in MODES:
        raise ValueError(f"index mode must be one of {MODES}")
    if mode == "range" and policy in NO_RANGE:
        raise ValueError(f"a range index does not fit policy {policy}")
    if mode == "none" and policy not in COMPUTED:
        raise ValueError(f"policy {policy} needs an index")


def range_index(placement: DataFrame) -> DataFrame:
    """machine_id, first_id, last_id of each maximal run of records on one machine, in record order.

    Runs are found inside range partitions of the ids and joined across their borders, so no task sees all records.
    """
    ordered = ordered_parts(placement.select("record_id", "machine_id"), "record_id")
    inside = Window.partitionBy("part").orderBy("record_id")
    marked = ordered.withColumn("new", F.coalesce((F.lag("machine_id").over(inside) != F.col("machine_id")).cast("int"), F.lit(1)))
    numbered = marked.withColumn("run", F.sum("new").over(inside.rowsBetween(Window.unboundedPreceding, 0)))
    runs = numbered.groupBy("part", "run").agg(F.first("machine_id").alias("machine_id"), F.min("record_id").alias("first_id"), F.max("record_id").alias("last_id"))
    runs = cut_lineage(runs)
    # only the first and the last run of a partition can go on in another one: two rows a partition are stitched
    last = runs.groupBy("part").agg(F.max("run").alias("last_run"))
    placed = runs.join(F.broadcast(last), "part").withColumn("border", (F.col("run") == 1) | (F.col("run") == F.col("last_run")))
    by = Window.orderBy("part", "run")
    goes_on = (F.lag("part").over(by) < F.col("part")) & (F.lag("machine_id").over(by) == F.col("machine_id"))
    edge = placed.filter("border").withColumn("new", 1 - F.coalesce(goes_on, F.lit(False)).cast("int"))
    whole = edge.withColumn("stitched", F.sum("new").over(by.rowsBetween(Window.unboundedPreceding, 0)))
    whole = whole.groupBy("stitched").agg(F.first("machine_id").alias("machine_id"), F.min("first_id").alias("first_id"), F.max("last_id").alias("last_id")).drop("stitched")
    return placed.filter("NOT border").select("machine_id", "first_id", "last_id").unionByName(whole)


def local_index(placement: DataFrame) -> DataFrame:
    """machine_id, ordinal, record_id: each machine's ordered record list."""
    return placement.select("machine_id", (F.row_number().over(Window.partitionBy("machine_id").orderBy("record_id")) - 1).cast("long").alias("ordinal"), "record_id")


def global_index(placement: DataFrame) -> DataFrame:
    return placement.select("record_id", "machine_id")


def index_sizes(placement: DataFrame, n_machines: int) -> DataFrame:
    """mode, bytes over all machines: ranges and the global table are known everywhere, a local list on its machine."""
    runs = range_index(placement).agg((F.count("*") * 20 * n_machines).alias("bytes")).select(F.lit("range").alias("mode"), "bytes")
    rest = placement.agg(F.count("*").alias("n"))
    return (
        runs.unionByName(rest.select(F.lit("local").alias("mode"), (F.col("n") * 8).alias("bytes")))
        .unionByName(rest.select(F.lit("global").alias("mode"), (F.col("n") * 12 * n_machines).alias("bytes")))
        .unionByName(rest.select(F.lit("none").alias("mode"), F.lit(0).cast("long").alias("bytes")))
    )


def look_up_ranges(wanted: DataFrame, index: DataFrame) -> DataFrame:
    """record_id, machine_id by a range join; an index of few ranges, counted first, goes to every task, a larger one is cut into cells of the id space that both sides are dealt by."""
    index = cut_lineage(index)
    n, low, high = index.agg(F.count("*"), F.min("first_id"), F.max("last_id")).first()
    if n <= BROADCAST_ROWS:
        return wanted.join(F.broadcast(index), wanted.record_id.between(index.first_id, index.last_id)).select("record_id", "machine_id")
    return look_up_cells(wanted, index, max(1, -(-(high - low + 1) // n)))


def look_up_cells(wanted: DataFrame, index: DataFrame, width: int) -> DataFrame:
    """look_up_ranges by equality of id cells of ``width``: ranges do not overlap, so all of them together fill no more cells than there are, and one each."""
    cell = lambda c: F.expr(f"{c} div {width}")
    ranges = index.withColumn("cell", F.explode(F.sequence(cell("first_id"), cell("last_id"))))
    asked = wanted.select("record_id", cell("record_id").alias("cell"))
    return asked.join(ranges, "cell").filter(F.col("record_id").between(F.col("first_id"), F.col("last_id"))).select("record_id", "machine_id")


def look_up_fanout(wanted: DataFrame, placement: DataFrame, n_machines: int) -> DataFrame:
    """record_id, asker, machine_id, messages: with local lists only, a remote record costs a question to every other machine."""
    asked = wanted.select("record_id", (record_coin(F.col("record_id"), 8) % n_machines).cast("int").alias("asker"))
    return asked.join(placement, "record_id").withColumn("messages", F.when(F.col("asker") == F.col("machine_id"), 0).otherwise(n_machines - 1))
