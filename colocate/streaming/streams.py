"""Structured Streaming forms: windowed histograms, late data, deduplication, joins, thinning state and ingest."""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from colocate.functions.hashing import MinHash
from colocate.operators.thinning import ThinningSignature
from colocate.session import ensure_checkpoint_dir

EVENTS = "event_id BIGINT, ts TIMESTAMP_NTZ, user_id BIGINT, event_type STRING, value DOUBLE, props STRING"


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = spark.readStream.schema(EVENTS).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def run_to_end(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Everything that is there now, through a memory sink, as a table."""
    name = f"colocate_{uuid.uuid4().hex}"
    stream.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start().awaitTermination()
    return stream.sparkSession.table(name)


def tumbling(spark, sf_dir) -> DataFrame:
    """Counts by day and event type; complete output, so no bucket waits for a watermark."""
    counts = event_stream(spark, sf_dir).groupBy(F.window("ts", "1 day"), "event_type").agg(F.count("*").alias("n"))
    return run_to_end(counts, "complete").select(F.col("window.start").cast("date").alias("day"), "event_type", "n")


def sliding(spark, sf_dir) -> DataFrame:
    counts = event_stream(spark, sf_dir).groupBy(F.window("ts", "2 days", "1 day")).agg(F.count("*").alias("n"))
    return run_to_end(counts, "complete").select(F.col("window.start").cast("date").alias("day"), "n")


def sessions(spark, sf_dir) -> DataFrame:
    counts = event_stream(spark, sf_dir).groupBy(F.session_window("ts", "1 day"), "user_id").agg(F.count("*").alias("n"))
    return run_to_end(counts, "complete").select("user_id", "n")


def watermark_late(spark, sf_dir) -> DataFrame:
    """Closed days only: what the watermark has passed is emitted once, later rows for it are dropped."""
    counts = event_stream(spark, sf_dir).withWatermark("ts", "1 day").groupBy(F.window("ts", "1 day")).agg(F.count("*").alias("n"))
    return run_to_end(counts, "append").select(F.col("window.start").cast("date").alias("day"), "n")


def deduplicated(spark, sf_dir) -> DataFrame:
    return run_to_end(event_stream(spark, sf_dir).withWatermark("ts", "36500 days").dropDuplicatesWithinWatermark(["user_id", "event_type"]).select("user_id", "event_type"))


def stream_static(spark, sf_dir, placement: DataFrame) -> DataFrame:
    """Events by the machine that holds their user."""
    return run_to_end(event_stream(spark, sf_dir).join(placement.withColumnRenamed("record_id", "user_id"), "user_id").groupBy("machine_id").agg(F.count("*").alias("n")), "complete")


def stream_stream(spark, sf_dir, first: str, then: str, within: str = "1 hour") -> DataFrame:
    """Pairs of events of one user, the second of another kind and within an interval."""
    a = event_stream(spark, sf_dir).filter(F.col("event_type") == first).withWatermark("ts", "1 day").select(F.col("event_id").alias("a"), F.col("user_id").alias("ua"), F.col("ts").alias("ta"))
    b = event_stream(spark, sf_dir).filter(F.col("event_type") == then).withWatermark("ts", "1 day").select(F.col("event_id").alias("b"), F.col("user_id").alias("ub"), F.col("ts").alias("tb"))
    return run_to_end(a.join(b, F.expr(f"ua = ub AND tb >= ta AND tb <= ta + INTERVAL {within}")).select("a", "b"))


def thinning_state(spark, sf_dir, n_machines: int, bound: int) -> DataFrame:
    """machine_id, level, size of the signature of the event ids each machine has seen, as keyed state; replayed rows change nothing."""
    rows = event_stream(spark, sf_dir).select((F.col("user_id") % n_machines).cast("int").alias("machine_id"), F.col("event_id").alias("item"))

    def update(key, parts, state):
        s = ThinningSignature(bound, "set")
        if state.exists:
            level, items = state.get
            s.level = level
            s.offer(items)
        for pdf in parts:
            s.offer(pdf["item"])
        while s.size > bound:
            s.offer([])
        state.update((s.level, sorted(s.items)))
        yield pd.DataFrame({"machine_id": [key[0]], "level": [s.level], "size": [s.size]})

    out = rows.groupBy("machine_id").applyInPandasWithState(update, "machine_id int, level int, size long", "level int, items array<bigint>", "update", "NoTimeout")
    return run_to_end(out, "update").groupBy("machine_id").agg(F.max("level").alias("level"), F.max_by("size", "level").alias("size"))


def ingest(spark, sf_dir, n_machines: int, path: str, k: int = 4) -> DataFrame:
    """Micro-batches of (user, day) records: signature, then the machine that holds most records of the same first entry, else
    the least loaded ones in turn; appended under the batch id, so a batch that runs again replaces itself.

    What a batch needs of the earlier ones is the state that the one before left: records by first entry and machine. Of the
    records themselves only the ids are read, to leave out those that are there already.
    """
    from colocate.sources.records import word_id

    rows = event_stream(spark, sf_dir).select((F.col("user_id") * 100000 + F.datediff(F.to_date("ts"), F.lit("1970-01-01").cast("date"))).alias("record_id"), word_id(F.col("event_type")).alias("item"))

    def load(batch: DataFrame, batch_id: int) -> None:
        records = batch.groupBy("record_id").agg(F.array_sort(F.collect_set("item")).alias("items"))
        signed = MinHash(k).sign(records).select("record_id", "h1")
        before = f"{path}_state/batch={batch_id - 1}"
        state = spark.read.parquet(before) if _has_rows(spark, before) else spark.createDataFrame([], "h1 long, machine_id int, n long")
        loads = {m: 0 for m in range(n_machines)} | {r.machine_id: r.n for r in state.groupBy("machine_id").agg(F.sum("n").alias("n")).collect()}
        order = F.array(*[F.lit(m) for m in sorted(loads, key=lambda m: (loads[m], m))])
        turn = F.element_at(order, (F.pmod(F.xxhash64("h1"), F.lit(n_machines)) + 1).cast("int"))
        votes = state.groupBy("h1").agg(F.max(F.struct("n", (-F.col("machine_id")).alias("m"))).alias("v")).select("h1", (-F.col("v.m")).alias("best"))
        placed = signed.join(votes, "h1", "left").select("record_id", "h1", F.coalesce("best", turn).cast("int").alias("machine_id"))
        if _has_rows(spark, path):
            placed = placed.join(spark.read.parquet(path).filter(F.col("batch") != batch_id).select("record_id"), "record_id", "left_anti")
        placed.write.mode("overwrite").parquet(f"{path}/batch={batch_id}")
        now = spark.read.parquet(f"{path}/batch={batch_id}").groupBy("h1", "machine_id").agg(F.count("*").alias("n"))
        state.unionByName(now).groupBy("h1", "machine_id").agg(F.sum("n").alias("n")).write.mode("overwrite").parquet(f"{path}_state/batch={batch_id}")

    rows.writeStream.foreachBatch(load).option("checkpointLocation", f"{ensure_checkpoint_dir(spark)}/ingest-{uuid.uuid4().hex}").trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(path).select("record_id", "machine_id")


def _has_rows(spark, path: str) -> bool:
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark._jsc.hadoopConfiguration()).exists(p)
