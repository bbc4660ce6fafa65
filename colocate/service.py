"""The placement service: add, replicate, retrieve, verify and delete data sets, with a catalog on shared storage.

The catalog is a folder of small JSON entries under ``root``, one file a change; a file is created only where none of its number is, so two
writers never take one version. Data of a set lies in one directory for each machine, so a machine's records are read by partition
pruning. The compressed replica on the ring successors may be kept as the only copy (``keep_replica_only``); then records are decoded from it.
"""

from __future__ import annotations

import json
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from colocate.operators import compress, locator, policies
from colocate.session import ensure_checkpoint_dir

KINDS = ("transactions", "graph_set", "tree_set", "graph", "tree")
FIELDS = "name string, source string, save_path string, n_machines int, machine_names array<string>, policy string, item_type string, kind string, index_mode string, local_sizes map<string,bigint>, checksum bigint, user string, replica string, local_bytes map<string,bigint>, main string"


def checksum(records: DataFrame) -> DataFrame:
    """machine_id, records, checksum: order-free, so it does not depend on files or partitions."""
    return records.groupBy("machine_id").agg(F.count("*").alias("records"), F.bit_xor(F.xxhash64("record_id", "items")).alias("checksum"))


class PlacementService:
    def __init__(self, spark: SparkSession, root: str | None = None, n_machines: int = 8, user: str = "user"):
        self.spark, self.n, self.user = spark, n_machines, user
        self.root = root or f"{ensure_checkpoint_dir(spark)}/placement-{uuid.uuid4().hex}"
        self.save_path, self.path = f"{self.root}/data", f"{self.root}/catalog"

    def __enter__(self):
        return self

    def __exit__(self, *error):
        self.close()

    def close(self) -> None:
        self.spark.catalog.clearCache()

    # the catalog

    def _fs(self, path: str):
        p = self.spark._jvm.org.apache.hadoop.fs.Path(path)
        return p.getFileSystem(self.spark._jsc.hadoopConfiguration()), p

    def _there(self, path: str) -> bool:
        fs, p = self._fs(path)
        return fs.exists(p)

    def catalog(self) -> DataFrame:
        """The latest entry of every data set of all users."""
        if not self._there(self.path):
            return self.spark.createDataFrame([], FIELDS)
        rows = self.spark.read.schema(FIELDS + ", version bigint, gone boolean").json(self.path)
        last = rows.groupBy("user", "name").agg(F.max_by(F.struct(*[F.col(c) for c in rows.columns]), "version").alias("r")).select("r.*")
        return last.filter("NOT gone").drop("version", "gone")

    def _record(self, entry: dict, gone: bool = False) -> None:
        fs, folder = self._fs(self.path)
        fs.mkdirs(folder)
        while True:
            taken = [int(f.getPath().getName().removesuffix(".json")) for f in fs.listStatus(folder) if f.getPath().getName().endswith(".json")]
            version = max(taken, default=0) + 1
            try:
                out = fs.create(self._fs(f"{self.path}/{version:012d}.json")[1], False)
            except Exception:  # noqa: BLE001 - another writer took the number, or the store fails again below
                if not fs.exists(self._fs(f"{self.path}/{version:012d}.json")[1]):
                    raise
                continue
            out.write(bytearray((json.dumps(entry | {"version": version, "gone": gone}) + "\n").encode()))
            out.close()
            return

    def _bytes(self, path: str) -> dict[str, int]:
        """Bytes in the files of each machine's directory."""
        fs, p = self._fs(path)
        names = [f.getPath() for f in fs.listStatus(p) if f.isDirectory()] if fs.exists(p) else []
        return {n.getName().split("=")[1]: fs.getContentSummary(n).getLength() for n in names if n.getName().startswith("machine_id=")}

    def _entry(self, name: str) -> dict:
        row = self.catalog().filter((F.col("name") == name) & (F.col("user") == self.user)).first()
        if row is None:
            raise KeyError(name)
        entry = row.asDict()
        return entry | {m: {str(k): v for k, v in (entry[m] or {}).items()} for m in ("local_sizes", "local_bytes")}

    def exists(self, name: str) -> bool:
        return self.catalog().filter((F.col("name") == name) | (F.col("source") == name)).limit(1).count() > 0

    def reset_catalog(self) -> None:
        fs, p = self._fs(self.path)
        fs.delete(p, True)

    # data

    def add(self, name: str, records: DataFrame, policy: str = "minhash", index: str = "global", item_type: str = "int8", kind: str = "transactions", source: str = "", **options) -> DataFrame:
        """Place, write and register a data set; the placement is returned."""
        if kind not in KINDS:
            raise ValueError(f"kind must be one of {KINDS}")
        locator.check_mode(policy, index)
        if self.exists(name):
            raise ValueError(f"{name} is there already")
        if policy in ("minhash", "hashed", "approximate"):
            options.setdefault("kind", "graph" if kind in ("graph", "tree") else "transactions")
        placed = policies.place(records, policy, self.n, **options)
        path = f"{self.save_path}/{name}"
        policies.materialize(placed, records, f"{path}/records", self.n)
        written = self.spark.read.parquet(f"{path}/records")
        placement = written.select("record_id", "machine_id")
        if index != "none":
            built = {"range": locator.range_index, "local": locator.local_index, "global": locator.global_index}[index](placement)
            built.write.mode("overwrite").parquet(f"{path}/index")
        sums = checksum(written).collect()  # one row for each machine
        total = 0
        for r in sums:
            total ^= r.checksum
        self._record(
            {"name": name, "source": source or name, "save_path": path, "n_machines": self.n, "machine_names": [f"machine-{m}" for m in range(self.n)], "policy": policy, "item_type": item_type, "kind": kind, "index_mode": index, "local_sizes": {str(r.machine_id): r.records for r in sums}, "checksum": total, "user": self.user, "replica": None, "local_bytes": self._bytes(f"{path}/records"), "main": "records"}
        )
        return placement

    def retrieve(self, name: str, machine: int | None = None, with_meta: bool = False) -> DataFrame:
        entry = self._entry(name)
        if entry["main"] == "replica":
            return self._decoded(entry, machine)
        rows = self.spark.read.parquet(f"{entry['save_path']}/records")
        rows = rows if machine is None else rows.filter(F.col("machine_id") == machine)
        return rows if with_meta or "meta" not in rows.columns else rows.drop("meta")

    def _decoded(self, entry: dict, machine: int | None = None) -> DataFrame:
        """Records from the replica alone; a machine's are read from its successor's directory."""
        replica = self.spark.read.parquet(f"{entry['save_path']}/replica")
        if machine is not None:
            replica = replica.filter((F.col("host") == (machine + 1) % entry["n_machines"]) & (F.col("machine_id") == machine))
        return (compress.decode(replica) if entry["replica"] == "itemsets" else compress.lz_decode(replica)).select("record_id", "machine_id", "items")

    def retrieve_record(self, name: str, record_id: int) -> list[int]:
        """One record's items; of an itemset replica only its own row and dictionary entries are read."""
        entry = self._entry(name)
        if entry["main"] == "replica" and entry["replica"] == "itemsets":
            return compress.decode_record(self.spark.read.parquet(f"{entry['save_path']}/replica"), record_id)
        row = self.retrieve(name).filter(F.col("record_id") == record_id).select("items").first()
        if row is None:
            raise KeyError(record_id)
        return list(row["items"])

    def index(self, name: str) -> DataFrame:
        return self.spark.read.parquet(f"{self._entry(name)['save_path']}/index")

    def map_local(self, name: str, fn: Callable, schema: str) -> DataFrame:
        """fn over Arrow batches of each machine's records; a task holds records of one machine or more, never parts of two in a batch order that mixes them."""
        rows = self.retrieve(name).repartition(self.n, "machine_id").sortWithinPartitions("machine_id", "record_id")
        return rows.mapInArrow(fn, schema)

    def replicate(self, name: str, codec: str = "itemsets") -> DataFrame:
        """Each machine's records on its successor: as record-addressable itemsets, or as LZ77 streams that are read as a whole."""
        entry, rows = self._entry(name), self.retrieve(name)
        if codec not in ("itemsets", "lz77"):
            raise ValueError("codec must be itemsets or lz77")
        placement, path = rows.select("record_id", "machine_id"), f"{entry['save_path']}/replica"
        out = (compress.encode if codec == "itemsets" else compress.lz_encode)(rows.select("record_id", "items"), placement, self.n)
        out.write.mode("overwrite").option("compression", "uncompressed" if codec == "lz77" else "snappy").partitionBy("host").parquet(path)
        self._record(entry | {"replica": codec})
        return self.spark.read.parquet(path)

    def keep_replica_only(self, name: str) -> None:
        """The replica, checked against the registered checksum first, becomes the main file; the plain records go."""
        entry = self._entry(name)
        if entry["replica"] is None:
            raise ValueError(f"{name} has no replica")
        if not self._as_registered(entry, self._decoded(entry)):
            raise ValueError(f"the replica of {name} does not hold its records")
        self._record(entry | {"main": "replica"})
        fs, p = self._fs(f"{entry['save_path']}/records")
        fs.delete(p, True)

    def recover(self, name: str, machine: int) -> DataFrame:
        """A lost machine's records from its successor's replica, written back."""
        entry = self._entry(name)
        rows = self._decoded(entry, machine).drop("machine_id")
        rows.write.mode("overwrite").parquet(f"{entry['save_path']}/records/machine_id={machine}")
        self._record(entry | {"local_bytes": self._bytes(f"{entry['save_path']}/records")})
        return self.retrieve(name, machine)

    def delete(self, name: str) -> None:
        entry = self._entry(name)
        fs, p = self._fs(entry["save_path"])
        fs.delete(p, True)
        self._record(entry, gone=True)

    # verification

    def verify_files(self, name: str) -> bool:
        """The files of every machine that has records are there, with the bytes that were written."""
        entry = self._entry(name)
        if entry["main"] == "replica":
            return all(self._there(f"{entry['save_path']}/replica/host={(int(m) + 1) % entry['n_machines']}") for m in entry["local_sizes"])
        now = self._bytes(f"{entry['save_path']}/records")
        return all(m in now for m in entry["local_sizes"]) and now == entry["local_bytes"]

    def _as_registered(self, entry: dict, records: DataFrame) -> bool:
        total, rows = 0, checksum(records).collect()
        for r in rows:
            total ^= r.checksum
        return {str(r.machine_id): r.records for r in rows} == entry["local_sizes"] and total == entry["checksum"]

    def verify_data(self, name: str) -> bool:
        """Counts of each machine and the order-free checksum are as registered."""
        return self._as_registered(self._entry(name), self.retrieve(name))

    def verify_machines(self, name: str, available: int) -> bool:
        return available >= self._entry(name)["n_machines"]
