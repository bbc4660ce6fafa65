"""Choices that depend on sizes, made when a plan is built; policies.place_hashed and the service ask them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def grouping_plan(records: int, threshold: int) -> str:
    """windows while one exchange is cheap; survivors once most blocks fall out after the first column."""
    return "windows" if records < 50_000_000 else "survivors" if threshold < 10_000 else "rollup"


def assigner_mode(groups: int, kind: str) -> str:
    """One ordered task for few groups; beyond that waves for links, which need all locations, and shards for content."""
    return "exact" if groups <= 100_000 else "waves" if kind == "graph" else "shards"


def computed_machine(policy: str, n_machines: int, record_no: Column, total: int | None = None) -> Column | None:
    """The machine as an expression where the policy needs no index, so that no join is planned."""
    if policy == "single":
        return F.lit(0)
    if policy == "round_robin":
        return F.pmod(record_no, F.lit(n_machines)).cast("int")
    if policy == "serial" and total:
        return F.floor(record_no * n_machines / total).cast("int")
    return None


def machines_of_range(index: DataFrame, first: int, last: int) -> list[int]:
    """Machines whose runs meet an id range, for a partition filter on machine_id."""
    return sorted(r[0] for r in index.filter((F.col("first_id") <= last) & (F.col("last_id") >= first)).select("machine_id").distinct().collect())
