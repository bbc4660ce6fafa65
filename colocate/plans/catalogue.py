"""All named queries of the placement engine, with their SQL twins."""

from __future__ import annotations

from colocate.plans import methods, relational, streamed, workloads  # noqa: F401
from colocate.plans.registry import ORACLES, QUERIES


def flagship(spark, sf_dir):
    return methods.flagship(spark, sf_dir)


def queries():
    return dict(QUERIES)


def oracle_sql():
    return dict(ORACLES)
