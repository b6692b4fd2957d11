"""Registry of the engine's queries and of the SQL that checks them."""

from __future__ import annotations

from pathcube.plans import methods, surface, workloads

_PARTS = [methods, surface, workloads]


def flagship(spark, sf_dir):
    """All frequent cells and stage sets of the shipments, by the joint miner."""
    return methods.joint_all(spark, sf_dir)


def queries():
    return {name: f for part in _PARTS for name, f in part.QUERIES.items()}


def oracle_sql():
    return {name: sql for part in _PARTS for name, sql in part.SQL.items()}
