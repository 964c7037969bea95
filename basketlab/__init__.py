"""basketlab: exact frequent-itemset mining over compressed vertical baskets, on Spark."""

from __future__ import annotations

import os


def ship(spark) -> None:
    """Let Python workers import this package when only the driver has it on its path
    (local mode).  On a cluster it comes with ``--py-files`` and this is harmless."""
    env = spark.sparkContext.environment
    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    parts = [p for p in env.get("PYTHONPATH", "").split(os.pathsep) if p]
    if root not in parts:
        env["PYTHONPATH"] = os.pathsep.join([root, *parts])
