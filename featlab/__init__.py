"""A Spark-native engine for interactive feature selection."""

from __future__ import annotations

from pathlib import Path


def reachable(spark) -> None:
    """Lets Python workers import this package wherever the session was started: its folder joins their search path.

    On a cluster without the folder on every machine, ship the package with ``--py-files`` instead.
    """
    root, env = str(Path(__file__).resolve().parents[1]), spark.sparkContext.environment
    known = [p for p in env.get("PYTHONPATH", "").split(":") if p]
    if root not in known:
        env["PYTHONPATH"] = ":".join([root, *known])
