"""Similarity joins over uncertain strings, on Spark DataFrames."""

from __future__ import annotations

import os


def ship(spark) -> None:
    """Let Python workers that share this file system find the package (elsewhere: --py-files); cheap to call again."""
    environment = spark.sparkContext.environment
    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    paths = [p for p in environment.get("PYTHONPATH", "").split(os.pathsep) if p]
    if root not in paths:
        environment["PYTHONPATH"] = os.pathsep.join([root, *paths])
