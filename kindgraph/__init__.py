"""Abstraction of tables, trees and graphs into a few entities and their relationships, on Spark."""

from __future__ import annotations

import os
import tempfile
import zipfile


def ship(spark) -> None:
    """Sends this package to the executors' Python workers, once for each Spark context, so that they need no copy of it on their path."""
    sc, here = spark.sparkContext, os.path.dirname(os.path.abspath(__file__))
    if getattr(sc, "_kindgraph_shipped", False) or not os.path.isdir(here):
        return
    path = os.path.join(tempfile.mkdtemp(prefix="kindgraph-"), "kindgraph.zip")
    with zipfile.ZipFile(path, "w") as z:
        for folder, _, names in os.walk(here):
            for n in sorted(names):
                if n.endswith(".py"):
                    full = os.path.join(folder, n)
                    z.write(full, os.path.join("kindgraph", os.path.relpath(full, here)))
    sc.addPyFile(path)
    sc._kindgraph_shipped = True
