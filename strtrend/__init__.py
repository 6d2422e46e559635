"""Structural trend engine on Spark DataFrames."""

from __future__ import annotations

import os
import tempfile
import zipfile


def ship(spark) -> None:
    """Sends this package to the executors' Python workers, once per context, so that they need no copy of the repository."""
    sc = spark.sparkContext
    if getattr(sc, "_strtrend_shipped", False):
        return
    here = os.path.dirname(os.path.abspath(__file__))
    path = os.path.join(tempfile.mkdtemp(), "strtrend.zip")
    with zipfile.ZipFile(path, "w") as z:
        for folder, _, names in os.walk(here):
            for n in names:
                if n.endswith(".py"):
                    full = os.path.join(folder, n)
                    z.write(full, os.path.join("strtrend", os.path.relpath(full, here)))
    sc.addPyFile(path)
    sc._strtrend_shipped = True
