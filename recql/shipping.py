"""Sends this package to the Python workers of a session that may not have it on their path."""

from __future__ import annotations

import atexit
import os
import shutil
import tempfile
import zipfile

from pyspark.sql import SparkSession

_sent: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Add the package's sources to the session's Python files, once for each application."""
    sc = spark.sparkContext
    if sc.applicationId in _sent:
        return
    here = os.path.dirname(os.path.abspath(__file__))
    folder = os.path.realpath(tempfile.mkdtemp(prefix="recql-"))  # executors fetch from it as long as the session lives
    atexit.register(shutil.rmtree, folder, True)
    path = os.path.join(folder, "recql.zip")
    with zipfile.ZipFile(path, "w") as z:
        for top, _, names in os.walk(here):
            for n in names:
                if n.endswith(".py"):
                    full = os.path.join(top, n)
                    z.write(full, os.path.join("recql", os.path.relpath(full, here)))
    sc.addPyFile(path)
    _sent.add(sc.applicationId)
