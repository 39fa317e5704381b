"""Sends this package to the Python workers, however the driver found it."""

from __future__ import annotations

import os
import tempfile
import zipfile

from pyspark.sql import SparkSession


def ship(spark: SparkSession) -> None:
    """Once a context: add the package as a zip file that all workers import from."""
    context = spark.sparkContext
    if getattr(context, "_dpmine_shipped", False):
        return
    here = os.path.dirname(os.path.abspath(__file__))
    name = os.path.join(tempfile.mkdtemp(), "dpmine.zip")
    with zipfile.ZipFile(name, "w") as z:
        for folder, _, files in os.walk(here):
            for f in files:
                if f.endswith(".py"):
                    path = os.path.join(folder, f)
                    z.write(path, os.path.relpath(path, os.path.dirname(here)))
    context.addPyFile(name)
    context._dpmine_shipped = True
