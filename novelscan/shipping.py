"""Makes this package importable by Python workers that do not find it by themselves."""

from __future__ import annotations

import os
import shutil
import tempfile

from pyspark.sql import SparkSession

_shipped: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Sends the package to the executors once per application, unless their path has it already."""
    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    app = spark.sparkContext.applicationId
    if app in _shipped or root in os.environ.get("PYTHONPATH", "").split(os.pathsep):
        return
    folder = tempfile.mkdtemp(prefix="novelscan-package-")
    os.makedirs(f"{folder}/all")
    shutil.copytree(f"{root}/novelscan", f"{folder}/all/novelscan", ignore=shutil.ignore_patterns("__pycache__"))
    spark.sparkContext.addPyFile(shutil.make_archive(f"{folder}/novelscan_package", "zip", f"{folder}/all"))
    _shipped.add(app)
