"""Make this package importable in Python workers that would not find it otherwise."""

from __future__ import annotations

import os
import shutil
import tempfile
from pathlib import Path

from pyspark.sql import SparkSession

_shipped: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Once a session: send the package along, unless workers find it by their folder or PYTHONPATH."""
    package = Path(__file__).resolve().parent.parent
    known = {os.path.realpath(p) for p in (os.getcwd(), *os.environ.get("PYTHONPATH", "").split(os.pathsep)) if p}
    app = spark.sparkContext.applicationId
    if app in _shipped or str(package.parent) in known or not package.is_dir():
        return
    _shipped.add(app)
    made = shutil.make_archive(os.path.join(tempfile.mkdtemp(), package.name), "zip", package.parent, package.name)
    spark.sparkContext.addPyFile(made)
