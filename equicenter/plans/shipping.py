"""Make this package importable for Python workers that were started elsewhere."""

from __future__ import annotations

import os
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession

PACKAGE = Path(__file__).resolve().parents[1]
_done: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Send the package's source once per application, unless PYTHONPATH names its folder (then workers have it)."""
    sc = spark.sparkContext
    paths = [os.path.realpath(p) for p in os.environ.get("PYTHONPATH", "").split(os.pathsep) if p]
    if str(PACKAGE.parent) in paths or sc.applicationId in _done:
        return
    archive = os.path.join(tempfile.mkdtemp(prefix="equicenter-source-"), "equicenter_source.zip")
    with zipfile.ZipFile(archive, "w") as z:
        for f in sorted(PACKAGE.rglob("*.py")):
            z.write(f, f.relative_to(PACKAGE.parent))
    sc.addPyFile(archive)
    _done.add(sc.applicationId)
