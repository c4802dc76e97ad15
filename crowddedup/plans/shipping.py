"""Making this package importable by Python workers that do not find it themselves."""

from __future__ import annotations

import os
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession

ROOT = Path(__file__).resolve().parents[2]
_shipped: set[str] = set()


def ship_package(spark: SparkSession) -> None:
    """Add the package to the session's Python files, once, unless workers inherit a path to it.

    Workers start with the driver's PYTHONPATH and working folder; a path that was only put into
    ``sys.path`` does not reach them.
    """
    inherited = {os.path.realpath(p or ".") for p in [os.getcwd(), *os.environ.get("PYTHONPATH", "").split(os.pathsep)]}
    app = spark.sparkContext.applicationId
    if str(ROOT) in inherited or app in _shipped:
        return
    path = Path(tempfile.mkdtemp()) / "crowddedup.zip"
    with zipfile.ZipFile(path, "w") as z:
        for p in sorted((ROOT / "crowddedup").rglob("*.py")):
            z.write(p, p.relative_to(ROOT))
    spark.sparkContext.addPyFile(str(path))
    _shipped.add(app)
