"""Making the package known to the session's Python workers."""

from __future__ import annotations

import os
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession

_ROOT = Path(__file__).resolve().parents[1]
_shipped: set[str] = set()


def ship(spark: SparkSession) -> SparkSession:
    """Send the package to the executors, unless they find it by PYTHONPATH; once per session.

    The driver serves the archive, so no folder needs to be shared for it.
    """
    known = {Path(p).resolve() for p in os.environ.get("PYTHONPATH", "").split(os.pathsep) if p}
    app = spark.sparkContext.applicationId
    if _ROOT in known or app in _shipped:
        return spark
    archive = Path(tempfile.mkdtemp()) / "linkage_engine_package.zip"
    with zipfile.ZipFile(archive, "w") as z:
        for source in sorted((_ROOT / "linkage_engine").rglob("*.py")):
            z.write(source, source.relative_to(_ROOT))
    spark.sparkContext.addPyFile(str(archive))
    _shipped.add(app)
    return spark
