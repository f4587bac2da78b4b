"""Makes the package importable for Python workers, wherever the driver runs."""

from __future__ import annotations

import io
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession

_shipped: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Send the package's sources to the executors, once in an application; Spark's file server hands them out."""
    sc = spark.sparkContext
    if sc.applicationId in _shipped:
        return
    root, buffer = Path(__file__).resolve().parent, io.BytesIO()
    with zipfile.ZipFile(buffer, "w") as z:
        for p in sorted(root.rglob("*.py")):
            z.write(p, p.relative_to(root.parent))
    target = Path(tempfile.mkdtemp(prefix="prefixcube-")) / "prefixcube.zip"
    target.write_bytes(buffer.getvalue())
    sc.addPyFile(str(target))
    _shipped.add(sc.applicationId)
