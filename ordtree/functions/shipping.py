"""Make this package importable in the Python workers of any cluster."""

from __future__ import annotations

import io
import os
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession

_shipped: set[str] = set()


def ship(spark: SparkSession) -> SparkSession:
    """Hand the package to every executor, once for each application; Spark's file server sends it."""
    sc = spark.sparkContext
    if sc.applicationId not in _shipped:
        root = Path(__file__).resolve().parents[1]
        packed = io.BytesIO()
        with zipfile.ZipFile(packed, "w", zipfile.ZIP_DEFLATED) as out:
            for p in sorted(root.rglob("*.py")):
                out.write(p, f"{root.name}/{p.relative_to(root)}")
        name = os.path.join(tempfile.mkdtemp(prefix="ordtree-"), "ordtree_package.zip")
        Path(name).write_bytes(packed.getvalue())
        sc.addPyFile(name)
        _shipped.add(sc.applicationId)
    return spark
