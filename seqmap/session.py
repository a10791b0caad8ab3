"""What a session needs before Python code of this package runs on executors."""

from __future__ import annotations

import hashlib
import io
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession


def ship(spark: SparkSession) -> None:
    """Send this package to the executors, once a context; they need no copy of their own."""
    context = spark.sparkContext
    if getattr(context, "_seqmap_shipped", False):
        return
    root, raw = Path(__file__).resolve().parent, io.BytesIO()
    with zipfile.ZipFile(raw, "w", zipfile.ZIP_DEFLATED) as z:
        for p in sorted(root.rglob("*.py")):
            z.writestr(zipfile.ZipInfo(str(p.relative_to(root.parent))), p.read_bytes())
    name = f"seqmap-{hashlib.sha256(raw.getvalue()).hexdigest()[:16]}.zip"
    path = Path(tempfile.mkdtemp(prefix="ship-")) / name  # Spark serves it from the driver
    path.write_bytes(raw.getvalue())
    context.addPyFile(str(path))
    context._seqmap_shipped = True
