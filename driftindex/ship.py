"""Makes the package known to executors that cannot import it: a zip of its sources, once a session."""

from __future__ import annotations

import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession


def ship(spark: SparkSession) -> None:
    context = spark.sparkContext
    if getattr(context, "_driftindex_shipped", False):
        return
    home = Path(__file__).resolve().parent
    with tempfile.NamedTemporaryFile(prefix="driftindex-", suffix=".zip", delete=False) as f, zipfile.ZipFile(f, "w") as z:
        for source in sorted(home.rglob("*.py")):
            z.write(source, Path(home.name) / source.relative_to(home))
        name = f.name
    context.addPyFile(name)
    context._driftindex_shipped = True
