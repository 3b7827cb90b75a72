"""Word association from prefix sketches, planned as Spark DataFrames."""

from __future__ import annotations

import os
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import DataFrame


def shipped(df: DataFrame) -> DataFrame:
    """The same frame, after its session has been given this package for the Python workers of its executors."""
    context = df.sparkSession.sparkContext
    if not getattr(context, "_cooccur_shipped", False):
        root = Path(__file__).resolve().parent
        target = os.path.join(tempfile.mkdtemp(prefix="cooccur-"), "cooccur.zip")
        with zipfile.ZipFile(target, "w") as archive:
            for path in sorted(root.rglob("*.py")):
                archive.write(path, path.relative_to(root.parent))
        context.addPyFile(target)
        context._cooccur_shipped = True
    return df
