"""Making this package importable in Python workers.

Workers find it when the repository is their working directory or on
PYTHONPATH. Elsewhere the package is added to the session as a zip, once for each context.
"""

from __future__ import annotations

import os
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession

ROOT = Path(__file__).resolve().parents[2]
_done: set[str] = set()


def reachable() -> bool:
    paths = [os.getcwd(), *os.environ.get("PYTHONPATH", "").split(os.pathsep)]
    return any(p and Path(p).resolve() == ROOT for p in paths)


def ship(spark: SparkSession) -> None:
    """Add the package to the session's Python files if workers could not import it."""
    context = spark.sparkContext
    if reachable() or context.applicationId in _done:
        return
    target = Path(tempfile.mkdtemp(prefix="kroutes-code-")) / "kroutes.zip"
    with zipfile.ZipFile(target, "w") as z:
        for f in sorted((ROOT / "kroutes").rglob("*.py")):
            z.write(f, f.relative_to(ROOT))
    context.addPyFile(str(target))
    _done.add(context.applicationId)
