"""Make the package importable in the executors' Python workers of a session that is already running."""

from __future__ import annotations

import os
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession

_ROOT = Path(__file__).resolve().parents[2]
_done: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Add the package as a zip file once per application, unless the workers find it already."""
    sc = spark.sparkContext
    if sc.applicationId in _done:
        return
    _done.add(sc.applicationId)
    on_path = str(_ROOT) in os.environ.get("PYTHONPATH", "").split(":")
    if on_path or sc.master.startswith("local[") and Path.cwd() == _ROOT:
        return
    path = Path(tempfile.mkdtemp()) / f"{_ROOT.name}.zip"
    with zipfile.ZipFile(path, "w") as out:
        for file in sorted((_ROOT / "nearspark").rglob("*.py")):
            out.write(file, str(file.relative_to(_ROOT)))
    sc.addPyFile(str(path))
