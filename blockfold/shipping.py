"""Sends this package to the executors' Python workers, once per Spark context."""

from __future__ import annotations

import os
import tempfile
import zipfile
from pathlib import Path

_SENT: set[str] = set()


def ship(spark) -> None:
    """After this, functions of the package run on workers that do not have it installed."""
    sc = spark.sparkContext
    if sc.applicationId in _SENT:
        return
    root = Path(__file__).resolve().parent
    handle, path = tempfile.mkstemp(prefix="blockfold-", suffix=".zip", dir=os.path.realpath(tempfile.gettempdir()))
    with os.fdopen(handle, "wb") as f, zipfile.ZipFile(f, "w") as z:
        for file in sorted(root.rglob("*.py")):
            z.write(file, file.relative_to(root.parent))
    sc.addPyFile(path)
    _SENT.add(sc.applicationId)
