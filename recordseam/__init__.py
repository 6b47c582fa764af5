"""Record mining over raw web pages and other sequences, built on Spark DataFrames."""

from __future__ import annotations

import os
import shutil
import sys
import tempfile
from pathlib import Path

_SHIPPED: set[str] = set()


def ship(spark) -> None:
    """Makes this package importable in Python workers, where they don't find it by themselves, by sending them an archive of it."""
    root = Path(__file__).resolve().parent.parent
    if os.getcwd() == str(root) or str(root) in os.environ.get("PYTHONPATH", "").split(os.pathsep):
        return
    context = spark.sparkContext
    if context.applicationId not in _SHIPPED:
        archive = shutil.make_archive(os.path.join(tempfile.mkdtemp(), __name__), "zip", root, __name__)
        before = list(sys.path)
        context.addPyFile(archive)
        sys.path[:] = before
        _SHIPPED.add(context.applicationId)
