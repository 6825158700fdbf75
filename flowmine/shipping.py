"""Makes this package importable in Python workers wherever the driver was started from."""

from __future__ import annotations

import atexit
import os
import shutil
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession

_shipped: set[str] = set()
#: rows handed to Python at once, where the session doesn't say: texts are long, and both sides hold a batch
BATCH_ROWS = 1000


def ensure(spark: SparkSession) -> None:
    """Sends the package to the workers once per application, and keeps batches to Python small."""
    sc = spark.sparkContext
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if spark.conf.get(key, None) is None:
        spark.conf.set(key, str(BATCH_ROWS))
    if sc.applicationId in _shipped:
        return
    root = Path(__file__).resolve().parent
    folder = tempfile.mkdtemp(prefix="flowmine-")
    atexit.register(shutil.rmtree, folder, ignore_errors=True)
    target = Path(folder) / f"flowmine_{os.getpid()}.zip"
    with zipfile.ZipFile(target, "w") as z:
        for p in sorted(root.rglob("*.py")):
            z.write(p, p.relative_to(root.parent))
    sc.addPyFile(str(target))
    _shipped.add(sc.applicationId)
