"""Sessions: a local one for tests and benches, and shipping this package to the executors."""

from __future__ import annotations

import os
import tempfile
import weakref
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession

_SHIPPED: weakref.WeakSet = weakref.WeakSet()


def ship(spark: SparkSession) -> SparkSession:
    """Makes the package importable in Python workers, once for each Spark context. The driver's own
    file server hands the archive out, so no shared folder is needed."""
    context = spark.sparkContext
    if context not in _SHIPPED:
        home = Path(__file__).resolve().parent
        archive = os.path.join(tempfile.mkdtemp(prefix="vecstat-ship-"), f"{home.name}.zip")
        with zipfile.ZipFile(archive, "w", zipfile.ZIP_DEFLATED) as z:
            for path in sorted(home.rglob("*.py")):
                z.write(path, path.relative_to(home.parent))
        context.addPyFile(archive)
        _SHIPPED.add(context)
    return spark


def local_session(cores: int | str = 8, partitions: int = 8, memory: str = "8g") -> SparkSession:
    """A local session with the settings that tests and benches use."""
    return (
        SparkSession.builder.master(f"local[{cores}]")
        .config("spark.sql.shuffle.partitions", partitions)
        .config("spark.driver.memory", memory)
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
