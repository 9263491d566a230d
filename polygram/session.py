"""Sessions for own use, and the package's way to the Python workers of a session that was started elsewhere."""

from __future__ import annotations

import os
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession

#: Settings that can change in a running session and that the largest ranked profile needs.
PROFILE_LIMIT = 5000
_shipped: set[str] = set()


def local_session(cores: int | str = 8, **conf: str) -> SparkSession:
    """A local session for tests and benchmarks."""
    builder = SparkSession.builder.master(f"local[{cores}]").appName("polygram")
    settings = {
        "spark.sql.shuffle.partitions": "8",
        "spark.sql.adaptive.enabled": "true",
        "spark.sql.session.timeZone": "UTC",
        "spark.sql.execution.arrow.pyspark.enabled": "true",
        "spark.sql.optimizer.windowGroupLimitThreshold": str(PROFILE_LIMIT),
        "spark.driver.memory": "8g",
        "spark.ui.enabled": "false",
        "spark.ui.showConsoleProgress": "false",
    } | conf
    spark = builder.config(map=settings).getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def ship(spark: SparkSession) -> SparkSession:
    """Lets the Python workers of a running session import this package, whatever their own path is."""
    key = spark.sparkContext.applicationId
    if key not in _shipped:
        _shipped.add(key)
        here = Path(__file__).resolve().parent
        target = os.path.join(tempfile.mkdtemp(prefix="polygram-"), "polygram_package.zip")
        with zipfile.ZipFile(target, "w") as z:
            for p in sorted(here.rglob("*.py")):
                z.write(p, str(Path("polygram") / p.relative_to(here)))
        spark.sparkContext.addPyFile(target)
    return spark
