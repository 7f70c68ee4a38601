"""Sessions: settings for local runs and tests, and what a session that is already there needs."""

from __future__ import annotations

import os
from pathlib import Path

from pyspark.sql import SparkSession


def local_session(cores: int | str = 8, shuffle_partitions: int = 8, **settings: str) -> SparkSession:
    """A session on this machine; a cluster brings its own and never passes here."""
    builder = SparkSession.builder.master(f"local[{cores}]").appName("snapfold")
    fixed = {
        "spark.sql.shuffle.partitions": str(shuffle_partitions), "spark.sql.session.timeZone": "UTC", "spark.ui.enabled": "false", "spark.sql.adaptive.enabled": "true",
        "spark.ui.showConsoleProgress": "false", "spark.driver.memory": os.environ.get("SNAPFOLD_DRIVER_MEMORY", "8g"),
    }
    for key, value in {**fixed, **settings}.items():
        builder = builder.config(key, value)
    spark = builder.getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    return importable(spark)


def importable(spark: SparkSession) -> SparkSession:
    """Let Python workers of the session import this package from where the driver has it (a no-op where it is installed)."""
    root, held = str(Path(__file__).resolve().parent.parent), spark.sparkContext.environment
    if root not in held.get("PYTHONPATH", "").split(os.pathsep):
        held["PYTHONPATH"] = os.pathsep.join(x for x in (root, held.get("PYTHONPATH", "")) if x)
    return spark
