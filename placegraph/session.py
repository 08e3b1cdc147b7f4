"""Session helpers."""

from __future__ import annotations

import os

from pyspark.sql import SparkSession

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))


def make_importable(spark: SparkSession) -> SparkSession:
    """Let Python workers that share this file system import the package; on a cluster it
    is shipped with ``--py-files`` or installed. No session setting is touched."""
    env = spark.sparkContext.environment
    paths = [p for p in env.get("PYTHONPATH", "").split(os.pathsep) if p]
    if ROOT not in paths:
        env["PYTHONPATH"] = os.pathsep.join([ROOT, *paths])
    return spark


def local_session(app: str = "placegraph", cores: str = "*", partitions: int = 8, memory: str = "8g") -> SparkSession:
    """A session for tests and local benches."""
    builder = SparkSession.builder.master(f"local[{cores}]").appName(app)
    settings = {"spark.sql.shuffle.partitions": str(partitions), "spark.driver.memory": memory, "spark.ui.enabled": "false", "spark.sql.session.timeZone": "UTC", "spark.ui.showConsoleProgress": "false"}
    return make_importable(builder.config(map=settings).getOrCreate())
