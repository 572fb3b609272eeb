"""Where Python workers find this package."""

from __future__ import annotations

from pathlib import Path

from pyspark.sql import SparkSession


def reach(spark: SparkSession) -> None:
    """Put the package's folder on the workers' path, for sessions started from elsewhere. It changes no
    setting of the session; on a cluster the package is installed and the path is merely unused."""
    root, known = str(Path(__file__).resolve().parents[2]), spark.sparkContext.environment.get("PYTHONPATH", "")
    if root not in known.split(":"):
        spark.sparkContext.environment["PYTHONPATH"] = f"{root}:{known}".rstrip(":")
