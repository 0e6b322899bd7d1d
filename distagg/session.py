"""Settings for sessions of our own; a given session is used as it is."""

from __future__ import annotations

import os
from pathlib import Path

from pyspark.sql import SparkSession

COMMON = {
    "spark.sql.adaptive.enabled": "true",
    "spark.sql.session.timeZone": "UTC",
    "spark.sql.execution.arrow.pyspark.enabled": "true",
    # user states live in objects; the default would fall to sorting after 128 keys
    "spark.sql.objectHashAggregate.sortBased.fallbackThreshold": "100000",
}
PROFILES = {
    "test": {"spark.master": "local[4]", "spark.sql.shuffle.partitions": "8", "spark.ui.enabled": "false", "spark.driver.memory": "4g"},
    "bench": {"spark.sql.shuffle.partitions": "16", "spark.ui.enabled": "false", "spark.driver.memory": "12g"},
    # a large cluster: splits of 256 MB, reducers sized by AQE from many small ones
    "large": {
        "spark.sql.files.maxPartitionBytes": "256m",
        "spark.sql.shuffle.partitions": "20000",
        "spark.sql.adaptive.advisoryPartitionSizeInBytes": "128m",
        "spark.sql.adaptive.skewJoin.enabled": "true",
        "spark.io.compression.codec": "zstd",
    },
}


def session(profile: str = "test", **more: str) -> SparkSession:
    """A session with the settings of a profile."""
    spark = SparkSession.builder.config(map=COMMON | PROFILES[profile] | more).getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def workers_can_import(spark: SparkSession) -> None:
    """Let Python workers find this package where the driver found it.

    For local sessions whose workers start elsewhere; clusters get the package
    with ``--py-files``.
    """
    home = str(Path(__file__).resolve().parent.parent)
    paths = os.environ.get("PYTHONPATH", "").split(os.pathsep)
    if home not in paths:
        spark.sparkContext.environment["PYTHONPATH"] = os.pathsep.join([home, *filter(None, paths)])
