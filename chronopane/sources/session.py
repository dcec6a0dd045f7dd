"""A session with the settings that the engine likes; any other session works as well."""

from __future__ import annotations

from pyspark.sql import SparkSession

from ..streaming.stateful import PROVIDER, ROCKS


def build(name: str = "chronopane", shared: str | None = None, **more: str) -> SparkSession:
    """UTC, adaptive plans, RocksDB state; ``shared`` is the folder for checkpoints that all machines see."""
    b = SparkSession.builder.appName(name)
    settings = {"spark.sql.session.timeZone": "UTC", "spark.sql.adaptive.enabled": "true", "spark.sql.adaptive.skewJoin.enabled": "true", PROVIDER: ROCKS}
    if shared:
        settings["spark.checkpoint.dir"] = shared
    for k, v in (settings | more).items():
        b = b.config(k, v)
    return b.getOrCreate()
