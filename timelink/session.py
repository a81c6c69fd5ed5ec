"""A session with the settings that the operators are laid out for; an existing session is used as it is."""

from __future__ import annotations

from pyspark.sql import SparkSession


def session(app: str = "timelink", master: str | None = None, **more: str) -> SparkSession:
    b = SparkSession.builder.appName(app)
    if master:
        b = b.master(master)
    settings = {
        "spark.sql.session.timeZone": "UTC",
        "spark.sql.adaptive.enabled": "true",
        "spark.sql.adaptive.skewJoin.enabled": "true",
        "spark.sql.execution.arrow.pyspark.enabled": "true",
        **more,
    }
    for k, v in settings.items():
        b = b.config(k, v)
    return b.getOrCreate()
