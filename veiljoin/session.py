"""Session defaults for a session of one's own; a given session is taken as it is."""

from __future__ import annotations

from pyspark.sql import SparkSession

DEFAULTS = {
    "spark.sql.adaptive.enabled": "true",
    "spark.sql.adaptive.skewJoin.enabled": "true",
    "spark.sql.session.timeZone": "UTC",
    # query keys are literals of site plans: keep them out of logs and the user interface
    "spark.sql.redaction.string.regex": "X'[0-9A-Fa-f]{64,}'",
}


def builder(name: str = "veiljoin") -> SparkSession.Builder:
    """A builder with the defaults; the cluster's own settings are left alone."""
    b = SparkSession.builder.appName(name)
    for k, v in DEFAULTS.items():
        b = b.config(k, v)
    return b
