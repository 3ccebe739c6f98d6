"""Sessions for the two execution profiles the experiments compare."""

from __future__ import annotations

from pyspark.sql import SparkSession

PROFILES = {
    "single": {"spark.sql.shuffle.partitions": "8", "spark.sql.autoBroadcastJoinThreshold": "64m"},
    "distributed": {"spark.sql.shuffle.partitions": "16", "spark.sql.autoBroadcastJoinThreshold": "-1"},
}


def build_session(profile: str = "single", cores: int | str = "*", app: str = "ccengine") -> SparkSession:
    """Local session of a profile: few big partitions with broadcasts, or a 4 x 4 grid with shuffles only."""
    conf = {
        "spark.master": f"local[{cores}]",
        "spark.app.name": app,
        "spark.sql.session.timeZone": "UTC",
        "spark.ui.enabled": "false",
        "spark.sql.adaptive.enabled": "true",
        "spark.driver.memory": "8g",
        "spark.sql.execution.arrow.pyspark.enabled": "true",
    } | PROFILES[profile]
    spark = SparkSession.builder.config(map=conf).getOrCreate()
    apply_profile(spark, profile)
    return spark


def apply_profile(spark: SparkSession, profile: str) -> None:
    """Switch a running session to a profile (run-time settings only)."""
    for key, value in PROFILES[profile].items():
        spark.conf.set(key, value)
