"""Sessions.  Inside a given session only runtime settings are touched."""

from __future__ import annotations

from pyspark.sql import SparkSession


def build_session(app: str = "prepscope", master: str | None = None, **conf: str) -> SparkSession:
    """A session with the settings the library is written for: UTC, ANSI, adaptive execution."""
    builder = SparkSession.builder.appName(app).config(
        map={
            "spark.sql.session.timeZone": "UTC",
            "spark.sql.adaptive.enabled": "true",
            "spark.sql.adaptive.skewJoin.enabled": "true",
            "spark.sql.adaptive.advisoryPartitionSizeInBytes": "128m",
            "spark.ui.showConsoleProgress": "false",
        }
        | conf
    )
    return (builder.master(master) if master else builder).getOrCreate()


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: ``spark.checkpoint.dir``; a local session without one gets a temporary folder."""
    root = spark.conf.get("spark.checkpoint.dir", "")
    if root:
        return root.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    import tempfile

    root = tempfile.mkdtemp(prefix="prepscope-")
    spark.conf.set("spark.checkpoint.dir", root)
    return root
