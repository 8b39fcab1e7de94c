"""Sessions and scratch tables."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

#: Settings that can change in a running session.
DEFAULTS = {
    "spark.sql.session.timeZone": "UTC",
    "spark.sql.adaptive.enabled": "true",
    "spark.sql.adaptive.skewJoin.enabled": "true",
}


def apply_defaults(spark: SparkSession) -> SparkSession:
    for key, value in DEFAULTS.items():
        spark.conf.set(key, value)
    return spark


def get_spark(app: str = "shelljoin", cores: int | None = None, fair: bool = False) -> SparkSession:
    """A session of our own; under a running one only the settings that may change are set."""
    builder = SparkSession.builder.appName(app)
    if SparkSession.getActiveSession() is None:
        builder = builder.master(f"local[{cores or '*'}]").config("spark.scheduler.mode", "FAIR" if fair else "FIFO").config("spark.ui.enabled", "false")
    return apply_defaults(builder.getOrCreate())


def scratch_path(spark: SparkSession) -> str:
    """A new path in the shared folder that the cluster names; our own folder only where there is no cluster and none is named."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not root:
        if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        root = tempfile.mkdtemp(prefix="shelljoin-")
        spark.sparkContext.setCheckpointDir(root)
    return f"{root.rstrip('/')}/points-{uuid.uuid4().hex}"


def discard(spark: SparkSession, path: str) -> None:
    """Deletes a scratch table."""
    place = spark._jvm.org.apache.hadoop.fs.Path(path)
    place.getFileSystem(spark._jsc.hadoopConfiguration()).delete(place, True)


def materialize(df: DataFrame) -> DataFrame:
    """df written to scratch and read again: cuts the lineage and survives lost executors."""
    return materialize_at(df, scratch_path(df.sparkSession))


def materialize_at(df: DataFrame, path: str) -> DataFrame:
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
