"""Session settings and reliable cuts of lineage."""

from __future__ import annotations

import tempfile

from pyspark.sql import DataFrame, SparkSession


#: Settings under which plans.cost can read what steps cost.
LEDGER = {"spark.eventLog.enabled": "true", "spark.eventLog.compress": "false", "spark.eventLog.rolling.enabled": "false"}


def local_session(cpus: int | str = "*", partitions: int = 8, settings: dict[str, str] | None = None) -> SparkSession:
    """A session for tests and benches; on a cluster use the one that is given."""
    builder = SparkSession.builder.master(f"local[{cpus}]").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC")
    builder = builder.config("spark.ui.showConsoleProgress", "false").config(map=settings or {})
    spark = builder.config("spark.sql.shuffle.partitions", partitions).config("spark.driver.memory", "8g").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def shared_folder(spark: SparkSession, what: str) -> str:
    """The folder that the cluster names for checkpoints; a temporary one only where driver and tasks are one process."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named and not spark.sparkContext.master.startswith("local"):
        raise ValueError("spark.checkpoint.dir has to name a folder that all executors share")
    return named or tempfile.mkdtemp(prefix=f"{what}-")


def checkpoint(df: DataFrame) -> DataFrame:
    """Write df to the cluster's checkpoint folder and go on from there."""
    context = df.sparkSession.sparkContext
    if not context._jsc.sc().getCheckpointDir().isDefined():
        context.setCheckpointDir(shared_folder(df.sparkSession, "checkpoint"))
    return df.checkpoint()


def discard(df: DataFrame) -> None:
    """Delete what checkpoint() wrote for df; it must not be read any more."""
    plan = df._jdf.queryExecution().logical()
    if plan.getClass().getSimpleName() != "LogicalRDD":
        return
    written = plan.rdd().getCheckpointFile()
    if written.isDefined():
        path = df.sparkSession._jvm.org.apache.hadoop.fs.Path(written.get())
        path.getFileSystem(df.sparkSession.sparkContext._jsc.hadoopConfiguration()).delete(path, True)
