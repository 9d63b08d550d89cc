"""Event streams as increments of a matrix: windows, sessions, watermarks, duplicates.

Streams run to completion over what is there (availableNow). Results are written
by foreachBatch into the folder that the cluster names for checkpoints, so no
result passes through the driver.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession, functions as F

from nnfactor.session import shared_folder

#: Schema of the events table as the parquet holds it.
EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a stream; ts becomes a timestamp, as watermarks need one."""
    rows = spark.readStream.schema(EVENTS).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def run(stream: DataFrame, mode: str) -> DataFrame:
    """Run a stream over all input; the rows of its last result (complete) or of all results (append)."""
    spark = stream.sparkSession
    at = f"{shared_folder(spark, 'stream')}/{uuid.uuid4().hex}"

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{at}/out/batch={0 if mode == 'complete' else number}")

    query = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{at}/state").trigger(availableNow=True).foreachBatch(put).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{at}/out").select(*stream.columns)


def _start(name: str = "window"):
    return F.unix_seconds(f"{name}.start").alias("start")


def tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events and value by day and type."""
    out = events(spark, sf_dir).groupBy(F.window("ts", "1 day").alias("window"), "event_type").agg(F.count("*").alias("n"))
    return run(out.select(_start(), "event_type", "n"), "complete")


def sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events by type in windows of a day that open every six hours."""
    out = events(spark, sf_dir).groupBy(F.window("ts", "1 day", "6 hours").alias("window"), "event_type").agg(F.count("*").alias("n"))
    return run(out.select(_start(), "event_type", "n"), "complete")


def sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sessions of each user that end after 30 minutes without an event."""
    out = events(spark, sf_dir).groupBy(F.session_window("ts", "30 minutes").alias("window"), "user_id").agg(F.count("*").alias("n"))
    return run(out.select(_start(), "user_id", "n"), "complete")


def watermarked(spark: SparkSession, sf_dir: str, delay: str = "2 days") -> DataFrame:
    """Daily counts that are final: windows whose end the watermark has passed."""
    out = events(spark, sf_dir).withWatermark("ts", delay).groupBy(F.window("ts", "1 day").alias("window")).agg(F.count("*").alias("n"))
    return run(out.select(_start(), "n"), "append")


def deduplicated(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each event once, of a stream that brings every event twice."""
    twice = events(spark, sf_dir).union(events(spark, sf_dir)).withWatermark("ts", "2 days").dropDuplicatesWithinWatermark(["event_id"])
    return run(twice.select("event_id", "user_id", "event_type"), "append")


def increments(stream: DataFrame) -> DataFrame:
    """Cells (i, j, v) to add to the user by type matrix, from a batch of events."""
    return stream.groupBy(F.col("user_id").alias("i"), F.col("event_type").alias("j")).agg(F.count("*").cast("double").alias("v"))


def fold_in_stream(stream: DataFrame, columns: DataFrame, sink, steps: int = 5):
    """Start folding new rows in as they come: for each batch, factor rows for a fixed column factor G.

    columns has id (event type), its number and G's components; sink gets each batch's factor.
    """
    from nnfactor.operators.analysis import fold_in
    from nnfactor.operators.models import Frames
    from nnfactor.plans.chain import SHARE_LIMIT

    k = len([c for c in columns.columns if c.startswith("f")])
    g = columns.select("id", *(f"f{c}" for c in range(k)))
    small = columns.count() * 8 * (k + 1) <= SHARE_LIMIT
    ids = columns.select(F.col("name").alias("j"), F.col("id").alias("number"))

    def batch(rows: DataFrame, number: int) -> None:
        x = increments(rows).join(F.broadcast(ids), "j").select("i", F.col("number").alias("j"), "v")
        new = x.select(F.col("i").alias("id")).distinct()
        sink(fold_in(Frames(k, share=("XG",) if small else ()), x, new, g, steps), number)

    return stream.writeStream.foreachBatch(batch)


_DAY = "cast(floor(epoch(ts) / 86400) as bigint) * 86400"
SQL = {
    "st_tumbling": f"select {_DAY} start, event_type, count(*) n from events group by 1, 2",
    "st_sliding": "select cast(floor(epoch(ts) / 21600) as bigint) * 21600 - k * 21600 start, event_type, count(*) n from events, (select cast(range as bigint) k from range(4)) group by 1, 2",
    "st_session": """with a as (select user_id, ts, case when ts >= lag(ts) over (partition by user_id order by ts) + interval 30 minutes or lag(ts) over (partition by user_id order by ts) is null then 1 else 0 end opens from events),
b as (select *, sum(opens) over (partition by user_id order by ts) s from a)
select cast(floor(epoch(min(ts))) as bigint) start, user_id, count(*) n from b group by user_id, s""",
    "st_watermark": f"select {_DAY} start, count(*) n from events group by 1 having {_DAY} + 86400 <= (select epoch(max(ts)) - 2 * 86400 from events)",
    "st_dedup": "select event_id, user_id, event_type from (select *, row_number() over (partition by event_id order by ts) r from events) where r = 1",
}
