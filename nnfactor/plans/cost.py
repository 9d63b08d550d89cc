"""What steps cost: shuffled bytes and seconds by tag, from Spark's event log; slopes and speedups.

Needs a session with spark.eventLog.enabled, uncompressed. A tag is set around
an action with `tagged`; jobs that Spark starts for it carry the tag.
"""

from __future__ import annotations

import json
import math
import time
from collections import defaultdict
from collections.abc import Callable, Iterator
from contextlib import contextmanager
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession, Window as W, functions as F


@contextmanager
def tagged(spark: SparkSession, tag: str) -> Iterator[None]:
    spark.addTag(tag)
    try:
        yield
    finally:
        spark.removeTag(tag)


def run(df: DataFrame) -> float:
    """Seconds to compute all of df, without keeping it."""
    began = time.time()
    df.write.format("noop").mode("overwrite").save()
    return time.time() - began


def ledger(log: str, tags: list[str]) -> list[dict]:
    """tag, jobs, shuffle_bytes, seconds and share of all seconds, from the event log's lines."""
    stage_tag: dict[int, str] = {}
    out = {t: defaultdict(float) for t in tags}
    begun: dict[int, tuple[str, float]] = {}
    for line in Path(log).open(errors="replace"):
        e = json.loads(line)
        if e["Event"] == "SparkListenerJobStart":
            own = (e.get("Properties") or {}).get("spark.job.tags", "").split(",")
            tag = next((t for t in tags if any(x.endswith(f"-{t}") or x == t for x in own)), None)
            if tag:
                begun[e["Job ID"]] = (tag, e["Submission Time"])
                stage_tag |= dict.fromkeys(e["Stage IDs"], tag)
                out[tag]["jobs"] += 1
        elif e["Event"] == "SparkListenerJobEnd" and e["Job ID"] in begun:
            tag, at = begun[e["Job ID"]]
            out[tag]["seconds"] += (e["Completion Time"] - at) / 1000
        elif e["Event"] == "SparkListenerTaskEnd" and e["Stage ID"] in stage_tag:
            out[stage_tag[e["Stage ID"]]]["shuffle_bytes"] += (e.get("Task Metrics") or {}).get("Shuffle Write Metrics", {}).get("Shuffle Bytes Written", 0)
    total = sum(x["seconds"] for x in out.values()) or 1.0
    return [{"tag": t, "jobs": int(x["jobs"]), "shuffle_bytes": int(x["shuffle_bytes"]), "seconds": x["seconds"], "share": x["seconds"] / total} for t, x in out.items()]


def loglog_slope(rows: DataFrame, x: str, y: str) -> DataFrame:
    """Slope of ln y over ln x: the power with which y grows."""
    return rows.select(F.regr_slope(F.ln(y), F.ln(x)).alias("slope"))


def slope(points: list[tuple[float, float]]) -> float:
    """The same for a few measured points."""
    xs, ys = [math.log(x) for x, _ in points], [math.log(y) for _, y in points]
    mx, my = sum(xs) / len(xs), sum(ys) / len(ys)
    return sum((x - mx) * (y - my) for x, y in zip(xs, ys, strict=True)) / sum((x - mx) ** 2 for x in xs)


def speedup(rows: DataFrame, r: str = "r", seconds: str = "seconds") -> DataFrame:
    """Seconds with the fewest reducers over seconds with r."""
    return rows.withColumn("speedup", F.first_value(seconds).over(W.orderBy(r)) / F.col(seconds))


def best_of(action: Callable[[], float], repeats: int) -> float:
    return min(action() for _ in range(repeats))
