"""Graphs over an event stream: windowed co-occurrence, intervals, duplicates, late rows, running state."""

from __future__ import annotations

import uuid
from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.stateful_processor import StatefulProcessor, StatefulProcessorHandle

from kcds.session import checkpoint_dir


def event_stream(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    """The events table as a file stream; timestamps carry the session's zone so that they can be watermarked.

    ``path`` is the table's file or folder; a single file is read through a pattern on its folder.
    """
    schema = spark.read.parquet(path).schema
    reader = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger)
    folder, _, name = path.rstrip("/").rpartition("/")
    single = not spark.read.parquet(path).select("_metadata.file_path").where(F.col("_metadata.file_path").endswith(f"/{name}")).limit(1).isEmpty()
    stream = reader.option("pathGlobFilter", name).parquet(folder) if single else reader.parquet(path)
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def windowed_members(events: DataFrame, length: str = "300 seconds", slide: str | None = None, late: str = "10 minutes") -> DataFrame:
    """(start, event_type, users): who met in each window; append mode emits a window once the watermark has passed it."""
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    met = events.withWatermark("ts", late).groupBy(w.alias("w"), "event_type").agg(F.collect_set("user_id").alias("users"))
    return met.select(F.col("w.start").alias("start"), "event_type", "users")


def pairs_of(members: DataFrame) -> DataFrame:
    """(start, event_type, src, dst) for every pair of a window's users."""
    users = F.sort_array("users")
    pairs = F.flatten(F.transform(users, lambda a: F.transform(F.filter(users, lambda b: b > a), lambda b: F.struct(a.alias("src"), b.alias("dst")))))
    return members.select("start", "event_type", F.explode(pairs).alias("p")).select("start", "event_type", "p.src", "p.dst")


def session_sizes(events: DataFrame, gap: str = "2 hours", late: str = "10 minutes") -> DataFrame:
    """(user_id, start, end, n): sessions of a user, closed after a gap."""
    s = events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("s"), "user_id").agg(F.count("*").alias("n"))
    return s.select("user_id", F.col("s.start").alias("start"), F.col("s.end").alias("end"), "n")


def interval_pairs(left: DataFrame, right: DataFrame, seconds: int, late: str = "10 minutes") -> DataFrame:
    """Pairs of events of one type, at most ``seconds`` apart, of different users: a stream-stream join with bounded state."""
    a = left.withWatermark("ts", late).select("event_type", F.col("user_id").alias("src"), F.col("ts").alias("ta"))
    b = right.withWatermark("ts", late).select(F.col("event_type").alias("type_b"), F.col("user_id").alias("dst"), F.col("ts").alias("tb"))
    near = (F.col("tb") >= F.col("ta") - F.expr(f"INTERVAL {seconds} SECONDS")) & (F.col("tb") <= F.col("ta") + F.expr(f"INTERVAL {seconds} SECONDS"))
    return a.join(b, (F.col("event_type") == F.col("type_b")) & near & (F.col("src") < F.col("dst"))).drop("type_b")


def without_repeats(events: DataFrame, late: str = "10 minutes") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


class RunningDegree(StatefulProcessor):
    """Events of a user so far, kept as a value with a time to live."""

    def __init__(self, ttl_ms: int | None = None):
        self.ttl_ms = ttl_ms

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.n = handle.getValueState("n", "n long", ttlDurationMs=self.ttl_ms) if self.ttl_ms else handle.getValueState("n", "n long")

    def handleInputRows(self, key, rows, timerValues):
        before = self.n.get()[0] if self.n.exists() else 0
        total = before + sum(len(r) for r in rows)
        self.n.update((total,))
        yield pd.DataFrame({"user_id": [key[0]], "n": [total]})

    def close(self) -> None:
        pass


def running_degrees(events: DataFrame) -> DataFrame:
    return events.groupBy("user_id").transformWithStateInPandas(RunningDegree(), "user_id long, n long", "Update", "None")


def drain(stream: DataFrame, each: Callable[[DataFrame, int], None] | None = None, mode: str = "append") -> DataFrame:
    """Run a stream over all available input into Parquet under the shared folder, or through ``each`` batch, and read the result."""
    spark = stream.sparkSession
    base = f"{checkpoint_dir(spark)}/stream-{uuid.uuid4().hex}"

    def write(batch: DataFrame, number: int) -> None:
        if each is not None:
            batch = each(batch, number)
        if batch is not None:
            batch.write.mode("overwrite").parquet(f"{base}/out/batch={number}")

    query = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).foreachBatch(write).start()
    query.awaitTermination()
    return spark.read.parquet(f"{base}/out")


def densest_per_window(members: DataFrame, k: int = 3) -> DataFrame:
    """(start, num, den, size) of each closed window's graph: windows of a batch are solved side by side, one group each."""
    from kcds.operators.search import SearchOptions, solve_component

    def solve(key, frame: pd.DataFrame) -> pd.DataFrame:
        from itertools import combinations

        import numpy as np

        near: dict[int, set[int]] = {}
        for users in frame["users"]:
            for a, b in combinations(sorted(users), 2):
                near.setdefault(a, set()).add(b)
        found: list[tuple] = []

        def grow(chosen, cand):
            if len(chosen) == k:
                found.append(chosen)
                return
            for v in sorted(cand):
                grow((*chosen, v), cand & near.get(v, set()))

        for v, outs in near.items():
            grow((v,), outs)
        if not found:
            return pd.DataFrame({"start": [key[0]], "num": [0], "den": [1], "size": [0]})
        raw = np.array(found)
        ids, at = np.unique(raw, return_inverse=True)
        value, chosen, _, _ = solve_component(at.reshape(raw.shape), len(ids), SearchOptions())
        return pd.DataFrame({"start": [key[0]], "num": [value.numerator], "den": [value.denominator], "size": [int(chosen.sum())]})

    return members.groupBy("start").applyInPandas(solve, "start timestamp, num long, den long, size long")
