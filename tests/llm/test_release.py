"""Shuffle files of the last job go when its frames do, not only once a later job has run."""

from __future__ import annotations

import time

from pyspark.sql import functions as F

from kcds.session import release


def held(spark) -> int:
    tracker = spark.sparkContext._jsc.sc().env().mapOutputTracker()
    return tracker.shuffleStatuses().size()


def test_last_shuffle_is_let_go(spark, tmp_path):
    release()
    time.sleep(1)
    before = held(spark)
    for i in range(2):
        rows = spark.range(1000).groupBy((F.col("id") % 7).alias("k")).agg(F.count("*").alias("n"))
        rows.repartition(5, "n").write.parquet(f"{tmp_path}/{i}")
    del rows
    release()
    end = time.time() + 5
    while held(spark) > before and time.time() < end:
        time.sleep(0.2)
    assert held(spark) <= before


def test_frames_are_let_go_at_once(spark):
    """Py4J's thread looks once a second what Python let go of, too late for the garbage collection that follows."""
    release()
    frames = [spark.range(i) for i in range(300)]
    del frames
    release()
    assert len(spark.sparkContext._gateway._gateway_client.finalizer_deque) < 100
