"""Shuffle files of stored plans leave the disk while a query goes on."""

import time

from pyspark.sql import functions as F

from contmatch import storage


def test_shuffles_of_stored_plans_go(spark, monkeypatch):
    monkeypatch.setattr(storage, "RELEASE_S", 0.0, raising=False)
    tracker = spark._jvm.org.apache.spark.SparkEnv.get().mapOutputTracker()
    spark._jvm.System.gc()
    time.sleep(2)
    before = tracker.shuffleStatuses().size()
    for i in range(5):
        storage.written(spark.range(10_000).groupBy((F.col("id") % 97 + i).alias("k")).agg(F.count("*").alias("n")))
    deadline = time.monotonic() + 20
    while tracker.shuffleStatuses().size() > before + 1 and time.monotonic() < deadline:
        time.sleep(0.5)
    assert tracker.shuffleStatuses().size() <= before + 1
