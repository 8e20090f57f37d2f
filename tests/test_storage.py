"""Intermediate tables: written, released, cleared; no shuffle files stay behind."""

import os

from pyspark.sql import functions as F

from copartite import storage


def test_tables_are_released_and_settings_kept(spark):
    before = spark.conf.get(storage.CLEANUP, None)
    table, path = storage.materialise(spark.range(1000).repartition(3, "id").withColumn("x", F.col("id") % 7), "kept")
    folder = path.removeprefix("file://")
    assert table.count() == 1000 and spark.conf.get(storage.CLEANUP, None) == before and os.path.isdir(folder)
    storage.release(spark, path)
    assert not os.path.exists(folder)
    _, path = storage.materialise(spark.range(3), "gone")
    storage.clear(spark)
    assert not os.path.exists(path.removeprefix("file://"))
