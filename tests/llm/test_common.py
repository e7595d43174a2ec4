"""Intermediate tables of the training-data operators."""

import os

from pyspark.sql import functions as F

from lpindex.llm import common


def _shuffle_files(spark):
    folders = spark.sparkContext._jsc.sc().env().blockManager().diskBlockManager().localDirsString()
    return {f for folder in folders for _, _, files in os.walk(folder) for f in files if f.startswith("shuffle_")}


def test_tables_leave_no_shuffle_files(spark):
    name = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    was = spark.conf.get(name, "false")
    frame = spark.range(10_000).groupBy((F.col("id") % 100).alias("k")).agg(F.sum("id").alias("s"))
    frame.write.format("noop").mode("overwrite").save()
    before = _shuffle_files(spark)
    made = common.table(frame.join(frame.withColumnRenamed("s", "t").hint("merge"), "k"))
    assert not _shuffle_files(spark) - before
    assert spark.conf.get(name) == was
    assert made.count() == 100 and frame.count() == 100


def test_a_failed_write_restores_the_setting(spark):
    name = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    was = spark.conf.get(name, "false")
    broken = spark.range(10).select(F.raise_error(F.lit("no")).cast("long").alias("x"))
    try:
        common.table(broken)
    except Exception as e:  # noqa: BLE001
        assert "no" in str(e)
    else:
        raise AssertionError
    assert spark.conf.get(name) == was
