"""The SQL surface: functions and table functions under names that queries can use."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from lpindex.functions import paths as fp


@udtf(returnType="path string")
class LabelSubpaths:
    """The distinct contiguous subpaths of an array of labels."""

    def eval(self, steps):
        for p in sorted(fp.subpaths(tuple(steps or ()))):
            yield (".".join(p),)


def register(spark: SparkSession) -> None:
    """``label_subpaths(steps)`` as a table function; ``is_label_suffix`` and ``contains_label_path`` as SQL functions."""
    spark.udtf.register("label_subpaths", LabelSubpaths)
    for name, body in (
        ("is_label_suffix", "size(short) <= size(long) AND slice(long, size(long) - size(short) + 1, size(short)) = short"),
        ("contains_label_path", "size(short) <= size(long) AND exists(sequence(1, size(long) - size(short) + 1), i -> slice(long, i, size(short)) = short)"),
    ):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}(short ARRAY<STRING>, long ARRAY<STRING>) RETURNS BOOLEAN RETURN {body}")
