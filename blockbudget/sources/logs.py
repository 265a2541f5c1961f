"""Logs of a controlled run, one row a frame, as CSV with a header or as lines of JSON."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

CONTROL = T.StructType(
    [T.StructField("day", T.StringType()), T.StructField("p", T.DoubleType()), T.StructField("t", T.DoubleType()), T.StructField("target", T.DoubleType()), T.StructField("branch", T.StringType()), T.StructField("p_next", T.DoubleType())]
)


def read_control_log(spark: SparkSession, path: str, form: str = "csv", schema: T.StructType = CONTROL) -> DataFrame:
    """The log at ``path``; the schema is given, so nothing is read to infer it. A line that doesn't fit stops the run."""
    reader = spark.read.schema(schema).option("mode", "FAILFAST")
    if form == "csv":
        reader = reader.option("header", True)
    return reader.format(form).load(path)


def write_control_log(rows: DataFrame, path: str, form: str = "csv", mode: str = "overwrite") -> None:
    writer = rows.select(*CONTROL.names).write.mode(mode)
    if form == "csv":
        writer = writer.option("header", True)
    writer.format(form).save(path)
