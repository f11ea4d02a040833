"""Sinks of search results: files of a format, and an idempotent sink for streams."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Formats whose rows read back with the schema of the matches.
FORMATS = ("parquet", "json", "csv")


def write_results(matches: DataFrame, path: str, form: str = "parquet", mode: str = "errorifexists") -> None:
    """Matches as files of a format, ranged and sorted by query, so that a query's matches lie together."""
    if form not in FORMATS:
        raise ValueError(f"unknown format {form!r}; known: {', '.join(FORMATS)}")
    writer = matches.repartitionByRange("query_id").sortWithinPartitions("query_id").write.mode(mode)
    (writer.option("header", True) if form == "csv" else writer).format(form).save(path)


def read_results(spark, path: str, schema, form: str = "parquet") -> DataFrame:
    reader = spark.read.schema(schema)
    return (reader.option("header", True) if form == "csv" else reader).format(form).load(path)


def batch_sink(path: str, form: str = "parquet") -> Callable[[DataFrame, int], None]:
    """foreachBatch function: a folder a batch, overwritten when the batch is repeated, so results appear once."""

    def write(batch: DataFrame, i: int) -> None:
        write_results(batch, f"{path}/batch={i}", form, "overwrite")

    return write


def counted(matches: DataFrame) -> DataFrame:
    """Matches and the most shared peaks of every query: what a result file is checked against."""
    return matches.groupBy("query_id").agg(F.count("*").alias("n"), F.max("shared").alias("most"))
