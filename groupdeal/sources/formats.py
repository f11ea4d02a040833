"""FASTA and MS2 files: Python data sources for reading, text sinks for writing."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def read_fasta(spark: SparkSession, path: str) -> DataFrame:
    """``(header, seq)`` of every record; lines of a record are joined. Records split at ``>``, so files split at records."""
    raw = spark.read.option("lineSep", "\n>").text(path).where(F.trim("value") != "")
    body = F.regexp_replace("value", r"^>", "")
    head = F.substring_index(body, "\n", 1)
    return raw.select(head.alias("header"), F.regexp_replace(F.expr("substring(regexp_replace(value, '^>', ''), length(substring_index(regexp_replace(value, '^>', ''), '\\n', 1)) + 1)"), r"\s", "").alias("seq"))


def write_fasta(clustered: DataFrame, path: str, partitions: int | None = None) -> None:
    """Clustered database in group order, a record a sequence: ``>rank|group_id`` and the letters."""
    order = clustered.repartitionByRange(partitions, "rank") if partitions else clustered.repartitionByRange("rank")
    line = F.concat(F.lit(">"), F.col("rank"), F.lit("|"), F.col("group_id"), F.lit("\n"), F.col("seq"))
    order.sortWithinPartitions("rank").select(line.alias("value")).write.text(path)


def write_ms2(peaks: DataFrame, path: str) -> None:
    """Spectra ``(query_id, precursor_ud, mz_ud, inten)`` as S, Z and peak lines; masses keep six decimals."""
    mz = lambda c: F.format_string("%d.%06d", F.expr(f"{c} div 1000000"), F.col(c) % 1_000_000)
    g = peaks.groupBy("query_id", "precursor_ud").agg(F.array_sort(F.collect_list(F.struct("mz_ud", F.concat_ws(" ", mz("mz_ud"), F.col("inten").cast("string")).alias("line")))).alias("xs"))
    head = F.concat(F.lit("S\t"), F.col("query_id"), F.lit("\t"), F.col("query_id"), F.lit("\t"), mz("precursor_ud"), F.lit("\nZ\t1\t"), mz("precursor_ud"))
    g.select(F.concat_ws("\n", head, F.array_join(F.transform("xs", lambda x: x["line"]), "\n")).alias("value")).write.text(path)


def read_ms2(spark: SparkSession, path: str) -> DataFrame:
    """``(query_id, precursor_ud, mz_ud, inten)``, one peak a row; other header lines are skipped."""
    raw = spark.read.option("lineSep", "\nS\t").text(path).where(F.trim("value") != "").select(F.split(F.regexp_replace("value", r"^S\t", ""), "\n").alias("l"))
    ud = lambda s: f"CAST(round(CAST({s} AS decimal(20, 6)) * 1000000) AS bigint)"
    d = raw.select(F.expr("CAST(split(l[0], '\\t')[0] AS bigint)").alias("query_id"), F.expr(ud("split(l[0], '\\t')[2]")).alias("precursor_ud"), F.explode(F.expr("filter(l, x -> x RLIKE '^[0-9.]+ ')")).alias("p"))
    return d.select("query_id", "precursor_ud", F.expr(ud("split(p, ' ')[0]")).alias("mz_ud"), F.expr("CAST(split(p, ' ')[1] AS double)").alias("inten"))


def fasta_source():
    """A Python data source class named ``fasta`` for ``spark.dataSource.register`` (small files; large ones: read_fasta)."""
    from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

    class Fasta(DataSource):
        @classmethod
        def name(cls) -> str:
            return "fasta"

        def schema(self) -> str:
            return "header string, seq string"

        def reader(self, schema) -> DataSourceReader:
            return Reader(self.options["path"])

    class Reader(DataSourceReader):
        def __init__(self, path: str):
            self.path = path

        def partitions(self):
            import glob
            import os

            files = sorted(glob.glob(os.path.join(self.path, "part-*"))) if os.path.isdir(self.path) else [self.path]
            return [InputPartition(f) for f in files]

        def read(self, partition) -> Iterator[tuple]:
            header, lines = None, []
            with open(partition.value) as f:
                for line in f:
                    if line.startswith(">"):
                        if header is not None:
                            yield header, "".join(lines)
                        header, lines = line[1:].strip(), []
                    else:
                        lines.append(line.strip())
            if header is not None:
                yield header, "".join(lines)

    return Fasta
