"""Streaming forms: searching arriving spectra, work logs by window and session, resent spectra, arriving entries."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from groupdeal.functions import measures
from groupdeal.operators import search


def stream_of(spark: SparkSession, path: str, schema, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def search_stream(peaks: DataFrame, index: DataFrame, sink: Callable[[DataFrame, int], None], checkpoint: str):
    """Search every micro-batch of whole spectra against a static index; ``sink`` gets matches and the batch id, so an
    idempotent sink sees each batch once."""
    return peaks.writeStream.foreachBatch(lambda batch, i: sink(search.search(index, batch), i)).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def work_by_window(events: DataFrame, p: int, length: str = "1 day", slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Work of every machine in tumbling or sliding windows; rows later than the watermark are dropped."""
    e = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    return e.groupBy(w.alias("w"), F.pmod("user_id", F.lit(p)).cast("int").alias("part_id")).agg(F.sum("value").alias("t")).select(F.col("w.start").alias("start"), "part_id", "t")


def late_rows(query) -> int:
    """Rows that a query dropped because they came later than its watermark, over the progress that it still holds."""
    return sum(s.numRowsDroppedByWatermark for p in query.recentProgress for s in p.stateOperators)


def imbalance_sink(p: int, write: Callable[[DataFrame, int], None]) -> Callable[[DataFrame, int], None]:
    """foreachBatch function: load imbalance of the windows that closed in a batch."""
    return lambda batch, i: write(measures.load_imbalance(batch, p, ["start"]), i)


def acquisition_runs(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    """Sessions of each user as acquisition runs."""
    e = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)
    return e.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def without_resent(events: DataFrame, late: str = "1 hour") -> DataFrame:
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def matched_results(spectra: DataFrame, results: DataFrame, late: str = "1 hour", within: str = "10 minutes") -> DataFrame:
    """Interval join of spectra and their results on ``query_id``; both carry ``ts``."""
    a = spectra.withWatermark("ts", late).select("query_id", F.col("ts").alias("asked"))
    b = results.withWatermark("ts", late).select(F.col("query_id").alias("_q"), F.col("ts").alias("answered"))
    return a.join(b, F.expr(f"query_id = _q AND answered BETWEEN asked AND asked + INTERVAL {within}")).drop("_q")


def deal_arrivals(entries: DataFrame, p: int) -> DataFrame:
    """Cyclic parts for entries that arrive over time, per group: the group's counter is kept, nothing is dealt again."""

    def run(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        at = state.get[0] if state.exists else 0
        for f in frames:
            f = f.sort_values("seq")
            n = len(f)
            yield pd.DataFrame({"group_key": key[0], "seq": f["seq"].to_numpy(), "part_id": [(at + i) % p for i in range(n)]})
            at += n
        state.update((at,))

    return entries.groupBy("group_key").applyInPandasWithState(run, "group_key string, seq string, part_id int", "at long", "append", GroupStateTimeout.NoTimeout)
