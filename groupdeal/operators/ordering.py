"""Dense global ranks and prefix sums without a single-partition window over the data."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from groupdeal.plans.durable import materialize


#: Rows of one prefix that a window task may number; with more, ranks come from a range shuffle.
MOST_PREFIX_ROWS = 5_000_000


def rank_by_prefix(df: DataFrame, keys: list[Column], prefix: list[Column]) -> DataFrame:
    """Add the dense 0-based ``rank`` by ``keys``.

    ``prefix`` are coarse expressions that ``keys`` refine (equal order). Rows are counted per prefix, the small
    table of prefixes gets running offsets, and row numbers inside a prefix come from a partitioned window. If a
    prefix is too heavy for one task, ``rank_by_range`` gives the same ranks.
    """
    named = [c.alias(f"_p{i}") for i, c in enumerate(prefix)]
    at = [f"_p{i}" for i in range(len(prefix))]
    tagged = df.select("*", *named)
    counts = materialize(df.select(*named).groupBy(*at).agg(F.count("*").alias("_n")), "prefixes")
    if (counts.agg(F.max("_n")).first()[0] or 0) > MOST_PREFIX_ROWS:
        return rank_by_range(df, keys)
    offsets = counts.withColumn("_before", F.coalesce(F.sum("_n").over(Window.orderBy(*at).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).drop("_n")
    inside = tagged.withColumn("_i", F.row_number().over(Window.partitionBy(*at).orderBy(*keys)) - 1)
    return inside.join(offsets, at).withColumn("rank", F.col("_before") + F.col("_i")).drop(*at, "_before", "_i")


def rank_by_range(df: DataFrame, keys: list[Column], partitions: int | None = None) -> DataFrame:
    """Add the dense 0-based ``rank`` by ``keys`` through a range shuffle that is written once.

    Range bounds are sampled, so the shuffled table is stored before its rows are counted: both readings then agree.
    """
    dealt = df.repartitionByRange(partitions, *keys) if partitions else df.repartitionByRange(*keys)
    stored = materialize(dealt.sortWithinPartitions(*keys).withColumn("_m", F.monotonically_increasing_id()), "ranked")
    stored = stored.withColumns({"_part": F.shiftright("_m", 33), "_i": F.col("_m").bitwiseAND(F.lit((1 << 33) - 1))})
    parts = stored.groupBy("_part").agg(F.count("*").alias("_n"))
    offsets = parts.withColumn("_before", F.coalesce(F.sum("_n").over(Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).drop("_n")
    return stored.join(offsets, "_part").withColumn("rank", F.col("_before") + F.col("_i")).drop("_m", "_part", "_i", "_before")


def rank_length_lex(peptides: DataFrame, strategy: str = "prefix") -> DataFrame:
    """Canonical order: length, then letters."""
    keys = [F.length("seq"), F.col("seq")]
    return rank_by_prefix(peptides, keys, [F.length("seq"), F.left("seq", F.lit(2))]) if strategy == "prefix" else rank_by_range(peptides, keys)


def sorted_distinct(peptides: DataFrame, partitions: int) -> DataFrame:
    """Distinct ``(seq, len, mass_ud)`` with ``_m``: one shuffle by length and first letters both drops copies and sorts.

    To be stored before ``rank_sorted`` turns ``_m`` into ranks.
    """
    dealt = peptides.select("seq", "len", "mass_ud", F.left("seq", F.lit(2)).alias("_p")).repartition(partitions, "len", "_p")
    return dealt.dropDuplicates(["len", "_p", "seq"]).sortWithinPartitions("len", "seq").select("seq", "len", "mass_ud", F.monotonically_increasing_id().alias("_m"))


def sorted_runs(stored: DataFrame) -> DataFrame:
    """``(len, _p, _n, _first)``: rows and smallest ``_m`` of every length and first letters, which lie in one partition."""
    return stored.groupBy("len", F.left("seq", F.lit(2)).alias("_p")).agg(F.count("*").alias("_n"), F.min("_m").alias("_first"))


def rank_sorted(stored: DataFrame, runs: DataFrame) -> DataFrame:
    """Canonical ``rank`` of a stored ``sorted_distinct``: the rows of all runs before, and the place in the own run."""
    order = Window.orderBy("len", "_p").rowsBetween(Window.unboundedPreceding, -1)  # a row per run
    before = runs.select("len", "_p", (F.coalesce(F.sum("_n").over(order), F.lit(0)) - F.col("_first")).alias("_shift"))
    return stored.withColumn("_p", F.left("seq", F.lit(2))).join(F.broadcast(before), ["len", "_p"]).select("seq", "len", "mass_ud", (F.col("_m") + F.col("_shift")).alias("rank"))


def rank_lex(peptides: DataFrame) -> DataFrame:
    """Order ablation: letters only."""
    return rank_by_prefix(peptides, [F.col("seq")], [F.left("seq", F.lit(2))])


def prefix_sum(df: DataFrame, value: Column, name: str, block: int = 50_000) -> DataFrame:
    """Add the sum of ``value`` over all smaller ranks: sums of rank blocks get offsets, a window runs inside a block."""
    tagged = df.withColumn("_b", F.expr(f"rank div {block}")).withColumn("_v", value)
    sums = tagged.groupBy("_b").agg(F.sum("_v").alias("_s"))
    before = sums.withColumn("_before", F.coalesce(F.sum("_s").over(Window.orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).drop("_s")
    inside = tagged.withColumn("_in", F.coalesce(F.sum("_v").over(Window.partitionBy("_b").orderBy("rank").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    return inside.join(before, "_b").withColumn(name, F.col("_before") + F.col("_in")).drop("_b", "_v", "_before", "_in")
