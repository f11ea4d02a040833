"""The mapping between parts' local numbers and original entries."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from groupdeal.operators import policies


def number_locals(ranked: DataFrame, policy: str, p: int, seed: int = 1, **options) -> DataFrame:
    """Deal ranked entries and number them inside their part: ``part_id`` and ``local_idx``, in the order of ranks.

    Cyclic, serpentine and chunk numbers are closed forms of the rank; other policies count (``count_locals``).
    """
    if options.get("scope", "global") == "global":
        if policy == "chunk":
            d = ranked.crossJoin(F.broadcast(ranked.agg(F.count("*").alias("_n")))).withColumn("part_id", policies.chunk("rank", "_n", p))
            return d.withColumn("local_idx", local_number("chunk", "rank", "_n", p).cast("long")).drop("_n")
        if policy in ("cyclic", "serpentine"):
            return policies.deal(ranked, policy, p).withColumn("local_idx", local_number("cyclic", "rank", "", p).cast("long"))
    return count_locals(policies.deal(ranked, policy, p, seed, **options))


def count_locals(dealt: DataFrame, block: int = 50_000) -> DataFrame:
    """Add ``local_idx`` to dealt entries: counts of (part, block of ranks) get offsets, a window runs inside each, so
    the work is spread over more tasks than there are parts."""
    tagged = dealt.withColumn("_b", F.expr(f"rank div {block}"))
    counts = tagged.groupBy("part_id", "_b").agg(F.count("*").alias("_n"))
    order = Window.partitionBy("part_id").orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)
    before = counts.withColumn("_before", F.coalesce(F.sum("_n").over(order), F.lit(0))).drop("_n")
    inside = tagged.withColumn("_i", F.row_number().over(Window.partitionBy("part_id", "_b").orderBy("rank")) - 1)
    return inside.join(before, ["part_id", "_b"]).withColumn("local_idx", F.col("_before") + F.col("_i")).drop("_b", "_before", "_i")


def build_mapping(ranked: DataFrame, policy: str, p: int, **options) -> DataFrame:
    """``(part_id, local_idx, entry_rank)`` of ranked entries under a policy."""
    return number_locals(ranked, policy, p, **options).select("part_id", "local_idx", F.col("rank").alias("entry_rank"))


def write_mapping(mapping: DataFrame, path: str) -> None:
    """Mapping sink: parquet, ordered by part and local number, so that a lookup reads few row groups."""
    mapping.repartitionByRange("part_id", "local_idx").sortWithinPartitions("part_id", "local_idx").write.parquet(path)


def local_number(policy: str, rank: str, n: str, p: int) -> Column:
    """Closed form of local_idx where the policy has one."""
    if policy == "cyclic":
        return F.expr(f"{rank} div {p}")
    if policy == "chunk":
        return F.expr(f"{rank} - ((({rank} * {p} div {n}) * {n} + {p} - 1) div {p})")
    raise ValueError(f"no closed form for {policy!r}")


def virtual_to_rank(policy: str, part: str, local: str, n: str, p: int) -> Column:
    """Closed form of the original entry of (part, local number): no table is stored or read."""
    if policy == "cyclic":
        return F.expr(f"CAST({local} AS bigint) * {p} + {part}")
    if policy == "chunk":
        return F.expr(f"(CAST({part} AS bigint) * {n} + {p} - 1) div {p} + {local}")
    raise ValueError(f"no closed form for {policy!r}")


def resolve(matches: DataFrame, mapping: DataFrame, clustered: DataFrame) -> DataFrame:
    """Texts of surviving matches only: local numbers to ranks, ranks to sequences."""
    return matches.join(mapping, ["part_id", "local_idx"]).join(clustered.select(F.col("rank").alias("entry_rank"), "seq"), "entry_rank")
