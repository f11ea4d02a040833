"""Distribution policies: which part an entry goes to, as one expression over its rank or group position."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from groupdeal.operators.ordering import rank_by_prefix
from groupdeal.plans.durable import materialize


def seeded(seed: int, *keys: str) -> Column:
    """md5 of seed and keys: the same shuffle in every engine."""
    return F.md5(F.concat_ws("|", F.lit(str(seed)), *[F.col(k).cast("string") for k in keys]))


def chunk(rank: str, n: str, p: int) -> Column:
    return F.expr(f"CAST({rank} * {p} div {n} AS int)")


def deal_chunk(df: DataFrame, p: int, rank: str = "rank") -> DataFrame:
    """Conventional split into runs of nearly equal size; the row count is one scalar."""
    n = df.agg(F.count("*").alias("_n"))
    return df.crossJoin(F.broadcast(n)).withColumn("part_id", chunk(rank, "_n", p)).drop("_n")


def deal_cyclic(df: DataFrame, p: int, scope: str = "global") -> DataFrame:
    """Round robin over the clustered order, or restarting in every group."""
    return df.withColumn("part_id", F.pmod(F.col("rank" if scope == "global" else "pos"), F.lit(p)).cast("int"))


def shuffled_rank(df: DataFrame, seed: int = 1, key: str = "seq") -> DataFrame:
    """Add ``_r``, the dense rank in the seeded shuffle."""
    shuffled = df.withColumn("_h", seeded(seed, key)).withColumnRenamed("rank", "_rank")
    return rank_by_prefix(shuffled, [F.col("_h"), F.col("_rank")], [F.left("_h", F.lit(2))]).withColumnRenamed("rank", "_r").withColumnRenamed("_rank", "rank").drop("_h")


def deal_random(df: DataFrame, p: int, seed: int = 1, scope: str = "global", rotation: bool = True, key: str = "seq") -> DataFrame:
    """Seeded shuffle, then chunks: of all entries, or inside every group (with a seeded turn of the parts per group)."""
    if scope == "global":
        return deal_chunk(shuffled_rank(df, seed, key), p, "_r").drop("_r")
    d = df.withColumn("_h", seeded(seed, key))
    d = d.withColumn("_i", F.row_number().over(Window.partitionBy("group_id").orderBy("_h")) - 1).withColumn("_n", F.count("*").over(Window.partitionBy("group_id")))
    turn = F.conv(F.left(seeded(seed, "group_id"), F.lit(7)), 16, 10).cast("long") if rotation else F.lit(0)
    return d.withColumn("part_id", F.pmod(F.expr(f"_i * {p} div _n") + turn, F.lit(p)).cast("int")).drop("_h", "_i", "_n")


def random_parts(df: DataFrame, p: int, sums: tuple[str, ...], seed: int = 1, key: str = "seq") -> DataFrame:
    """``(part_id, *sums)`` of the global random deal, in rows that are still to be summed by part.

    Of the shuffle only the buckets in which a part ends are put in order; every other one lies in a part as a whole.
    """
    tagged = df.withColumn("_h", seeded(seed, key)).withColumn("_p", F.left("_h", F.lit(3)))
    buckets = materialize(tagged.groupBy("_p").agg(F.count("*").alias("_n"), *[F.sum(c).alias(c) for c in sums]), "buckets")
    order = Window.orderBy("_p")  # 4,096 rows at most
    placed = buckets.withColumns({"_before": F.coalesce(F.sum("_n").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)), "_all": F.sum("_n").over(Window.partitionBy())})
    placed = placed.withColumns({"part_id": chunk("_before", "_all", p), "_last": chunk("(_before + _n - 1)", "_all", p)})
    cut = F.broadcast(placed.where("part_id <> _last").select("_p", "_before", "_all"))
    inside = tagged.select("rank", "_h", "_p", *sums).join(cut, "_p").withColumn("_r", F.col("_before") + F.row_number().over(Window.partitionBy("_p").orderBy("_h", "rank")) - 1)
    return placed.where("part_id = _last").select("part_id", *sums).unionByName(inside.select(chunk("_r", "_all", p).alias("part_id"), *sums))


def deal_serpentine(df: DataFrame, p: int) -> DataFrame:
    """Round robin that turns at either end, so that means agree beyond counts."""
    return df.withColumn("part_id", F.expr(f"CAST(CASE WHEN (rank div {p}) % 2 = 0 THEN rank % {p} ELSE {p} - 1 - rank % {p} END AS int)"))


def slots(weights: list[int]) -> list[int]:
    """Part of every slot of a period, each part as often as its weight, spread evenly."""
    order = sorted((((k + 0.5) / w, part) for part, w in enumerate(weights) for k in range(w)), key=lambda x: (x[0], x[1]))
    return [part for _, part in order]


def deal_weighted(df: DataFrame, weights: list[int]) -> DataFrame:
    """Unequal machines: a period of sum(weights) slots is looked up by rank."""
    table = F.array(*[F.lit(x) for x in slots(weights)])
    return df.withColumn("part_id", F.element_at(table, (F.col("rank") % sum(weights) + 1).cast("int")))


def deal_hash(df: DataFrame, p: int, key: str = "seq") -> DataFrame:
    """Baseline: hash of the sequence (md5, so that other engines agree)."""
    return df.withColumn("part_id", F.pmod(F.conv(F.left(F.md5(key), F.lit(7)), 16, 10).cast("long"), F.lit(p)).cast("int"))


def deal_hybrid(df: DataFrame, p: int, cores: int) -> DataFrame:
    """Two levels: cyclic over parts, then cyclic over the cores of a part."""
    return df.withColumns({"part_id": F.pmod("rank", F.lit(p)).cast("int"), "core_id": F.pmod(F.expr(f"rank div {p}"), F.lit(cores)).cast("int")})


def deal(df: DataFrame, policy: str, p: int, seed: int = 1, scope: str = "global", rotation: bool = True) -> DataFrame:
    """Add ``part_id`` by the named policy."""
    match policy:
        case "chunk":
            return deal_chunk(df, p)
        case "cyclic":
            return deal_cyclic(df, p, scope)
        case "random":
            return deal_random(df, p, seed, scope, rotation)
        case "serpentine":
            return deal_serpentine(df, p)
        case "hash":
            return deal_hash(df, p)
    raise ValueError(f"unknown policy {policy!r}")


def deal_bases(entries: DataFrame, policy: str, p: int, seed: int = 1) -> DataFrame:
    """Peptides instead of entries are dealt: the variants of a peptide go where their base goes. ``entries`` have ``base_rank``.

    Policies of the rank alone need no table of peptides: every peptide has one unmodified entry, ``variant_no`` 0.
    """
    if policy in ("chunk", "cyclic", "serpentine") and "variant_no" in entries.columns:
        by_base = entries.withColumnsRenamed({"rank": "_entry", "base_rank": "rank"})
        if policy == "chunk":
            n = entries.where("variant_no = 0").agg(F.count("*").alias("_n"))
            dealt = by_base.crossJoin(F.broadcast(n)).withColumn("part_id", chunk("rank", "_n", p)).drop("_n")
        else:
            dealt = deal(by_base, policy, p, seed)
        return dealt.withColumnsRenamed({"rank": "base_rank", "_entry": "rank"})
    bases = entries.select(F.col("base_rank").alias("rank"), "seq").distinct()
    part = deal(bases, policy, p, seed).select(F.col("rank").alias("base_rank"), "part_id")
    return entries.join(part, "base_rank")


def seed_sweep(df: DataFrame, work: Column, p: int, seeds: list[int]) -> DataFrame:
    """``(seed, part_id, t)``: work per part under the random policy for every seed."""
    out = None
    for s in seeds:
        one = deal_random(df, p, s).groupBy("part_id").agg(F.sum(work).cast("double").alias("t")).withColumn("seed", F.lit(s))
        out = one if out is None else out.union(one)
    return out.select("seed", "part_id", "t")


def min_parts(ions: int, cap: int = 2**31 - 1, entries: int = 0, entry_cap: int = 10_500_000) -> int:
    """Fewest parts that keep every part under the ion and entry limits."""
    return max(1, -(-ions // cap), -(-entries // entry_cap))
