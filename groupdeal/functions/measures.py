"""Cost and accuracy measures over work per part, matches and indices."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def every_part(work: DataFrame, p: int, run: list[str]) -> DataFrame:
    """``(run..., part_id, t)`` with a row for every part: a part without work counts as 0."""
    grid = work.select(*run).distinct().withColumn("part_id", F.explode(F.sequence(F.lit(0), F.lit(p - 1)))) if run else work.sparkSession.range(p).select(F.col("id").cast("int").alias("part_id"))
    return grid.join(work.select(*run, F.col("part_id").cast("int").alias("part_id"), F.col("t").cast("double").alias("t")), [*run, "part_id"], "left").withColumn("t", F.coalesce("t", F.lit(0.0)))


def load_imbalance(work: DataFrame, p: int, run: list[str] | None = None) -> DataFrame:
    """Per run: parts, mean, largest excess, load imbalance, wasted CPU time and its share of the mean."""
    run = run or []
    g = every_part(work, p, run).groupBy(*run) if run else every_part(work, p, run).groupBy()
    d = g.agg(F.count("*").alias("parts"), F.avg("t").alias("t_avg"), F.max("t").alias("t_max"))
    excess = F.col("t_max") - F.col("t_avg")
    return d.select(*run, "parts", "t_avg", "t_max", excess.alias("dt_max"), F.when(F.col("t_avg") > 0, excess / F.col("t_avg")).otherwise(0.0).alias("li"), (F.col("parts") * excess).alias("wasted"), F.when(F.col("t_avg") > 0, F.col("parts") * excess / F.col("t_avg")).otherwise(0.0).alias("degradation"))


def cpu_speedup(imbalance: DataFrame, baseline: str = "chunk", run: list[str] | None = None) -> DataFrame:
    """Per run and policy: ratio of wasted CPU time, and of total CPU time p * t_max, of the baseline to the policy.

    ``run`` are the columns that name a run beside the policy (measure, index size); baselines are joined on them.
    """
    run = run or []
    base = imbalance.where(F.col("policy") == baseline).select(*[F.col(c).alias(f"_{c}") for c in run], F.col("wasted").alias("_w"), (F.col("parts") * F.col("t_max")).alias("_c"))
    on = F.lit(True)
    for c in run:
        on = on & F.col(c).eqNullSafe(F.col(f"_{c}"))
    d = imbalance.join(F.broadcast(base), on)  # a row a run
    return d.select(*run, "policy", F.when(F.col("wasted") > 0, F.col("_w") / F.col("wasted")).alias("waste_speedup"), (F.col("_c") / (F.col("parts") * F.col("t_max"))).alias("cpu_speedup"))


def speedup(times: DataFrame, base_p: int, rescale: bool = True) -> DataFrame:
    """``times(run, p, t)``: speedup over the base run taken as ideal, efficiency, and the series rescaled by the mean
    efficiency of larger runs."""
    base = times.where(F.col("p") == base_p).select("run", F.col("t").alias("_t0"))
    d = times.join(base, "run").withColumn("speedup", base_p * F.col("_t0") / F.col("t")).withColumn("efficiency", F.col("speedup") / F.col("p"))
    mean = F.avg(F.when(F.col("p") > base_p, F.col("efficiency"))).over(Window.partitionBy("run"))
    return d.withColumn("scaled", F.col("speedup") * F.coalesce(mean, F.lit(1.0)) if rescale else F.col("speedup")).drop("_t0")


def amdahl_fit(times: DataFrame) -> DataFrame:
    """Serial and parallel seconds of t = serial + work / p, least squares."""
    return times.groupBy("run").agg(F.regr_intercept("t", 1 / F.col("p")).alias("serial"), F.regr_slope("t", 1 / F.col("p")).alias("work"))


def footprint(sizes: DataFrame, buckets: int, reference_factor: float = 3.5) -> DataFrame:
    """Byte model per (run, p): 4 bytes an ion, one bucket array a part, 4 bytes a mapping entry.

    ``sizes(run, p, n_entries, n_ions)``. Overhead is over the single index of the same run; ``reference_gb`` is the
    footprint of the earlier index by its published factor.
    """
    single = F.col("n_ions") * 4.0 + buckets * 4.0
    whole = F.col("n_ions") * 4.0 + F.col("p") * buckets * 4.0 + F.when(F.col("p") > 1, F.col("n_entries") * 4.0).otherwise(0.0)
    d = sizes.withColumn("bytes", whole).withColumn("single_bytes", single)
    million = F.col("n_entries") / 1e6
    return d.select("run", "p", "n_entries", "n_ions", "bytes", (F.col("bytes") / 1e9 / million).alias("gb_per_million"), (F.col("single_bytes") / 1e9 / million).alias("single_gb_per_million"), (F.col("bytes") / F.col("single_bytes") - 1).alias("overhead"), (F.col("single_bytes") * reference_factor / 1e9).alias("reference_gb"), (2 * F.col("bytes")).alias("build_bytes"))


def footprint_curve(fp: DataFrame) -> DataFrame:
    """Overhead times part size, which a replicated bucket array keeps near constant."""
    return fp.where("p > 1").select("run", "p", "overhead", (F.col("n_ions") / F.col("p")).alias("ions_per_part"), (F.col("overhead") * F.col("n_ions") / F.col("p")).alias("product"))


def cpsm_stats(matches: DataFrame) -> DataFrame:
    """Candidates in all and per query that has any."""
    q = matches.groupBy("query_id").agg(F.count("*").alias("n"))
    return q.agg(F.sum("n").alias("total"), F.count("*").alias("n_queries"), F.avg("n").alias("per_query"), F.max("n").alias("largest"))


def part_profile(dealt: DataFrame, p: int) -> DataFrame:
    """Data sketch of every part: entries, mean length, mean mass, fragment ions."""
    d = dealt.groupBy("part_id").agg(F.count("*").alias("n"), F.avg(F.length("seq")).alias("mean_len"), F.avg("mass_ud").alias("mean_mass"), F.sum(2 * (F.length("seq") - 1)).alias("n_ions"))
    return d.sparkSession.range(p).select(F.col("id").cast("int").alias("part_id")).join(d, "part_id", "left").fillna(0, ["n", "n_ions"])


def profile_deviation(profile: DataFrame, columns: list[str]) -> DataFrame:
    """Largest relative deviation of a part from the mean part, by column."""
    means = profile.agg(*[F.avg(c).alias(f"_{c}") for c in columns])
    return profile.crossJoin(F.broadcast(means)).agg(*[F.max(F.abs(F.col(c) - F.col(f"_{c}")) / F.col(f"_{c}")).alias(c) for c in columns])


def group_spread(dealt: DataFrame, p: int) -> DataFrame:
    """How unevenly groups lie over parts: the number of groups by the difference of their fullest and emptiest part."""
    g = dealt.groupBy("group_id", "part_id").agg(F.count("*").alias("n")).groupBy("group_id").agg(F.max("n").alias("hi"), F.min("n").alias("lo"), F.count("*").alias("parts"))
    return g.select((F.col("hi") - F.when(F.col("parts") < p, 0).otherwise(F.col("lo"))).alias("spread")).groupBy("spread").agg(F.count("*").alias("n_groups"))


def query_spread(matches: DataFrame, p: int) -> DataFrame:
    """Per query the fullest part's share of candidates over the mean part's; its mean, least and largest over queries."""
    q = matches.groupBy("query_id", "part_id").agg(F.count("*").alias("n")).groupBy("query_id").agg((F.max("n") * p / F.sum("n")).alias("ratio"))
    return q.agg(F.avg("ratio").alias("mean_ratio"), F.min("ratio").alias("min_ratio"), F.max("ratio").alias("max_ratio"), F.count("*").alias("n_queries"))


def traffic(matches: DataFrame, clustered: DataFrame) -> DataFrame:
    """Bytes that virtual indices take on the way back, against the texts they stand for."""
    # an entry's matches leave the search together: they are counted before they meet its text
    n = matches.groupBy("entry_rank").agg(F.count("*").alias("n"))
    text = n.join(clustered.select(F.col("rank").alias("entry_rank"), F.octet_length("seq").alias("b")), "entry_rank")
    return text.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n_matches"), (F.coalesce(F.sum("n"), F.lit(0)) * 12).alias("index_bytes"), F.sum(F.col("n") * F.col("b")).alias("text_bytes"))


def recall(truth: DataFrame, matches: DataFrame) -> DataFrame:
    """Share of planted (query_id, entry_rank) among the matches."""
    found = truth.join(matches.select("query_id", "entry_rank").distinct().withColumn("_f", F.lit(1)), ["query_id", "entry_rank"], "left")
    return found.agg(F.count("*").alias("planted"), F.count("_f").alias("found"))


def same_result(a: DataFrame, b: DataFrame) -> bool:
    """Whether two results hold the same rows."""
    return a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def task_imbalance(times: DataFrame, p: int) -> DataFrame:
    """Load imbalance of measured task seconds ``(run, part_id, t)``."""
    return load_imbalance(times, p, ["run"])
