"""Shared helpers of the training-data operators: word splitting, column clashes, graph components."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from groupdeal.plans.durable import delete, materialize, scratch, shared_path, stored

__all__ = ["BLANKS", "WORD", "connected_components", "delete", "keep_columns", "materialize", "scratch", "shared_path", "stored", "table", "words_of"]

#: Regular expression of a run of the blanks that part words.
BLANKS = r"[\x20\x09-\x0D]+"
#: Regular expression of a word.
WORD = r"[^\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def words_of(text: Column) -> Column:
    """Array of words of a text; null has none."""
    return F.filter(F.split(F.coalesce(text, F.lit("")), BLANKS), lambda w: w != F.lit(""))


def keep_columns(df: DataFrame, clashing: set[str]) -> DataFrame:
    """Drop input columns whose names an operator needs for its own results."""
    return df.select(*[F.col(f"`{c}`") for c in df.columns if c not in clashing])


def connected_components(edges: DataFrame) -> DataFrame:
    """Smallest reachable id of every vertex of ``edges(a, b)`` as ``(node, component)``.

    Alternates the two star contractions until the edge set is stable, however many rounds that takes; every round is
    written to the shared folder. A vertex with very many edges is safe: minima combine map-side and the joins are
    plain equi-joins that adaptive execution can split.
    """
    e = materialize(edges.where("a <> b").selectExpr("least(a, b) AS a", "greatest(a, b) AS b").distinct(), "edges")
    seen = None
    while True:
        both = e.select(F.col("a").alias("u"), F.col("b").alias("v")).union(e.select(F.col("b"), F.col("a")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(low, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").select(F.explode(F.array(F.struct("u", "m"), F.struct(F.col("v").alias("u"), "m"))).alias("x"))
        e = materialize(small.where("x.u <> x.m").selectExpr("x.m AS a", "x.u AS b").distinct(), "edges")
        state = e.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if state == seen:
            break
        seen = state
    return e.select(F.col("b").alias("node"), F.col("a").alias("component")).union(e.select(F.col("a"), F.col("a")).distinct())
