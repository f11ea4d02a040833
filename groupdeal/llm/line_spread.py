"""Cross-site boilerplate lines by distinct-site spread.

One HyperLogLog sketch of sites per line hash is merged by aggregation. Lines whose estimate lies near the
threshold get an exact distinct count; the others are decided by the sketch alone. A boilerplate line stays in
the first document that has it (smallest id, then position) and is removed everywhere else.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from groupdeal.llm.common import keep_columns, materialize

#: Columns of the result besides the document's own.
RESULT = {"n_lines", "n_removed", "clean_text", "kept"}
_BLANK = r"^[\x20\x09-\x0D]+|[\x20\x09-\x0D]+$"


def _key(line: Column) -> Column:
    return F.xxhash64(F.regexp_replace(line, _BLANK, ""))


def lines_of(docs: DataFrame, min_words: int) -> DataFrame:
    """``(h, site, doc_id, pos)`` of every line of at least ``min_words`` words."""
    d = docs.select("doc_id", F.coalesce(F.col("source"), F.lit("")).alias("site"), F.posexplode(F.split("text", "\n")).alias("pos", "line"))
    return d.where(F.col("line").rlike(rf"(?:[^\x20\x09-\x0D]+[\x20\x09-\x0D]+){{{min_words - 1}}}[^\x20\x09-\x0D]")).select(_key(F.col("line")).alias("h"), "site", "doc_id", "pos")


def boilerplate(lines: DataFrame, min_sites: int = 5, band: float = 0.25, lg_k: int = 12) -> DataFrame:
    """``(h, first, sites)`` of lines on at least ``min_sites`` sites; ``first`` is the occurrence that stays.

    ``band`` is the relative width of the region around the threshold where sites are counted exactly; it is
    many times the sketch's standard error. Lines with fewer occurrences than sites are needed never reach a
    sketch. The pre-aggregated table has one row per line hash and site, so a line that is everywhere costs no
    more than the number of sites.
    """
    spread = materialize(lines.groupBy("h", "site").agg(F.count("*").alias("n"), F.min(F.struct("doc_id", "pos")).alias("first")), "line-sites")
    possible = spread.groupBy("h").agg(F.sum("n").alias("n"), F.min("site").alias("lo"), F.max("site").alias("hi")).where((F.col("n") >= min_sites) & ((F.col("lo") < F.col("hi")) | (F.lit(min_sites) <= 1))).select("h")
    candidates = spread.join(possible, "h", "left_semi")
    sketched = materialize(candidates.groupBy("h").agg(F.hll_sketch_agg("site", lg_k).alias("sketch"), F.min("first").alias("first")).select("h", "first", F.hll_sketch_estimate("sketch").alias("estimate")), "line-sketches")
    near = F.col("estimate").between(min_sites * (1 - band), min_sites * (1 + band))
    exact = candidates.join(sketched.where(near).select("h"), "h", "left_semi").groupBy("h").agg(F.count_distinct("site").alias("exact"))
    found = sketched.join(exact, "h", "left").withColumn("sites", F.coalesce("exact", "estimate"))
    return found.where(F.col("sites") >= min_sites).select("h", "first", "sites")


def remove_boilerplate(docs: DataFrame, min_sites: int = 5, min_words: int = 3, band: float = 0.25, lg_k: int = 12) -> DataFrame:
    """Documents with ``n_lines``, ``n_removed``, ``clean_text`` and ``kept`` (false when removal left no word).

    Lines are compared without outer blanks; lines under ``min_words`` words are exempt. Null text has no line
    and stays null; a null source is a site of its own, equal to the empty one. Rows that share a doc_id are one
    document: each keeps a first occurrence. Input columns named like a result are replaced.
    """
    docs = keep_columns(docs, RESULT)
    lines = lines_of(docs, min_words)
    plate = materialize(boilerplate(lines, min_sites, band, lg_k), "boilerplate")
    hits = lines.join(plate, "h").where("NOT (doc_id <=> first.doc_id AND pos = first.pos)")
    drops = hits.groupBy("doc_id").agg(F.collect_set(F.struct("h", F.when(F.expr("doc_id <=> first.doc_id"), F.col("first.pos")).alias("stay"))).alias("_drop")).withColumnRenamed("doc_id", "_id")
    d = docs.join(drops, F.col("doc_id").eqNullSafe(F.col("_id")), "left").drop("_id")
    # one lookup key per removable line; the key of the occurrence that stays is kept beside it
    d = d.withColumn("_all", F.split("text", "\n"))
    d = d.withColumn("_bad", F.map_from_entries("_drop"))
    gone = lambda line, i: F.map_contains_key(F.col("_bad"), _key(line)) & ~F.coalesce(F.element_at(F.col("_bad"), _key(line)) == i, F.lit(False))
    d = d.withColumn("_left", F.when(F.col("_bad").isNotNull(), F.filter("_all", lambda line, i: ~gone(line, i))).otherwise(F.col("_all")))
    d = d.withColumns({"n_lines": F.coalesce(F.size("_all"), F.lit(0)).cast("long"), "n_removed": F.coalesce(F.size("_all") - F.size("_left"), F.lit(0)).cast("long"), "clean_text": F.when(F.col("_bad").isNotNull(), F.array_join("_left", "\n")).otherwise(F.col("text"))})
    d = d.withColumn("n_lines", F.when(F.col("text").isNull(), F.lit(0).cast("long")).otherwise(F.col("n_lines"))).withColumn("n_removed", F.when(F.col("text").isNull(), F.lit(0).cast("long")).otherwise(F.col("n_removed")))
    return d.withColumn("kept", (F.col("n_removed") == 0) | F.col("clean_text").rlike(r"[^\x20\x09-\x0D]")).drop("_all", "_bad", "_left", "_drop")
