"""The training-data pipeline: quality rules, line dedup, near-dedup, source mixing, packing."""

from __future__ import annotations

from collections.abc import Callable

import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from groupdeal.llm import curve_packing, line_spread, mixing, quality_rules, weighted_dups
from groupdeal.llm.common import stored, table

Stage = Callable[[SparkSession, DataFrame, str], DataFrame]


def keep_good(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that pass the base rules and the risk-controlled cutoffs."""
    found = quality_rules.quality_rules(docs, table(spark, sf_dir, "labels"))
    return found.where("kept").select(*docs.columns)


def drop_boilerplate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without the lines that spread over sites; those without a word left go."""
    found = line_spread.remove_boilerplate(docs, min_words=1).where("kept")
    new = {"text": F.col("clean_text"), "n_chars": F.length("clean_text").cast(docs.schema["n_chars"].dataType)}
    return found.select(*[F.when(F.col("n_removed") > 0, new[c]).otherwise(F.col(c)).alias(c) if c in new else c for c in docs.columns])


def one_of_each(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate group."""
    return weighted_dups.near_duplicates(docs).where("kept").select(*docs.columns)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the target weights take them."""
    return mixing.mixed_documents(docs)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents in sequences of 1024 ids."""
    return curve_packing.pack(docs, _tokenizer_assets.path("byte_bpe_50k.json"), with_ids=False).drop("ids")


STAGES: list[tuple[str, Stage]] = [("quality_rules", keep_good), ("line_dedup", drop_boilerplate), ("near_dedup", one_of_each), ("mixing", mix_sources), ("packing", pack)]
#: Several stages draw hashes, samples or token ids that SQL does not have; tests check the rows by brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``; what a stage stored on its way is deleted when its result is stored.

    Stages state what they do with nulls, empty and repeated rows: null or wordless texts fail the base rules and go
    in the first stage, as do texts that line dedup empties in the second; rows that share a doc_id are one document
    to near-dedup; extra columns of ``documents`` come along up to the last stage; an empty table gives no piece.
    """
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = stored(spark, f"pipeline-{name}", lambda stage=stage, docs=docs: stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
