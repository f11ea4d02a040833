"""The registered queries of the training-data operators, and their DuckDB equivalents where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from groupdeal.llm import cap_filters, curve_packing, discriminant, line_spread, mixing, plane_store, quality_rules, reply_trees, secret_forest, weighted_dups
from groupdeal.llm.common import shared_path, table

Query = Callable[[SparkSession, str], DataFrame]


def op7_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = quality_rules.quality_rules(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"), columns=["doc_id"])
    return found.select("doc_id", *quality_rules.STATS, "base_failed", "kept")


def op10_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "source", "text")
    found = line_spread.remove_boilerplate(docs, min_words=1)
    return found.select("doc_id", "n_lines", "n_removed", F.length(F.coalesce("clean_text", F.lit(""))).cast("long").alias("clean_chars"), F.md5(F.coalesce("clean_text", F.lit(""))).alias("clean_md5"), "kept")


def op1_quality_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    scored = discriminant.score_quality(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
    return scored.select("doc_id", discriminant.held_out(F.col("doc_id")).alias("held_out"), "score", "predicted")


def op8_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    said = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    extra = spark.range(1).select(F.explode(F.array(*[F.struct(F.lit(-1).cast("bigint").alias("conv_id"), F.lit(i).cast("bigint").alias("turn"), F.lit(r).alias("role"), F.lit("</s>[INST] ok [/INST]").alias("text")) for i, r in enumerate(("user", "assistant"))])).alias("x")).select("x.*")
    done = reply_trees.format_trees(reply_trees.chain(said.unionByName(extra)))
    read = done.select("tree", "formatted", reply_trees.read_turns(F.col("formatted")).alias("turns"), reply_trees.read_loss(F.col("formatted"), F.col("loss_spans")).alias("loss"))
    digest = F.array_join(F.transform("turns", lambda x: F.concat(x["role"], F.lit("\n"), x["text"], F.lit("\n"))), "")
    return read.select(F.col("tree").alias("conv_id"), F.size("turns").cast("bigint").alias("n_turns"), F.sha2(digest, 256).alias("turns_sha256"), F.length("loss").cast("bigint").alias("loss_chars"), F.sha2("loss", 256).alias("loss_sha256"), F.length("formatted").cast("bigint").alias("formatted_chars"))


def op2_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    pieces = curve_packing.pack(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"), end_id=0, with_ids=False)
    return pieces.drop("ids")


def op9_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = shared_path(spark, "token-files")
    plane_store.write_ids(table(spark, sf_dir, "documents"), path, _tokenizer_assets.path("word_bpe_49k.json"), "drop", end_id=2)
    return plane_store.read_ids(spark, path).drop("ids")


def op3_near_dups(spark: SparkSession, sf_dir: str) -> DataFrame:
    return weighted_dups.near_duplicates(table(spark, sf_dir, "documents").select("doc_id", "text")).select("doc_id", "class_id", "kept")


def op4_embedding_dups(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cap_filters.linked_vectors(table(spark, sf_dir, "embeddings"))


def op5_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = secret_forest.scan_secrets(table(spark, sf_dir, "documents"))
    return found.select("doc_id", "start", "length", F.md5("value").alias("value_md5"), "score", "is_secret")


def op6_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken")


QUERIES: dict[str, Query] = {"op1_quality_scores": op1_quality_scores, "op8_chat_format": op8_chat_format, "op2_packing": op2_packing, "op3_near_dups": op3_near_dups, "op4_embedding_dups": op4_embedding_dups, "op5_secret_scan": op5_secret_scan, "op6_mixing": op6_mixing, "op7_quality_rules": op7_quality_rules, "op9_token_files": op9_token_files, "op10_line_dedup": op10_line_dedup}

SQL: dict[str, str] = {
    "op8_chat_format": r"""
WITH said AS (
    SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
    UNION ALL SELECT -1, 0, 'user', '</s>[INST] ok [/INST]' UNION ALL SELECT -1, 1, 'assistant', '</s>[INST] ok [/INST]'),
whole AS (
    SELECT conv_id, count(*) AS n_turns, string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text) AS turns,
        coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '') AS loss,
        sum(length(role) + length(text) + 17 + len(regexp_extract_all(text, '\[/?TURN|\[/?INST\]|</?s>|<</?SYS>>|<\|[a-z_]+\|>'))) AS formatted_chars
    FROM said GROUP BY conv_id)
SELECT conv_id, n_turns::BIGINT AS n_turns, sha256(turns) AS turns_sha256, length(loss)::BIGINT AS loss_chars, sha256(loss) AS loss_sha256, formatted_chars::BIGINT AS formatted_chars FROM whole""",
    "op10_line_dedup": r"""
WITH cut AS (SELECT doc_id, coalesce(source, '') AS site, string_split(text, chr(10)) AS ls FROM documents),
lines AS (
    SELECT doc_id, site, pos, ls[pos] AS line, regexp_replace(ls[pos], '^[ \t\n\x0B\x0C\r]+|[ \t\n\x0B\x0C\r]+$', '', 'g') AS k
    FROM (SELECT doc_id, site, ls, unnest(range(1, len(ls) + 1)) AS pos FROM cut)),
long AS (SELECT * FROM lines WHERE len(regexp_extract_all(k, '[^ \t\n\x0B\x0C\r]+')) >= 1),
plate AS (SELECT k, min(struct_pack(d := doc_id, p := pos)) AS first FROM long GROUP BY k HAVING count(DISTINCT site) >= 5),
marked AS (SELECT l.*, p.k IS NOT NULL AND NOT (l.doc_id = p.first.d AND l.pos = p.first.p) AS gone FROM lines l LEFT JOIN plate p ON l.k = p.k),
per AS (SELECT doc_id, count(*) AS n_lines, count(*) FILTER (gone) AS n_removed, coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (NOT gone), '') AS clean FROM marked GROUP BY doc_id)
SELECT d.doc_id, coalesce(n_lines, 0)::BIGINT AS n_lines, coalesce(n_removed, 0)::BIGINT AS n_removed, length(coalesce(clean, ''))::BIGINT AS clean_chars,
    md5(coalesce(clean, '')) AS clean_md5, coalesce(n_removed, 0) = 0 OR regexp_matches(clean, '[^ \t\n\x0B\x0C\r]') AS kept
FROM documents d LEFT JOIN per USING (doc_id)""",
}
