"""In-silico digestion of residue strings into peptides."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from groupdeal.functions.residues import residues
from groupdeal.settings import RESIDUE_MASS, WATER, Settings


def proteins(documents: DataFrame) -> DataFrame:
    """``(protein_id, seq)`` from documents."""
    return spread(documents.select(F.col("doc_id").alias("protein_id"), "text"), "protein_id").select("protein_id", residues(F.col("text")).alias("seq"))


def spread(df: DataFrame, key: str) -> DataFrame:
    """Deal a table by ``key`` if its files are too small to give every task a split of its own; larger ones stay as they are."""
    spark = df.sparkSession
    tasks = max(int(spark.conf.get("spark.sql.shuffle.partitions")), spark.sparkContext.defaultParallelism)
    size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    split = spark._jvm.org.apache.spark.network.util.JavaUtils.byteStringAsBytes(spark.conf.get("spark.sql.files.maxPartitionBytes"))
    return df.repartition(tasks, key) if size < tasks * split else df


def digest(proteins: DataFrame, missed: int = 2, length: tuple[int, int] = (6, 40), mass_ud: tuple[int, int] = (100_000_000, 5_000_000_000), proline_rule: bool = True) -> DataFrame:
    """Peptide occurrences ``(protein_id, at, seq, len, mass_ud)`` of a fully tryptic digest.

    Cuts follow K and R (not before P unless ``proline_rule`` is off); up to ``missed`` cuts may be skipped; ``at`` is
    the place of the first fragment in its protein. Batches are cut as one run of bytes, and rows that fail a bound
    are never made.
    """
    return _cut(proteins.select("protein_id", "seq"), False, missed, length, mass_ud, proline_rule)


def digest_texts(documents: DataFrame, missed: int = 2, length: tuple[int, int] = (6, 40), mass_ud: tuple[int, int] = (100_000_000, 5_000_000_000)) -> DataFrame:
    """``digest`` of ``proteins``, from the texts themselves: letters become residues while they are cut."""
    texts = spread(documents.select(F.col("doc_id").alias("protein_id"), "text"), "protein_id")
    return _cut(texts, True, missed, length, mass_ud, True)


#: Bytes that are cut at once.
CUT_BYTES = 1_000_000
_MASS = np.zeros(256, np.int64)
for _r, _m in RESIDUE_MASS.items():
    _MASS[ord(_r)] = _m
#: Residue of every letter, 0 for other bytes (as ``residues``).
_RESIDUE = np.zeros(256, np.uint8)
for _c in "ABCDEFGHIJKLMNOPQRSTUVWXYZ":
    _RESIDUE[ord(_c)] = _RESIDUE[ord(_c.lower())] = ord(_c.translate(str.maketrans("BJOUXZ", "NLKCAQ")))


def _cut(df: DataFrame, fold: bool, missed: int, length: tuple[int, int], mass_ud: tuple[int, int], proline_rule: bool) -> DataFrame:
    """Peptides of the second column's strings; with ``fold`` these are texts."""

    def peptides(key: pa.Array, text: np.ndarray, ends: np.ndarray) -> Iterator[pa.RecordBatch]:
        if fold:
            text = _RESIDUE[text]
            kept = text != 0
            ends = np.append(0, np.cumsum(kept))[ends]
            text = text[kept]
        if not len(text):
            return
        last = (text == ord("K")) | (text == ord("R"))
        if proline_rule:
            last[:-1] &= text[1:] != ord("P")
        last[ends[ends > 0] - 1] = True
        stop = np.flatnonzero(last) + 1
        start = np.append(0, stop[:-1])
        owner = np.searchsorted(ends, start, "right")
        at = np.arange(len(start)) - np.searchsorted(start, np.append(0, ends)[owner])
        run = np.append(0, np.cumsum(_MASS[text]))
        # lengths are characters: bytes that continue one do not count
        chars = np.arange(len(text) + 1) if fold or text.max() < 128 else np.append(0, np.cumsum((text & 0xC0) != 0x80))
        for k in range(min(missed + 1, len(start))):
            s, e = start[: len(start) - k], stop[k:]
            n, mass = chars[e] - chars[s], run[e] - run[s] + WATER
            i = np.flatnonzero((owner[: len(s)] == owner[k:]) & (n >= length[0]) & (n <= length[1]) & (mass >= mass_ud[0]) & (mass <= mass_ud[1]))
            if not len(i):
                continue
            size = e[i] - s[i]
            end = np.cumsum(size)
            data = text[np.repeat(s[i] - (end - size), size) + np.arange(end[-1])]
            seq = pa.StringArray.from_buffers(len(i), pa.py_buffer(np.append(0, end).astype(np.int32)), pa.py_buffer(data))
            yield pa.RecordBatch.from_arrays([key.take(pa.array(owner[i])), pa.array(at[i].astype(np.int32)), seq, pa.array(n[i].astype(np.int32)), pa.array(mass[i])], ["protein_id", "at", "seq", "len", "mass_ud"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            text = pc.fill_null(batch.column(1), "").cast(pa.large_string())
            if not len(text):
                continue
            offsets = np.frombuffer(text.buffers()[1], np.int64)[text.offset : text.offset + len(text) + 1]
            data = np.frombuffer(text.buffers()[2], np.uint8) if offsets[-1] > offsets[0] else np.zeros(0, np.uint8)
            lo = 0
            while lo < len(text):
                hi = max(lo + 1, int(np.searchsorted(offsets, offsets[lo] + CUT_BYTES, "right")) - 1)
                yield from peptides(batch.column(0).slice(lo, hi - lo), data[offsets[lo] : offsets[hi]], offsets[lo + 1 : hi + 1] - offsets[lo])
                lo = hi

    return df.mapInArrow(run, f"protein_id {df.schema['protein_id'].dataType.simpleString()}, at int, seq string, len int, mass_ud long")


def dedupe(peptides: DataFrame, keep_sources: bool = False) -> DataFrame:
    """Distinct peptides; with ``keep_sources`` also the number of proteins, the smallest protein_id and the place in it (bounded columns)."""
    if not keep_sources:
        return peptides.select("seq", "len", "mass_ud").dropDuplicates(["seq"])
    return peptides.groupBy("seq", "len", "mass_ud").agg(F.count_distinct("protein_id").alias("n_proteins"), F.min("protein_id").alias("first_protein"), F.min(F.struct("protein_id", "at"))["at"].alias("first_at"))


def distinct_peptides(documents: DataFrame, s: Settings = Settings()) -> DataFrame:
    return dedupe(digest_texts(documents, s.missed, s.length, s.mass_ud))
