"""mzML spectra: records are cut at the spectrum element, parameters are read by accession on the JVM, and only the packed
arrays go through Arrow."""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Accessions of the controlled vocabulary (fixed values).
MS_LEVEL, PRECURSOR_MZ = "MS:1000511", "MS:1000744"
MZ_ARRAY, INTENSITY_ARRAY = "MS:1000514", "MS:1000515"
FLOAT32, FLOAT64, ZLIB, UNCOMPRESSED = "MS:1000521", "MS:1000523", "MS:1000574", "MS:1000576"


def _parameter(body: Column, accession: str) -> Column:
    """The value of the first parameter with an accession, whatever the order of its attributes; empty without one."""
    return F.regexp_extract(body, rf'<cvParam(?=[^>]*accession="{accession}")[^>]*\bvalue="([^"]*)"', 1)


def _array(arrays: Column, accession: str) -> Column:
    """``(data, wide, packed, plain)`` of the array with an accession, null without one."""
    one = F.try_element_at(F.filter(arrays, lambda x: x.contains(accession)), F.lit(1))
    return F.struct(F.unbase64(F.regexp_extract(one, r"(?s)<binary>\s*(.*?)\s*</binary>", 1)).alias("data"), one.contains(FLOAT64).alias("wide"), one.contains(ZLIB).alias("packed"), one.contains(UNCOMPRESSED).alias("plain"))


def _numbers(array: dict | None) -> np.ndarray:
    if not array or not array["data"]:
        return np.zeros(0)
    if not (array["packed"] or array["plain"]):
        raise ValueError("an mzML array is neither zlib-compressed nor uncompressed")
    data = zlib.decompress(array["data"]) if array["packed"] else array["data"]
    return np.frombuffer(data, "<f8" if array["wide"] else "<f4").astype(np.float64)


def _unpack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        mz = [np.rint(_numbers(x) * 1e6).astype(np.int64) for x in b.column("mz").to_pylist()]
        inten = [_numbers(x) for x in b.column("inten").to_pylist()]
        yield pa.RecordBatch.from_arrays([b.column("query_id"), b.column("precursor_ud"), pa.array(mz, pa.list_(pa.int64())), pa.array(inten, pa.list_(pa.float64()))], names=["query_id", "precursor_ud", "mz_ud", "inten"])


def read_mzml(spark: SparkSession, path: str, level: int = 2) -> DataFrame:
    """``(query_id, precursor_ud, mz_ud, inten)``, one peak a row, of the spectra of one level.

    ``query_id`` is the scan number, or the spectrum's index where its id names no scan; a spectrum without a
    precursor has a null one; a spectrum without peaks gives no row. Arrays of 32- or 64-bit floats, plain or
    zlib-compressed, are read; another compression raises. Files are split between spectra.
    """
    raw = spark.read.option("lineSep", "<spectrum ").text(path).where(F.col("value").contains("</spectrum>"))
    body = raw.select(F.substring_index("value", "</spectrum>", 1).alias("s")).where(_parameter(F.col("s"), MS_LEVEL) == str(level))
    arrays = body.withColumn("_a", F.regexp_extract_all("s", F.lit(r"(?s)<binaryDataArray .*?</binaryDataArray>"), 0))
    scan = F.coalesce(F.nullif(F.regexp_extract("s", r'\bid="[^"]*\bscan=(\d+)', 1), F.lit("")), F.regexp_extract("s", r'\bindex="(\d+)"', 1)).cast("bigint")
    precursor = F.nullif(_parameter(F.col("s"), PRECURSOR_MZ), F.lit("")).cast("decimal(20, 6)")
    d = arrays.select(scan.alias("query_id"), (precursor * 1_000_000).cast("bigint").alias("precursor_ud"), _array(F.col("_a"), MZ_ARRAY).alias("mz"), _array(F.col("_a"), INTENSITY_ARRAY).alias("inten"))
    flat = d.mapInArrow(_unpack, "query_id long, precursor_ud long, mz_ud array<long>, inten array<double>")
    return flat.select("query_id", "precursor_ud", F.explode(F.arrays_zip("mz_ud", "inten")).alias("x")).select("query_id", "precursor_ud", "x.mz_ud", "x.inten")
