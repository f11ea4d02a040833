"""mzML files, result sinks, the index sink and the SQL table functions."""

import base64
import struct
import zlib

import pytest
from pyspark.sql import functions as F

from groupdeal.functions import measures
from groupdeal.operators import grouping, search, spectra
from groupdeal.plans import sql_surface
from groupdeal.sources import mzml, results

MATCHES = "query_id long, part_id int, local_idx long, shared long"


def packed(values, wide=True, squeeze=True):
    raw = struct.pack(f"<{len(values)}{'d' if wide else 'f'}", *values)
    return base64.b64encode(zlib.compress(raw) if squeeze else raw).decode()


def array(kind, values, wide=True, squeeze=True):
    marks = ["MS:1000523" if wide else "MS:1000521", "MS:1000574" if squeeze else "MS:1000576", kind]
    params = "".join(f'<cvParam cvRef="MS" accession="{m}" name="x"/>' for m in marks)
    return f"<binaryDataArray encodedLength=\"0\">{params}<binary>{packed(values, wide, squeeze)}</binary></binaryDataArray>"


def spectrum(i, ident, level, precursor, mz, inten, wide=True, squeeze=True):
    chosen = f'<precursorList><cvParam value="{precursor}" name="selected ion m/z" accession="MS:1000744"/></precursorList>' if precursor else ""
    return f'<spectrum index="{i}" id="{ident}" defaultArrayLength="{len(mz)}">\n<cvParam accession="MS:1000511" name="ms level" value="{level}"/>{chosen}<binaryDataArrayList count="2">{array("MS:1000514", mz, wide, squeeze)}{array("MS:1000515", inten, wide, squeeze)}</binaryDataArrayList></spectrum>'


def document(*spectra_):
    return f'<?xml version="1.0"?>\n<mzML><run><spectrumList count="{len(spectra_)}">' + "\n".join(spectra_) + "</spectrumList></run></mzML>"


def test_mzml(spark, tmp_path):
    all_of = [
        spectrum(0, "controllerType=0 scan=7", 2, "500.123456", [100.000001, 1300.5], [5.0, 7.5]),
        spectrum(1, "scan=8", 1, None, [200.0], [1.0]),
        spectrum(2, "merged", 2, "600.25", [250.5], [3.0], wide=False, squeeze=False),
        spectrum(3, "scan=9", 2, None, [], []),
        spectrum(4, "scan=10", 2, None, [99.5], [2.0], wide=True, squeeze=False),
    ]
    (tmp_path / "a.mzML").write_text(document(*all_of))
    got = sorted(tuple(r) for r in mzml.read_mzml(spark, str(tmp_path / "a.mzML")).collect())
    assert got == [(2, 600_250_000, 250_500_000, 3.0), (7, 500_123_456, 100_000_001, 5.0), (7, 500_123_456, 1_300_500_000, 7.5), (10, None, 99_500_000, 2.0)]
    assert [r["query_id"] for r in mzml.read_mzml(spark, str(tmp_path / "a.mzML"), level=1).collect()] == [8]


def test_mzml_other_compression_raises(spark, tmp_path):
    (tmp_path / "b.mzML").write_text(document(spectrum(0, "scan=1", 2, None, [1.0], [1.0])).replace("MS:1000574", "MS:1002312"))
    with pytest.raises(Exception, match="neither zlib"):
        mzml.read_mzml(spark, str(tmp_path / "b.mzML")).collect()


def test_result_sinks(spark, tmp_path):
    rows = [(q, q % 3, 10 * q + k, 4 + k) for q in range(5) for k in range(3)]
    m = spark.createDataFrame(rows, MATCHES)
    for form in results.FORMATS:
        results.write_results(m, str(tmp_path / form), form)
        assert sorted(map(tuple, results.read_results(spark, str(tmp_path / form), MATCHES, form).collect())) == rows
    with pytest.raises(ValueError, match="unknown format"):
        results.write_results(m, str(tmp_path / "x"), "xml")
    assert {tuple(r) for r in results.counted(m).collect()} == {(q, 3, 6) for q in range(5)}


def test_batch_sink_is_idempotent(spark, tmp_path):
    m = spark.createDataFrame([(1, 0, 2, 4)], MATCHES)
    sink = results.batch_sink(str(tmp_path / "s"))
    for i in (0, 0, 1):
        sink(m, i)
    assert spark.read.parquet(str(tmp_path / "s")).count() == 2


def test_index_sink_prunes(spark, tmp_path):
    entries = spark.createDataFrame([(i, "ACDEFGHK"[: 6 + i % 3], 10**9, i % 4, i // 4) for i in range(40)], "rank long, seq string, mass_ud long, part_id int, local_idx long")
    index = search.build_index(entries, 4)
    search.write_index(index, str(tmp_path / "i"))
    back = spark.read.parquet(str(tmp_path / "i"))
    assert measures.same_result(back.select(*sorted(back.columns)), index.select(*[F.col(c).cast(back.schema[c].dataType) for c in sorted(back.columns)]))
    plan = back.where("part_id = 2 AND bucket = 5")._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [isnotnull(part_id" in plan and "EqualTo(bucket" in plan


def test_table_functions(spark):
    sql_surface.register(spark)
    d = spark.createDataFrame([(0, "ACDK"), (1, "G")], "rank long, seq string")
    want = {(r["ion"], r["ordinal"], r["mz_ud"]) for r in spectra.fragments(d).collect()}
    assert {tuple(r) for r in spark.sql("SELECT * FROM fragments_tvf('ACDK')").collect()} == want
    assert spark.sql("SELECT * FROM fragments_tvf('G')").isEmpty()
    seqs = ["AAAAAA", "AAAAAC", "AAAACC", "CCCCCC", "CCCCCD", *["GGGGGG"] * 23]
    ranked = spark.createDataFrame(list(enumerate(seqs)), "rank long, seq string")
    ranked.createOrReplaceTempView("runs_in")
    got = {tuple(r) for r in spark.sql("SELECT * FROM group_runs(TABLE(SELECT rank, seq, 0 AS block FROM runs_in) PARTITION BY block ORDER BY rank)").collect()}
    grouped = grouping.group_segments(ranked, grouping.Criterion.absolute())
    first = grouped.groupBy("group_id").agg(F.min("rank").alias("leader_rank"))
    assert got == {tuple(r) for r in grouped.join(first, "group_id").select("rank", "leader_rank", "pos").collect()}


def test_imbalance_aggregate_equals_native(spark):
    sql_surface.register(spark)
    work = spark.createDataFrame([("a", i, float(i + 1)) for i in range(4)] + [("b", i, 0.0) for i in range(4)], "run string, part_id int, t double")
    work.createOrReplaceTempView("work_in")
    got = {r["run"]: r["li"] for r in spark.sql("SELECT run, load_imbalance_agg(t) AS li FROM work_in GROUP BY run").collect()}
    assert got == {r["run"]: r["li"] for r in measures.load_imbalance(work, 4, ["run"]).collect()}
