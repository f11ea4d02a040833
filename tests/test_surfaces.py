"""Files, SQL functions and streams."""

from pyspark.sql import functions as F

from groupdeal.operators import search
from groupdeal.plans import sql_surface
from groupdeal.sources import formats
from groupdeal.streaming import streams


def test_fasta_round_trip(spark, tmp_path):
    d = spark.createDataFrame([(i, i // 2, s) for i, s in enumerate(["AAAK", "CCCR", "DDDK"])], "rank long, group_id long, seq string")
    formats.write_fasta(d, str(tmp_path / "f"), 2)
    want = {("0|0", "AAAK"), ("1|0", "CCCR"), ("2|1", "DDDK")}
    assert {tuple(r) for r in formats.read_fasta(spark, str(tmp_path / "f")).collect()} == want
    spark.dataSource.register(formats.fasta_source())
    assert {tuple(r) for r in spark.read.format("fasta").option("path", str(tmp_path / "f")).load().collect()} == want


def test_ms2_round_trip(spark, tmp_path):
    rows = [(1, 500_123_456, 100_000_001, 5.0), (1, 500_123_456, 99_000_000, 7.5), (2, 600_000_000, 1_300_000_999, 1.0)]
    formats.write_ms2(spark.createDataFrame(rows, "query_id long, precursor_ud long, mz_ud long, inten double"), str(tmp_path / "m"))
    assert sorted(tuple(r) for r in formats.read_ms2(spark, str(tmp_path / "m")).collect()) == sorted(rows)


def test_sql_surface(spark):
    sql_surface.register(spark)
    r = spark.sql("SELECT deal_chunk(9, 10, 4) AS a, deal_cyclic(9, 4) AS b, residue_mass('GA') AS m").first()
    assert tuple(r) == (3, 1, 57021464 + 71037114 + 18010565)
    assert [x["seq"] for x in spark.sql("SELECT seq FROM digest_tvf('AKPRCK', 0)").collect()] == ["AKPR", "CK"]


def test_window_stream_equals_batch(spark, sf, tmp_path):
    spark.read.parquet(f"{sf}/events.parquet").write.parquet(str(tmp_path / "e"))
    src = spark.read.parquet(str(tmp_path / "e"))
    stream = streams.stream_of(spark, str(tmp_path / "e"), src.schema)
    q = streams.work_by_window(stream, 4).writeStream.outputMode("complete").format("memory").queryName("work").trigger(availableNow=True).start()
    q.awaitTermination(120)
    got = {(r["start"], r["part_id"]): round(r["t"], 4) for r in spark.table("work").collect()}
    want = {(r["start"], r["part_id"]): round(r["t"], 4) for r in streams.work_by_window(src, 4).collect()}
    assert got == want and got


def test_arrivals_keep_their_counter(spark, tmp_path):
    for i, n in enumerate((3, 2)):
        spark.createDataFrame([("g", f"S{i}{k}") for k in range(n)], "group_key string, seq string").coalesce(1).write.mode("append").parquet(str(tmp_path / "a"))
    stream = streams.stream_of(spark, str(tmp_path / "a"), "group_key string, seq string")
    q = streams.deal_arrivals(stream, 4).writeStream.outputMode("append").format("memory").queryName("dealt").trigger(availableNow=True).start()
    q.awaitTermination(120)
    assert sorted(r["part_id"] for r in spark.table("dealt").collect()) == [0, 0, 1, 2, 3]


def test_search_stream(spark, tmp_path):
    peaks = spark.createDataFrame([(1, 10**9, 100_000_000 + k * 10**6, 1.0) for k in range(5)], "query_id long, precursor_ud long, mz_ud long, inten double")
    peaks.coalesce(1).write.parquet(str(tmp_path / "p"))
    index = spark.createDataFrame([(0, (100_000_000 + k * 10**6) // 50_000, (100_000_000 + k * 10**6) // 10_000, 100_000_000 + k * 10**6, 7) for k in range(5)], "part_id int, bucket long, bin long, mz_ud long, local_idx long")
    seen = []
    q = streams.search_stream(streams.stream_of(spark, str(tmp_path / "p"), peaks.schema), index, lambda m, i: seen.extend(m.collect()), str(tmp_path / "c"))
    q.awaitTermination(120)
    assert [(r["query_id"], r["local_idx"], r["shared"]) for r in seen] == [(1, 7, 5)]
    assert search.search(index, peaks).where(F.col("shared") == 5).count() == 1
