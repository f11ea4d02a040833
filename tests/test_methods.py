"""Worked examples and invariants of grouping, dealing, spectra, search and measures."""

from collections import Counter

import duckdb
import pytest
from pyspark.sql import functions as F

from groupdeal.functions import measures
from groupdeal.functions.residues import peptide_mass
from groupdeal.operators import digest, grouping, mapping, ordering, policies, search, spectra
from groupdeal.plans import oracles, workloads
from groupdeal.plans.queries import QUERIES
from groupdeal.settings import MODIFICATIONS, PROTON, RESIDUE_MASS


def edit(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
    return row[-1]


def serial(seqs, fails, size=20):
    sizes, leader = [], None
    for s in seqs:
        if leader is None or sizes[-1] == size or fails(leader, s):
            sizes.append(1)
            leader = s
        else:
            sizes[-1] += 1
    return sizes


FAILS = {"absolute": lambda a, b: edit(a, b) > max(2, len(b) // 2), "normalized": lambda a, b: 100 * edit(a, b) > 86 * max(len(a), len(b))}
CRITERIA = {"absolute": grouping.Criterion.absolute(), "normalized": grouping.Criterion.normalized()}


def rows_of(spark, seqs):
    return spark.createDataFrame([(s, i) for i, s in enumerate(seqs)], "seq string, rank long")


def sizes_of(grouped):
    return [r["n"] for r in grouped.groupBy("group_id").agg(F.count("*").alias("n")).orderBy("group_id").collect()]


@pytest.fixture(scope="module")
def few(spark, sf):
    text = spark.read.parquet(f"{sf}/documents.parquet").orderBy("doc_id").limit(12)
    return [r["seq"] for r in digest.distinct_peptides(text).orderBy("len", "seq").collect()][:431]


@pytest.mark.parametrize("kind", ["absolute", "normalized"])
@pytest.mark.parametrize("block", [20, 21, 43, 1000])
def test_parallel_grouping_equals_serial_scan(spark, few, kind, block):
    got = grouping.group_segments(rows_of(spark, few), CRITERIA[kind], block=block)
    assert sizes_of(got) == serial(few, FAILS[kind])
    assert got.where("pos < 0 OR pos > 19").count() == 0


def test_many_levels_of_composition(spark, few):
    jumps = grouping.next_jump(rows_of(spark, few), CRITERIA["normalized"], block=20)
    entries = grouping.block_entries(grouping.block_exit_map(jumps, 20, 20), fan=3)
    assert sizes_of(grouping.number_groups(grouping.replay_groups(jumps, entries))) == serial(few, FAILS["normalized"])


def test_size_cap_and_short_tail_block(spark):
    alike = [f"AAAAAA{c}{d}" for c in "ACDEFGHIK" for d in "LMNPQ"]
    assert sizes_of(grouping.group_segments(rows_of(spark, alike), CRITERIA["normalized"])) == [20, 20, 5]
    assert sizes_of(grouping.group_segments(rows_of(spark, alike[:22]), CRITERIA["normalized"], block=21)) == [20, 2]


def test_leader_decides_and_short_strings(spark):
    drift = ["AAAAAA", "AAAAAC", "AAAACC", "AAACCC", "AACCCC", "ACCCCC"]
    assert sizes_of(grouping.group_segments(rows_of(spark, drift), CRITERIA["absolute"])) == serial(drift, FAILS["absolute"]) == [4, 2]
    assert sizes_of(grouping.group_segments(rows_of(spark, ["A", "C", "GH", "ILM"]), CRITERIA["absolute"])) == serial(["A", "C", "GH", "ILM"], FAILS["absolute"])


def test_window_scan_collects_non_neighbours(spark):
    got = grouping.group_window_scan(rows_of(spark, ["AAAAAA", "CCCCCC", "AAAAAC"]), CRITERIA["absolute"]).orderBy("rank").collect()
    assert [r["leader_rank"] for r in got] == [0, 1, 0]


def serial_window(seqs, fails, size=20):
    lead = [None] * len(seqs)
    for i, s in enumerate(seqs):
        if lead[i] is None:
            for k in range(i, min(i + size, len(seqs))):
                if lead[k] is None and (k == i or not fails(s, seqs[k])):
                    lead[k] = i
    return lead


@pytest.mark.parametrize("kind", ["absolute", "normalized"])
def test_window_scan_equals_serial_scan_across_blocks(spark, few, kind):
    want = serial_window(few, FAILS[kind])
    for block in (20, 47, 1000):
        got = grouping.group_window_scan(rows_of(spark, few), CRITERIA[kind], block=block).orderBy("rank").collect()
        assert [r["leader_rank"] for r in got] == want, block
        places = {}
        for r in got:
            assert r["pos"] == places.setdefault(r["leader_rank"], 0)
            places[r["leader_rank"]] += 1


def test_kmer_groups_hold_similar_sequences(spark):
    got = {r["seq"]: r["group_key"] for r in grouping.group_by_kmers(rows_of(spark, ["ACDEFGHIKL", "ACDEFGHIKL", "WWYYVVTTSS", "AC", ""])).collect()}
    assert len(set(got.values())) == 4


def test_heavy_prefixes_are_ranked_by_range(spark, few, monkeypatch):
    monkeypatch.setattr(ordering, "MOST_PREFIX_ROWS", 5)
    got = ordering.rank_length_lex(spark.createDataFrame([(s,) for s in few], "seq string").repartition(3)).orderBy("rank").collect()
    assert [r["seq"] for r in got] == few and [r["rank"] for r in got] == list(range(len(few)))


def test_profile_deviation_and_speedup_by_run(spark):
    p = spark.createDataFrame([(0, 10.0), (1, 2.0), (2, 12.0)], "part_id int, n double")
    assert measures.profile_deviation(p, ["n"]).first()["n"] == pytest.approx(0.75)
    li = spark.createDataFrame([("a", "chunk", 4, 10.0, 8.0), ("a", "cyclic", 4, 5.0, 2.0), ("b", "chunk", 4, 30.0, 9.0), ("b", "cyclic", 4, 10.0, 3.0)], "size string, policy string, parts long, t_max double, wasted double")
    got = {(r["size"], r["policy"]): (r["waste_speedup"], r["cpu_speedup"]) for r in measures.cpu_speedup(li, run=["size"]).collect()}
    assert got == {("a", "chunk"): (1, 1), ("a", "cyclic"): (4, 2), ("b", "chunk"): (1, 1), ("b", "cyclic"): (3, 3)}


def test_closed_count_of_variants(spark):
    d = rows_of(spark, ["NAQKCM", "AAGG", "M" * 9, "NQKCM" * 5])
    for k in (0, 1, 2, 5):
        want = {r["rank"]: r["count"] for r in spectra.expand_variants(d.withColumn("mass_ud", F.lit(0).cast("long")), MODIFICATIONS, k).groupBy("rank").count().collect()}
        assert {r["rank"]: r["n"] for r in d.select("rank", spectra.entries_of(MODIFICATIONS, k).alias("n")).collect()} == want


def test_modified_entries_in_blocks_equal_brute_force(spark, few):
    e = rows_of(spark, few[-12:]).withColumn("mass_ud", peptide_mass())
    q = spectra.top_peaks(spectra.query_spectra(e.where("rank % 3 = 0").withColumnRenamed("rank", "query_id")))
    v = spectra.number_entries(e, MODIFICATIONS, 1)
    rows = lambda d: {(r["query_id"], r["rank"], r["shared"]) for r in d.collect()}
    assert rows(search.search_blocks(v, q, keep=("rank",))) == rows(search.search_bruteforce(v, q, keep=("rank",)))


def test_bases_take_their_variants_along(spark, few):
    e = spectra.number_entries(rows_of(spark, few[:50]).withColumn("mass_ud", F.lit(0).cast("long")), MODIFICATIONS, 1)
    for policy in ("chunk", "cyclic", "random"):
        d = policies.deal_bases(e, policy, 4)
        assert d.count() == e.count() and d.groupBy("base_rank").agg(F.count_distinct("part_id").alias("n")).where("n > 1").isEmpty()


def test_digest_rules(spark):
    one = spark.createDataFrame([(1, "AKPRCDEFGHKA")], "protein_id long, seq string")
    got = digest.digest(one, 1, (1, 40), (0, 10**12))
    assert sorted(r["seq"] for r in got.collect()) == sorted(["AKPR", "CDEFGHK", "A", "AKPRCDEFGHK", "CDEFGHKA"])
    plain = digest.digest(one, 0, (1, 40), (0, 10**12), proline_rule=False)
    assert sorted(r["seq"] for r in plain.collect()) == sorted(["AK", "PR", "CDEFGHK", "A"])
    assert digest.digest(spark.createDataFrame([(1, "")], "protein_id long, seq string")).count() == 0


@pytest.mark.parametrize("n,p", [(10, 4), (10, 1), (10, 16)])
def test_policies_cover_and_balance(spark, n, p):
    r = rows_of(spark, [f"S{i:03d}" for i in range(n)])
    for policy in ("chunk", "cyclic", "random", "serpentine"):
        d = policies.deal(r, policy, p)
        counts = {x["part_id"]: x["n"] for x in d.groupBy("part_id").agg(F.count("*").alias("n")).collect()}
        assert sum(counts.values()) == n and max(counts.values()) - (min(counts.values()) if len(counts) == p else 0) <= 1
        numbered = mapping.number_locals(r, policy, p)
        locals_of = {}
        for x in numbered.collect():
            locals_of.setdefault(x["part_id"], []).append(x["local_idx"])
        assert all(sorted(v) == list(range(len(v))) for v in locals_of.values()), policy
        assert numbered.select("rank", "part_id").exceptAll(d.select("rank", "part_id")).isEmpty()
        if policy in ("chunk", "cyclic"):
            m = mapping.build_mapping(r, policy, p).withColumn("n", F.lit(n))
            assert m.where(mapping.virtual_to_rank(policy, "part_id", "local_idx", "n", p) != F.col("entry_rank")).count() == 0
            assert m.where(mapping.local_number(policy, "entry_rank", "n", p) != F.col("local_idx")).count() == 0
    if (n, p) == (10, 4):
        assert [x["n"] for x in policies.deal(r, "chunk", p).groupBy("part_id").agg(F.count("*").alias("n")).orderBy("part_id").collect()] == [3, 2, 3, 2]


def test_random_is_seeded(spark):
    r = rows_of(spark, [f"S{i:03d}" for i in range(50)])
    deal = lambda seed, df: {x["rank"]: x["part_id"] for x in policies.deal_random(df, 4, seed).collect()}
    assert deal(1, r) == deal(1, r.repartition(7)) != deal(2, r)


def test_cyclic_spreads_groups(spark, few):
    g = grouping.group_segments(rows_of(spark, few), CRITERIA["normalized"])
    assert max(r["spread"] for r in measures.group_spread(policies.deal(g, "cyclic", 4), 4).collect()) <= 1


def test_ladders_and_variants(spark):
    one = spark.createDataFrame([("NAQKCM", 0, 0)], "seq string, rank long, mass_ud long").withColumn("mass_ud", F.expr("0L"))
    one = one.withColumn("mass_ud", F.lit(sum(RESIDUE_MASS[c] for c in "NAQKCM") + 18010565))
    f = {(r["ion"], r["ordinal"]): r["mz_ud"] for r in spectra.fragments(one).collect()}
    mass = one.first()["mass_ud"]
    assert all(f["b", i] + f["y", 6 - i] == mass + 2 * PROTON for i in range(1, 6))
    assert spectra.expand_variants(one, MODIFICATIONS, 5).count() == 32
    two = spectra.expand_variants(one, MODIFICATIONS, 2)
    assert two.count() == 16
    g = spectra.fragments(two, keep=("variant_no", "mass_ud"))
    pairs = g.where("ion = 'b'").join(g.where("ion = 'y'").select("variant_no", (6 - F.col("ordinal")).alias("ordinal"), F.col("mz_ud").alias("y")), ["variant_no", "ordinal"])
    assert pairs.where(F.col("mz_ud") + F.col("y") != F.col("mass_ud") + 2 * PROTON).count() == 0
    base = rows_of(spark, ["AAGGAA", "NAQKCM", "MMMMMM"]).withColumn("mass_ud", F.lit(0).cast("long"))
    ranks = sorted(r["rank"] for r in spectra.number_entries(base, MODIFICATIONS, 2).collect())
    assert ranks == list(range(1 + 16 + 22))


@pytest.fixture(scope="module")
def small_search(spark, few):
    e = rows_of(spark, few).withColumn("mass_ud", peptide_mass())
    q = spectra.query_spectra(e.where("rank % 40 = 0").withColumnRenamed("rank", "query_id"))
    return e.cache(), spectra.top_peaks(q).cache()


def test_search_is_the_same_under_every_policy_and_equals_brute_force(spark, small_search):
    e, q = small_search
    want = {(r["query_id"], r["rank"], r["shared"]) for r in search.search_bruteforce(e, q, keep=("rank",)).collect()}
    assert want
    for policy in ("chunk", "cyclic", "random"):
        d = mapping.number_locals(e, policy, 4)
        m = search.search(search.build_index(d, 4), q)
        got = m.join(d.select("part_id", "local_idx", F.col("rank").alias("entry_rank")), ["part_id", "local_idx"]).collect()
        assert {(r["query_id"], r["entry_rank"], r["shared"]) for r in got} == want
    truth = q.select("query_id", F.col("query_id").alias("entry_rank")).distinct()
    r = measures.recall(truth, spark.createDataFrame([x[:2] for x in want], "query_id long, entry_rank long")).first()
    assert r["found"] >= 0.9 * r["planted"]


def test_search_parameters_are_monotone(small_search):
    e, q = small_search
    ix = search.postings(policies.deal(e, "cyclic", 4).withColumn("local_idx", F.expr("rank div 4")))
    n = lambda **o: search.search(ix, q, **o).count()
    assert n(min_shared=6) <= n(min_shared=4) and n(precursor_ud=10_000) <= n(precursor_ud=10**9) <= n()
    assert n(match="exact") <= n() and n(count="distinct_query_peaks") <= n()
    assert search.search(ix, q, probe_rows=10**9).count() == n()


def test_blocks_take_the_options_of_the_joined_search(spark, small_search, monkeypatch):
    e, q = small_search
    d = policies.deal(e, "cyclic", 4).withColumn("local_idx", F.expr("rank div 4"))
    rows = lambda x: {tuple(r[c] for c in ("query_id", "part_id", "local_idx", "shared")) for r in x.collect()}
    # peaks beside each other, so that one peak touches several ions and one ion several peaks
    close = q.union(q.where("mz_ud % 3 = 0").withColumn("mz_ud", F.col("mz_ud") + 20_000))
    for options in ({}, {"match": "exact"}, {"count": "distinct_query_peaks"}, {"match": "exact", "count": "distinct_query_peaks"}):
        monkeypatch.setattr(search, "MOST_BROADCAST_PROBES", 2_000_000)
        want = rows(search.search(search.postings(d), close, **options))
        for most in (2_000_000, 400):
            monkeypatch.setattr(search, "MOST_BROADCAST_PROBES", most)
            assert want and rows(search.search_blocks(d, close, **options)) == want


def test_folded_join_equals_the_search_and_aggregates_nothing(spark, small_search):
    e, q = small_search
    d = mapping.number_locals(e, "cyclic", 4)
    rows = lambda x: {tuple(r[c] for c in ("query_id", "part_id", "local_idx", "shared")) for r in x.collect()}
    want = rows(search.search(search.build_index(d, 4), q))
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", 7)  # entries go on over several batches
    try:
        found = search.search_joined(d, q, 4)
        assert want and rows(found) == want
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    plan = found._jdf.queryExecution().executedPlan().toString()
    assert "Sort" not in plan[: plan.index("BroadcastHashJoin")] and "Aggregate" not in plan[: plan.index("BroadcastHashJoin")]
    far = q.withColumn("query_id", F.col("query_id") * 1_000_000)
    assert rows(search.search_joined(d, far, 4)) == {(a * 1_000_000, *x) for a, *x in want}


def test_search_plan_has_no_shuffle_after_the_join(spark, small_search):
    e, q = small_search
    plan = search.search(search.build_index(mapping.number_locals(e, "cyclic", 4), 4), q)._jdf.queryExecution().executedPlan().toString()
    above = plan[: plan.index("BroadcastHashJoin")]
    assert "Exchange" not in above


def test_worked_example_and_idle_parts(spark):
    example = [(i, 180.0 if i == 0 else 1420.0 / 15) for i in range(16)]
    r = measures.load_imbalance(spark.createDataFrame(example, "part_id int, t double"), 16).first()
    assert [round(r[c], 6) for c in ("li", "dt_max", "wasted", "degradation")] == [0.8, 80.0, 1280.0, 12.8]
    work = spark.createDataFrame([(0, 3.0), (1, 3.0), (2, 3.0)], "part_id int, t double")
    assert measures.load_imbalance(work, 4).first()["t_avg"] == 2.25
    assert measures.load_imbalance(spark.createDataFrame([(i, 100.0) for i in range(16)], "part_id int, t double"), 16).first()["li"] == 0


def test_worked_example_reads_line_items(spark, sf):
    found = QUERIES["worked_example"](spark, sf)
    assert found.inputFiles()
    con = duckdb.connect()
    con.sql(f"CREATE VIEW lineitem AS FROM '{sf}/lineitem.parquet'")
    r, want = found.collect(), con.sql(oracles.SQL["worked_example"]).fetchall()
    assert [tuple(x) for x in r] == want and abs(r[0]["li"] - 0.8) < 0.1


def test_speedup_and_serial_part(spark):
    times = spark.createDataFrame([("a", p, 10 + 80 / p) for p in (1, 2, 4, 8)], "run string, p int, t double")
    fit = measures.amdahl_fit(times).first()
    assert abs(fit["serial"] - 10) < 1e-9 and abs(fit["work"] - 80) < 1e-9
    s = {r["p"]: r["speedup"] for r in measures.speedup(times, 2).collect()}
    assert s[2] == 2 and s[8] < 8


def test_ranks_agree(spark, few):
    d = spark.createDataFrame([(s,) for s in few], "seq string").repartition(5)
    for strategy in ("prefix", "range"):
        got = ordering.rank_length_lex(d, strategy).orderBy("rank").collect()
        assert [r["seq"] for r in got] == few and [r["rank"] for r in got] == list(range(len(few)))


def test_limits():
    assert policies.min_parts(2**31) == 2 and policies.min_parts(10) == 1 and policies.min_parts(10, entries=21_000_001) == 3
    assert sorted(policies.slots([4, 2, 1, 1])) == [0, 0, 0, 0, 1, 1, 2, 3]


def test_large_query_sets_find_the_same_by_rank(spark, small_search, monkeypatch):
    e, q = small_search
    rows = lambda d: {tuple(r[c] for c in sorted(d.columns)) for r in d.collect()}
    found, work = rows(search.search_blocks(e, q, keep=("rank",))), rows(search.work_blocks(e, q).where("postings > 0"))
    monkeypatch.setattr(search, "MOST_BROADCAST_PROBES", 10)
    assert found and rows(search.search_blocks(e, q, keep=("rank",))) == found
    assert rows(search.work_blocks(e, q)) == work


def test_conversation_search_takes_the_threshold_of_the_method(spark, sf, tmp_path):
    spark.read.parquet(f"{sf}/documents.parquet").where("doc_id < 6").write.parquet(f"{tmp_path}/documents.parquet")
    spark.read.parquet(f"{sf}/conversations.parquet").where("conv_id < 3").write.parquet(f"{tmp_path}/conversations.parquet")
    got = {(r["part_id"], r["n"], r["shared"]) for r in QUERIES["search_conversations"](spark, str(tmp_path)).collect()}
    e = policies.deal(workloads.ranked(spark, str(tmp_path)), "cyclic", workloads.P)
    every = search.search_bruteforce(e, workloads.peaks(spark, str(tmp_path), "conversations"), 4, keep=("part_id", "rank"))
    want = {(r["part_id"], r["n"], r["shared"]) for r in every.groupBy("part_id").agg(F.count("*").alias("n"), F.sum("shared").alias("shared")).collect()}
    assert got == want and got


def test_totals_are_counted_without_queries_on_the_driver(spark, small_search, monkeypatch):
    e, q = small_search
    e = policies.deal(e, "cyclic", 4)
    # many equal and close peaks, ids with gaps, and queries of several tables and blocks
    close = q.union(q.where("mz_ud % 3 = 0").withColumn("mz_ud", F.col("mz_ud") + 20_000)).union(q.where("query_id % 80 = 0")).withColumn("query_id", F.expr("query_id * query_id + 5"))
    monkeypatch.setattr(type(q), "toArrow", lambda self: pytest.fail("queries are collected"))
    every = search.search_bruteforce(e, close, 1, keep=("part_id", "rank")).persist()
    for least, queries, slices in ((1, 6_144, 10**6), (3, 7, 10), (4, 6_144, 10), (4, 7, 10**6), (6, 1, 10**6)):
        monkeypatch.setattr(search, "TOTAL_QUERIES", queries)
        monkeypatch.setattr(search, "SLICE_ENTRIES", slices)
        found = search.match_totals(e, close, least)
        plan = found._jdf.queryExecution().executedPlan().toString()
        assert "CartesianProduct" in plan and "BroadcastNestedLoopJoin" not in plan
        sums = lambda d, n, c: {tuple(r) for r in d.groupBy("part_id").agg(n, F.sum(c)).collect()}
        want = sums(every.where(F.col("shared") >= least), F.count("*"), "shared")
        assert want and sums(found, F.sum("n"), "shared") == want
    assert search.match_totals(e, close.where("false")).count() == 0
    every.unpersist()


def test_work_of_entries_is_counted_where_they_are(spark, small_search, monkeypatch):
    e, q = small_search
    # a query of many equal and close peaks: one ion counts several times
    close = q.union(q.where("mz_ud % 3 = 0").withColumn("mz_ud", F.col("mz_ud") + 20_000)).union(q.where("query_id % 80 = 0"))
    for least in (1, 3, 4, 6):
        every = search.search_bruteforce(e, close, 1, keep=("rank",)).groupBy("rank").agg(F.count_if(F.col("shared") >= least).alias("candidates"), F.sum("shared").alias("postings"))
        want = {tuple(r) for r in e.select("rank", "seq").join(every, "rank", "left").fillna(0).collect()}
        for queries, words in ((3_072, 8_192), (3, 1)):
            monkeypatch.setattr(search, "MOST_BIT_QUERIES", queries)
            monkeypatch.setattr(search, "BIT_WORDS", words)
            got = search.work_blocks(e, close, least, keep=("rank", "seq"))
            assert {tuple(r) for r in got.collect()} == want
    monkeypatch.setattr(search, "MOST_BIT_QUERIES", 3_072)
    plan = search.work_blocks(e.drop("len"), q, keep=("rank", "seq"))._jdf.queryExecution().executedPlan().toString()
    assert not any(x in plan for x in ("Join", "Exchange", "Aggregate"))


def test_random_parts_order_only_the_cut_buckets(spark, few):
    r = rows_of(spark, few).withColumn("w", F.length("seq").cast("long"))
    for p in (1, 4, 16):
        sums = lambda d: {tuple(x) for x in d.groupBy("part_id").agg(F.sum("w")).collect()}
        assert sums(policies.random_parts(r, p, ("w",))) == sums(policies.deal_random(r, p))


def test_ranks_of_one_shuffle_drop_copies(spark, few, tmp_path):
    d = spark.createDataFrame([(s, len(s), 0) for s in few + few[::3]], "seq string, len int, mass_ud long")
    ordering.sorted_distinct(d, 5).write.parquet(f"{tmp_path}/sorted")
    stored = spark.read.parquet(f"{tmp_path}/sorted")
    got = ordering.rank_sorted(stored, ordering.sorted_runs(stored)).orderBy("rank").collect()
    assert [(r["seq"], r["rank"]) for r in got] == [(s, i) for i, s in enumerate(few)]


def test_texts_are_digested_in_slices(spark, sf, monkeypatch):
    odd = spark.createDataFrame([(-1, None), (-2, ""), (-3, "??"), (-4, "é K, p-r akPeptideſ K"), (-5, "peptidek")], "doc_id long, text string")
    docs = spark.read.parquet(f"{sf}/documents.parquet").where("doc_id < 9").select("doc_id", "text").union(odd)
    rows = lambda d: sorted(tuple(r) for r in d.collect())
    want = rows(digest.digest(digest.proteins(docs), 2))
    monkeypatch.setattr(digest, "CUT_BYTES", 50)
    assert rows(digest.digest_texts(docs, 2)) == want and any(r[0] == -5 for r in want)
    wide = spark.createDataFrame([(1, "GGGGGéK"), (2, "GGGGGGK")], "protein_id long, seq string")
    assert [r[3] for r in rows(digest.digest(wide, 0))] == [7, 7]


def test_bases_are_dealt_without_a_table_of_them(spark, few):
    v = spectra.number_entries(rows_of(spark, few[:50]).withColumn("mass_ud", F.lit(0).cast("long")), MODIFICATIONS, 1)
    e = spark.createDataFrame(v.select("rank", "base_rank", "variant_no", "seq").collect())
    rows = lambda d: {(r["rank"], r["base_rank"], r["part_id"]) for r in d.collect()}
    for policy in ("chunk", "cyclic", "serpentine"):
        d = policies.deal_bases(e, policy, 4)
        assert rows(d) == rows(policies.deal_bases(e.drop("variant_no"), policy, 4))
        plan = d._jdf.queryExecution().executedPlan().toString()
        assert "hashpartitioning" not in plan and "HashAggregate(keys=[base_rank" not in plan


@pytest.mark.parametrize("kind", ["absolute", "normalized"])
def test_group_sizes_equal_the_serial_scan(spark, few, kind):
    odd = few + ["A", "C", "GH", "", "WWWWWWWWWWWWWWWWWWWWWWWWWWWWWWWWWWWWWWWK", "ACDEFGHIKLMNPQRSTVWYACDEFGHIKLMNPQRSTVWK"]
    for block in (20, 43, 1000):
        want = Counter(serial(odd, FAILS[kind]))
        got = grouping.group_sizes(rows_of(spark, odd), CRITERIA[kind], block=block)
        assert {r["n"]: r["n_groups"] for r in got.collect()} == want, block
    a, b = grouping.stats_of_sizes(got).first(), grouping.group_stats(grouping.group_segments(rows_of(spark, odd), CRITERIA[kind])).first()
    assert tuple(a) == pytest.approx(tuple(b))


def test_edit_distances_of_many_pairs():
    texts = ["", "A", "ACGT", "AGCT", "KKKKKKKKKK", "ACDEFGHIKLMNPQRSTVWYACDEFGHIKLMNPQRSTVWK", "DEFGHIKLMNPQRSTVWYACDEFGHIKLMNPQRSTVWKAA", "M" * 63]
    pairs = [(a, b) for a in texts for b in texts]
    want = [edit(a, b) for a, b in pairs]
    assert grouping._edit_distances([a.encode() for a, _ in pairs], [b.encode() for _, b in pairs]).tolist() == want
    assert [grouping._edit_distance(a.encode(), b.encode()) for a, b in pairs] == want


def test_stored_blocks_hold_every_ion_and_are_searched(spark, small_search, tmp_path, monkeypatch):
    e, q = small_search
    v = spectra.number_entries(e.where("rank < 60"), MODIFICATIONS, 1)
    rows = lambda x: {tuple(r[c] for c in ("query_id", "part_id", "local_idx", "shared")) for r in x.collect()}
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", 7)  # blocks go on over several batches
    try:
        for i, (entries, p, block, tasks) in enumerate([(e, 1, 64, 3), (e, 4, 50, None), (e, 4, 65_536, 5), (v, 3, 32, None)]):
            d = mapping.number_locals(entries, "cyclic", p)
            search.build_blocks(d, p, block=block, tasks=tasks).write.parquet(f"{tmp_path}/{i}")
            ix = spark.read.parquet(f"{tmp_path}/{i}")
            ions = search.postings(d)
            assert ix.agg(F.sum(F.length("locals"))).first()[0] == 2 * ions.count()
            assert ix.agg(F.sum(F.length("bins"))).first()[0] == 4 * ions.select("part_id", F.expr(f"local_idx div {block}"), "bin").distinct().count()
            monkeypatch.setattr(search, "BIT_ENTRIES", 30 if i else 2_048)
            monkeypatch.setattr(search, "MOST_BIT_QUERIES", 3 if i == 1 else 3_072)
            want = rows(search.search(ions, q))
            assert want and rows(search.search_index(ix, q)) == want
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")


def test_measured_footprint_stores_an_entry_in_few_bytes_an_ion(spark, sf):
    r = {x["p"]: x for x in QUERIES["measured_footprint"](spark, sf).collect()}
    ions = workloads.ranked(spark, sf).agg(F.sum(2 * (F.length("seq") - 1))).first()[0]
    assert set(r) == {1, 16} and all(0 < x["bytes"] < 8 * ions for x in r.values())


def test_measured_speedup_joins_and_sorts_no_hits(spark, sf, monkeypatch):
    for name in ("search", "hits", "build_index"):
        monkeypatch.setattr(search, name, None)
    assert {(r["run"], r["p"]) for r in workloads.w09_times(spark, sf, (1, 3)).collect()} == {(x, p) for x in ("build", "query", "total") for p in (1, 3)}
