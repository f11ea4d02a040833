"""Edge cases and brute-force checks of quality rules, line dedup, near-dedup, scores and secrets."""

import math
import re
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from groupdeal.llm import discriminant, line_spread, quality_rules, secret_forest, weighted_dups
from groupdeal.llm.common import connected_components
from groupdeal.llm.text_hash import CHUNK, bytes_of, text_hashes, words

BASE = " ".join(f"w{i}" for i in range(60))
LONG = " ".join(f"x{i % 5000}" for i in range(30_000))
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, kept string, score double, class_id long"


def docs(spark, texts, sources=None):
    rows = [(i, t, None, (sources or {}).get(i, f"s{i % 3}"), None, "clash", 1.0, 9) for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, SCHEMA)


ODD = [None, "", " \n\t", "one two three", BASE, BASE, BASE + " tail", LONG, "ä ö ü " * 30, "the same line here\n" * 40]


def repeated(text):
    w = re.findall(r"[^\x20\x09-\x0D]+", text or "")
    c, cover = Counter(tuple(w[i : i + 8]) for i in range(len(w) - 7)), set()
    for i in range(len(w) - 7):
        if c[tuple(w[i : i + 8])] > 1:
            cover |= set(range(i, i + 8))
    lines = [x for x in (text or "").split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    return len(w), sum(map(len, w)), sum(x in "#*$%&|<>" for x in text or ""), len(lines) - len(set(lines)), len(cover)


def labels(spark, rows):
    return spark.createDataFrame(rows, "doc_id long, quality int, toxic int")


def test_quality_rules_on_odd_rows(spark):
    texts = [*ODD, "a b c d e f g h i j " * 3, "a " * 9, "x*** y### |" * 20]
    got = quality_rules.quality_rules(docs(spark, texts), labels(spark, [(4, 1, 0), (None, 1, 0), (999, 0, 0)])).collect()
    for r in got:
        assert tuple(r[c] for c in quality_rules.STATS) == repeated(texts[r["doc_id"]])
        assert r["base_failed"] == (r["n_words"] < 20 or 100 * r["n_repeat_words"] > 30 * r["n_words"])
        assert r["kept"] == (not r["base_failed"])  # one label proves nothing
    assert quality_rules.quality_rules(docs(spark, ODD).limit(0), labels(spark, [])).count() == 0


def test_binomial_bound_is_exact():
    for n, k, p in ((20, 3, 0.2), (500, 2, 0.01)):
        assert abs(quality_rules.binomial_tail(k, n, p) - sum(math.comb(n, i) * p**i * (1 - p) ** (n - i) for i in range(k + 1))) < 1e-12
    assert quality_rules.provable(0, 3000, 0.003, 0.001) and not quality_rules.provable(9, 3000, 0.003, 0.001) and not quality_rules.provable(0, 10, 0.01, 0.01)


def test_cutoffs_follow_from_labels(spark):
    good = [" ".join(f"word{(i * 7 + k) % 997}" for k in range(100)) for i in range(40)]
    bad = [" ".join(f"word{(i + k) % 97}***" for k in range(100)) for i in range(5)]
    d = docs(spark, good + bad)
    many = spark.createDataFrame([(i,) for i in range(40)], "doc_id long").withColumns({"quality": F.lit(1), "toxic": F.lit(0)})
    got = quality_rules.quality_rules(d, many, alpha=0.999, delta=0.9)
    assert {r["doc_id"] for r in got.where("NOT kept").collect()} == set(range(40, 45))


def test_production_defaults_can_prove_cutoffs(spark):
    good = [" ".join(f"word{(i * 7 + k) % 997}" for k in range(100)) for i in range(600)]
    bad = [" ".join(f"word{(i * 7 + k) % 997}" + "*" * (k < 60) for k in range(100)) for i in range(60)]
    many = labels(spark, [(i, int(i < 600), 0) for i in range(660)])
    got = quality_rules.quality_rules(docs(spark, good + bad), many)
    assert {r["doc_id"] for r in got.where("NOT kept").collect()} == set(range(600, 660))


def test_joint_loss_of_rules_is_tested(spark):
    # seven rules that lose 1% each lose 7% together: at most 2% may go
    rng, rules = np.random.default_rng(5), len(quality_rules.RULES)
    levels = np.where(rng.random((6000, rules)) < 0.01, [len(grid) for _, grid in quality_rules.RULES.values()], 0)
    n, none = np.ones(len(levels), int), np.zeros(len(levels), int)
    path = quality_rules.stricter_sets(levels, none, n, 0.02)
    assert path and all(quality_rules._lost(levels, places).sum() <= 120 for places in path)
    assert all((np.array(b) <= a).all() and sum(b) == sum(a) - 1 for a, b in zip(path, path[1:], strict=False))
    assert quality_rules.most_losses(217, 0.02, 0.0125) == 0 and quality_rules.most_losses(216, 0.02, 0.0125) == -1


def lines_by_hand(rows, sites, least):
    at, where = {}, {}
    for i, (t, s) in enumerate(rows):
        for p, line in enumerate((t or "").split("\n") if t is not None else []):
            k = line.strip(" \t\n\x0b\x0c\r")
            if len(words(k)) >= least:
                where.setdefault(k, set()).add(s or "")
                at.setdefault(k, (i, p))
    out = {}
    for i, (t, _) in enumerate(rows):
        kept = [x for p, x in enumerate(t.split("\n")) if not (len(words(k := x.strip(" \t\n\x0b\x0c\r"))) >= least and len(where[k]) >= sites and at[k] != (i, p))] if t is not None else None
        out[i] = None if kept is None else "\n".join(kept)
    return out


def test_line_dedup(spark):
    plate = "all rights reserved by nobody"
    texts = [f"text number {i} stands alone\n{plate}\nend of {i} it is" for i in range(8)] + [plate, None, "", "near miss line here", "near miss line here"] + [f"on four sites only\nq{i}" for i in range(4)]
    src = {i: f"s{i}" for i in range(len(texts))} | {9: None}
    got = line_spread.remove_boilerplate(docs(spark, texts, src)).collect()
    want = lines_by_hand([(t, src[i]) for i, t in enumerate(texts)], 5, 3)
    assert {r["doc_id"]: r["clean_text"] for r in got} == want
    by = {r["doc_id"]: r for r in got}
    assert by[0]["n_removed"] == 0 and by[1]["n_removed"] == 1 and not by[8]["kept"] and by[9]["kept"] and by[9]["n_lines"] == 0
    assert line_spread.remove_boilerplate(docs(spark, ODD).limit(0)).count() == 0


def test_pipeline_removes_short_lines_too(spark):
    texts = [f"text number {i} stands alone\nRead more\nMenu" for i in range(6)]
    src = {i: f"s{i}" for i in range(6)}
    got = {r["doc_id"]: r["text"] for r in corpus_pipeline.drop_boilerplate(spark, docs(spark, texts, src).drop("kept", "score", "class_id"), "").collect()}
    assert got == lines_by_hand([(t, src[i]) for i, t in enumerate(texts)], 5, 1) and got[1] == "text number 1 stands alone"


def test_sketch_alone_decides_far_lines(spark):
    d = docs(spark, ["one line on many sites"] * 60 + ["other line elsewhere now"], {i: f"site{i}" for i in range(61)})
    found = line_spread.boilerplate(line_spread.lines_of(d, 3), min_sites=20).collect()
    assert len(found) == 1 and 50 < found[0]["sites"] < 70


def shingles(text):
    w = words(text)
    return Counter(tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4)))


def similar(a, b):
    low = sum((a & b).values())
    return low / (sum(a.values()) + sum(b.values()) - low)


def test_near_dups(spark):
    rng = np.random.default_rng(1)
    base = [" ".join(f"v{rng.integers(4000)}" for _ in range(150)) for _ in range(5)]
    texts = [*ODD]
    for b in base:
        w = b.split()
        for k in (0, 1, 2, 3):
            texts.append(" ".join(x if i not in range(10, 10 + k) else f"new{k}" for i, x in enumerate(w)))
    texts += [" ".join(base[0].split()[:40] + base[1].split()[:60])]
    got = {r["doc_id"]: r["class_id"] for r in weighted_dups.near_duplicates(docs(spark, texts)).collect()}
    assert len(got) == len(texts)
    bags = [shingles(t) if words(t) else None for t in texts]
    for i, a in enumerate(bags):
        for j in range(i):
            if a and bags[j]:
                s = similar(a, bags[j])
                if s >= 0.82:
                    assert got[i] == got[j], (i, j, s)
                if s < 0.3 and got[i] == got[j]:
                    raise AssertionError((i, j, s))
    assert got[0] == 0 and got[1] == 1 and got[2] == 2 and got[4] == got[5] == got[6] == 4
    assert weighted_dups.near_duplicates(docs(spark, ODD).limit(0)).count() == 0
    twice = docs(spark, [BASE]).union(docs(spark, [BASE])).union(docs(spark, [BASE]).withColumn("doc_id", F.lit(None).cast("long")))
    assert [r["kept"] for r in weighted_dups.near_duplicates(twice).collect()] == [True] * 3


def test_samples_agree_as_often_as_texts_are_similar():
    rng = np.random.default_rng(0)
    a = np.unique(rng.integers(1, 1 << 63, 400, dtype=np.uint64))
    b = np.unique(np.concatenate([a[:320], rng.integers(1, 1 << 63, 80, dtype=np.uint64)]))
    s = weighted_dups.Sampler(600)
    one = lambda x, tf=None: s.signatures(x, np.ones(len(x), np.int64) if tf is None else tf, np.full(len(x), 7), np.array([len(x)]))[0]
    assert abs((one(a) == one(b)).mean() - 320 / 480) < 0.07
    heavy = one(a, np.where(np.arange(len(a)) < 40, 9, 1))
    assert (heavy == one(a)).mean() < 0.8
    both = s.signatures(np.concatenate([a, b]), np.ones(len(a) + len(b), np.int64), np.full(len(a) + len(b), 7), np.array([len(a), len(b)]))
    assert (both[0] == one(a)).all() and (both[1] == one(b)).all()


def test_sampled_collisions_follow_weighted_jaccard():
    rng = np.random.default_rng(4)
    s = np.unique(rng.integers(1, 1 << 63, 300, dtype=np.uint64))
    level, n = np.full(len(s), 7), np.array([len(s)])
    tf = rng.integers(1, 6, (2, len(s)))
    w = [weighted_dups.weights(t, level) for t in tf]
    sampler = weighted_dups.Sampler(1500)
    x = [sampler.signatures(s, t, level, n)[0] for t in tf]
    assert abs((x[0] == x[1]).mean() - np.minimum(*w).sum() / np.maximum(*w).sum()) < 0.05


def hashes_by_hand(texts):
    """Word hashes are equal exactly where words are; the numbers of words agree."""
    seen, back = {}, {}
    for lo, hi, raw, at in bytes_of(pa.array(texts)):
        h, n = text_hashes(raw, at)
        parted = [words(t) for t in texts[lo:hi]]
        assert n.tolist() == [len(w) for w in parted]
        for w, x in zip([w for ws in parted for w in ws], h.tolist(), strict=True):
            assert seen.setdefault(w, x) == x and back.setdefault(x, w) == w


def test_word_hashes():
    hashes_by_hand([*ODD, "abc", "abc", " a\tb\x0bc\x0c\r\n d ", "", None, "日本\u3000語 日本", "x" * 5000 + " y"])
    hashes_by_hand([" ".join(f"w{i % 977}" for i in range(CHUNK)), "z" * (3 * CHUNK) + " " + "z" * 7, " " * (3 * CHUNK)])


def test_bulk_shingles_equal_one_text_at_a_time():
    texts = [*ODD, "a b", "b a", "p q r s t", "p q r s t u"]
    whole = []
    for _, _, raw, at in bytes_of(pa.array(texts)):
        h, runs = weighted_dups.shingles_of(*text_hashes(raw, at), 5)
        whole += [x.tolist() for x in np.split(h, np.cumsum(runs)[:-1])]
    alone = [weighted_dups.shingles_of(*text_hashes(*next(iter(bytes_of(pa.array([t]))))[2:]), 5)[0].tolist() for t in texts]
    assert whole == alone
    assert [len(x) for x in whole] == [0 if not words(t) else max(1, len(words(t)) - 4) for t in texts]
    assert whole[10] != whole[11] and whole[13][0] == whole[12][0]


def similarities(texts):
    """Plain Jaccard of shingle bags, all pairs."""
    bags = [shingles(t) for t in texts]
    seen = {}
    for b in bags:
        for x in b:
            seen.setdefault(x, len(seen))
    m = np.zeros((len(texts), len(seen)), np.float32)  # no shingle comes twice in a text of the cloud
    for i, b in enumerate(bags):
        m[i, [seen[x] for x in b]] = 1
    low, n = m @ m.T, m.sum(1)
    return low / (n[:, None] + n[None, :] - low)


def cloud(rng, n, words_each, edits):
    """Copies of one text with up to ``edits`` replaced words each, and a drifting chain of further copies."""
    base = [f"c{i}" for i in range(words_each)]
    out = []
    for i in range(n):
        w = list(base)
        for k in rng.choice(words_each, rng.integers(1, edits + 1), replace=False):
            w[k] = f"e{rng.integers(1 << 30)}"
        out.append(" ".join(w))
    w = list(base)
    for i in range(40):
        for k in rng.choice(words_each, 2, replace=False):
            w[k] = f"d{rng.integers(1 << 30)}"
        out.append(" ".join(w))
    return out


def test_large_near_copy_group(spark):
    """Against brute force: links between texts of a large crowd, most of them under the threshold, are not lost, and
    the pairs that are compared stay in proportion to the crowd."""
    rng = np.random.default_rng(3)
    counts = []
    for n in (150, 600):
        texts = cloud(rng, n, 150, 12)
        compared = []
        plain = weighted_dups.star_similarities

        def counting(pairs, vectors, levels_at, compared=compared, plain=plain):
            compared.append(pairs.count())
            return plain(pairs, vectors, levels_at)

        weighted_dups.star_similarities = counting
        try:
            got = {r["doc_id"]: r["class_id"] for r in weighted_dups.near_duplicates(docs(spark, texts)).collect()}
        finally:
            weighted_dups.star_similarities = plain
        sims, own = similarities(texts), np.array([got[i] for i in range(len(texts))])
        np.fill_diagonal(sims, 0)
        i, j = np.nonzero(sims >= 0.8)
        assert (own[i] == own[j]).mean() >= 0.93, (own[i] == own[j]).mean()
        # alone stays alone, but for texts at the border of the damped weights
        alone = np.flatnonzero(sims.max(1) < 0.76)
        assert (own[alone] == alone).all() and len(alone)
        assert len(set(i)) > n / 4
        counts.append(sum(compared) / len(texts))
    assert counts[1] < 30 and counts[1] < 2 * counts[0], counts


def test_finer_buckets_find_what_one_centre_misses(spark):
    """A chain in one bucket: 0-1, 1-2, 2-3 are links, nothing else is; and far members that make the bucket crowded."""
    sims = {(0, 1): 0.85, (1, 2): 0.85, (2, 3): 0.85, (0, 2): 0.7, (1, 3): 0.7, (0, 3): 0.6}
    m = spark.createDataFrame([(0, 5, i) for i in range(40)], "band int, key long, id long")
    at = spark.createDataFrame([(i, [5, *((7 if i < 4 else 100 * i) + k for k in range(1, 12))]) for i in range(40)], "id long, bands array<long>")
    table = spark.createDataFrame([(a, b, s) for (x, y), s in sims.items() for a, b in ((x, y), (y, x))], "a long, b long, sim double")
    verify = lambda pairs: pairs.join(table, ["a", "b"], "left").fillna(0.0)
    links = {tuple(sorted(r)) for r in weighted_dups.resolve_buckets(m, at, verify, 0.8).collect()}
    assert links == {(0, 1), (1, 2), (2, 3)}


def test_no_link_of_a_crowded_bucket_is_lost(spark, monkeypatch):
    """Components equal those of all pairs that share a bucket, though stars miss some; with several blocks a bucket."""
    rng = np.random.default_rng(5)
    base = [f"c{i}" for i in range(150)]
    texts = []
    for i in range(160):
        w = list(base)
        for k in rng.choice(150, rng.integers(1, 13), replace=False):
            w[k] = f"e{rng.integers(1 << 30)}"
        texts.append(" ".join(w))
    seen = {}
    plain = weighted_dups.resolve_buckets

    def keeping(members, bands_of, verify, threshold, rest):
        seen["pairs"] = members.join(members.select("key", F.col("id").alias("y")), "key").where("id < y").select(F.col("id").alias("a"), F.col("y").alias("b")).distinct()
        seen["all"] = [(r["a"], r["b"]) for r in verify(seen["pairs"]).where(F.col("sim") >= threshold).collect()]
        return plain(members, bands_of, verify, threshold, rest)

    monkeypatch.setattr(weighted_dups, "resolve_buckets", keeping)
    monkeypatch.setattr(weighted_dups, "BLOCK_ROWS", 16)
    got = {r["doc_id"]: r["class_id"] for r in weighted_dups.near_duplicates(docs(spark, texts)).collect()}
    want = list(range(len(texts)))
    for a, b in seen["all"]:
        lo, hi = sorted((want[a], want[b]))
        want = [lo if x == hi else x for x in want]
    assert got == dict(enumerate(want)) and len(seen["all"]) > 100


def test_blocks_equal_pairs(spark):
    """A chain that hangs at the far end of a crowd: every second link is met only in the blocks."""
    sims = {(i, i + 1): 0.9 for i in range(0, 39, 2)} | {(i, i + 3): 0.81 for i in range(0, 37, 2)}
    m = spark.createDataFrame([(0, 5, i) for i in range(40)], "band int, key long, id long")
    at = spark.createDataFrame([(i, [5, *(100 * i + k for k in range(1, 12))]) for i in range(40)], "id long, bands array<long>")
    table = spark.createDataFrame([(a, b, s) for (x, y), s in sims.items() for a, b in ((x, y), (y, x))], "a long, b long, sim double")
    verify = lambda pairs: pairs.join(table, ["a", "b"], "left").fillna(0.0)
    links = weighted_dups.resolve_buckets(m, at, verify, 0.8)
    assert {r["component"] for r in connected_components(links).collect()} == {0}
    assert connected_components(links).count() == 40


def test_quality_scores(spark, sf):
    d, lab = spark.read.parquet(f"{sf}/../sf0.01/documents.parquet"), spark.read.parquet(f"{sf}/../sf0.01/labels.parquet")
    got = discriminant.score_quality(d, lab)
    ho = got.withColumn("h", discriminant.held_out(F.col("doc_id"))).join(lab, "doc_id").where("h").collect()
    assert np.mean([r["predicted"] == r["quality"] for r in ho]) > 0.9
    assert all(zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0 for r in ho)
    odd = discriminant.score_quality(docs(spark, ODD), labels(spark, [(4, 1, 0), (None, 0, 0)])).collect()
    assert len(odd) == len(ODD) and all(r["score"] == 0.5 for r in odd)
    assert discriminant.score_quality(d.limit(0), lab).count() == 0


def test_text_statistics_by_hand():
    for t in ODD:
        x, t = discriminant.statistics(t), t or ""
        w, lines = words(t), [y for y in t.split("\n") if y]
        logit = lambda a, b: math.log((a + 0.5) / (max(b - a, 0) + 0.5))
        seen = len(t) - sum(t.count(c) for c in " \t\r\x0b\x0c\n")
        assert len(x) == discriminant.FEATURES and x[0] == pytest.approx(math.log1p(len(w))) and x[1] == pytest.approx(math.log1p(len(t) / (len(w) + 1)))
        assert x[2] == pytest.approx(logit(sum("A" <= c <= "Z" for c in t), seen)) and x[3] == pytest.approx(logit(sum("0" <= c <= "9" for c in t), seen))
        assert x[11] == pytest.approx(logit(sum(a == b for a, b in zip(w, w[1:], strict=False)), len(w))) and x[13] == pytest.approx(logit(len(set(w)), len(w)))
        assert x[14] == pytest.approx(logit(len(lines) - len(set(lines)), len(lines))) and x[17] == pytest.approx(math.log1p(max(map(len, w), default=0)))


def test_discriminant_by_brute_force(spark):
    """Moments, shrinkage and log-densities against the formulas written out, and the query's scores against them."""
    rng = np.random.default_rng(2)
    texts = [" ".join(rng.choice(["aa", "Bb", "c1", "d*", "e", "\n"], rng.integers(5, 80))) for _ in range(80)]
    known = [(i, i % 2, 0) for i in range(80)]
    got = {r["doc_id"]: r["score"] for r in discriminant.score_quality(docs(spark, texts), labels(spark, known)).collect()}
    x = np.array([discriminant.statistics(t) for t in texts])
    learnt = [i for i in range(80) if zlib.crc32(str(i).encode()) % 5]
    a, y, d = x[learnt], np.array([i % 2 for i in learnt]), x.shape[1]
    centre, scale = a.mean(0), np.sqrt(np.maximum(a.var(0), 1e-6))
    z = (a - centre) / scale
    covs, n = [np.cov(z[y == k].T, bias=True) for k in (0, 1)], [int((y == k).sum()) for k in (0, 1)]
    pooled = sum(c * m for c, m in zip(covs, n, strict=True)) / len(y)
    dens, q = [], np.clip((x - centre) / scale, -12, 12)
    for k in (0, 1):
        first = d / (d + n[k])
        share = first + (1 - first) * 0.05
        c = (1 - share) * covs[k] + share * pooled
        c = 0.9 * c + 0.1 * np.trace(c) / d * np.eye(d) + 1e-6 * np.eye(d)
        u = q - z[y == k].mean(0)
        dens.append(math.log(n[k] / len(y)) - 0.5 * np.linalg.slogdet(c)[1] - 0.5 * np.einsum("ij,jk,ik->i", u, np.linalg.inv(c), u))
    want = 1 / (1 + np.exp(-np.clip((dens[1] - dens[0]) / 4, -40, 40)))
    assert np.allclose([got[i] for i in range(80)], want, atol=1e-6)


def test_scores_of_null_ids_and_repeated_rows(spark):
    t = [BASE + f" {i}" if i % 2 else f"b{i}*** " * 40 for i in range(40)]
    d = docs(spark, t).union(docs(spark, [BASE]).withColumn("doc_id", F.lit(None).cast("long"))).union(docs(spark, t[:3]))
    got = discriminant.score_quality(d, labels(spark, [(i, i % 2, 0) for i in range(40)])).withColumn("h", discriminant.held_out(F.col("doc_id"))).collect()
    assert len(got) == 44 and all(r["h"] is not None and 0 <= r["score"] <= 1 for r in got)
    assert len({r["score"] for r in got if r["doc_id"] == 1}) == 1


def test_held_out_labels_are_not_read(spark):
    t = [BASE + f" {i}" if i % 2 else f"b{i}*** " * 40 for i in range(40)]
    known = [(i, i % 2, 0) for i in range(40)]
    flipped = [(i, 1 - q if zlib.crc32(str(i).encode()) % 5 == 0 else q, 0) for i, q, _ in known]
    a, b = (sorted(discriminant.score_quality(docs(spark, t), labels(spark, x)).collect()) for x in (known, flipped))
    assert a == b


def test_secret_scan(spark):
    key = "9f8a7b6c5d4e3f2a1b0c9d8e7f6a5b4c"
    texts = [*ODD, f'ü token = "{key}" and', "seeantidisestablishmentarianismhere now", f"{key} {key}", "antidisestablishmentarianism " * 3] + [f"some plain words repeated {i} antidisestablishmentarianism" for i in range(5)]
    got = secret_forest.scan_secrets(docs(spark, texts)).collect()
    for r in got:
        assert texts[r["doc_id"]][r["start"] : r["start"] + r["length"]] == r["value"]
    assert sorted(r["doc_id"] for r in got if r["value"] == key) == [10, 12, 12]
    assert next(r for r in got if r["doc_id"] == 10)["is_secret"] and not any(r["is_secret"] for r in got if r["doc_id"] >= 13)
    assert secret_forest.scan_secrets(docs(spark, ODD).limit(0)).count() == 0


@pytest.mark.parametrize("given", [True, False])
def test_secret_labels(spark, given):
    d = docs(spark, [f"token = {'0123456789abcdef' * 2}{i:04d}" for i in range(4)] + [f"plainplainplainplainplain{'x' * i}" for i in range(4)])
    findings = spark.createDataFrame([(i, 8 if i < 4 else 0, int(i < 4)) for i in range(8)], "doc_id long, start long, label int") if given else None
    got = {r["doc_id"]: r["is_secret"] for r in secret_forest.scan_secrets(d, findings).collect()}
    assert all(got[i] for i in range(4)) and not any(got[i] for i in range(4, 8))


def test_short_and_odd_values(spark):
    texts = ["export PASSWORD='aK93!xQz$7'", "pwd: hunter.Zq81@x.", "my password is long", "the key = value of it", "secret: abc"]
    got = {(r["doc_id"], r["value"]) for r in secret_forest.candidates(docs(spark, texts)).collect()}
    assert got == {(0, "aK93!xQz$7"), (1, "hunter.Zq81@x")}


def test_forest_on_kept_out_findings(spark):
    rows = secret_forest.kept_out_quality(spark, docs(spark, ["plain words alone", "plain words again"]), each=80).collect()
    assert {(r["kind"], r["label"]) for r in rows} == {(k, float(k < 5)) for k in range(13)}
    hit = sum(r["flagged"] for r in rows if r["label"] == 1)
    false = sum(r["flagged"] for r in rows if r["label"] == 0)
    assert hit >= 0.95 * sum(r["n"] for r in rows if r["label"] == 1) and false <= 0.05 * (hit + false), rows
