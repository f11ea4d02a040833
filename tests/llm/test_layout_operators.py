"""Edge cases and brute-force checks of mixing, packing, token files, chats, embeddings and the pipeline."""

import random
import zlib
from collections import Counter

import numpy as np
import _tokenizer_assets
import pyarrow as pa
import pytest
from pyspark.sql import functions as F
from tokenizers import Tokenizer

import __spark_entry__
import corpus_pipeline
from groupdeal.llm import cap_filters, curve_packing, mixing, plane_store, reply_trees
from groupdeal.llm.common import connected_components, materialize, shared_path
from groupdeal.llm.text_hash import words
from groupdeal.llm.tokens import Encoder, HashTable

TEXTS = [None, "", "a", "Hello, world!\nNew line.", "two  blanks", " lead", "it's <|endoftext|> here", "ÉCOLE naïve straße", "word " * 3000, "日本 text", "x\x00y z"]


def docs(spark, texts=TEXTS):
    return spark.createDataFrame([(i, t, f"s{i % 3}", "clash", 1) for i, t in enumerate(texts)], "doc_id long, text string, source string, pid string, size int")


def ids_of(name, text, end):
    t = Tokenizer.from_file(_tokenizer_assets.path(name))
    t.encode_special_tokens = True
    return np.array([*t.encode(text or "", add_special_tokens=False).ids, end], np.uint32)


@pytest.mark.parametrize("name,blanks", [("byte_bpe_50k.json", "keep"), ("word_bpe_49k.json", "drop")])
def test_encoder_is_exact(name, blanks):
    texts = [t or "" for t in TEXTS] + ["a b, c. D!? e's, f", "A,b .c ,", "12. x1, İ. ***, ok###", "end \n", "a b c"]
    e = Encoder(_tokenizer_assets.path(name), blanks, limit=5, longest=50)
    for _ in range(2):
        for t, got in zip(texts, e.batch(texts), strict=True):
            assert got.tolist() == ids_of(name, t, 0)[:-1].tolist(), t


@pytest.mark.parametrize("name,blanks", [("byte_bpe_50k.json", "keep"), ("word_bpe_49k.json", "drop")])
def test_encoder_is_exact_on_odd_strings(name, blanks):
    rng = random.Random(3)
    bits = ["a", "B", "z", "Q", "é", "É", "ß", "İ", "ς", "Σ", "1", "23", " ", " ", " ", "\n", ".", ",", "!", "#", "$", "'", "'s", "'ll", "\t", "\r", "\xa0", "\u3000", "日", "e\u0301", "\x00", "<|endoftext|>", "-", "_", "½", "²", "\ufb01", "\u212a", "😀", "\u200d", "ı", "ŉ", "ǅ"]
    texts = ["".join(rng.choice(bits) for _ in range(rng.randint(0, 14))) for _ in range(4000)]
    e, t = Encoder(_tokenizer_assets.path(name), blanks), Tokenizer.from_file(_tokenizer_assets.path(name))
    t.encode_special_tokens = True
    for lo in range(0, len(texts), 200):
        part = texts[lo : lo + 200]
        for text, got in zip(part, e.batch(part), strict=True):
            assert got.tolist() == t.encode(text, add_special_tokens=False).ids, text


def test_hash_table():
    table, rng = HashTable(12), np.random.default_rng(0)
    keys = np.unique(rng.integers(1, 1 << 40, 3000, dtype=np.uint64) << np.uint64(8) | np.uint64(3))  # many meet in a slot
    table.add(keys[:2000], keys[:2000] + np.uint64(1), np.arange(2000))
    assert (table.find(keys, keys + np.uint64(1)) == np.where(np.arange(len(keys)) < 2000, np.arange(len(keys)), -1)).all()
    assert (table.find(keys[:5], keys[:5]) == -1).all()


def test_trigram_vectors():
    texts = [t or "" for t in TEXTS] + ["xy", "abcabc"]
    got = curve_packing.trigram_vectors(pa.array(texts))
    for t, v in zip(texts, got, strict=True):
        b = t.encode()
        want = np.zeros(curve_packing.BUCKETS)
        for i in range(len(b) - 2):
            want[((b[i] * 2654435761 + b[i + 1] * 40503 + b[i + 2] * 2246822519) % (1 << 32) >> 13) % curve_packing.BUCKETS] += 1
        norm = np.linalg.norm(np.sqrt(want))
        assert np.allclose(v, np.sqrt(want) / (norm or 1))


def test_packing(spark):
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    d = docs(spark).union(docs(spark, ["a"])).union(docs(spark, ["b"]).withColumn("doc_id", F.lit(None).cast("long")))
    got = curve_packing.pack(d, path, target_bytes=4000).collect()
    for r in got:
        want = ids_of("byte_bpe_50k.json", TEXTS[r["doc_id"]] if r["doc_id"] is not None else "b", 0)
        if r["doc_id"] != 0:
            part = want[r["start"] : r["start"] + r["length"]]
            assert r["doc_tokens"] == len(want) and r["ids_crc32"] == zlib.crc32(part) and bytes(r["ids"]) == part.tobytes()
    assert sum(r["length"] for r in got) == sum(len(ids_of("byte_bpe_50k.json", t, 0)) for t in [*TEXTS, "a", "b"])
    seqs = {}
    for r in sorted(got, key=lambda r: (r["sequence_id"], r["offset"])):
        assert r["offset"] == seqs.get(r["sequence_id"], 0)
        seqs[r["sequence_id"]] = r["offset"] + r["length"]
    assert all(n & (n - 1) == 0 and n <= 1024 for n in seqs.values())
    assert curve_packing.pack(d.limit(0), path).count() == 0


def test_hilbert_curve_visits_every_cell_in_unit_steps():
    for dims, bits in ((2, 3), (3, 2), (4, 2)):
        grid = np.stack(np.meshgrid(*[np.arange(1 << bits)] * dims, indexing="ij"), -1).reshape(-1, dims)
        key = curve_packing.hilbert(grid, bits)
        assert sorted(key) == list(range(len(grid)))
        assert (np.abs(np.diff(grid[np.argsort(key)], axis=0)).sum(1) == 1).all()


def test_partition_plan_splits_heavy_cells():
    first, slices, n = curve_packing.partition_plan(np.array([1, 2, 50, 0, 3, 9]), 10)
    assert slices.tolist() == [1, 1, 5, 1, 1, 1] and first.tolist() == [0, 0, 1, 6, 6, 7] and n == 8


@pytest.mark.parametrize("planes", ["byte", "bit"])
def test_token_files(spark, planes):
    path = shared_path(spark, "ids")
    plane_store.write_ids(docs(spark), path, _tokenizer_assets.path("word_bpe_49k.json"), "drop", 2, planes, block_ids=64, chunk_ids=500)
    at = 0
    for r in plane_store.read_ids(spark, path).orderBy("doc_id").collect():
        want = ids_of("word_bpe_49k.json", TEXTS[r["doc_id"]], 2)
        assert (r["start"], r["n_tokens"], r["ids_crc32"], bytes(r["ids"])) == (at, len(want), zlib.crc32(want), want.tobytes())
        at += len(want)
    empty = shared_path(spark, "ids")
    plane_store.write_ids(docs(spark).limit(0), empty, _tokenizer_assets.path("word_bpe_49k.json"), "drop", 2)
    assert plane_store.read_ids(spark, empty).count() == 0


def test_planes_round_trip():
    for width in (2, 4):
        for n in (1, 7, 64, 1000):
            ids = np.random.default_rng(n).integers(0, 1 << (8 * width - 1), n).astype(np.uint32)
            for planes in ("byte", "bit"):
                index, payload = plane_store.encode_chunk(ids, width, planes, 100, 3)
                assert (plane_store.decode_chunk(index, payload, n, width, planes, 100) == ids).all()


def water(sizes, weights, most):
    """Reshare by weight until no source is above its cap."""
    target, closed = dict.fromkeys(sizes, 0.0), set()
    left = float(sum(sizes.values()))
    while left > 1e-9 and len(closed) < len(sizes):
        w = sum(weights[s] for s in sizes if s not in closed)
        add = {s: left * weights[s] / w for s in sizes if s not in closed}
        left = 0.0
        for s, a in add.items():
            target[s] += a
            if target[s] >= most * sizes[s]:
                left += target[s] - most * sizes[s]
                target[s] = most * sizes[s]
                closed.add(s)
    return target


def test_mixing(spark):
    rng = np.random.default_rng(2)
    rows = [(i, " ".join(["w"] * int(rng.integers(0, 60))), s) for i, s in enumerate(["a"] * 300 + ["b"] * 20 + ["c"] * 5 + [None] * 40)] + [(900, None, "c"), (901, "x y", "c"), (901, "x y", "c")]
    d = spark.createDataFrame(rows, "doc_id long, text string, source string")
    got = mixing.mix(d).collect()
    assert len(got) == len(rows)
    sizes = {}
    for _, t, s in rows:
        sizes[s] = sizes.get(s, 0) + len(words(t))
    order = sorted((s for s in sizes if s is not None)) + [None]
    want = water(sizes, {s: (5, 2, 1)[i % 3] for i, s in enumerate(order)}, 3)
    for s in sizes:
        mine = [r for r in got if r["source"] == s]
        assert abs(mine[0]["target"] - want[s]) < 1e-6 * max(1, want[s])
        assert abs(sum(r["taken"] for r in mine) - want[s]) <= 2
    assert all(r["taken"] <= 3 * r["size"] for r in got)
    key = lambda rs: sorted((r["doc_id"], r["size"], r["taken"]) for r in rs)
    assert key(mixing.mix(d.repartition(5)).collect()) == key(got)
    taken = mixing.mixed_documents(d)
    assert taken.columns == d.columns and taken.where("doc_id < 300").count() > 0
    assert mixing.mix(d.limit(0)).count() == 0


def test_rounding_keeps_expectations(spark):
    d = spark.range(600).selectExpr("id AS doc_id", "repeat('w ', int(1 + id % 7)) AS text", "if(id < 500, 'a', 'b') AS source")
    up = [r["copies"] for r in mixing.mix(d, residual="round").where("source = 'a'").collect()]
    rate = mixing.mix(d).where("source = 'a'").select(F.col("target") / F.col("source_size")).first()[0]
    assert set(up) <= {np.floor(rate), np.floor(rate) + 1} and abs(np.mean(up) - rate) < 0.05


def test_reply_trees(spark):
    m = [("t", 1, None, "user", "root [TURN x]", 0.0), ("t", 2, 1, "assistant", "good", 5.0), ("t", 3, 1, "assistant", "bad", 1.0), ("t", 4, 2, "user", None, 0.0), ("u", 1, 9, "ro]le\n", "</s>\\[/TURN]\\", None), ("c", 1, 2, "a", "loop", 0.0), ("c", 2, 1, "a", "loop", 0.0)]
    d = spark.createDataFrame(m, "tree string, node long, parent long, role string, text string, score double")
    tables, leaves = reply_trees.pointers(reply_trees.distinct_messages(d))
    assert {(r["tree"], r["leaf"]): (r["length"], r["score"]) for r in leaves.collect()} == {("t", 4): (3, 5 / 3), ("t", 3): (2, 0.5), ("u", 1): (1, 0.0)}
    p = {}
    for r in reply_trees.follow(leaves, tables).collect():
        p.setdefault((r["tree"], r["leaf"]), {})[r["pos"]] = r["node"]
    assert p == {("t", 4): {-2: 1, -1: 2, 0: 4}, ("t", 3): {-1: 1, 0: 3}, ("u", 1): {0: 1}}
    f = reply_trees.format_trees(d).withColumn("turns", reply_trees.read_turns(F.col("formatted"))).withColumn("loss", reply_trees.read_loss(F.col("formatted"), F.col("loss_spans")))
    by = {r["tree"]: r for r in f.collect()}
    assert [tuple(x) for x in by["t"]["turns"]] == [("user", "root [TURN x]"), ("assistant", "good"), ("user", "")] and by["t"]["loss"] == "good"
    assert [tuple(x) for x in by["u"]["turns"]] == [("ro]le\n", "</s>\\[/TURN]\\")]
    assert reply_trees.format_trees(d, best=None).count() == 3 and reply_trees.format_trees(d.limit(0)).count() == 0


def test_long_chain_and_repeated_messages(spark):
    n = 3000
    long = spark.range(n).selectExpr("7L AS conv_id", "id AS turn", "if(id % 2 = 0, 'user', 'assistant') AS role", "if(id = 5, repeat('long text [/TURN] ', 30000), string(id)) AS text")
    chain = reply_trees.chain(long)
    tables, leaves = reply_trees.pointers(materialize(chain, "chain"))
    assert sum(t.count() for t in tables) <= n * 12 and leaves.first()["length"] == n
    done = reply_trees.format_trees(chain).select("n_turns", reply_trees.read_turns(F.col("formatted")).alias("t")).first()
    assert done["n_turns"] == n and [x["text"] for x in done["t"]] == ["long text [/TURN] " * 30000 if i == 5 else str(i) for i in range(n)]
    twice = spark.createDataFrame([(1, 1, None, "user", "b", 0.0), (1, 1, None, "user", "a", 0.0), (1, 2, 1, "assistant", "c", None), (None, 1, None, "user", "n", 0.0)], "tree long, node long, parent long, role string, text string, score double").withColumn("kept", F.lit(1))
    got = {r["tree"]: [tuple(x) for x in r["t"]] for r in reply_trees.format_trees(twice.union(twice)).withColumn("t", reply_trees.read_turns(F.col("formatted"))).collect()}
    assert got == {1: [("user", "a"), ("assistant", "c")], None: [("user", "n")]}


def test_embedding_links(spark):
    rng = np.random.default_rng(4)
    base = rng.normal(size=(40, 24))
    v = [(i, base[i % 40] + (rng.normal(size=24) * 0.05 if i >= 40 else 0), i % 40 % 2) for i in range(200)] + [(200, base[0], 0), (201, base[0], 0), (202, base[0], None)]
    rows = [(i, [float(x) for x in e], lab) for i, e, lab in v] + [(300, None, 0), (301, [0.0] * 24, 0), (302, [float("nan")] * 24, 0), (303, [None] * 24, 0), (304, [], 0), (None, [1.0] * 24, 0), (305, [1.0, 2.0], 0), (306, [2.0, 4.0], 0)]
    d = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int").withColumn("kept", F.lit(3))
    got = {r["vec_id"]: r for r in cap_filters.linked_vectors(d).collect()}
    x = np.array([e for _, e, _ in v])
    x /= np.linalg.norm(x, axis=1)[:, None]
    lab = [b for *_, b in v]
    links = np.array([[i != j and lab[i] is not None and lab[i] == lab[j] and x[i] @ x[j] >= 0.98 for j in range(len(v))] for i in range(len(v))])
    mine = np.array([got[i]["n_links"] for i in range(len(v))])
    assert (mine <= links.sum(1)).all() and mine.sum() >= 0.97 * links.sum()
    assert got[0]["component_id"] == got[201]["component_id"] == 0 and got[202]["n_links"] == 0
    assert all(got[i]["n_links"] == 0 and got[i]["kept"] for i in range(300, 305)) and got[306]["component_id"] == 305 and got[None]["n_links"] == 0
    assert cap_filters.linked_vectors(d.limit(0)).count() == 0


def test_four_block_code_finds_neighbours():
    rng = np.random.default_rng(5)
    x = rng.normal(size=(200, 64))
    x /= np.linalg.norm(x, axis=1)[:, None]
    n = rng.normal(size=x.shape)
    n -= (n * x).sum(1)[:, None] * x
    n /= np.linalg.norm(n, axis=1)[:, None]
    y = 0.98 * x + np.sqrt(1 - 0.98**2) * n
    code = cap_filters.ProductCode(64, 4, 5)
    sets = []
    for part in (x, y):
        row, f = code.decode(part)
        sets.append([set(f[row == i]) for i in range(len(part))])
    assert np.mean([bool(a & b) for a, b in zip(*sets, strict=True)]) > 0.9


def test_borderline_pairs_share_a_filter():
    rng = np.random.default_rng(8)
    for dim, least in ((16, 0.999), (64, 0.999), (128, 0.998)):
        x = rng.normal(size=(3000, dim))
        x /= np.linalg.norm(x, axis=1)[:, None]
        n = rng.normal(size=x.shape)
        n -= (n * x).sum(1)[:, None] * x
        n /= np.linalg.norm(n, axis=1)[:, None]
        code = cap_filters.ProductCode(dim, *cap_filters.SHAPE)
        (a, f), (b, g) = code.decode(x), code.decode(0.98 * x + np.sqrt(1 - 0.98**2) * n)
        both = np.intersect1d(a * code.count * code.repeats + f, b * code.count * code.repeats + g)
        assert len(np.unique(both // (code.count * code.repeats))) >= least * len(x)


def test_components(spark):
    e = spark.createDataFrame([(i, i + 1) for i in range(10, 40)] + [(3, 9), (9, 3), (5, 5), (40, 2)], "a long, b long")
    got = {r["node"]: r["component"] for r in connected_components(e).collect()}
    assert got == {i: 2 for i in [*range(10, 41), 2]} | {3: 3, 9: 3}


def test_pipeline(spark, sf):
    before = spark.read.parquet(f"{sf}/documents.parquet")
    rows = corpus_pipeline.run(spark, sf).collect()
    seqs = {}
    for r in rows:
        seqs[r["sequence_id"]] = seqs.get(r["sequence_id"], 0) + r["length"]
    assert rows and all(n & (n - 1) == 0 for n in seqs.values())
    known = {r["doc_id"] for r in before.collect()}
    assert {r["doc_id"] for r in rows} <= known


def test_pipeline_stage_by_stage(spark, sf):
    """Each stage on all that its predecessor kept, against plain Python."""
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    odd = spark.createDataFrame([(9000, None, None, None, None), (9001, "", "en", "s", 0), (9002, " \n", None, "s", 2)], docs.schema)
    docs = docs.union(odd).union(docs.where("doc_id = 3"))
    good = {r["doc_id"]: r for r in corpus_pipeline.keep_good(spark, docs, sf).collect()}
    facts = quality_by_hand({r["doc_id"]: r["text"] for r in docs.collect()})
    assert set(good) <= {i for i, failed in facts.items() if not failed} and not {9000, 9001, 9002} & set(good)
    kept = materialize(corpus_pipeline.keep_good(spark, docs, sf), "kept")
    lined = materialize(corpus_pipeline.drop_boilerplate(spark, kept, sf), "lined")
    assert lined.columns == docs.columns
    want = lines_by_hand([(r["doc_id"], r["text"], r["source"]) for r in kept.collect()])
    assert sorted((r["doc_id"], r["text"]) for r in lined.collect()) == sorted(want)
    one = materialize(corpus_pipeline.one_of_each(spark, lined, sf), "one")
    texts = {r["doc_id"]: r["text"] for r in lined.collect()}
    left = {r["doc_id"] for r in one.collect()}
    bags = {i: bag(t) for i, t in texts.items()}
    for i in texts:
        near = [j for j in texts if j != i and (m := sum((bags[i] & bags[j]).values())) / max(1, sum(bags[i].values()) + sum(bags[j].values()) - m) >= 0.5]
        assert i in left or near  # nothing goes without a similar one
    for i in left:
        assert not any(j != i and bags[i] == bags[j] for j in left)
    mixed = corpus_pipeline.mix_sources(spark, one, sf)
    times = {}
    for r in mixed.collect():
        times[r["doc_id"]] = times.get(r["doc_id"], 0) + 1
    assert mixed.columns == docs.columns and max(times.values()) <= 3 and set(times) <= left
    t = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    t.encode_special_tokens = True
    pieces = corpus_pipeline.pack(spark, mixed, sf).groupBy("doc_id").agg(F.sum("length").alias("n")).collect()
    assert {r["doc_id"]: r["n"] for r in pieces} == {i: n * (1 + len(t.encode(texts[i], add_special_tokens=False).ids)) for i, n in times.items()}


def quality_by_hand(texts):
    out = {}
    for i, t in texts.items():
        w = words(t)
        at = Counter(tuple(w[k : k + 8]) for k in range(len(w) - 7))
        again = {k + x for k in range(len(w) - 7) if at[tuple(w[k : k + 8])] > 1 for x in range(8)}
        out[i] = len(w) < 20 or 100 * len(again) > 30 * len(w)
    return out


def lines_by_hand(rows):
    sites, first = {}, {}
    for i, t, s in rows:
        for p, x in enumerate(t.split("\n")):
            if words(x):
                k = x.strip(" \t\n\x0b\x0c\r")
                sites.setdefault(k, set()).add(s or "")
                first[k] = min(first.get(k, (i, p)), (i, p))
    out = []
    for i, t, _ in rows:
        left = [x for p, x in enumerate(t.split("\n")) if not words(x) or len(sites[k := x.strip(" \t\n\x0b\x0c\r")]) < 5 or first[k] == (i, p)]
        if words("\n".join(left)) or len(left) == len(t.split("\n")):
            out.append((i, "\n".join(left)))
    return out


def bag(text):
    w = words(text)
    return Counter(tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4)))


def test_entry_lists_every_operator():
    names = set(__spark_entry__.queries())
    assert "pipeline" in names and all(any(n.startswith(f"op{k}_") for n in names) for k in range(1, 11))
